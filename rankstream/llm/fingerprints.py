"""Document fingerprints: a homomorphic multiset hash of paragraphs.

A paragraph (a line of the text) hashes to a wide vector; a document's
fingerprint is the sum of its paragraphs' vectors, lane by lane, modulo a power
of two. Order does not matter, and a paragraph is inserted or deleted by adding
or subtracting its vector. The vector has two parts:

* identity lanes: ``IDENTITY`` 16-bit lanes of an extendable hash of the
  paragraph, summed modulo 2**16. Equal multisets of paragraphs have equal
  lanes; unequal ones have unequal lanes but for a negligible chance.
* likeness lanes: ``LIKENESS`` 16-bit lanes to which the paragraph adds +1 or
  -1 for each of its word-anchored windows of 8 and of 16 bytes, by hash.
  Signed counts are also sums modulo 2**16, and the cosine of two such vectors
  estimates the share of windows in common, with a standard error of about
  1/sqrt(LIKENESS).

Nulls: a null text counts as empty; the empty text is one empty paragraph. A
null doc_id sorts first, as -2**63 does; rows with equal ids come in the table's
order. Repeated rows are rows. An empty table gives an empty result. Other columns are ignored.
``edited_likeness`` tells rows apart by their places, so a plan other than scans,
filters and projections is written to the shared folder first.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rankstream.llm.common import replayable
from rankstream.llm.textkernel import LOWER, SPACE, mix, runs

U = np.uint64
IDENTITY = 64
LIKENESS = 256
PART_BYTES = 16 << 20
#: Bounds the driver's list of range limits. Beyond it, at 1 TB of text, ranges grow instead: each is one
#: streaming pass over rows that Spark sorts with spilling, so memory does not.
MOST_PARTS = 65_536
#: Rows a range whose (doc_id, place, size) the driver sees to set the limits.
SAMPLED = 24
_MASK = np.array([(1 << (8 * i)) - 1 for i in range(8)] + [2**64 - 1], U)


def _identity(paragraphs: list[bytes]) -> np.ndarray:
    wide = b"".join([hashlib.shake_128(p).digest(2 * IDENTITY) for p in paragraphs])
    return np.frombuffer(wide, "<u2").reshape(-1, IDENTITY).sum(0, dtype=np.uint16)


def _likeness(raw: bytes) -> np.ndarray:
    """Lanes of a whole text; windows stop at the end of their line, so they are a sum over its lines."""
    if not raw:
        return np.zeros(LIKENESS, np.uint16)
    data = LOWER[np.frombuffer(raw, np.uint8)]
    n = len(data)
    at, _ = runs(~SPACE[data], np.array([0, n]))
    if not len(at):
        return np.zeros(LIKENESS, np.uint16)
    ends = np.append(np.flatnonzero(data == 10), n)
    left = ends[np.searchsorted(ends, at)] - at
    padded = np.zeros(n + 16, np.uint8)
    padded[:n] = data
    words = np.ndarray((n + 9,), "<u8", padded.tobytes(), 0, (1,))
    a = words[at] & _MASK[np.minimum(left, 8)]
    b = words[at + 8] & _MASK[np.clip(left - 8, 0, 8)]
    short = mix(a + U(0x9E3779B97F4A7C15))
    h = np.concatenate([short, mix(short ^ (b + U(0x632BE59BD9B4E019)))])
    lane, sign = (h >> U(56)).astype(np.int64) * LIKENESS // 256, (h & U(1)).astype(np.int64)
    both = np.bincount(lane + LIKENESS * sign, minlength=2 * LIKENESS)
    return (both[LIKENESS:] - both[:LIKENESS]).astype(np.uint16)


def fingerprint(raw: bytes) -> np.ndarray:
    """The lanes of a text given as UTF-8."""
    return np.concatenate([_identity(raw.split(b"\n")), _likeness(raw)])


def add(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Fingerprint of the multiset union (insertion)."""
    return (a + b).astype(np.uint16)


def subtract(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Fingerprint after deletion."""
    return (a - b).astype(np.uint16)


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    """1 for equal identity lanes; else the cosine of the likeness lanes, at least 0 and below 1."""
    if np.array_equal(a[:IDENTITY], b[:IDENTITY]):
        return 1.0
    x, y = a[IDENTITY:].view(np.int16).astype(float), b[IDENTITY:].view(np.int16).astype(float)
    norm = float(np.sqrt(x @ x) * np.sqrt(y @ y))
    return 0.0 if not norm else float(min(max(x @ y / norm, 0.0), 1 - 1e-9))


def to_text(lanes: np.ndarray) -> str:
    return lanes.astype("<u2").tobytes().hex()


def from_text(value: str) -> np.ndarray:
    return np.frombuffer(bytes.fromhex(value), "<u2").astype(np.uint16)


def fingerprints(documents: DataFrame) -> DataFrame:
    """(doc_id, fingerprint) of every whole text, with no shuffle."""

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                got = [to_text(fingerprint((t or "").encode())) for t in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(got, pa.string())], names=["doc_id", "fingerprint"])

    return documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, fingerprint string")


_OUT = pa.schema([("doc_id", pa.int64()), ("n_chars", pa.int64()), ("edited_sha256", pa.string()), ("fingerprint", pa.string()), ("edited_fingerprint", pa.string()), ("near_edited", pa.float64()), ("near_next", pa.float64())])


def _judge(doc: int | None, text: str, mine: np.ndarray, follower: str, theirs: np.ndarray) -> tuple:
    half = len(text) // 2
    raw = (text[: len(text) - half] + follower[:half]).encode()
    other = fingerprint(raw)
    return doc, len(text), hashlib.sha256(raw).hexdigest(), to_text(mine), to_text(other), likeness(mine, other), likeness(mine, theirs)


def _follow(batches):
    """Rows of one partition and so of one part, sorted by (head, doc_id, place); the head row only closes the part."""
    last, rows = None, []

    def batch():
        nonlocal rows
        out = pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(zip(*rows, strict=True) if rows else [[]] * len(_OUT), _OUT, strict=True)], schema=_OUT)
        rows = []
        return out

    for got in batches:
        for at in range(0, got.num_rows, 256):
            piece = got.slice(at, 256).to_pydict()
            for head, doc, text in zip(piece["head"], piece["doc_id"], piece["text"], strict=True):
                text = text or ""
                mine = fingerprint(text.encode())
                if last:
                    rows.append(_judge(*last, text, mine))
                last = None if head else (doc, text, mine)
            if rows:
                yield batch()


_RESULT = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def limits(rows: DataFrame, part_bytes: int) -> list[tuple[int, int]]:
    """Rising (id, place) at which ranges of about ``part_bytes`` begin, from rows (id, place, size).

    The limits come from a sample of rows by hash of their place, ``SAMPLED`` a
    range; they need only be even, for every row finds its range by comparison.
    """
    sums = rows.agg(F.count("*").alias("n"), F.sum("size").alias("bytes")).first()
    parts = min(-(-(sums["bytes"] or 0) // part_bytes), MOST_PARTS)
    if parts < 2:
        return []
    share = min(1.0, SAMPLED * parts / sums["n"])
    drawn = rows.where(F.pmod(F.xxhash64("place"), F.lit(1 << 20)) < int(share * (1 << 20)) + 1).orderBy("id", "place").toArrow()
    size, ids, places = (drawn.column(c).to_numpy() for c in ("size", "id", "place"))
    at = np.unique(np.searchsorted(np.cumsum(size), size.sum() * np.arange(1, parts) / parts)) if len(size) else []
    return [(int(ids[i]), int(places[i])) for i in at]


def _range_of(cuts: list[tuple[int, int]]) -> Column:
    """How many limits are not above (id, place), by halving."""
    if not cuts:
        return F.lit(0)
    # Literals fold to arrays once, whatever their number.
    ids, places = (f"cast(split('{','.join(str(c[i]) for c in cuts)}', ',') as array<bigint>)" for i in (0, 1))
    middle = "cast((s.lo + s.hi) div 2 as int)"
    below = f"ids[{middle}] < id or ids[{middle}] = id and places[{middle}] <= place"
    step = f"if(s.lo >= s.hi, s, if({below}, named_struct('lo', {middle} + 1, 'hi', s.hi), named_struct('lo', s.lo, 'hi', {middle})))"
    found = f"aggregate(sequence(1, {len(cuts).bit_length() + 1}), named_struct('lo', 0, 'hi', {len(cuts)}), (s, i) -> {step}, s -> s.lo)"
    return F.expr(found.replace("ids[", f"{ids}[").replace("places[", f"{places}["))


def edited_likeness(documents: DataFrame, part_bytes: int = PART_BYTES) -> DataFrame:
    """Each document against its edited text and against the next document by doc_id (the last one's next is the first).

    Texts are dealt once, to ranges of (doc_id, place), a partition each, so rows
    with one id are split as well; the first row of each range also goes to the end
    of the range before it, so each row meets its next one in one streaming pass.
    Per range only its limit and its first (doc_id, place) reach the driver.
    """
    spark = documents.sparkSession
    id_ = F.col("doc_id").cast("long")
    docs = replayable(documents).select(id_.alias("doc_id"), F.coalesce(id_, F.lit(-(1 << 63))).alias("id"), F.monotonically_increasing_id().alias("place"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    placed = docs.withColumn("part", _range_of(limits(docs.select("id", "place", (F.octet_length("text") + 1).alias("size")), part_bytes)))
    firsts = placed.groupBy("part").agg(F.min(F.struct("id", "place")).alias("first")).select("part", "first.place").orderBy("part").collect()
    if not firsts:
        return spark.createDataFrame([], _RESULT)
    to = spark.createDataFrame([(r["place"], firsts[i - 1]["part"]) for i, r in enumerate(firsts)], "place long, to int")
    heads = placed.join(F.broadcast(to), "place").select("doc_id", "id", "place", "text", F.col("to").alias("part"), F.lit(True).alias("head"))
    both = placed.select("doc_id", "id", "place", "text", "part", F.lit(False).alias("head")).unionByName(heads)
    dealt = both.repartitionById(firsts[-1]["part"] + 1, F.col("part")).sortWithinPartitions("head", "id", "place")
    return dealt.select("head", "doc_id", "text").mapInArrow(_follow, _RESULT)
