"""Benchmark decontamination: size-partitioned MinHash containment search.

Test items are put in size classes: class s holds items of more than s/2 and at
most s shingles (powers of two, ``LEAST`` at least). For class s a document is
read in windows of 2 s shingles that advance by s, so an item that stands in a
document stands whole in a window of comparable size. Items and windows are
sketched by one-permutation MinHash with 2^``BINS_LOG`` bins, each the least hash
among its shingles, of windows only among those that occur in some item; a
window whose value equals the item's in any bin makes (document, item) a
candidate. Items of fewer than ``FEW`` shingles, which could lose all their bins
to others, are candidates wherever one of their shingles is. Candidates are verified by exact containment: the
share of the item's distinct shingles that occur in the whole document, at
least ``CONTAINED``.

Only documents that hold some shingle of an item are sketched; the others can
have no equal bin with it that counts. Items are searched in blocks of at most
``BLOCK_BYTES`` of text, each broadcast, so any number of items works. The
search needs no shuffle of documents.

Nulls and empties: items and documents without words match nothing; null ids
are carried. An item of fewer than five words is one shingle of as many words
and is searched at that width. Repeated rows of either table are matched each.
Empty tables give empty results. Other columns are ignored by ``search`` and
kept by ``keep``.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankstream.llm.textkernel import mix, shingles, slices, words

U = np.uint64
WIDTH = 5
CONTAINED = 0.8
BINS_LOG = 8
LEAST = 32
#: Items of fewer shingles are looked up by shingle, not by sketch.
FEW = 8
BLOCK_BYTES = 64 << 20
#: Slots of the table that tells most shingles apart from those of items.
FILTER_LOG = 22


def _sketch_keys(window: np.ndarray, h: np.ndarray) -> np.ndarray:
    """(window, bin, value) packed in 16, 8 and 40 bits; sorting brings each bin's least value to the front."""
    return (window.astype(U) << U(48)) | (h >> U(64 - BINS_LOG) << U(40)) | ((h >> U(8)) & U((1 << 40) - 1))


def _least_of_bins(keys: np.ndarray) -> np.ndarray:
    keys = np.unique(keys)
    slot = keys >> U(40)
    first = np.ones(len(keys), bool)
    first[1:] = slot[1:] != slot[:-1]
    return keys[first]


class Index:
    """Sketches of a block of items, by shingle width and size class."""

    def __init__(self, ids: list, texts: list[str | None]):
        self.ids, self.items, self.classes = ids, [], {}
        h, first = [np.zeros(0, U)], [np.zeros(1, np.int64)]
        for _, data, offsets in slices(pa.array(texts, pa.string())):
            got, begin = words(data, offsets)
            h.append(got)
            first.append(begin[1:] + first[-1][-1])
        h, first = np.concatenate(h), np.concatenate(first)
        self.width = np.minimum(np.diff(first), WIDTH)
        for i in range(len(ids)):
            part = h[first[i] : first[i + 1]]
            s = shingles(part, np.array([0, len(part)]), max(int(self.width[i]), 1))[0]
            self.items.append(np.unique(s))
        for i, s in enumerate(self.items):
            if len(s) >= FEW:
                size = max(LEAST, 1 << (len(s) - 1).bit_length())
                self.classes.setdefault((int(self.width[i]), size), []).append(i)
        self.tables = {}
        for (width, size), members in self.classes.items():
            least = [_least_of_bins(_sketch_keys(np.zeros(len(self.items[i])), self.items[i])) for i in members]
            value, owner = np.concatenate(least), np.repeat(members, [len(x) for x in least])
            order = np.argsort(value, kind="stable")
            self.tables[width, size] = value[order], owner[order]
        self.widths = sorted({int(w) for w, s in zip(self.width, self.items, strict=True) if len(s)})
        self.short = {}
        for width in self.widths:
            members = [i for i, s in enumerate(self.items) if self.width[i] == width and 0 < len(s) < FEW]
            value = np.concatenate([self.items[i] for i in members]) if members else np.zeros(0, U)
            order = np.argsort(value, kind="stable")
            self.short[width] = value[order], np.repeat(np.array(members, np.int64), [len(self.items[i]) for i in members])[order]
        self.known, self.filter = {}, {}
        for width in self.widths:
            self.known[width] = np.unique(np.concatenate([s for s, w in zip(self.items, self.width, strict=True) if w == width]))
            self.filter[width] = np.zeros(1 << FILTER_LOG, bool)
            self.filter[width][(self.known[width] >> U(64 - FILTER_LOG)).astype(np.int64)] = True

    def looked_up(self, s: np.ndarray, row: np.ndarray, width: int) -> set[tuple[int, int]]:
        """(row, item) of items of fewer than ``FEW`` shingles with a shingle in the row."""
        value, owner = self.short[width]
        left, right = np.searchsorted(value, s, "left"), np.searchsorted(value, s, "right")
        hit = np.flatnonzero(right > left)
        return {(r, int(i)) for r, x, y in zip(row[hit].tolist(), left[hit].tolist(), right[hit].tolist(), strict=True) for i in owner[x:y]}

    def candidates(self, s: np.ndarray, begins: np.ndarray, known: np.ndarray, width: int, size: int) -> set[tuple[int, int]]:
        """(row, item) with an equal bin in some window, sketched from its ``known`` shingles."""
        value, owner = self.tables[width, size]
        count = np.diff(begins)
        row = np.repeat(np.arange(len(count)), count)
        place = (np.arange(len(s)) - begins[row]) // size
        blocks = -(-count // size)
        base = np.zeros(len(count) + 1, np.int64)
        np.cumsum(blocks, out=base[1:])
        out = set()
        # Windows are numbered within 16 bits, so rows are taken in runs of fewer windows than that.
        at = 0
        while at < len(count):
            to = max(at + 1, int(np.searchsorted(base, base[at] + (1 << 15), "right")) - 1)
            a, b = begins[at], begins[to]
            for lo in range(0, int(base[to] - base[at]), 1 << 15):  # more than one turn only for a single very long row
                w = base[row[a:b]] - base[at] + place[a:b] - lo
                near = (w >= 0) & (w <= 1 << 15) & known[a:b]
                w, h, p = w[near], s[a:b][near], place[a:b][near]
                back = p > 0
                keys = _least_of_bins(np.concatenate([_sketch_keys(w, h), _sketch_keys(np.maximum(w[back] - 1, 0), h[back])]))
                v = keys & U((1 << 48) - 1)
                left, right = np.searchsorted(value, v, "left"), np.searchsorted(value, v, "right")
                hit = np.flatnonzero(right > left)
                rows = np.searchsorted(base, base[at] + lo + (keys[hit] >> U(48)).astype(np.int64), "right") - 1
                for r, x, y in zip(rows.tolist(), left[hit].tolist(), right[hit].tolist(), strict=True):
                    out.update((r, int(i)) for i in owner[x:y])
            at = to
        return out

    def search(self, column: pa.Array, least: float) -> list[tuple[int, int, int]]:
        """(row, item, shingles in common) of verified pairs."""
        found = []
        for at, data, offsets in slices(column):
            if not len(data) or not self.widths:
                continue
            h, first = words(data, offsets)
            for width in self.widths:
                s, begins = shingles(h, first, width)
                if not len(s):
                    continue
                maybe = np.flatnonzero(self.filter[width][(s >> U(64 - FILTER_LOG)).astype(np.int64)])
                maybe = maybe[np.isin(s[maybe], self.known[width])]
                rows = np.unique(np.searchsorted(begins, maybe, "right") - 1)
                if not len(rows):
                    continue
                parts = [s[begins[r] : begins[r + 1]] for r in rows]
                own = np.concatenate([[0], np.cumsum([len(p) for p in parts])])
                both, known = np.concatenate(parts), np.zeros(own[-1], bool)
                row = np.searchsorted(rows, np.searchsorted(begins, maybe, "right") - 1)
                known[maybe - begins[rows[row]] + own[row]] = True
                pairs = self.looked_up(s[maybe], row, width)
                for w, size in self.tables:
                    if w == width:
                        pairs |= self.candidates(both, own, known, width, size)
                for r, i in sorted(pairs):
                    item = self.items[i]
                    common = int(np.isin(item, parts[r]).sum())
                    if common >= least * len(item) - 1e-9:
                        found.append((at + int(rows[r]), i, common))
        return found


def blocks(benchmark: DataFrame, block_bytes: int = BLOCK_BYTES):
    """Yield (ids, texts) of the items, in blocks of bounded text."""
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).where("text is not null")
    total = items.agg(F.coalesce(F.sum(F.octet_length("text") + 64), F.lit(0)).alias("n")).first()["n"]
    n = max(1, -(-2 * int(total) // block_bytes)) if total > block_bytes else 1
    for k in range(n):
        rows = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == k).collect()
        if rows:
            yield [r["item_id"] for r in rows], [r["text"] for r in rows]


def search(documents: DataFrame, benchmark: DataFrame, least: float = CONTAINED) -> DataFrame:
    """(doc_id, item_id, common, item_shingles, containment) of every document and item it contains."""
    spark, out = documents.sparkSession, None
    slim = documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    schema = "doc_id long, item_id long, common int, item_shingles int, containment double"
    for ids, texts in blocks(benchmark):
        sent = spark.sparkContext.broadcast(Index(ids, texts))

        def run(batches, sent=sent):
            index = sent.value
            for batch in batches:
                found, docs = index.search(batch.column(1), least), batch.column(0).to_pylist()
                size = [len(index.items[i]) for _, i, _ in found]
                yield pa.RecordBatch.from_arrays(
                    [pa.array([docs[r] for r, _, _ in found], pa.int64()), pa.array([index.ids[i] for _, i, _ in found], pa.int64()), pa.array([c for _, _, c in found], pa.int32()), pa.array(size, pa.int32()), pa.array([c / n for (_, _, c), n in zip(found, size, strict=True)], pa.float64())],
                    names=["doc_id", "item_id", "common", "item_shingles", "containment"],
                )

        part = slim.mapInArrow(run, schema)
        out = part if out is None else out.unionAll(part)
    return spark.createDataFrame([], schema) if out is None else out


def keep(documents: DataFrame, benchmark: DataFrame, least: float = CONTAINED) -> DataFrame:
    """The rows, with all their columns, that contain no item."""
    out, at = documents, documents.columns.index("text")
    for ids, texts in blocks(benchmark):
        sent = documents.sparkSession.sparkContext.broadcast(Index(ids, texts))

        def run(batches, sent=sent):
            for batch in batches:
                good = np.ones(batch.num_rows, bool)
                good[[r for r, _, _ in sent.value.search(batch.column(at), least)]] = False
                yield batch.filter(pa.array(good))

        out = out.mapInArrow(run, documents.schema)
    return out


def search_sql(least: float = CONTAINED) -> str:
    """Exact containment over all pairs that share a shingle, in DuckDB's dialect."""
    up, low = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    words_of = rf"regexp_extract_all(translate(text, '{up}', '{low}'), '[^\x00-\x2f\x3a-\x40\x5b-\x60\x7b-\x7f]+')"
    return f"""
with i as (select item_id, text, row_number() over () k, {words_of} w from benchmark where text is not null),
iw as (select item_id, k, w, least(len(w), {WIDTH}) n from i where len(w) > 0),
s as (select distinct item_id, k, n, unnest(list_transform(range(1, len(w) - n + 2), lambda j: array_to_string(w[j:j + n - 1], ' '))) g from iw),
size as (select k, count(*) total from s group by k),
d as (select doc_id, row_number() over () k, {words_of} w from documents),
widths as (select distinct n from iw),
ds as (select distinct doc_id, d.k, n, unnest(list_transform(range(1, len(w) - n + 2), lambda j: array_to_string(w[j:j + n - 1], ' '))) g from d, widths where len(w) >= n),
c as (select ds.doc_id, ds.k dk, s.item_id, s.k ik, count(*) common from ds join s on ds.g = s.g and ds.n = s.n group by all)
select doc_id, item_id, common::int common, total::int item_shingles, common::double / total containment from c join size on c.ik = size.k where common >= {least} * total - 1e-9
"""
