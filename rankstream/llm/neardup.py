"""Near-duplicates: improved consistent weighted sampling over TF-IDF shingles.

1. ``frequencies``: exact document frequencies of the five-word shingles that
   stand in 1 / ``COMMON`` of all documents or more. A first scan counts hash
   cells (``CELLS``, summed in two levels), whose sums are bounds from above; a
   second counts the shingles of the cells that reach the share. At most
   ``COMMON`` times a document's mean number of shingles pass, whatever the
   corpus. A shingle's idf is 1 + ln(N / df) / ln(COMMON), at most 2, in steps of
   1/8: it depends on the share of documents alone, so it means the same at any
   size, and a passage that a third of all documents share still counts. A
   shingle's weight is its count in the document times that.
2. ``sketches``: per document a 128-bit hash of its word sequence and
   ``BANDS`` band hashes, each of ``ROWS`` consistent weighted samples. A sample
   is the shingle (and quantised weight) of least a = c / (y e^r), with r and c
   Gamma(2, 1) and y = exp(r (t - b)), t = floor(ln w / r + b). Their random
   triples come from a fixed table addressed by the shingle's hash; equal a's
   are decided by the shingle's own hash.
3. Documents with equal word sequences are one class at once; one of each goes on.
4. ``first_pairs``: within a band's bucket each row is paired with one hub at
   most, the earlier row that agrees with it in most samples (8 bits of each,
   ``MAYBE`` at least: at a similarity of 0.8 the chance of less is below 1e-3);
   rows that agree with none in ``NEAR`` are hubs for those that follow. So pairs
   are linear in rows. They are verified by the weighted Jaccard similarity of
   the whole texts, at least ``LEAST``; connected components are classes so far.
   Buckets of more than ``CHUNK`` rows choose hubs in chunks, whose hubs meet.
5. ``rest_links``: a bucket that still holds several classes gets its rows'
   texts, and every two rows of different classes that agree in ``MAYBE`` are
   compared there, unless they have met in an earlier band or become one class
   meanwhile. Only links go out, fewer than rows. A bucket too large for one task
   (``CELL_ROWS``, ``CELL_BYTES``) is dealt into chunks, and each two chunks meet in
   a task of their own, but for two chunks of the bucket's largest class. So no
   pair of one bucket is left untried unless both are in one class, whatever the
   size. The final classes are the components of all links.

Lineage is cut by tables in the shared folder. A hub with many members is
replicated over salts, and so are the names of texts that very many rows share.

Nulls and empties: a null text counts as empty; documents without words have
equal (empty) word sequences and form one class; fewer than five words are one
shingle. Null and repeated doc_ids are carried and have no influence: rows are
told apart by their places, and ``class_id`` is the place of a class's first row,
so different classes never share one. Repeated rows are rows of one class. Empty
tables give empty results. Other columns are ignored by ``classes`` and kept by
``keep_one``, whatever their names. Places need an input that reads the same each
time: a plan of scans, filters and projections is taken as it is, any other is
written to the shared folder first.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankstream.llm.common import replayable
from rankstream.llm.textkernel import _powers, mix, shingles, slices, unique_by_row, words
from rankstream.plans.stage import cut

U = np.uint64
LEAST = 0.8
BANDS, ROWS = 14, 4
MAYBE, NEAR = 0.62, 0.74
CHUNK = 8192
#: Rows and text bytes of a chunk of a bucket whose texts meet; they decide how the work is dealt, not what is found.
CELL_ROWS, CELL_BYTES = 1024, 8 << 20
COMMON = 64
CELLS_LOG = 18
BLOCK = 4096
STEPS = 8
RARE = 2.0
TABLE_LOG = 16
#: Up to so many ids of candidates are broadcast; beyond, they are joined by shuffle. The rows are the same.
FEW = 400_000
#: Members of a hub that go to one salt.
SALT_ROWS = 256
#: A text that 1 / HOT of all rows share gets its name by broadcast; there are at most HOT of them.
HOT = 1024
SLICE = 1 << 20
#: Distinct shingles that a task gathers before it hands them on.
GATHER = 400_000


@dataclass
class Idf:
    """Sorted hashes of the common shingles and their idf; all others have ``RARE``."""

    common: np.ndarray
    value: np.ndarray

    def __post_init__(self):
        self.known = np.zeros(1 << 18, bool)
        self.known[(self.common & U((1 << 18) - 1)).astype(np.int64)] = True

    def of(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(places in ``v`` of common shingles, their idf)."""
        maybe = np.flatnonzero(self.known[(v & U((1 << 18) - 1)).astype(np.int64)])
        if not len(maybe):
            return maybe, np.zeros(0)
        at = np.minimum(np.searchsorted(self.common, v[maybe]), len(self.common) - 1)
        same = self.common[at] == v[maybe]
        return maybe[same], self.value[at[same]]

    def weights(self, v: np.ndarray, n: np.ndarray) -> np.ndarray:
        out = n * RARE
        at, value = self.of(v)
        out[at] = n[at] * value
        return out


def _tables() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    rng = np.random.default_rng(97)
    n = 1 << TABLE_LOG
    return rng.gamma(2.0, 1.0, n), np.log(rng.gamma(2.0, 1.0, n)), rng.random(n)


class Sampler:
    """Draws the consistent weighted samples of rows of weighted shingles."""

    def __init__(self, idf: Idf):
        self.idf = idf
        self.r, self.log_c, self.b = _tables()
        self.turn = mix(np.arange(1, BANDS * ROWS + 1, dtype=U) * U(0x9E3779B97F4A7C15)) | U(1)
        self.whole = self._keys(RARE, slice(None))

    def _keys(self, weight, spot) -> np.ndarray:
        """Sortable a in the upper half; a trace of t in the lower."""
        r = self.r[spot]
        t = np.floor(np.log(weight) / r + self.b[spot])
        a = (self.log_c[spot] - r * (t - self.b[spot]) - r).astype(np.float32).view(np.uint32)
        a = np.where(a >> np.uint32(31), ~a, a | np.uint32(1 << 31)).astype(U)
        return (a << U(32)) | (mix(t.astype(np.int64).view(U)) >> U(32))

    def weigh(self, column_slice) -> tuple[np.ndarray, np.ndarray, np.ndarray, tuple]:
        _, data, offsets = column_slice
        h, first = words(data, offsets)
        return *unique_by_row(*shingles(h, first)), (h, first)

    def bands(self, v, n, begins) -> tuple[np.ndarray, np.ndarray]:
        """For rows with shingles: band hashes, and 8 bits of each sample."""
        full = np.flatnonzero(np.diff(begins))
        starts = begins[full]
        w = self.idf.weights(v, n)
        many = np.flatnonzero(w != RARE)
        heavy = w[many]
        low = (mix(v) >> U(32)) & U(0xFFFFFFFF)
        out, bits = np.zeros((len(full), BANDS), U), np.zeros((len(full), BANDS * ROWS), np.uint8)
        for k, m in enumerate(self.turn):
            spot = (((v ^ m) * m) >> U(64 - TABLE_LOG)).astype(np.int64)
            key = self.whole[spot]
            if len(many):
                key[many] = self._keys(heavy, spot[many])
            key ^= low
            least = np.minimum.reduceat(key, starts) if len(starts) else key
            band = k // ROWS
            bits[:, k] = mix(least) >> U(56)
            out[:, band] = mix(out[:, band] * U(0xD6E8FEB86659FD93) + least + U(band + 1))
        return out, bits


def _docs(documents: DataFrame) -> DataFrame:
    return documents.select(F.monotonically_increasing_id().alias("rid"), F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def _count(batches):
    cells, docs = np.zeros(1 << CELLS_LOG, np.int64), 0
    for batch in batches:
        docs += batch.num_rows
        for _, data, offsets in slices(batch.column(0), SLICE):
            v = unique_by_row(*shingles(*words(data, offsets)))[0]
            cells += np.bincount((v >> U(64 - CELLS_LOG)).astype(np.int64), minlength=len(cells))
    parts = [(i, p) for i, p in enumerate(cells.reshape(-1, BLOCK)) if p.any()]
    names = [-1] + [i for i, _ in parts]
    sums = [zlib.compress(np.array([docs]).tobytes(), 1)] + [zlib.compress(p.tobytes(), 1) for _, p in parts]
    yield pa.RecordBatch.from_arrays([pa.array(names, pa.int32()), pa.array(sums, pa.binary())], names=["block", "counts"])


def _total(table: pa.Table) -> pa.Table:
    sums = None
    for value in table.column("counts"):
        part = np.frombuffer(zlib.decompress(value.as_py()), np.int64)
        sums = part.copy() if sums is None else sums + part
    return pa.table({"block": table.column("block")[:1], "counts": pa.array([zlib.compress(sums.tobytes(), 1)], pa.binary())})


def cells_of(documents: DataFrame) -> tuple[int, np.ndarray]:
    """(documents, documents by shingle cell). The driver gets CELLS / BLOCK + 1 rows."""
    schema = "block int, counts binary"
    parts = documents.select(F.col("text").cast("string").alias("text")).mapInArrow(_count, schema)
    some = parts.groupBy("block", F.pmod(F.spark_partition_id(), F.lit(64)).alias("salt")).applyInArrow(lambda t: _total(t), schema)
    total, cells = 0, np.zeros(1 << CELLS_LOG, np.int64)
    for row in some.groupBy("block").applyInArrow(lambda t: _total(t), schema).collect():
        part = np.frombuffer(zlib.decompress(row["counts"]), np.int64)
        if row["block"] < 0:
            total = int(part[0])
        else:
            cells[row["block"] * BLOCK : (row["block"] + 1) * BLOCK] = part
    return total, cells


def _count_in(open_cells):
    """(shingle, documents) of the shingles in open cells, summed within a task."""

    def run(batches):
        keys, counts = [], []

        def rows():
            k, inverse = np.unique(np.concatenate(keys), return_inverse=True)
            n = np.bincount(inverse, np.concatenate(counts)).astype(np.int64)
            return pa.RecordBatch.from_arrays([pa.array(k.view(np.int64)), pa.array(n)], names=["v", "n"])

        for batch in batches:
            for _, data, offsets in slices(batch.column(0), SLICE):
                v, begins = shingles(*words(data, offsets))
                there = open_cells[(v >> U(64 - CELLS_LOG)).astype(np.int64)]
                v = unique_by_row(v[there], np.concatenate([[0], np.cumsum(there)])[begins])[0]
                k, n = np.unique(v, return_counts=True)
                keys.append(k)
                counts.append(n)
                if sum(map(len, keys)) > GATHER:
                    yield rows()
                    keys, counts = [], []
        if keys:
            yield rows()

    return run


def frequencies(documents: DataFrame) -> tuple[int, np.ndarray, np.ndarray]:
    """(documents, common shingles in order, documents that hold each)."""
    total, cells = cells_of(documents)
    open_cells = cells * COMMON >= total
    counted = documents.select(F.col("text").cast("string").alias("text")).mapInArrow(_count_in(open_cells), "v long, n long")
    common = counted.groupBy("v").agg(F.sum("n").alias("n")).where(F.col("n") * COMMON >= total).toArrow()
    v, n = (common.column(i).to_numpy().astype(np.int64) for i in range(2))
    by = np.argsort(v.view(U))
    return total, v.view(U)[by], n[by]


def idf_of(total: int, common: np.ndarray, df: np.ndarray) -> Idf:
    return Idf(common, np.round(STEPS * np.minimum(RARE, 1 + np.log(max(total, 1) / df) / np.log(COMMON))) / STEPS)


def _sequence_hash(h: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    count = np.diff(first)
    place = np.arange(len(h)) - np.repeat(first[:-1], count)
    p, _ = _powers(int(count.max(initial=0)) + 1)
    out = []
    for x in (h, mix(h + U(17))):
        sums = np.zeros(len(h) + 1, U)
        np.cumsum(mix(x) * p[place], out=sums[1:])
        out.append(mix(sums[first[1:]] - sums[first[:-1]] + count.astype(U)))
    return out[0], out[1]


def sketches(documents: DataFrame, idf: Idf) -> DataFrame:
    """(rid, doc_id, k1, k2, size, bands, bits): k1 and k2 hash the word sequence, size is the text's bytes; bands and bits are empty without words."""
    sent = documents.sparkSession.sparkContext.broadcast(idf)

    def run(batches):
        sampler = Sampler(sent.value)
        for batch in batches:
            for piece in slices(batch.column(2), SLICE):
                at, n = piece[0], len(piece[2]) - 1
                v, count, begins, (h, first) = sampler.weigh(piece)
                k1, k2 = _sequence_hash(h, first)
                full = np.diff(begins) > 0
                got, bits = sampler.bands(v, count, begins)
                got, wide = got.view(np.int64).reshape(-1), np.concatenate([[0], np.cumsum(full * BANDS * ROWS)]).astype(np.int32)
                bits = pa.BinaryArray.from_buffers(pa.binary(), n, [None, pa.py_buffer(wide.tobytes()), pa.py_buffer(bits.tobytes())])
                offsets = np.concatenate([[0], np.cumsum(full * BANDS)]).astype(np.int32)
                bands = pa.ListArray.from_arrays(pa.array(offsets), pa.array(got))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, n), batch.column(1).slice(at, n), pa.array(k1.view(np.int64)), pa.array(k2.view(np.int64)), pa.array(np.diff(piece[2])), bands, bits], names=["rid", "doc_id", "k1", "k2", "size", "bands", "bits"])

    return _docs(documents).mapInArrow(run, "rid long, doc_id long, k1 long, k2 long, size long, bands array<long>, bits binary")


def weighted_jaccard(v1, w1, v2, w2) -> float:
    """Sum of lesser weights over sum of greater; v sorted and distinct."""
    if not len(v1) or not len(v2):
        return float(len(v1) == len(v2))
    at = np.minimum(np.searchsorted(v2, v1), len(v2) - 1)
    same = v2[at] == v1
    common = np.minimum(w1[same], w2[at[same]]).sum()
    return float(common / (w1.sum() + w2.sum() - common))


def _verify(sent, least):
    def run(batches):
        idf, key, hub = sent.value, None, None
        for batch in batches:
            keys = list(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True))
            rids, edges, sims = batch.column(2).to_pylist(), [], []
            for at, data, offsets in slices(batch.column(3), SLICE):
                v, n, begins = unique_by_row(*shingles(*words(data, offsets)))
                w = idf.weights(v, n)
                for j in range(len(offsets) - 1):
                    mine = v[begins[j] : begins[j + 1]], w[begins[j] : begins[j + 1]]
                    if keys[at + j][0] == rids[at + j]:  # the hub itself, which is sorted first
                        key, hub = keys[at + j], mine
                    elif key == keys[at + j]:
                        s = weighted_jaccard(*hub, *mine)
                        if s >= least:
                            edges.append((rids[at + j], key[0]))
                            sims.append(s)
            yield pa.RecordBatch.from_arrays([pa.array([a for a, _ in edges], pa.int64()), pa.array([b for _, b in edges], pa.int64()), pa.array(sims, pa.float64())], names=["rid", "hub", "similarity"])

    return run


def verify(documents: DataFrame, pairs: DataFrame, idf: Idf, least: float = LEAST) -> DataFrame:
    """The pairs (rid, hub) whose whole texts are similar enough, with their similarity."""
    spark = documents.sparkSession
    sizes = pairs.groupBy("hub").agg(F.count("*").alias("n")).withColumn("salts", F.ceil(F.col("n") / SALT_ROWS).cast("int"))
    salted = pairs.join(sizes.select("hub", "salts"), "hub").select("rid", "hub", F.pmod(F.xxhash64("rid"), F.col("salts")).cast("int").alias("salt"))
    hubs = sizes.select(F.col("hub").alias("rid"), "hub", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)).alias("salt"))
    wanted = salted.unionByName(hubs)
    routed = wanted.join(_texts(documents, wanted), "rid")
    own = routed.withColumn("later", F.col("rid") != F.col("hub")).repartition(spark_partitions(spark), "hub", "salt").sortWithinPartitions("hub", "salt", "later")
    sent = spark.sparkContext.broadcast(idf)
    return own.select("hub", "salt", "rid", "text").mapInArrow(_verify(sent, least), "rid long, hub long, similarity double")


def _texts(documents: DataFrame, wanted: DataFrame) -> DataFrame:
    """(rid, text) of at least the wanted rids; of these alone if they are few enough to be broadcast."""
    texts, ids = _docs(documents).select("rid", "text"), wanted.select("rid").distinct()
    return texts.join(F.broadcast(ids), "rid", "left_semi") if ids.count() <= FEW else texts


def spark_partitions(spark) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of the edges (rid, hub): the least node of its component. Alternating stars."""
    now = cut(edges.select(F.greatest("rid", "hub").alias("u"), F.least("rid", "hub").alias("v")).where("u <> v").distinct(), "edges")
    state_of = lambda e: tuple(e.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("s")).first())
    before = state_of(now)
    while before[0]:
        both = now.unionAll(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").unionAll(least.select("u", F.col("m").alias("v"))).distinct()
        now = cut(small, "edges")
        state = state_of(now)
        if state == before:
            break
        before = state
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionAll(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())


def _hubs(rids: np.ndarray, bits: np.ndarray) -> tuple[list[tuple[int, int]], list[int]]:
    """((row, hub) pairs, hubs) of one bucket's rows in the order given: each row with the earlier hub that it agrees with most."""
    pairs, hubs = [], []
    best, nearest = np.zeros(len(rids)), np.zeros(len(rids), np.int64)
    for i in range(len(rids)):
        if best[i] >= MAYBE:
            pairs.append((int(rids[i]), int(rids[nearest[i]])))
        if best[i] < NEAR:
            hubs.append(int(rids[i]))
            agree = (bits[i + 1 :] == bits[i]).mean(1)
            more = np.flatnonzero(agree > best[i + 1 :]) + i + 1
            best[more], nearest[more] = agree[more - i - 1], i
    return pairs, hubs


def _pair(batches):
    """Rows (band, chunk, rid, bits) sorted by the first three -> (rid, hub, band), a hub with itself."""
    key, rids, bits = None, [], []

    def done():
        pairs, hubs = _hubs(np.array(rids), np.frombuffer(b"".join(bits), np.uint8).reshape(len(bits), -1))
        rows = pairs + [(h, h) for h in hubs]
        return pa.RecordBatch.from_arrays([pa.array([r for r, _ in rows], pa.int64()), pa.array([h for _, h in rows], pa.int64()), pa.array([key[0]] * len(rows), pa.int64())], names=["rid", "hub", "band"])

    for batch in batches:
        for band, chunk, rid, bit in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
            if (band, chunk) != key:
                if key is not None:
                    yield done()
                key, rids, bits = (band, chunk), [], []
            rids.append(rid)
            bits.append(bit)
    if key is not None:
        yield done()


def _dealt(rid: str, chunks: str, level: int):
    return F.pmod(F.xxhash64(rid, F.lit(level)), F.col(chunks)).cast("int")


def shared_bands(reps: DataFrame) -> tuple[DataFrame, DataFrame]:
    """((rid, size, band) of all rows of buckets with two rows or more, (band, n) of those buckets) from rows (rid, size, bands)."""
    open_ = reps.select("rid", "size", F.explode("bands").alias("band"))
    sizes = cut(open_.groupBy("band").agg(F.count("*").alias("n")).where("n > 1"), "sizes")
    return cut(open_.join(sizes.select("band"), "band"), "open"), sizes


def first_pairs(reps: DataFrame, open_: DataFrame, sizes: DataFrame) -> DataFrame:
    """Distinct pairs (rid, hub) from rows (rid, bits) and their buckets: in each bucket of a band at most one for each row."""
    parts = spark_partitions(reps.sparkSession)

    def meet(members: DataFrame, chunks: DataFrame, level: int) -> DataFrame:
        rows = members.join(chunks, "band").select("rid", "band", _dealt("rid", "chunks", level).alias("chunk")).join(reps.select("rid", "bits"), "rid")
        rows = rows.select("band", "chunk", "rid", "bits").repartition(parts, "band", "chunk").sortWithinPartitions("band", "chunk", "rid")
        return cut(rows.mapInArrow(_pair, "rid long, hub long, band long"), "pairs")

    chunks, level = sizes.select("band", F.ceil(F.col("n") / CHUNK).cast("int").alias("chunks")), 0
    got = meet(open_, chunks, level)
    pairs, left = got.where("rid <> hub").select("rid", "hub"), chunks.where("chunks > 1")
    while not left.isEmpty():
        # The hubs of a large bucket's chunks meet, while that makes them fewer.
        hubs = cut(got.where("rid = hub").join(left.select("band"), "band", "left_semi").select("rid", "band"), "hubs")
        counts = hubs.groupBy("band").agg(F.count("*").alias("n")).join(left, "band").where("chunks > 1")
        left = cut(counts.select("band", F.ceil(F.col("n") / CHUNK).cast("int").alias("fewer"), "chunks"), "left")
        level += 1
        got = meet(hubs, left.select("band", F.col("fewer").alias("chunks")), level)
        pairs = pairs.unionAll(got.where("rid <> hub").select("rid", "hub"))
        left = left.where("fewer > 1 and 2 * fewer <= chunks").select("band", F.col("fewer").alias("chunks"))
    return pairs.distinct()


def _first_common(bands: np.ndarray, one: np.ndarray) -> np.ndarray:
    return (bands == one).argmax(1)


class _Cell:
    """The rows of one task's cell: those of one chunk among themselves, or of two chunks with each other."""

    def __init__(self, key):
        self.key, self.rids, self.roots, self.side, self.bits, self.bands, self.v, self.w = key, [], [], [], [], [], [], []

    def add(self, rid, root, side, bits, bands, v, w):
        for mine, x in zip((self.rids, self.roots, self.side, self.bits, self.bands, self.v, self.w), (rid, root, side, bits, bands, v, w), strict=True):
            mine.append(x)

    def links(self, least: float) -> list[tuple[int, int]]:
        """Pairs of similar rows of different classes, until those are one class: fewer than rows."""
        band, one, other = self.key
        roots, side, out = np.array(self.roots), np.array(self.side), []
        _, label = np.unique(roots, return_inverse=True)
        bits, bands = np.frombuffer(b"".join(self.bits), np.uint8).reshape(len(roots), -1), np.array(self.bands)
        here = int((bands[0] == band).argmax())
        vocabulary, ids = np.unique(np.concatenate(self.v), return_inverse=True)
        begin = np.concatenate([[0], np.cumsum([len(x) for x in self.v])])
        weight = np.concatenate(self.w)
        sums, mine = np.add.reduceat(weight, begin[:-1]), np.zeros(len(vocabulary))
        rows = np.arange(len(roots))
        for i in rows if one == other else np.flatnonzero(side == one):
            to = rows[i + 1 :] if one == other else np.flatnonzero(side == other)
            to = to[label[to] != label[i]]
            to = to[(bits[to] == bits[i]).mean(1) >= MAYBE]
            to = to[_first_common(bands[to], bands[i]) == here]
            if not len(to):
                continue
            size = begin[to + 1] - begin[to]
            ends = np.cumsum(size)
            at = np.arange(ends[-1]) + np.repeat(begin[to] - (ends - size), size)
            own = slice(begin[i], begin[i + 1])
            mine[ids[own]] = weight[own]
            common = np.add.reduceat(np.minimum(mine[ids[at]], weight[at]), ends - size)
            mine[ids[own]] = 0
            for j in to[common >= least * (sums[to] + sums[i] - common)]:
                if label[j] != label[i]:
                    label[label == label[j]] = label[i]
                    out.append((int(self.rids[j]), int(self.rids[i])))
        return out


def _compare(sent, least):
    """Rows (band, one, other, rid, root, side, bits, bands, text) sorted by the first three -> links (rid, hub)."""

    def run(batches):
        idf, cell = sent.value, None
        for batch in batches:
            band, one, other, rid, root, side, bits, bands = (batch.column(i).to_pylist() for i in range(8))
            found = []
            for at, data, offsets in slices(batch.column(8), SLICE):
                v, n, begins = unique_by_row(*shingles(*words(data, offsets)))
                w = idf.weights(v, n)
                for k in range(len(offsets) - 1):
                    j = at + k
                    if cell is None or cell.key != (band[j], one[j], other[j]):
                        found += cell.links(least) if cell else []
                        cell = _Cell((band[j], one[j], other[j]))
                    cell.add(rid[j], root[j], side[j], bits[j], bands[j], v[begins[k] : begins[k + 1]].copy(), w[begins[k] : begins[k + 1]].copy())
            yield _links(found)
        if cell:
            yield _links(cell.links(least))

    return run


def _links(found: list[tuple[int, int]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([a for a, _ in found], pa.int64()), pa.array([b for _, b in found], pa.int64())], names=["rid", "hub"])


def rest_cells(open_: DataFrame, root: DataFrame) -> DataFrame:
    """(band, one, other, rid, root, side): where the rows of buckets with several classes meet.

    Chunks 0 .. rest-1 hold a bucket's smaller classes, the next ones its
    largest, whose chunks need not meet each other; a small bucket is one chunk.
    """
    open_ = cut(open_.join(root.select(F.col("node").alias("rid"), "root"), "rid", "left").withColumn("root", F.coalesce("root", "rid")), "rooted")
    some = open_.groupBy("band").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo <> hi").select("band")
    open_ = cut(open_.join(some, "band", "left_semi"), "several")
    of_root = open_.groupBy("band", "root").agg(F.count("*").alias("n"), F.sum("size").alias("bytes"))
    of_band = of_root.groupBy("band").agg(F.sum("n").alias("n"), F.sum("bytes").alias("bytes"), F.max(F.struct("n", "root", "bytes")).alias("top"))
    chunks = lambda n, b: F.greatest(F.ceil(n / CELL_ROWS), F.ceil(b / CELL_BYTES), F.lit(1)).cast("int")
    small = (F.col("n") <= CELL_ROWS) & (F.col("bytes") <= CELL_BYTES)
    plan = of_band.select(
        "band",
        F.when(~small, F.col("top.root")).alias("main"),
        F.when(small, F.lit(1)).otherwise(chunks(F.col("n") - F.col("top.n"), F.col("bytes") - F.col("top.bytes"))).alias("rest"),
        F.when(small, F.lit(0)).otherwise(chunks(F.col("top.n"), F.col("top.bytes"))).alias("mains"),
    )
    rows = open_.join(plan, "band").withColumn("of_main", F.coalesce(F.col("root") == F.col("main"), F.lit(False)))
    rows = rows.withColumn("side", F.when(F.col("of_main"), F.col("rest") + _dealt("rid", "mains", 1)).otherwise(_dealt("rid", "rest", 1)))
    last = F.when(F.col("of_main"), F.col("rest")).otherwise(F.col("rest") + F.col("mains")) - 1
    met = rows.select("band", "rid", "root", "side", F.explode(F.sequence(F.lit(0), last)).alias("j"))
    return met.select("band", F.least("side", "j").alias("one"), F.greatest("side", "j").alias("other"), "rid", "root", "side")


def rest_links(documents: DataFrame, reps: DataFrame, open_: DataFrame, root: DataFrame, idf: Idf, least: float = LEAST) -> DataFrame:
    """Links (rid, hub) between rows of different classes of one bucket."""
    spark = documents.sparkSession
    cells = cut(rest_cells(open_, root), "cells")
    own = cells.join(reps.select("rid", "bits", "bands"), "rid").join(_texts(documents, cells), "rid")
    dealt = own.repartition(spark_partitions(spark), "band", "one", "other").sortWithinPartitions("band", "one", "other", "rid")
    sent = spark.sparkContext.broadcast(idf)
    return dealt.select("band", "one", "other", "rid", "root", "side", "bits", "bands", "text").mapInArrow(_compare(sent, least), "rid long, hub long")


def linked(documents: DataFrame, reps: DataFrame, idf: Idf, least: float = LEAST) -> DataFrame:
    """(node, root) of the rows that have a link, once no bucket has two untried rows of different classes."""
    open_, sizes = shared_bands(reps)
    pairs = cut(first_pairs(reps, open_, sizes), "candidates")
    root = cut(components(cut(verify(documents, pairs, idf, least), "links").select("rid", "hub")), "roots")
    more = cut(rest_links(documents, reps, open_, root, idf, least), "more-links")
    # The classes so far enter as stars.
    return root if more.isEmpty() else cut(components(more.unionAll(root.select("node", "root"))), "roots")


def _classed(documents: DataFrame, least: float) -> tuple[DataFrame, DataFrame]:
    """(rid, doc_id, k1, k2) of every row, and of every distinct word sequence (k1, k2, n, class_id) by its rows."""
    idf = idf_of(*frequencies(documents))
    rows = cut(sketches(documents, idf), "sketches")
    same = cut(rows.groupBy("k1", "k2").agg(F.min("rid").alias("rid"), F.count("*").alias("n")), "distinct")
    reps = cut(rows.join(same.select("rid"), "rid", "left_semi").select("rid", "size", "bands", "bits"), "reps")
    root = linked(documents, reps, idf, least)
    # A component's root is its least rid, and a sequence's rid its first row's.
    named = same.join(root.select(F.col("node").alias("rid"), "root"), "rid", "left").select("k1", "k2", "n", F.coalesce("root", "rid").alias("class_id"))
    return rows.select("rid", "doc_id", "k1", "k2"), cut(named, "named")


def classes(documents: DataFrame, least: float = LEAST) -> DataFrame:
    """(rid, doc_id, class_id, keeper) of every row; ``keeper`` marks the first row of each class."""
    rows, named = _classed(replayable(documents), least)
    total = named.agg(F.sum("n").alias("n")).first()["n"] or 0
    hot = F.broadcast(named.where(F.col("n") * HOT > total).drop("n"))
    cold = named.where(F.col("n") * HOT <= total).drop("n")
    both = rows.join(hot, ["k1", "k2"]).unionByName(rows.join(hot, ["k1", "k2"], "left_anti").join(cold, ["k1", "k2"]))
    return both.select("rid", "doc_id", "class_id", (F.col("rid") == F.col("class_id")).alias("keeper"))


def keep_one(documents: DataFrame, least: float = LEAST) -> DataFrame:
    """The rows, with all their columns, that are their class's first."""
    documents = replayable(documents)
    place = "place"
    while place.lower() in (c.lower() for c in documents.columns):
        place += "_"
    kept = _classed(documents, least)[1].select(F.col("class_id").alias(place)).distinct()
    return documents.withColumn(place, F.monotonically_increasing_id()).join(kept, place, "left_semi").drop(place)
