"""Language-model scoring by prediction by partial matching (PPM, method C).

The model is a trie of byte contexts up to ``ORDER`` bytes, pretrained on all
training documents (A-Z lower-cased; a boundary symbol before and after each).
A symbol seen in the longest known context has probability n / (N + u) (N
symbols, u distinct ones); else the context escapes with u / (N + u) to the
next shorter one, where symbols of the longer one are excluded, and at last to
equal shares of the symbols never seen. A document's score is its code length,
negative, in decimal digits. Symbols seen in a context are a subset of those
seen in its suffix, so the exclusions at each step depend on one context only
and the whole chain folds into one table, context by symbol, looked up once a
byte.

Counts cover all training documents, and every context seen once is in the
model, a table of grams (context and symbol) that stays distributed. To score
places, their grams meet the table by the ``NEAR`` bytes before the symbol; with
them come all longer contexts, and only shorter ones have to be sent along, at
most 257 ** NEAR symbols' counts; as many grams at most share their three bytes.
Grams that make up ``SHARE`` of the training bytes are scored so beforehand
and broadcast, which takes them off the shuffle and changes no score. ``build``
makes a whole trie of small counts.

Grams travel as blobs: a task sorts what it has gathered by partition and sends
one row of packed numbers to each. The bytes before the symbol decide the
part; in scoring, a part that holds a large share of the training bytes gets
several partitions (``salts``), each with all its training grams and some of the
asked ones, so that no bytes load one task.

Beside it stands a base score: the unigram model of white-space-separated words
with add-one smoothing. Words that make up ``HEAD`` of all tokens are broadcast,
which takes the hot words off the shuffle; all others are joined by shuffle. A
word of more than ``LONG`` bytes goes by its first bytes and its SHA-256.

Nulls: a null text counts as empty (one end token, one boundary symbol); a null
doc_id is scored, not held out, and learned from. Repeated rows are rows. An
empty table gives an empty result; without training rows every symbol has an
equal share. Other columns are ignored.
"""

from __future__ import annotations

import hashlib
import math
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankstream.llm.common import fold, replayable
from rankstream.llm.textkernel import LOWER, mix, slices
from rankstream.plans.stage import cut

U = np.uint64
ORDER = 5
#: What is broadcast; it has no influence on scores.
SHARE = 2.0**-21
HEAD = 2.0**-20
LONG = 64
SYMBOLS = 257
CODE = 9
FOLDS, HELD = 7, 2
#: A sorted key is a gram and, in the lowest bits, the row of a piece of so many rows.
ROW_BITS = 10
NEAR = 3
#: Distinct words or grams that a task gathers before it hands them on.
GATHER = 1 << 18
END = b""
CODES = LOWER.astype(np.int64) + 1


def _layout(data: np.ndarray, offsets: np.ndarray, order: int) -> tuple[np.ndarray, np.ndarray]:
    """Codes (byte + 1; 0 is the boundary) with ``order`` boundaries before, between and after rows; first place of each row."""
    first = offsets[:-1] + order * np.arange(1, len(offsets))
    out = np.zeros(len(data) + order * len(offsets), np.int64)
    own = np.ones(len(out), bool)
    ends = np.append(0, first + np.diff(offsets))
    own[(ends[:, None] + np.arange(order)).reshape(-1)] = False
    out[own] = CODES[data]
    return out, first


def _places(first: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Places to be coded: each row's bytes and the boundary after them."""
    size = np.diff(offsets) + 1
    begin = np.concatenate([[0], np.cumsum(size)])
    return np.arange(begin[-1]) - np.repeat(begin[:-1] - first, size)


def _pieces(column: pa.Array, order: int):
    """(first row, rows, row of each place, gram of each place) of runs of about a megabyte and 2 ** ROW_BITS rows at most."""
    most = 1 << ROW_BITS
    for start, data, offsets in slices(column, 1 << 20):
        for a in range(0, len(offsets) - 1, most):
            cut_ = offsets[a : a + most + 1]
            codes, first = _layout(data[cut_[0] : cut_[-1]], cut_ - cut_[0], order)
            gram = codes[order:].copy()
            for j in range(1, order + 1):
                gram |= codes[order - j : len(codes) - j] << (CODE * j)
            # Of the boundaries after a row only the first is coded.
            coded = np.ones(len(gram), bool)
            coded[((first + np.diff(cut_))[:, None] + np.arange(1, order) - order).reshape(-1)] = False
            gram = gram[coded]
            yield start + a, len(cut_) - 1, np.repeat(np.arange(len(cut_) - 1), np.diff(cut_) + 1), gram


def _runs(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values of sorted keys, and how often each stands there."""
    begin = np.flatnonzero(np.append(True, keys[1:] != keys[:-1])) if len(keys) else np.zeros(0, np.int64)
    return keys[begin], np.diff(np.append(begin, len(keys)))


def _summed(keys: np.ndarray, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys in order, and the sums of their values."""
    by = np.argsort(keys, kind="stable")
    k, n = _runs(keys[by])
    return k, np.add.reduceat(values[by], np.cumsum(n) - n) if len(k) else values[:0]


def _part(gram: np.ndarray, parts: int) -> np.ndarray:
    """The part of each gram, by hash of its route."""
    return (mix(_route(gram).view(U)) % U(parts)).astype(np.int32)


def _packed(partition: np.ndarray, side: int, *columns: np.ndarray | None) -> pa.RecordBatch:
    """One row (partition, side, blob ...) for each partition; no column is an empty blob."""
    by = np.argsort(partition, kind="stable")
    to, n = _runs(partition[by])
    ends = np.cumsum(n)
    blobs = []
    for c in columns:
        c = by[:0] if c is None else c[by]
        blobs.append(pa.array([c[a:b].tobytes() for a, b in zip(ends - n, ends, strict=True)], pa.binary()))
    names = ["partition", "side", *"abc"[: len(columns)]]
    return pa.RecordBatch.from_arrays([pa.array(to, pa.int32()), pa.array(np.full(len(to), side, np.int32)), *blobs], names=names)


def _ints(blob) -> np.ndarray:
    return np.frombuffer(blob, np.int64)


def _blobs(batch: pa.RecordBatch, *columns: int):
    """Row by row the bytes of some columns, not copied."""
    for i in range(batch.num_rows):
        yield tuple(batch.column(c)[i].as_buffer() for c in columns)


_COUNTED = "partition int, side int, a binary, b binary"


def _grams(order: int, parts: int):
    """text -> ``_COUNTED``: grams (a) and their counts (b) by part."""

    def run(batches):
        keys, counts, held = [], [], 0

        def merged():
            return _summed(np.concatenate(keys), np.concatenate(counts))

        def rows(k, n):
            return _packed(_part(k, parts), 0, k, n)

        for batch in batches:
            for _, _, _, gram in _pieces(batch.column(0), order):
                gram.sort()
                k, n = _runs(gram)
                keys.append(k)
                counts.append(n)
                held += len(k)
                if held > 4 * GATHER:
                    k, n = merged()
                    keys, counts, held = [k], [n], len(k)
                    if held > 2 * GATHER:
                        yield rows(k, n)
                        keys, counts, held = [], [], 0
        if keys:
            yield rows(*merged())

    return run


def _merge(batches):
    """``_COUNTED`` rows of one part -> (part, n, gram, times): each gram once, in blobs."""
    part, keys, counts, held, floor = None, [], [], 0, 4 * GATHER
    for batch in batches:
        for to, (a, b) in zip(batch.column(0).to_pylist(), _blobs(batch, 2, 3), strict=True):
            part = to
            keys.append(_ints(a))
            counts.append(_ints(b))
            held += len(keys[-1])
            if held > floor:
                k, n = _summed(np.concatenate(keys), np.concatenate(counts))
                keys, counts, held, floor = [k], [n], len(k), max(4 * GATHER, 2 * len(k))
    if keys:
        k, n = _summed(np.concatenate(keys), np.concatenate(counts))
        cuts = range(0, len(k), GATHER)
        yield pa.RecordBatch.from_arrays([pa.array([part] * len(cuts), pa.int32()), pa.array([int(n[i : i + GATHER].sum()) for i in cuts], pa.int64()), pa.array([k[i : i + GATHER].tobytes() for i in cuts], pa.binary()), pa.array([n[i : i + GATHER].tobytes() for i in cuts], pa.binary())], names=["part", "n", "gram", "times"])


@dataclass
class Trie:
    """``child[context, code]`` extends a context backwards (0: unknown); ``logp[context, code]`` is log10 P. Codes are dense; the last stands for unseen symbols."""

    dense: np.ndarray
    child: np.ndarray
    logp: np.ndarray
    order: int

    def score(self, column: pa.Array) -> np.ndarray:
        out, wide = np.zeros(len(column)), self.logp.shape[1]
        child, logp = self.child.reshape(-1), self.logp.reshape(-1)
        for start, data, offsets in slices(column, 1 << 20):
            codes, first = _layout(data, offsets, self.order)
            codes = self.dense[codes]
            at = _places(first, offsets)
            node, alive = np.zeros(len(at), np.int64), np.ones(len(at), bool)
            for j in range(1, self.order + 1):
                nxt = child[node * wide + codes[at - j]]
                alive &= nxt > 0
                node = np.where(alive, nxt, node)
            sums = np.zeros(len(at) + 1)
            np.cumsum(logp[node * wide + codes[at]], out=sums[1:])
            ends = np.concatenate([[0], np.cumsum(np.diff(offsets) + 1)])
            out[start : start + len(offsets) - 1] = sums[ends[1:]] - sums[ends[:-1]]
        return out


@dataclass
class Head:
    """log10 P of the most frequent grams, sorted."""

    gram: np.ndarray
    logp: np.ndarray
    order: int

    def split(self, column: pa.Array) -> tuple[np.ndarray, list[tuple[np.ndarray, np.ndarray, np.ndarray]]]:
        """Sums over places whose gram is known here, and (row, gram, times) of all others."""
        out, rest = np.zeros(len(column)), []
        for start, rows, row, gram in _pieces(column, self.order):
            key = (gram.view(U) << U(ROW_BITS)) | row.astype(U)
            key.sort()
            key, times = _runs(key)
            gram, row = (key >> U(ROW_BITS)).view(np.int64), (key & U((1 << ROW_BITS) - 1)).astype(np.int64)
            distinct, many = _runs(gram)
            place, known = _find(self.gram, distinct)
            if len(self.gram):
                part = np.repeat(np.where(known, self.logp[place], 0.0), many) * times
                out[start : start + rows] = np.bincount(row, part, rows)
            known = np.repeat(known, many)
            left = np.flatnonzero(~known)
            rest.append((start + row[left], gram[left], times[left]))
        return out, rest


def _find(table: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of x in a sorted table, and whether it is there."""
    if not len(table):
        return np.zeros(len(x), np.int64), np.zeros(len(x), bool)
    at = np.minimum(np.searchsorted(table, x), len(table) - 1)
    return at, table[at] == x


class Tail:
    """The model of all contexts that end in some routes, from all their grams (distinct) and ``low``, the counts of all shorter contexts."""

    def __init__(self, low: list[tuple[np.ndarray, np.ndarray]], gram: np.ndarray, n: np.ndarray, order: int):
        self.order, self.levels = order, []
        for k in range(order + 1):
            if k < len(low):
                key, count = low[k]
            else:
                key, inverse = np.unique(gram & ((1 << (CODE * (k + 1))) - 1), return_inverse=True)
                count = np.bincount(inverse, n, len(key))
            ctx, begin = np.unique(key >> CODE, return_index=True)
            total = np.add.reduceat(count, begin).astype(float) if len(begin) else np.zeros(0)
            u = np.diff(np.append(begin, len(key))).astype(float)
            esc = u / (total + u)
            share = onward = None
            if k:
                up_key, up_count, up_ctx, up_total, up_u, up_esc = self.levels[-1][:6]
                up = _find(up_ctx, ctx & ((1 << (CODE * (k - 1))) - 1))[0]
                if len(begin):
                    over = up_count[_find(up_key, key & ((1 << (CODE * k)) - 1))[0]]
                    z, v = up_total[up] - np.add.reduceat(over, begin), up_u[up] - u
                    share = np.where(v > 0, 1 / np.maximum(z + v, 1), 0.0)
                    onward = np.where(v > 0, v * share, 1.0) / up_esc[up]
            self.levels.append((key, count, ctx, total, u, esc, share, onward))

    def logp(self, gram: np.ndarray) -> np.ndarray:
        key, count, _, total, u, esc = self.levels[0][:6]
        at, own = _find(key, gram & ((1 << CODE) - 1))
        n, seen, escape = (total[0], u[0], esc[0]) if len(total) else (0.0, 0.0, 1.0)
        before = count[at] * own if len(key) else np.zeros(len(gram))
        p = np.where(own, before / max(n + seen, 1), escape / max(SYMBOLS - seen, 1))
        alive = np.ones(len(gram), bool)
        for k in range(1, self.order + 1):
            key, count, ctx, total, u, esc, share, onward = self.levels[k]
            if not len(key):
                break
            part = gram & ((1 << (CODE * (k + 1))) - 1)
            c, known = _find(ctx, part >> CODE)
            alive &= known
            at, own = _find(key, part)
            mine = count[at] * own
            new = np.where(own, mine / (total + u)[c], np.where(before > 0, esc[c] * before * share[c], esc[c] * onward[c] * p))
            p = np.where(alive, new, p)
            before = mine
        return np.log10(p)


def build(levels: list[dict[int, dict[int, int]]]) -> Trie:
    """A trie from counts: levels[k] maps a context of k codes (nearest in the lowest bits) to its symbols' counts."""
    order = len(levels) - 1
    root = levels[0].get(0, {})
    seen = sorted(root)
    wide = len(seen) + 1
    dense = np.full(1 << CODE, wide - 1, np.int64)
    dense[seen] = np.arange(len(seen))
    total = 1 + sum(len(x) for x in levels[1:])
    child, p, escape = np.zeros((total, wide), np.int32), np.zeros((total, wide)), np.zeros(total)
    counts = np.zeros((total, wide))
    unseen = SYMBOLS - len(seen)
    number: list[dict[int, int]] = [{0: 0}]
    counts[0, dense[seen]] = [root[s] for s in seen]
    n, u = counts[0].sum(), float(len(seen))
    escape[0] = u / (n + u) if seen else 1.0
    if seen:
        p[0] = counts[0] / (n + u)
    p[0, -1] = escape[0] / unseen if unseen else 1e-300
    nxt = 1
    for k in range(1, order + 1):
        number.append({})
        begin, parents = nxt, []
        for ctx, symbols in sorted(levels[k].items()):
            up = number[k - 1].get(ctx & ((1 << (CODE * (k - 1))) - 1))
            if up is None:
                continue
            number[k][ctx] = nxt
            child[up, dense[ctx >> (CODE * (k - 1))]] = nxt
            counts[nxt, dense[list(symbols)]] = list(symbols.values())
            parents.append(up)
            nxt += 1
        if nxt == begin:
            continue
        own, over, up = counts[begin:nxt], counts[parents], np.array(parents)
        n, u = own.sum(1), (own > 0).sum(1)
        esc = u / (n + u)
        fresh = (over > 0) & (own == 0)
        z, v = (over * fresh).sum(1), fresh.sum(1)
        some = v > 0
        share = np.where(some, 1 / np.maximum(z + v, 1), 0.0)
        onward = np.where(some, v * share, 1.0) / escape[up]
        p[begin:nxt] = np.where(own > 0, own / (n + u)[:, None], np.where(fresh, esc[:, None] * over * share[:, None], esc[:, None] * onward[:, None] * p[up]))
        escape[begin:nxt] = esc
    return Trie(dense, child[:nxt], np.log10(p[:nxt]).astype(np.float32), order)


@dataclass
class Model:
    """``head`` knows the hot grams, ``low`` all (key, n) of contexts of fewer than ``NEAR`` symbols, ``grams`` (part, n, gram, times) everything."""

    head: Head
    low: list[tuple[np.ndarray, np.ndarray]]
    grams: DataFrame
    parts: int


def _short(batches):
    """Blobs of grams -> (key, n) of contexts of ``NEAR`` - 1 symbols."""
    for batch in batches:
        for a, b in _blobs(batch, 0, 1):
            k, n = _summed(_ints(a) & ((1 << CODE * NEAR) - 1), _ints(b))
            yield pa.RecordBatch.from_arrays([pa.array(k), pa.array(n)], names=["key", "n"])


def _hot(sent, order, floor):
    """Rows (part, gram, times) of one part -> (gram, log10 P) of the grams that were seen ``floor`` times."""

    def run(batches):
        rows = [(_ints(a), _ints(b)) for batch in batches for a, b in _blobs(batch, 1, 2)]
        if rows:
            gram, n = (np.concatenate(c) for c in zip(*rows, strict=True))
            asked = gram[n >= floor]
            yield pa.RecordBatch.from_arrays([pa.array(asked), pa.array(Tail(sent.value, gram, n, order).logp(asked))], names=["gram", "logp"])

    return run


def train(training: DataFrame, order: int = ORDER, share: float = SHARE) -> Model:
    """The model of the texts in column ``text``; counts are summed over all of them by shuffle."""
    if CODE * (order + 1) + ROW_BITS > 64:
        raise ValueError("contexts of more than 5 symbols do not fit a key")
    spark = training.sparkSession
    parts = min(int(spark.conf.get("spark.sql.shuffle.partitions")), 1 << 18)
    counted = training.select(F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).mapInArrow(_grams(order, parts), _COUNTED)
    grams = cut(counted.repartitionById(parts, F.col("partition")).mapInArrow(_merge, "part int, n long, gram binary, times binary"), "grams")
    # At most 257 ** NEAR rows; a few hundred thousand of natural text.
    rows = grams.select("gram", "times").mapInArrow(_short, "key long, n long").groupBy("key").agg(F.sum("n").alias("n")).orderBy("key").toArrow()
    key, n = (rows.column(i).to_numpy().astype(np.int64) for i in range(2))
    model = Model(Head(key[:0], np.zeros(0), order), [_summed(key & ((1 << CODE * k) - 1), n) for k in range(1, min(NEAR, order + 1) + 1)], grams, parts)
    # At most 1 / share grams pass.
    whole = grams.select("part", "gram", "times").repartitionById(parts, F.col("part"))
    got = whole.mapInArrow(_hot(spark.sparkContext.broadcast(model.low), order, max(share * n.sum(), 1)), "gram long, logp double").orderBy("gram").toArrow()
    model.head = Head(got.column(0).to_numpy().astype(np.int64), got.column(1).to_numpy().astype(float), order)
    return model


def _route(gram):
    """The ``NEAR`` symbols before the coded one."""
    return (gram >> CODE) & ((1 << CODE * NEAR) - 1)


_ASKED = "partition int, side int, a binary, b binary, c binary"


def _ask(sent, first, salts):
    """(rid, text) -> ``_ASKED``: of places that the head doesn't know rid, gram and times (side 1), of all rows rid and what the head sums up (side 2)."""

    def run(batches):
        model, held, kept, turn = sent.value, [], 0, 0

        def rows():
            rid, gram, times = (np.concatenate(c) for c in zip(*held, strict=True))
            part = _part(gram, len(first))
            return _packed(first[part] + (mix(rid.view(U) + U(turn)) % salts[part].astype(U)).astype(np.int32), 1, rid, gram, times)

        for batch in batches:
            rids = batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64)
            sums, rest = model.split(batch.column(1))
            yield _packed((mix(rids.view(U)) % U(first[-1] + salts[-1])).astype(np.int32), 2, rids, sums, None)
            for row, gram, times in rest:
                held.append((rids[row], gram, times))
                kept += len(row)
                if kept > 2 * GATHER:
                    yield rows()
                    held, kept, turn = [], 0, turn + 1
        if kept:
            yield rows()

    return run


def _tail(sent, order, parts):
    """``_ASKED`` rows of one partition, training grams (side 0) first -> sums (b) by rid (a), by hash of the rid."""

    def run(batches):
        known, tail, rids, sums, held = [], None, [], [], 0

        def rows():
            rid, part = _summed(np.concatenate(rids), np.concatenate(sums))
            return _packed((mix(rid.view(U)) % U(parts)).astype(np.int32), 0, rid, part)

        for batch in batches:
            for side, (a, b, c) in zip(batch.column(1).to_pylist(), _blobs(batch, 2, 3, 4), strict=True):
                if not side:
                    known.append((_ints(b), _ints(c)))
                    continue
                if side == 1:
                    if tail is None:
                        tail = Tail(sent.value, *(np.concatenate([*x, np.zeros(0, np.int64)]) for x in (zip(*known, strict=True) if known else ([], []))), order)
                        known = []
                    distinct, inverse = np.unique(_ints(b), return_inverse=True)
                    rids.append(_ints(a))
                    sums.append(tail.logp(distinct)[inverse] * _ints(c))
                else:
                    rids.append(_ints(a))
                    sums.append(np.frombuffer(b))
                held += len(rids[-1])
                if held > 4 * GATHER:
                    yield rows()
                    rids, sums, held = [], [], 0
        if held:
            yield rows()

    return run


def _add(batches):
    """``_COUNTED`` rows of one partition -> (rid, score)."""
    rids, sums, floor = [np.zeros(0, np.int64)], [np.zeros(0)], 4 * GATHER
    for batch in batches:
        for a, b in _blobs(batch, 2, 3):
            rids.append(_ints(a))
            sums.append(np.frombuffer(b))
        if sum(map(len, rids)) > floor:
            rid, part = _summed(np.concatenate(rids), np.concatenate(sums))
            rids, sums, floor = [rid], [part], max(4 * GATHER, 2 * len(rid))
    rid, part = _summed(np.concatenate(rids), np.concatenate(sums))
    for i in range(0, len(rid), GATHER):
        yield pa.RecordBatch.from_arrays([pa.array(rid[i : i + GATHER]), pa.array(part[i : i + GATHER])], names=["rid", "score"])


def text_scores(docs: DataFrame, model: Model) -> DataFrame:
    """(rid, score) of (rid, text): log10 P of each text."""
    spark = docs.sparkSession
    share = {r["part"]: r["n"] for r in model.grams.groupBy("part").agg(F.sum("n").alias("n")).collect()}
    total = max(sum(share.values()), 1)
    salts = np.array([max(1, -(-share.get(p, 0) * model.parts // total)) for p in range(model.parts)], np.int32)
    first = (np.cumsum(salts) - salts).astype(np.int32)
    # A row for each of at most 2 ** 18 parts.
    plan = spark.createDataFrame([(p, int(a), int(a + n - 1)) for p, (a, n) in enumerate(zip(first, salts, strict=True))], "part int, first int, last int")
    none = F.lit(b"")
    known = model.grams.join(F.broadcast(plan), "part").select(F.explode(F.sequence("first", "last")).alias("partition"), F.lit(0).alias("side"), none.alias("a"), F.col("gram").alias("b"), F.col("times").alias("c"))
    asked = docs.select("rid", F.coalesce("text", F.lit("")).alias("text")).mapInArrow(_ask(spark.sparkContext.broadcast(model.head), first, salts), _ASKED)
    met = known.unionByName(asked).repartitionById(int(salts.sum()), F.col("partition")).sortWithinPartitions("side")
    sums = met.mapInArrow(_tail(spark.sparkContext.broadcast(model.low), model.head.order, model.parts), _COUNTED)
    return sums.repartitionById(model.parts, F.col("partition")).mapInArrow(_add, "rid long, score double")


def tokens(text: str | None) -> list[bytes]:
    """Lower-cased (A-Z) words between ASCII white space; the end token is not among them."""
    return [w if len(w) <= LONG else w[: LONG - 32] + hashlib.sha256(w).digest() for w in (text or "").encode().lower().split()]


def _word_counts(batches):
    seen: Counter = Counter()

    def rows():
        return pa.RecordBatch.from_arrays([pa.array(list(seen.keys()), pa.binary()), pa.array(list(seen.values()), pa.int64())], names=["word", "n"])

    for batch in batches:
        for at in range(0, batch.num_rows, 512):
            for text in batch.column(0).slice(at, 512).to_pylist():
                seen.update(tokens(text))
                seen[END] += 1
            if len(seen) > GATHER:
                yield rows()
                seen.clear()
    yield rows()


def word_counts(training: DataFrame) -> DataFrame:
    """(word, n) over all training texts, the end token as the empty word."""
    parts = training.select(F.col("text").cast("string").alias("text")).mapInArrow(_word_counts, "word binary, n long")
    return parts.groupBy("word").agg(F.sum("n").alias("n"))


_SCHEMA = "rid long, doc_id long, held_out boolean, n_tokens long, known long, part double, words array<binary>, times array<int>"


def _score(sent):
    def run(batches):
        logs = {w: math.log10(n + 1) for w, n in sent.value.items()}
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                piece = batch.slice(at, 512)
                n_tokens, known, part, words, times = [], [], [], [], []
                for text in piece.column(3).to_pylist():
                    found = tokens(text)
                    n_tokens.append(len(found) + 1)
                    count = Counter(found)
                    count[END] += 1
                    hit, total, rare, often = 0, 0.0, [], []
                    for w, n in count.items():
                        x = logs.get(w)
                        if x is None:
                            rare.append(w)
                            often.append(n)
                        else:
                            hit += n
                            total += n * x
                    known.append(hit)
                    part.append(total)
                    words.append(rare)
                    times.append(often)
                yield pa.RecordBatch.from_arrays([piece.column(0), piece.column(1), piece.column(2), pa.array(n_tokens, pa.int64()), pa.array(known, pa.int64()), pa.array(part, pa.float64()), pa.array(words, pa.list_(pa.binary())), pa.array(times, pa.list_(pa.int32()))], names=["rid", "doc_id", "held_out", "n_tokens", "known", "part", "words", "times"])

    return run


def score(documents: DataFrame, folds: int = FOLDS, held: int = HELD, order: int = ORDER, share: float = SHARE, head: float = HEAD) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) of every row, learned from those not held out."""
    spark, documents = documents.sparkSession, replayable(documents)
    docs = documents.select(F.monotonically_increasing_id().alias("rid"), F.col("doc_id").cast("long").alias("doc_id"), (fold(F.col("doc_id"), folds) == held).alias("held_out"), F.col("text").cast("string").alias("text"))
    training = docs.where("not held_out").select("text")
    counts = cut(word_counts(training), "words")
    sums = counts.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.count("*").alias("v")).first()
    floor = max(head * sums["n"], 1)
    # At most 1 / head words pass, each of LONG bytes at most.
    top = {bytes(r["word"]): r["n"] for r in counts.where(F.col("n") >= floor).collect()}
    model = train(training, order, share)
    rows = cut(docs.mapInArrow(_score(spark.sparkContext.broadcast(top)), _SCHEMA), "scored")
    out = rows.select("rid", "doc_id", "held_out", "n_tokens", "known", "part")
    rare = rows.select("rid", F.explode(F.arrays_zip("words", "times")).alias("z")).select("rid", F.col("z.words").alias("word"), F.col("z.times").alias("times"))
    # Words of the head never meet this join, so no key in it is hot.
    met = rare.join(counts.where(F.col("n") < floor), "word")
    more = met.groupBy("rid").agg(F.sum("times").alias("more_known"), F.sum(F.col("times") * F.log10(F.col("n") + 1)).alias("more_part"))
    out = out.join(more, "rid", "left")
    out = out.join(text_scores(docs.select("rid", "text"), model), "rid")
    n, v = int(sums["n"]), int(sums["v"])
    base = F.col("part") + F.coalesce("more_part", F.lit(0.0)) - F.col("n_tokens") * F.lit(math.log10(n + v + 1))
    return out.select("doc_id", "held_out", "n_tokens", (F.col("known") + F.coalesce("more_known", F.lit(0))).cast("long").alias("n_known"), F.lit(n).cast("long").alias("train_tokens"), base.alias("base_score"), "score")


class Adaptive:
    """PPM that learns as it codes: log10 P of one text, symbol by symbol, for texts scored on their own."""

    def __init__(self, order: int = ORDER):
        self.order, self.counts = order, [{} for _ in range(order + 1)]

    def probability(self, context: tuple[int, ...], symbol: int) -> float:
        p, excluded = 1.0, set()
        for k in range(min(self.order, len(context)), -1, -1):
            here = self.counts[k].get(context[len(context) - k :])
            if not here:
                continue
            left = {s: n for s, n in here.items() if s not in excluded}
            if not left:
                continue
            total = sum(left.values()) + len(left)
            if symbol in left:
                return p * left[symbol] / total
            p *= len(left) / total
            excluded |= left.keys()
        return p / (SYMBOLS - len(excluded))

    def learn(self, context: tuple[int, ...], symbol: int) -> None:
        for k in range(min(self.order, len(context)) + 1):
            here = self.counts[k].setdefault(context[len(context) - k :], {})
            here[symbol] = here.get(symbol, 0) + 1

    def score(self, text: str | None, learn: bool = True) -> float:
        codes = [0] * self.order + [b + 1 for b in (text or "").encode().lower()] + [0]
        total = 0.0
        for i in range(self.order, len(codes)):
            context = tuple(codes[i - self.order : i])
            total += math.log10(self.probability(context, codes[i]))
            if learn:
                self.learn(context, codes[i])
        return total
