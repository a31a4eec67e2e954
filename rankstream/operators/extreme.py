"""Quantiles near the minimum or maximum: a small sample, of which only the k most extreme are kept.

Rows are drawn at the rate s / N by hash, so the sample needs no shuffle; each
task keeps the ``room`` most extreme of its draws (k and a little more, whatever
the input) and one collector merges what the tasks kept. N comes from a count,
which Parquet answers from its footers. Where N cannot be known, as on a stream,
the s least draws have to be kept: any of them may turn out to be extreme.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from rankstream import sizing
from rankstream.operators.sketch import _arrow, _lists, _numpy, element_type
from rankstream.sizing import rational

#: Draws are the first 32 bits of a hash.
BITS = 32


def draw_key(key: str, seed: int) -> Column:
    """A draw that SQL engines agree on; ties are decided by the key itself."""
    return F.md5(F.concat_ws(":", F.lit(str(seed)), F.col(key).cast("string")))


def bottom_s(df: DataFrame, key: str, s: int, seed: int = 0) -> DataFrame:
    """A uniform sample of s rows without replacement, for any N: the s least draws. Each task keeps s, then they merge."""
    return df.withColumn("__draw", draw_key(key, seed)).orderBy("__draw", key).limit(s).drop("__draw")


def rate_sample(df: DataFrame, key: str, s: int, n: Column, seed: int = 0) -> DataFrame:
    """Each row with probability s / n, by hash of its key: no shuffle, and the same rows whenever it runs. All rows where n <= s."""
    # As fixed-length hexadecimals, draws compare as numbers do.
    limit = F.format_string(f"%0{BITS // 4}x", F.floor(F.lit(float(s << BITS)) / n).cast("long"))
    return df.where((n <= s) | (F.substring(draw_key(key, seed), 1, BITS // 4) < limit))


def room(tail: float, s: int) -> int:
    """Elements that a task keeps: k of the largest sample that s / N gives but with probability below 1e-12."""
    return math.ceil(tail * (s + 8 * math.sqrt(s) + 16)) + 1


def _kept(nkeys: int, most: int, low: bool, schema: pa.Schema):
    """(keys, value) -> (keys, drawn, held): how many there were and the ``most`` extreme, a row a group."""

    def run(batches):
        held: dict[tuple, list] = {}

        def cut(got):
            values = np.sort(np.concatenate(got[1]), kind="stable")
            got[1], got[2] = [values[:most] if low else values[-most:]], 0

        def rows():
            for got in held.values():
                cut(got)
            part = list(held.items())
            held.clear()
            kind = schema.field("held").type.value_type
            cols = [pa.array([k[i] for k, _ in part], schema.field(i).type) for i in range(nkeys)]
            return pa.RecordBatch.from_arrays([*cols, pa.array([g[0] for _, g in part], pa.int64()), _lists([g[1][0] for _, g in part], kind).cast(schema.field("held").type)], schema=schema)

        for batch in batches:
            if nkeys:
                frame = pa.table({f"k{i}": batch.column(i) for i in range(nkeys)}).to_pandas()
                codes = frame.groupby(list(frame.columns), dropna=False, sort=False).ngroup().to_numpy()
                order = np.argsort(codes, kind="stable")
                spots = [p for p in np.split(order, np.flatnonzero(np.diff(codes[order])) + 1) if len(p)]
                parts = [(tuple(batch.column(i)[int(p[0])].as_py() for i in range(nkeys)), batch.column(nkeys).take(pa.array(p))) for p in spots]
            else:
                parts = [((), batch.column(0))] if batch.num_rows else []
            for key, column in parts:
                got = held.setdefault(key, [0, [], 0])
                values = _numpy(column)
                got[0] += len(values)
                got[1].append(values)
                got[2] += len(values)
                if got[2] > 2 * most + 1000:
                    cut(got)
            if len(held) > 100_000:  # groups without bound go on in parts
                yield rows()
        if held:
            yield rows()

    return run


def extremes(sample: DataFrame, col: str, most: int, low: bool, by: Sequence[str] = ()) -> DataFrame:
    """(keys, drawn, held) of each task's part of a sample."""
    kind = element_type(sample, col)
    schema = T.StructType([*[sample.schema[b] for b in by], T.StructField("drawn", T.LongType()), T.StructField("held", T.ArrayType(kind))])
    return sample.select(*by, F.col(col).cast(kind).alias("value")).mapInArrow(_kept(len(by), most, low, to_arrow_schema(schema)), schema)


def tail_quantile(df: DataFrame, col: str, phi, eps, delta: float = 1e-4, key: str | None = None, sizing_rule: str = "kl", seed: int = 0, replacement: bool = False, by: Sequence[str] = ()) -> DataFrame:
    """(keys, phi, value, sampled, kept, held): an eps-approximate phi-quantile near an end.

    phi <= 1/2 keeps the least values, else the greatest. Rows are drawn at the
    rate s / N, with s by ``sizing_rule`` (closed_form, kl, binomial) and N each
    group's length; with no more rows than s the answer is exact. ``key`` numbers
    rows, for repeatable draws. ``kept`` is the answer's place from its end among
    ``sampled`` draws, ``held`` the elements that all tasks held for it. Null
    values are left out; groups without values give no row.
    """
    f, e = rational(phi), rational(eps)
    low = f <= rational("0.5")
    tail = f if low else 1 - f
    rows = df.where(F.col(col).isNotNull())
    if tail <= e:
        got = min_estimator(rows, col, low, by)
        return got.select(*by, F.lit(float(f)).alias("phi"), "value", "sampled", F.lit(1).cast("long").alias("kept"), F.lit(1).cast("long").alias("held"))
    s, _ = sizing.TAIL_SIZINGS[sizing_rule](float(tail), float(e), delta)
    most = room(float(tail), s)
    if by:
        counts = rows.groupBy(*by).agg(F.count("*").alias("__n"))
        match = F.lit(True)
        for b in by:
            match = match & F.col(f"d.{b}").eqNullSafe(F.col(f"c.{b}"))
        rows = rows.alias("d").join(counts.alias("c"), match).select("d.*", "__n")
        n = F.col("__n")
    else:
        n = F.lit(rows.count())
    if replacement:
        sample = rows.withColumn("__times", _poisson(F.least(F.lit(1.0), F.lit(float(s)) / n), seed)).where("__times > 0").withColumn("__one", F.explode(F.array_repeat(F.lit(1), F.col("__times"))))
    elif key:
        sample = rate_sample(rows, key, s, n, seed)
    else:
        sample = rows.where((n <= s) | (F.rand(seed) < F.lit(float(s)) / n))
    kind = element_type(df, col)
    schema = T.StructType([*[df.schema[b] for b in by], T.StructField("phi", T.DoubleType()), T.StructField("value", kind), *[T.StructField(x, T.LongType()) for x in ("sampled", "kept", "held")]])
    arrow = to_arrow_schema(schema)

    def run(keys, table):
        drawn, lists = sum(table.column("drawn").to_pylist()), table.column("held").combine_chunks()
        values = _numpy(lists.values) if len(lists) else np.zeros(0)
        spot = max(1, sizing.target_rank(f, drawn) if low else drawn + 1 - sizing.target_rank(f, drawn))
        if spot > most:
            raise ValueError("a sample this large has a probability below 1e-12; draw with another seed")
        values = np.sort(values, kind="stable")
        value = values[spot - 1] if low else values[-spot]
        cols = [pa.array([k.as_py()], arrow.field(i).type) for i, k in enumerate(keys)]
        cols += [pa.array([float(f)]), _arrow([value], arrow.field("value").type), *[pa.array([int(x)], pa.int64()) for x in (drawn, spot, len(values))]]
        return pa.Table.from_arrays(cols, schema=arrow)

    return extremes(sample, col, most, low, by).groupBy(*by).applyInArrow(lambda keys, table: run(keys, table), schema)


def _poisson(rate: Column, seed: int) -> Column:
    """How often a row is drawn with replacement at a rate of at most 1: steps of the Poisson distribution below a uniform draw."""
    u, term, total, times = F.rand(seed), F.exp(-rate), F.exp(-rate), F.lit(0)
    for i in range(1, 9):
        times = times + F.when(u > total, 1).otherwise(0)
        term = term * rate / i
        total = total + term
    return times


def min_estimator(df: DataFrame, col: str, low: bool = True, by: Sequence[str] = ()) -> DataFrame:
    """The least (or greatest) value: an eps-approximate phi-quantile where phi <= eps."""
    pick = F.min(col) if low else F.max(col)
    return df.groupBy(*by).agg(pick.alias("value"), F.count(col).alias("sampled"))
