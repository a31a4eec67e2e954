"""Histograms, selectivity, splitters, distributed sort and roll-ups on top of sketches."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rankstream.operators.sketch import MERGE_BUFFERS, approx_quantiles, finish, layout_for, merged_sketches, partitions_bound
from rankstream.sizing import merge_height, rational


def bucket_of(value: Column, bounds: list) -> Column:
    """Number of bounds below the value, by binary search over a sorted constant array; JVM only."""
    if not bounds:
        return F.lit(0)
    array = F.array(*[b if isinstance(b, Column) else F.lit(b) for b in bounds])
    size = len(bounds)
    steps = F.sequence(F.lit(1), F.lit(size.bit_length() + 1))
    start = F.struct(F.lit(0).alias("lo"), F.lit(size).alias("hi"), value.alias("v"), array.alias("a"))

    def narrow(s, _):
        mid = F.floor((s["lo"] + s["hi"]) / 2).cast("int")
        up = F.get(s["a"], mid) < s["v"]
        done = s["lo"] >= s["hi"]
        return F.struct(F.when(done | ~up, s["lo"]).otherwise(mid + 1).alias("lo"), F.when(done | up, s["hi"]).otherwise(mid).alias("hi"), s["v"].alias("v"), s["a"].alias("a"))

    return F.aggregate(steps, start, narrow, lambda s: s["lo"])


def splitters(df: DataFrame, col: str, parts: int, eps, delta: float = 1e-4, **more) -> list:
    """parts - 1 values that cut the column into nearly even ranges; few, so the driver holds them."""
    rows = approx_quantiles(df, col, [f"{i}/{parts}" for i in range(1, parts)], eps, delta, **more).orderBy("phi").collect()
    return [r["value"] for r in rows]


def equi_depth(df: DataFrame, col: str, buckets: int, eps, delta: float = 1e-4, by: Sequence[str] = (), **more) -> DataFrame:
    """(keys, bucket, lo, hi, est_rows): bucket i holds values in (lo, hi], and about n / buckets of them."""
    phis = [f"{i}/{buckets}" for i in range(1, buckets)]
    rows = approx_quantiles(df, col, phis, eps, delta, by, **more)
    grouped = rows.groupBy(*by).agg(F.array_sort(F.collect_list(F.struct("phi", "value"))).alias("g"), F.max("n").alias("n"))
    value = grouped.schema["g"].dataType.elementType["value"].dataType
    edge = F.array(F.lit(None).cast(value))
    pairs = grouped.select(*by, "n", F.posexplode(F.arrays_zip(F.concat(edge, F.col("g.value")).alias("lo"), F.concat(F.col("g.value"), edge).alias("hi"))).alias("bucket", "z"))
    share = F.col("n") * 1.0 / buckets
    return pairs.select(*by, "bucket", F.col("z.lo").alias("lo"), F.col("z.hi").alias("hi"), (F.round(share * (F.col("bucket") + 1)) - F.round(share * F.col("bucket"))).cast("long").alias("est_rows"))


def selectivity(bounds: list, value, buckets: int) -> float:
    """Estimated share of rows at most ``value``, from a histogram's inner bounds."""
    return sum(b <= value for b in bounds) / buckets


def range_partition(df: DataFrame, col: str, parts: int, eps="0.001", delta: float = 1e-4, **more) -> DataFrame:
    """Rows with ``bucket``, dealt so that a bucket is one partition and buckets follow the column's order."""
    bounds = splitters(df, col, parts, eps, delta, **more)
    placed = df.withColumn("bucket", bucket_of(F.col(col), bounds).cast("int"))
    return placed.repartitionById(parts, "bucket") if hasattr(placed, "repartitionById") else placed.repartitionByRange(parts, "bucket")


def distributed_sort(df: DataFrame, col: str, parts: int, eps="0.001", delta: float = 1e-4, **more) -> DataFrame:
    """Splitters, then a range shuffle, then a sort within each range; ``bucket`` orders the ranges."""
    return range_partition(df, col, parts, eps, delta, **more).sortWithinPartitions(col)


def rollup_quantiles(df: DataFrame, col: str, phis: Sequence, eps, delta: float, levels: Sequence[str], seed: int = 0, groups: int = 2000, tasks: int | None = None) -> DataFrame:
    """Quantiles for every prefix of ``levels`` (a ROLLUP) from one scan: sketches of the finest groups are merged upwards.

    Sealed sketches are written once per prefix (a null key stands for "all"),
    which is at most 2 k elements a group and task each. ``groups`` bounds the
    finest groups of a prefix, for whose merging the layout has room.
    """
    keys = list(levels)
    layout, fan = layout_for(eps, delta, max(1, len(phis)), tasks=tasks or max(2000, partitions_bound(df)), more_levels=merge_height(groups, MERGE_BUFFERS))
    fine = merged_sketches(df, [col], layout, keys, fan, seed)
    prefixes = F.explode(F.sequence(F.lit(0), F.lit(len(keys)))).alias("depth")
    every = fine.select("*", prefixes)
    for i, k in enumerate(keys):
        every = every.withColumn(k, F.when(F.col("depth") > i, F.col(k)))
    # Distinct task numbers keep the order of merging fixed.
    every = every.withColumn("task", F.pmod(F.xxhash64(*keys, "n", "weight_sum"), F.lit(1 << 30)).cast("int"))
    return finish(every, layout, phis, [*keys, "depth"], seed=seed, eps=eps, delta=delta)


def splitter_share(parts: int) -> list:
    return [rational(f"{i}/{parts}") for i in range(1, parts)]
