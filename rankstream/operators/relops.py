"""The ordinary relational surface around the sketches, as thin functions over DataFrames.

``catalog`` in rankstream.relational_queries runs each on given tables beside SQL.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from rankstream.plans.stage import cut

project = DataFrame.select
filter_cmp = filter_text = filter_null = having = DataFrame.where
rollup, cube = DataFrame.rollup, DataFrame.cube


def case_when(*branches: tuple[Column, object], otherwise=None) -> Column:
    (cond, value), *rest = branches
    out = F.when(cond, value)
    for cond, value in rest:
        out = out.when(cond, value)
    return out.otherwise(otherwise)


def dedup(df: DataFrame, keys: Sequence[str] = ()) -> DataFrame:
    return df.dropDuplicates(list(keys)) if keys else df.distinct()


def hash_join(left: DataFrame, right: DataFrame, on, how: str = "inner") -> DataFrame:
    return left.join(right.hint("shuffle_hash"), on, how)


def merge_join(left: DataFrame, right: DataFrame, on, how: str = "inner") -> DataFrame:
    return left.join(right.hint("merge"), on, how)


def bytes_of(df: DataFrame, most_rows: int) -> int | None:
    """Bytes of all values as text, or None if there are more rows than ``most_rows``: counted, not estimated."""
    size = sum((F.coalesce(F.octet_length(F.to_json(F.struct(F.col(f"`{c}`")))), F.lit(0)) for c in df.columns), F.lit(0))
    got = df.limit(most_rows + 1).agg(F.count("*").alias("n"), F.coalesce(F.sum(size), F.lit(0)).alias("bytes")).first()
    return got["bytes"] if got["n"] <= most_rows else None


def broadcast_join(left: DataFrame, right: DataFrame, on, how: str = "inner", most_rows: int = 1_000_000, most_bytes: int = 64 << 20) -> DataFrame:
    """Broadcasts ``right`` if it has at most ``most_rows`` rows and ``most_bytes``, else leaves the choice to the optimiser."""
    size = bytes_of(right, most_rows)
    return left.join(F.broadcast(right) if size is not None and size <= most_bytes else right, on, how)


def outer_join(left: DataFrame, right: DataFrame, on, how: str = "full") -> DataFrame:
    return left.join(right, on, how)


def semi_join(left: DataFrame, right: DataFrame, on) -> DataFrame:
    return left.join(right, on, "left_semi")


def anti_join(left: DataFrame, right: DataFrame, on) -> DataFrame:
    return left.join(right, on, "left_anti")


def cross_join(left: DataFrame, right: DataFrame, most_rows: int = 10_000, most_bytes: int = 64 << 20) -> DataFrame:
    """All pairs; refused unless one side is small, since the result is the product of both."""
    if (bytes_of(right, most_rows) or (0 if right.isEmpty() else most_bytes + 1)) > most_bytes:
        raise ValueError("the right side of a cross join must be small")
    return left.crossJoin(F.broadcast(right))


def theta_join(left: DataFrame, right: DataFrame, condition: Column, most_rows: int = 100_000, most_bytes: int = 64 << 20) -> DataFrame:
    """An inequality join: nested loops over a right side of checked size."""
    if (bytes_of(right, most_rows) or (0 if right.isEmpty() else most_bytes + 1)) > most_bytes:
        raise ValueError("the right side of a nested-loop join must be small; bucket the condition instead")
    return left.join(F.broadcast(right), condition)


def theta_counts(left: DataFrame, right: DataFrame, by: Sequence[str], low: str, high: str) -> DataFrame:
    """(keys, n): pairs of each key of the left side with ``low`` < ``high``, as a count over ``theta_join`` gives them, without making any pair.

    The distinct values of both sides are dealt to ranges; right rows above a value
    are those in the ranges above its own and those that follow it there.
    """
    value, none = F.col("__v"), F.lit(0).cast("long")
    asked = left.select(F.col(low).alias("__v"), none.alias("__c"), F.lit(True).alias("__asked"))
    given = right.select(F.col(high).alias("__v"), (none + 1).alias("__c"), F.lit(False).alias("__asked"))
    counts = asked.unionAll(given).where(value.isNotNull()).groupBy("__v").agg(F.sum("__c").alias("__c"), F.max("__asked").alias("__asked"))
    # Written, so that the numbers of the ranges stay what they were.
    placed = cut(counts.repartitionByRange("__v").withColumn("__part", F.spark_partition_id()), "ranges")
    sums = placed.groupBy("__part").agg(F.sum("__c").alias("__s"))
    beyond = sums.select("__part", (F.sum("__s").over(Window.partitionBy(F.lit(0)).orderBy(F.desc("__part"))) - F.col("__s")).alias("__beyond"))
    after = F.sum("__c").over(Window.partitionBy("__part").orderBy(F.desc("__v"))) - F.col("__c")
    above = placed.withColumn("__after", after).where("__asked").join(F.broadcast(beyond), "__part").select("__v", (F.col("__after") + F.col("__beyond")).alias("__above"))
    found = left.select(*by, F.col(low).alias("__v")).join(above.where("__above > 0"), "__v")
    return found.groupBy(*by).agg(F.sum("__above").alias("n"))


def range_join(df: DataFrame, col: str, bounds: list) -> DataFrame:
    """Each value's bucket among sorted bounds (number of bounds below it)."""
    from rankstream.operators.apps import bucket_of

    return df.withColumn("bucket", bucket_of(F.col(col), bounds))


def asof_join(left: DataFrame, right: DataFrame, key: str, time: str, value: str) -> DataFrame:
    """Left rows with ``value`` of the latest right row of the key that is not later; one sort by key and time, no pairs."""
    both = left.withColumn("__side", F.lit(1)).withColumn("__v", F.lit(None).cast(right.schema[value].dataType)).unionByName(right.select(key, time, F.col(value).alias("__v")).withColumn("__side", F.lit(0)), allowMissingColumns=True)
    span = Window.partitionBy(key).orderBy(time, "__side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("__last", F.last("__v", True).over(span)).where("__side = 1").drop("__side", "__v").withColumnRenamed("__last", f"last_{value}")


def interval_join(left: DataFrame, right: DataFrame, key: str, time: str, seconds: int) -> DataFrame:
    """Pairs of a key with 0 <= right time - left time <= seconds; an equi-join on key and time bucket."""
    a = left.select(*[F.col(c).alias(f"l_{c}") for c in left.columns]).withColumn("__b", F.floor(F.unix_timestamp(f"l_{time}") / seconds))
    b = right.select(*[F.col(c).alias(f"r_{c}") for c in right.columns]).withColumn("__b", F.explode(F.array(F.floor(F.unix_timestamp(f"r_{time}") / seconds), F.floor(F.unix_timestamp(f"r_{time}") / seconds) - 1)))
    gap = F.unix_micros(F.col(f"r_{time}").cast("timestamp")) - F.unix_micros(F.col(f"l_{time}").cast("timestamp"))
    return a.join(b, (F.col(f"l_{key}") == F.col(f"r_{key}")) & (a["__b"] == b["__b"]) & gap.between(0, seconds * 1_000_000)).drop("__b")


def self_join(df: DataFrame, on: str, ordered_by: str) -> DataFrame:
    """Unordered pairs of rows with equal ``on``; for keys with few rows each."""
    a, b = df.alias("a"), df.alias("b")
    return a.join(b, (F.col(f"a.{on}") == F.col(f"b.{on}")) & (F.col(f"a.{ordered_by}") < F.col(f"b.{ordered_by}")))


def agg_basic(df: DataFrame, by: Sequence[str], col: str) -> DataFrame:
    return df.groupBy(*by).agg(F.sum(col).alias("total"), F.count(col).alias("n"), F.min(col).alias("least"), F.max(col).alias("most"), F.avg(col).alias("mean"), F.stddev(col).alias("sd"), F.variance(col).alias("var"))


def agg_distinct(df: DataFrame, by: Sequence[str], col: str) -> DataFrame:
    return df.groupBy(*by).agg(F.countDistinct(col).alias("n"))


def approx_distinct(df: DataFrame, by: Sequence[str], col: str, rsd: float = 0.02) -> DataFrame:
    return df.groupBy(*by).agg(F.approx_count_distinct(col, rsd).alias("n"))


def pivot(df: DataFrame, by: Sequence[str], on: str, values: list, agg: Column) -> DataFrame:
    return df.groupBy(*by).pivot(on, values).agg(agg)


def collect(df: DataFrame, by: Sequence[str], col: str) -> DataFrame:
    """Sorted values of each key; for keys with a bounded number of rows."""
    return df.groupBy(*by).agg(F.array_sort(F.collect_list(col)).alias("items"))


def sort_agg(df: DataFrame, by: Sequence[str], pick: str, most: str) -> DataFrame:
    return df.groupBy(*by).agg(F.max_by(pick, most).alias("picked"))


def window(df: DataFrame, by: Sequence[str], order: Sequence, **made: Column) -> DataFrame:
    """Adds window columns over one spec, so that they share a sort."""
    spec = Window.partitionBy(*by).orderBy(*order)
    return df.withColumns({k: c.over(spec) for k, c in made.items()})


def running(df: DataFrame, by: Sequence[str], order: Sequence, col: str, name: str = "running") -> DataFrame:
    spec = Window.partitionBy(*by).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return df.withColumn(name, F.sum(col).over(spec))


def moving_rows(df: DataFrame, by: Sequence[str], order: Sequence, col: str, before: int, name: str = "moving") -> DataFrame:
    return df.withColumn(name, F.sum(col).over(Window.partitionBy(*by).orderBy(*order).rowsBetween(-before, 0)))


def moving_range(df: DataFrame, by: Sequence[str], time: str, col: str, seconds: int, name: str = "moving") -> DataFrame:
    return df.withColumn(name, F.sum(col).over(Window.partitionBy(*by).orderBy(F.unix_timestamp(time)).rangeBetween(-seconds, 0)))


def top_k(df: DataFrame, order: Sequence, k: int, offset: int = 0) -> DataFrame:
    return df.orderBy(*order).offset(offset).limit(k) if offset else df.orderBy(*order).limit(k)


def top_k_by_group(df: DataFrame, by: Sequence[str], order: Sequence, k: int) -> DataFrame:
    return df.withColumn("place", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("place") <= k)


SET_OPS = {"union_all": DataFrame.unionAll, "union": lambda a, b: a.union(b).distinct(), "intersect": DataFrame.intersect, "intersect_all": DataFrame.intersectAll, "except": lambda a, b: a.distinct().subtract(b), "except_all": DataFrame.exceptAll}
