"""Which values stand at given positions of a sorted column, without sorting it in one task."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rankstream.plans.stage import cut

#: Distinct values that one task may number.
MOST = 1 << 20
PARTS = 256


def owners(counts: DataFrame, targets_of, most: int | None = None) -> tuple[DataFrame, int]:
    """((value, lo, hi) of the distinct values whose positions lo .. hi hold a target, n) from rows (value, c).

    ``targets_of`` gives positions (from 1) for the total n of all c. While more
    than ``most`` values are left, quantiles of those cut them into ranges, ranges
    are counted, and those without a target go; what is left is numbered by range.
    """
    from rankstream.operators.apps import bucket_of
    from rankstream.operators.sketch import approx_quantiles

    most = MOST if most is None else most
    kind = counts.schema["value"].dataType
    size = counts.agg(F.count("*").alias("rows"), F.sum("c").alias("n")).first()
    n, rows = size["n"] or 0, size["rows"]
    targets: Sequence[int] = targets_of(n) if n else []
    if rows > most:
        counts = cut(counts, "counts")
    left, placed, start = counts, counts.withColumn("part", F.lit(0)), {0: 0}
    while rows > most:
        grid = approx_quantiles(left, "value", [f"{i}/{PARTS}" for i in range(1, PARTS)], 0.5 / PARTS, 1e-2).select("value").collect()
        bounds = sorted({r["value"] for r in grid if r["value"] is not None})
        placed = counts.withColumn("part", bucket_of(F.col("value"), [F.lit(b).cast(kind) for b in bounds]))
        sizes = {r["part"]: (r["s"], r["k"]) for r in placed.groupBy("part").agg(F.sum("c").alias("s"), F.count("*").alias("k")).collect()}
        start, before = {}, 0
        for part in sorted(sizes):
            if any(before < x <= before + sizes[part][0] for x in targets):
                start[part] = before
            before += sizes[part][0]
        kept = sum(sizes[p][1] for p in start)
        left = placed.where(F.col("part").isin(list(start))).drop("part")
        if kept >= rows:
            break  # few values of very many rows each cannot happen here: values are distinct
        rows = kept
    base = F.create_map(*[x for p, b in start.items() for x in (F.lit(p), F.lit(b).cast("long"))]) if start else F.create_map(F.lit(0), F.lit(0).cast("long"))
    run = F.sum("c").over(Window.partitionBy("part").orderBy("value").rowsBetween(Window.unboundedPreceding, 0)) + base[F.col("part")]
    numbered = placed.where(F.col("part").isin(list(start))).select("value", run.cast("long").alias("hi"), "c").select("value", (F.col("hi") - F.col("c") + 1).alias("lo"), "hi")
    asked = F.array(*[F.lit(int(x)) for x in targets]) if targets else F.array().cast("array<bigint>")
    return numbered.where(F.exists(asked, lambda x: (x >= F.col("lo")) & (x <= F.col("hi")))), n
