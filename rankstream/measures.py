"""Cost and accuracy measures."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankstream import sizing
from rankstream.buffers import Sketch
from rankstream.operators.sketch import _numpy
from rankstream.sizing import rational

K = 1024


def rank_error(df: DataFrame, col: str, answers: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """(keys, phi, value, n, lo, hi, error): ranks an answer owns, and how far they lie from phi n, as a share of n. One scan, no sort.

    Answers have few rows a group; without keys they become constants of the
    scan, with keys they join by them (one row a group).
    """
    keys = list(by)
    if keys:
        # One row a group and, of each row of data, as many comparisons as there are phis: no row is repeated.
        phis = [r["phi"] for r in answers.select("phi").distinct().orderBy("phi").collect()]
        per = answers.groupBy(*keys).agg(*[F.max(F.when(F.col("phi") == p, F.col("value"))).alias(f"a{i}") for i, p in enumerate(phis)])
        rows = df.select(*keys, F.col(col).alias("v")).where(F.col("v").isNotNull()).join(per, keys)
        sums = [x for i in range(len(phis)) for x in (F.count(F.when(F.col("v") < F.col(f"a{i}"), 1)).alias(f"l{i}"), F.count(F.when(F.col("v") == F.col(f"a{i}"), 1)).alias(f"e{i}"), F.max(f"a{i}").alias(f"x{i}"))]
        one = rows.groupBy(*keys).agg(F.count("*").alias("n"), *sums)
        each = F.array(*[F.struct(F.lit(float(p)).alias("phi"), F.col(f"x{i}").alias("value"), F.col(f"l{i}").alias("less"), F.col(f"e{i}").alias("same")) for i, p in enumerate(phis)])
        got = one.select(*keys, "n", F.explode(each).alias("a")).where(F.col("a.value").isNotNull()).select(*keys, "a.phi", "a.value", "n", "a.less", "a.same")
    else:
        asked = [(r["phi"], r["value"]) for r in answers.select("phi", "value").collect()]
        kind = df.schema[col].dataType
        v = F.col(col)
        sums = [F.count(F.when(v < F.lit(x).cast(kind), 1)).alias(f"l{i}") for i, (_, x) in enumerate(asked)] + [F.count(F.when(v == F.lit(x).cast(kind), 1)).alias(f"e{i}") for i, (_, x) in enumerate(asked)]
        one = df.agg(F.count(v).alias("n"), *sums)
        rows = F.array(*[F.struct(F.lit(float(p)).alias("phi"), F.lit(x).cast(kind).alias("value"), F.col(f"l{i}").alias("less"), F.col(f"e{i}").alias("same")) for i, (p, x) in enumerate(asked)])
        got = one.select("n", F.explode(rows).alias("a")).select("a.phi", "a.value", "n", "a.less", "a.same")
    low, high, aim = F.col("less") + 1, F.col("less") + F.greatest(F.col("same"), F.lit(1)), F.ceil(F.round(F.col("phi") * F.col("n"), 6))
    gap = F.greatest(low - aim, aim - high, F.lit(0)) / F.col("n")
    return got.select(*keys, "phi", "value", "n", low.alias("lo"), high.alias("hi"), gap.alias("error"))


def within(df: DataFrame, col: str, answers: DataFrame, eps, by: Sequence[str] = ()) -> DataFrame:
    """(keys, phi, n, lo_rank, hi_rank, ok): whether each answer owns a rank in the allowed range."""
    e = rational(eps)
    got = rank_error(df, col, answers, by)
    # phi is read as hundredths of thousandths, so that the bounds are computed in integers.
    num = F.round(F.col("phi") * 1_000_000).cast("long")
    low = F.greatest(F.ceil((num - int(e * 1_000_000)) * F.col("n") / F.lit(1_000_000)), F.lit(1))
    high = F.least(F.ceil((num + int(e * 1_000_000)) * F.col("n") / F.lit(1_000_000)), F.col("n"))
    return got.select(*by, "phi", "n", low.alias("lo_rank"), high.alias("hi_rank"), ((F.col("hi") >= low) & (F.col("lo") <= high)).alias("ok"))


def failure_rate(df: DataFrame, col: str, phis: Sequence, eps, delta: float, seeds: Sequence[int], layout: sizing.Layout | None = None, **options) -> DataFrame:
    """(phi, runs, failures, share, worst) over independent seeds of a one-node sketch.

    All seeds ride on one scan into one task; a measure for tests, not for large data.
    """
    layout = layout or sizing.solve(float(rational(eps)), delta)
    wanted, seeds = [rational(p) for p in phis], list(seeds)

    def run(batches):
        made = [Sketch(layout.b, layout.k, layout.h, s, **options) for s in seeds]
        seen = []
        for batch in batches:
            values = _numpy(batch.column(0))
            seen.append(values)
            for s in made:
                s.update(values)
        if not seen:
            return
        data = np.sort(np.concatenate(seen))
        phi, failed, worst = [], [], []
        for p in wanted:
            low, high = sizing.rank_bounds(p, eps, len(data))
            errors, bad = [], 0
            for s in made:
                x = s.quantiles([p])[0]
                a, b = np.searchsorted(data, x, "left") + 1, np.searchsorted(data, x, "right")
                bad += not (b >= low and a <= high)
                t = sizing.target_rank(p, len(data))
                errors.append(max(a - t, t - b, 0) / len(data))
            phi.append(float(p))
            failed.append(bad)
            worst.append(max(errors))
        yield pa.RecordBatch.from_arrays([pa.array(phi), pa.array([len(made)] * len(phi), pa.int32()), pa.array(failed, pa.int32()), pa.array([f / len(made) for f in failed]), pa.array(worst)], names=["phi", "runs", "failures", "share", "worst"])

    return df.select(F.col(col)).repartition(1).mapInArrow(run, "phi double, runs int, failures int, share double, worst double")


def memory_elements(layout: sizing.Layout) -> int:
    return layout.elements


def memory_trace(df: DataFrame, col: str, eps, delta: float = 1e-4, allocation: list[int] | None = None, layout: sizing.Layout | None = None, seed: int = 0) -> DataFrame:
    """(task, n, buffers, elements, block_len, collapses) after each leaf and collapse of each task."""
    layout = layout or sizing.solve(float(rational(eps)), delta)

    def run(batches):
        from pyspark import TaskContext

        task, s = TaskContext.get().partitionId(), Sketch(layout.b, layout.k, layout.h, seed, allocation=allocation, trace=[])
        for batch in batches:
            s.update(_numpy(batch.column(0)))
        t = s.trace
        yield pa.RecordBatch.from_arrays([pa.array([task] * len(t), pa.int32()), *[pa.array([int(x[c]) for x in t], pa.int64()) for c in ("n", "buffers", "elements", "block_len", "collapses")]], names=["task", "n", "buffers", "elements", "block_len", "collapses"])

    return df.select(F.col(col)).mapInArrow(run, "task int, n long, buffers long, elements long, block_len long, collapses long")


def certificates(sketches: DataFrame) -> DataFrame:
    """(n, weight_sum, collapses, height, tree_bound) of each sealed sketch: a sealed sketch's root has its one full buffer."""
    bound = F.when(F.col("collapses") > 0, F.greatest((F.col("weight_sum") - F.col("collapses") - 1) / 2, F.lit(0)) + F.col("full_weight")).otherwise(0.0)
    return sketches.select("column", "task", "n", "weight_sum", "collapses", "height", bound.alias("tree_bound"))


def sampling_profile(sketches: DataFrame) -> DataFrame:
    """(sampled_total, effective_x) over all tasks: squared sum of block sizes over the sum of their squares."""
    return sketches.groupBy("column").agg(F.sum("sample_total").alias("sampled_total"), (F.pow(F.sum("sample_total").cast("double"), 2) / F.sum(F.col("sample_squares").cast("double"))).alias("effective_x"))


def shipped(sketches: DataFrame) -> DataFrame:
    """(column, sketches, buffers, elements, bytes): what nodes send to the collector; a number takes 8 bytes."""
    numbers = F.size("full_items") + F.size("part_items") + 2 * F.size("rest_items") + 14
    has = lambda c: F.when(F.size(c) > 0, 1).otherwise(0)
    return sketches.groupBy("column").agg(F.count("*").alias("sketches"), F.sum(has("full_items") + has("part_items")).alias("buffers"), F.sum("shipped").alias("elements"), F.sum(8 * numbers).alias("bytes"))


def total_weight(sketches: DataFrame) -> DataFrame:
    """(column, n, weight): the weights held must sum to the elements seen."""
    held = F.size("full_items") * F.col("full_weight") + F.size("part_items") * F.col("part_weight") + F.aggregate("rest_weights", F.lit(0).cast("long"), lambda a, x: a + x)
    return sketches.groupBy("column").agg(F.sum("n").alias("n"), F.sum(held).alias("weight"))


def comparisons(sketches: DataFrame) -> DataFrame:
    """(column, n, sketches, effective_x, comparisons): the least that sorting and merging of all nodes' buffers cost, k log2 k a leaf and k c log2 c a COLLAPSE of c buffers.

    Only elements that block sampling keeps are compared; there are at least
    ``effective_x`` of them, since a squared sum is at most as many times the sum of squares.
    """
    kept = F.try_divide(F.pow(F.sum("sample_total").cast("double"), 2), F.sum(F.col("sample_squares").cast("double")))
    return sketches.groupBy("column").agg(F.sum("n").alias("n"), F.count("*").alias("sketches"), F.coalesce(kept, F.lit(0.0)).alias("effective_x"), F.sum("comparisons").alias("comparisons"))


def selectivity_error(df: DataFrame, col: str, bounds: Sequence, values: Sequence) -> DataFrame:
    """(v, estimated, true, error): shares of rows at most v, by a histogram's inner bounds and by one scan of the data."""
    from rankstream.operators.apps import selectivity

    got = df.agg(F.count(col).alias("n"), *[F.count(F.when(F.col(col) <= v, 1)).alias(f"c{i}") for i, v in enumerate(values)]).first()
    rows = [(float(v), selectivity(list(bounds), v, len(bounds) + 1), got[f"c{i}"] / max(got["n"], 1)) for i, v in enumerate(values)]
    return df.sparkSession.createDataFrame([(v, a, b, abs(a - b)) for v, a, b in rows], "v double, estimated double, true double, error double")


def tree_trace(df: DataFrame, col: str, layout: sizing.Layout, policy: str = "lowest", seed: int = 0) -> DataFrame:
    """(node, parent, level, weight, leaf) of one node's collapse tree; the buffers left at the end have the root, -1, as parent.

    The input is read as one sequence, as a tree is of one node.
    """

    def run(batches):
        s = Sketch(layout.b, layout.k, layout.h, seed, policy=policy, tree=[])
        for batch in batches:
            s.update(_numpy(batch.column(0)))
        rows = s.tree_rows()
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.bool_()))], names=["node", "parent", "level", "weight", "leaf"])

    return df.select(F.col(col)).coalesce(1).mapInArrow(run, "node int, parent int, level int, weight long, leaf boolean")


def collapse_weight_bound(leaves: Sequence[tuple[int, int]]) -> int:
    """An upper bound on the sum of COLLAPSE weights from (weight, height above the leaf) of each leaf."""
    return sum(w * (h - 1) for w, h in leaves)


def scan_count(df: DataFrame) -> int:
    """File scans in the physical plan; one pass means one."""
    return df._jdf.queryExecution().executedPlan().toString().count("FileScan")


def memory_ratio(spark: SparkSession) -> DataFrame:
    """(eps, delta, new_elements, known_elements, ratio) with our known-length sizes for a long input."""
    rows = []
    for eps in (0.1, 0.05, 0.01, 0.005, 0.001):
        for delta in (1e-3, 1e-4, 1e-5):
            new = sizing.solve(eps, delta, 1, "tabulated").elements
            b, k, _, _ = sizing.known_n_random(10**12, eps, delta)
            rows.append((eps, delta, new, b * k, new / (b * k)))
    return spark.createDataFrame(rows, "eps double, delta double, new_elements long, known_elements long, ratio double")


def memory_by_p(spark: SparkSession) -> DataFrame:
    """(eps, p, elements, extra): memory for p quantiles, and how much more than for one."""
    rows = []
    for eps in (0.1, 0.05, 0.01, 0.005, 0.001):
        one = sizing.solve(eps, 1e-4, 1, "tabulated").elements
        for p in (1, 4, 16, 64):
            e = sizing.solve(eps, 1e-4, p, "tabulated").elements
            rows.append((eps, p, e, e - one))
    return spark.createDataFrame(rows, "eps double, p int, elements long, extra long")


def tail_report(spark: SparkSession, cases: Sequence[tuple[float, float, float]]) -> DataFrame:
    """(phi, eps, delta, rule, s, k, stein_bound, failure): tail samples, their large-deviation bound and exact failure."""
    rows = []
    for phi, eps, delta in cases:
        for rule, f in sizing.TAIL_SIZINGS.items():
            s, k = f(phi, eps, delta)
            bound = sizing.stein_failure(phi, max(phi - eps, 0.0), s) + sizing.stein_failure(phi, phi + eps, s)
            rows.append((phi, eps, delta, rule, s, k, min(1.0, bound), sizing.tail_failure(phi, eps, s, k)))
    return spark.createDataFrame(rows, "phi double, eps double, delta double, rule string, s long, k long, stein_bound double, failure double")


def bucket_skew(df: DataFrame, col: str, splitters: Sequence) -> DataFrame:
    """(buckets, n, worst): the greatest distance of a bucket's share from even."""
    from rankstream.operators.apps import bucket_of

    counts = df.where(F.col(col).isNotNull()).groupBy(bucket_of(F.col(col), list(splitters)).alias("bucket")).agg(F.count("*").alias("c"))
    p = len(splitters) + 1
    total = counts.agg(F.sum("c").alias("n"), F.max("c").alias("hi"), F.min("c").alias("lo"), F.count("*").alias("k"))
    least = F.when(F.col("k") == p, F.col("lo")).otherwise(0)
    return total.select(F.lit(p).alias("buckets"), "n", (F.greatest(F.col("hi") - F.col("n") / p, F.col("n") / p - least) / F.col("n")).alias("worst"))
