"""Other ways to the same answers: exact ones, samples, known-length sketches and Spark's own."""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rankstream import sizing
from rankstream.operators.extreme import bottom_s
from rankstream.operators.positions import owners
from rankstream.operators.sketch import approx_quantiles
from rankstream.sizing import Layout, rational, target_rank


def _target(phi, n) -> F.Column:
    f = rational(phi)
    return F.greatest(F.floor((F.lit(f.numerator) * n + (f.denominator - 1)) / f.denominator), F.lit(1))


def exact(df: DataFrame, col: str, phis: Sequence, by: Sequence[str] = ()) -> DataFrame:
    """(keys, phi, value, n) by definition. Equal values are counted before the shuffle.

    Without keys only ranges that hold a target are numbered (``positions``), so
    no task orders all values.
    """
    keys, wanted = list(by), [rational(p) for p in phis]
    rows = df.where(F.col(col).isNotNull()).select(*keys, F.col(col).alias("value"))
    counts = rows.groupBy(*keys, "value").agg(F.count("*").alias("c"))
    targets = F.explode(F.array(*[F.struct(F.lit(float(p)).alias("phi"), F.lit(p.numerator).alias("num"), F.lit(p.denominator).alias("den")) for p in wanted])).alias("t")
    if keys:
        run = F.sum("c").over(Window.partitionBy(*keys).orderBy("value").rowsBetween(Window.unboundedPreceding, 0))
        total = F.sum("c").over(Window.partitionBy(*keys))
        spans = counts.select(*keys, "value", (run - F.col("c") + 1).alias("lo"), run.alias("hi"), total.alias("n"))
    else:
        spans, n = owners(counts, lambda n: [target_rank(p, n) for p in wanted])
        spans = spans.withColumn("n", F.lit(n).cast("long"))
    want = F.greatest(F.floor((F.col("t.num") * F.col("n") + F.col("t.den") - 1) / F.col("t.den")), F.lit(1))
    return spans.select("*", targets).where((F.col("hi") >= want) & (F.col("lo") <= want)).select(*keys, F.col("t.phi").alias("phi"), "value", "n")


def select_exact(df: DataFrame, col: str, phi, seed: int = 0) -> tuple[float, int]:
    """(value, rounds) by linear selection: narrow an interval around the target by counting, a scan a round.

    A round's pivots are two order statistics of a small sample of what is left.
    """
    rows = df.select(F.col(col).alias("v")).where(F.col("v").isNotNull())
    n = rows.count()
    target, low, high, below, rounds = target_rank(phi, n), None, None, 0, 0
    left, size = rows, n
    while size > 4096:
        rounds += 1
        sample = sorted(r["v"] for r in left.sample(False, min(1.0, 3000 / size), seed + rounds).limit(6000).collect())
        at = (target - below) / size * len(sample)
        slack = 2.5 * math.sqrt(len(sample))
        a, b = sample[max(0, int(at - slack))], sample[min(len(sample) - 1, int(at + slack))]
        got = left.agg(F.count(F.when(F.col("v") < a, 1)).alias("x"), F.count(F.when(F.col("v") <= b, 1)).alias("y")).first()
        if below + got["x"] < target <= below + got["y"]:
            if a == b:
                return a, rounds
            low, high, below, size = a, b, below + got["x"], got["y"] - got["x"]
        elif target <= below + got["x"]:
            high, size = a, got["x"]
        else:
            low, size, below = b, size - got["y"], below + got["y"]
        left = rows.where((F.lit(True) if low is None else F.col("v") >= low) & (F.lit(True) if high is None else F.col("v") <= high))
        if low is not None:
            below = rows.where(F.col("v") < low).count()
        size = left.count()
    values = sorted(r["v"] for r in left.collect())
    return values[target - below - 1], rounds + 1


def multi_pass_exact(df: DataFrame, col: str, phi, passes: int = 2, eps: float = 0.01, delta: float = 1e-4, seed: int = 0) -> tuple[object, int]:
    """(value, rows that were ordered at last): each pass but the last brackets the target by a sketch of what is left.

    Two scans a bracket: the sketch's and one that counts. A bracket that missed
    (with probability delta) is drawn again by another seed.
    """
    f, left = rational(phi), df.select(F.col(col).alias("v")).where(F.col("v").isNotNull())
    rows = left
    n = rows.count()
    target, below, size = target_rank(f, n), 0, n
    for _ in range(passes - 1):
        if size < 2:
            break
        share = (target - below) / size
        while True:
            ends = {r["phi"]: r["value"] for r in approx_quantiles(left, "v", [str(round(max(share - 2 * eps, 1e-9), 9)), str(round(min(share + 2 * eps, 1), 9))], eps, delta, seed=seed).collect()}
            low, high = ends[min(ends)], ends[max(ends)]
            got = rows.agg(F.count(F.when(F.col("v") < low, 1)).alias("under"), F.count(F.when(F.col("v") <= high, 1)).alias("upto")).first()
            if got["under"] < target <= got["upto"]:
                break
            seed += 1
        left, below, size = rows.where((F.col("v") >= low) & (F.col("v") <= high)), got["under"], got["upto"] - got["under"]
    counts = left.groupBy(F.col("v").alias("value")).agg(F.count("*").alias("c"))
    return owners(counts, lambda _: [target - below])[0].first()["value"], size


def sample_quantile(df: DataFrame, col: str, key: str, phi, eps, delta: float = 1e-4, seed: int = 0) -> DataFrame:
    """(phi, value, sampled): the quantile of a uniform sample of ln(2/delta)/(2 eps^2) rows."""
    return reservoir(df, col, key, phi, sizing.reservoir_size(float(eps), delta), seed)


def reservoir(df: DataFrame, col: str, key: str, phi, s: int, seed: int = 0) -> DataFrame:
    """(phi, value, sampled) for N unknown: the s least draws are a reservoir sample, whatever the number of tasks."""
    kept = bottom_s(df.where(F.col(col).isNotNull()), key, s, seed).select(F.col(col).alias("value"))
    # s does not depend on N, so one task may order the sample.
    one = Window.partitionBy(F.lit(0))
    ranked = kept.select("value", F.row_number().over(one.orderBy("value")).alias("r"), F.count("*").over(one).alias("sampled"))
    return ranked.where(F.col("r") == _target(phi, F.col("sampled"))).select(F.lit(float(rational(phi))).alias("phi"), "value", "sampled")


def known_n_det(df: DataFrame, col: str, phis: Sequence, eps, policy: str = "lowest", n: int | None = None, seed: int = 0) -> DataFrame:
    """Deterministic sketch sized for N elements. Its bound is that of one sequence, as the method is defined, so all rows go through one task."""
    n = df.where(F.col(col).isNotNull()).count() if n is None else n
    b, k = sizing.known_n_det(max(n, 1), float(eps), policy)
    layout = Layout(b, k, 50, 1.0, float(eps), 0.0)
    return approx_quantiles(df.coalesce(1), col, phis, eps, 0.0, layout=layout, sample=False, policy=policy, seed=seed)


def known_n_random(df: DataFrame, col: str, phis: Sequence, eps, delta: float = 1e-4, n: int | None = None, seed: int = 0) -> DataFrame:
    """Uniform block sample of fixed length chosen from N, then the lowest-level tree."""
    n = df.where(F.col(col).isNotNull()).count() if n is None else n
    b, k, r, alpha = sizing.known_n_random(max(n, 1), float(eps), delta)
    layout = Layout(b, k, 50, alpha, float(eps), delta)
    return approx_quantiles(df.coalesce(1), col, phis, eps, delta, layout=layout, sample=False, fixed=r, seed=seed)


def interval_refinement(df: DataFrame, col: str, phi, buckets: int = 256, rounds: int = 4) -> float:
    """Adaptive intervals: count equal-width intervals of a range, keep the one with the target, again; its middle at last."""
    rows = df.select(F.col(col).cast("double").alias("v")).where(F.col("v").isNotNull())
    ends = rows.agg(F.min("v").alias("a"), F.max("v").alias("b"), F.count("*").alias("n")).first()
    low, high, target, below = ends["a"], ends["b"], target_rank(phi, ends["n"]), 0
    for _ in range(rounds):
        if low == high:
            break
        width = (high - low) / buckets
        inside = rows.where(F.col("v").between(low, high))
        spot = F.least(F.floor((F.col("v") - low) / width), F.lit(buckets - 1)).cast("int")
        found = inside.groupBy(spot.alias("s")).agg(F.count("*").alias("c"), F.min("v").alias("a"), F.max("v").alias("b")).orderBy("s").collect()
        for r in found:  # at most ``buckets`` rows
            if below + r["c"] >= target:
                low, high = r["a"], r["b"]
                break
            below += r["c"]
    return low if target <= below + 1 else (low + high) / 2


def builtin(df: DataFrame, col: str, phis: Sequence, by: Sequence[str] = (), accuracy: int = 10_000) -> DataFrame:
    """Spark's percentile_approx beside its exact percentile, for comparison."""
    array = [float(rational(p)) for p in phis]
    got = df.groupBy(*by).agg(F.percentile_approx(col, array, accuracy).alias("approx"), F.percentile(col, array).alias("interpolated"))
    return got.select(*by, F.posexplode(F.arrays_zip("approx", "interpolated")).alias("i", "z")).select(*by, F.element_at(F.array(*[F.lit(x) for x in array]), F.col("i") + 1).alias("phi"), F.col("z.approx").alias("approx"), F.col("z.interpolated").alias("interpolated"))


def kll(df: DataFrame, col: str, phis: Sequence, by: Sequence[str] = ()) -> DataFrame:
    """Spark's KLL sketch."""
    sketch = df.groupBy(*by).agg(F.expr(f"kll_sketch_agg_double(cast({col} as double))").alias("s"))
    return sketch.select(*by, *[F.expr(f"kll_sketch_get_quantile_double(s, {float(rational(p))})").alias(f"q{i}") for i, p in enumerate(phis)])
