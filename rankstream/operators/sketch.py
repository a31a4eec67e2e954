"""Quantiles of columns of unknown length, as one scan and a shuffle of sketches.

Plan: scan -> select -> mapInArrow (a sketch a task and group) -> exchange of
at most one full and one partial buffer each -> merge (one or two tiers) ->
quantiles. Raw rows are never shuffled, so a hot group costs no more than others.
"""

from __future__ import annotations

import decimal
import re
from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from rankstream import sizing
from rankstream.buffers import Merger, Sealed, Sketch, output
from rankstream.plans.stage import cut
from rankstream.sizing import Layout, rational

MERGE_BUFFERS = 64
#: Elements that a worker holds before it ships its groups' sketches and begins new ones.
HELD = 1 << 24
_STATE = [
    ("n", T.LongType()), ("n_null", T.LongType()), ("weight_sum", T.LongType()), ("collapses", T.LongType()), ("height", T.IntegerType()), ("sample_total", T.LongType()),
    ("sample_squares", T.DecimalType(38, 0)), ("full_weight", T.LongType()), ("part_weight", T.LongType()), ("rest_weights", T.ArrayType(T.LongType())), ("shipped", T.LongType()), ("merged", T.IntegerType()), ("comparisons", T.DoubleType()),
]


def element_type(df: DataFrame, column: str) -> T.DataType:
    kind = df.schema[column].dataType
    if isinstance(kind, (T.ArrayType, T.MapType, T.StructType, T.BinaryType, T.DayTimeIntervalType, T.YearMonthIntervalType)):
        raise TypeError(f"{column}: {kind.simpleString()} has no order to take quantiles by")
    return T.IntegerType() if isinstance(kind, T.BooleanType) else kind


def _prepare(df: DataFrame, columns: Sequence[str], by: Sequence[str]) -> tuple[DataFrame, T.DataType]:
    kinds = {element_type(df, c).json(): element_type(df, c) for c in columns}
    if len(kinds) > 1:
        raise TypeError("columns of one call must have one type; cast them")
    kind = next(iter(kinds.values()))
    return df.select(*[F.col(b) for b in by], *[F.col(c).cast(kind).alias(f"__v{i}") for i, c in enumerate(columns)]), kind


def _numpy(column: pa.Array) -> np.ndarray:
    """Values without nulls, in an array that sorts as Spark does."""
    column = column.drop_null()
    if pa.types.is_timestamp(column.type) or pa.types.is_date(column.type):
        return column.cast(pa.int64() if pa.types.is_timestamp(column.type) else pa.int32()).to_numpy(zero_copy_only=False)
    if pa.types.is_integer(column.type) or pa.types.is_floating(column.type):
        return column.to_numpy(zero_copy_only=False)
    out = np.empty(len(column), object)
    out[:] = column.to_pylist()
    return out


def _arrow(values, kind: pa.DataType) -> pa.Array:
    values = values.tolist() if isinstance(values, np.ndarray) else [v.item() if isinstance(v, np.generic) else v for v in values]
    if pa.types.is_timestamp(kind):
        return pa.array(values, pa.int64()).cast(kind)
    if pa.types.is_date(kind):
        return pa.array(values, pa.int32()).cast(kind)
    return pa.array(values, kind)


def _lists(lists: list, kind: pa.DataType) -> pa.Array:
    flat = [x for one in lists for x in (one.tolist() if isinstance(one, np.ndarray) else one)]
    return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum([len(x) for x in lists])]).astype(np.int32)), _arrow(flat, kind))


def state_schema(df: DataFrame, by: Sequence[str], kind: T.DataType) -> T.StructType:
    keys = [T.StructField(b, df.schema[b].dataType) for b in by]
    items = [T.StructField(x, T.ArrayType(kind)) for x in ("full_items", "part_items", "rest_items")]
    return T.StructType([*keys, T.StructField("column", T.StringType()), T.StructField("task", T.IntegerType()), *[T.StructField(a, t) for a, t in _STATE], *items])


def _rows(keys: list, columns: list[str], tasks: list[int], sealed: list[Sealed], nulls: list[int], shipped: list[int], schema: pa.Schema, nkeys: int) -> pa.RecordBatch:
    kind = schema.field("full_items").type.value_type
    empty: list = []
    cols = [pa.array([k[i] for k in keys], schema.field(i).type) for i in range(nkeys)]
    cols += [pa.array(columns, pa.string()), pa.array(tasks, pa.int32())]
    got = {
        "n": [s.n for s in sealed], "n_null": nulls, "weight_sum": [s.weight_sum for s in sealed], "collapses": [s.collapses for s in sealed], "height": [s.height for s in sealed],
        "sample_total": [int(s.sample_total) for s in sealed], "sample_squares": [decimal.Decimal(int(s.sample_squares)) for s in sealed], "full_weight": [s.full_weight for s in sealed],
        "part_weight": [s.part_weight for s in sealed], "rest_weights": [[int(w) for w in s.rest_weights] for s in sealed], "shipped": shipped, "merged": [s.merged for s in sealed], "comparisons": [float(s.comparisons) for s in sealed],
    }
    cols += [pa.array(got[name], schema.field(name).type) for name, _ in _STATE]
    cols += [_lists([s.full if s.full is not None else empty for s in sealed], kind), _lists([s.part if s.part is not None else empty for s in sealed], kind), _lists([s.rest for s in sealed], kind)]
    return pa.RecordBatch.from_arrays([c.cast(f.type) for c, f in zip(cols, schema, strict=True)], schema=schema)


def _size(s: Sealed) -> int:
    return sum(0 if x is None else len(x) for x in (s.full, s.part, s.rest))


def _seed(seed: int, *parts) -> int:
    """The same for a task and group however often it runs."""
    import zlib

    return zlib.crc32(repr((seed, *parts)).encode())


def _local(columns: list[str], nkeys: int, layout: Layout, seed: int, schema: pa.Schema, options: dict):
    def run(batches):
        from pyspark import TaskContext

        task = TaskContext.get().partitionId()
        held: dict[tuple, list] = {}
        elements = round_ = 0

        def feed(key, column, values):
            nonlocal elements
            got = held.get((key, column))
            if got is None:
                got = held[key, column] = [Sketch(layout.b, layout.k, layout.h if options.get("sample", True) else None, _seed(seed, task, key, column, *[round_] * (round_ > 0)), **{k: v for k, v in options.items() if k != "sample"}), 0]
            values_ = _numpy(values)
            got[1] += len(values) - len(values_)
            before = min(got[0].n, layout.elements)
            got[0].update(values_)
            elements += min(got[0].n, layout.elements) - before

        def rows():
            items = list(held.items())
            held.clear()
            for at in range(0, len(items), 64):
                part = items[at : at + 64]
                sealed = [s.seal() for _, (s, _) in part]
                yield _rows([k for (k, _), _ in part], [c for (_, c), _ in part], [task] * len(part), sealed, [n for _, (_, n) in part], [_size(s) for s in sealed], schema, nkeys)

        for batch in batches:
            if nkeys:
                keys = pa.StructArray.from_arrays([batch.column(i) for i in range(nkeys)], names=[str(i) for i in range(nkeys)])
                frame = pa.table({f"k{i}": batch.column(i) for i in range(nkeys)}).to_pandas()
                codes = frame.groupby(list(frame.columns), dropna=False, sort=False).ngroup().to_numpy()
                order = np.argsort(codes, kind="stable")
                cuts = np.flatnonzero(np.diff(codes[order])) + 1
                for part in np.split(order, cuts) if len(order) else []:
                    key = tuple(keys[int(part[0])].as_py().values())
                    for i, c in enumerate(columns):
                        feed(key, c, batch.column(nkeys + i).take(pa.array(part)))
            else:
                for i, c in enumerate(columns):
                    feed((), c, batch.column(i))
            if elements > HELD and len(held) > len(columns):
                yield from rows()
                elements, round_ = 0, round_ + 1
        yield from rows()

    return run


def _unseal(table: pa.Table, layout_k: int) -> list[Sealed]:
    out = []
    cols = {n: table.column(n).combine_chunks() for n in table.column_names}

    def items(name, i):
        values = cols[name][i].values
        return _numpy(values) if values is not None and len(values) else None

    plain = {n: cols[n].to_pylist() for n in ("n", "weight_sum", "collapses", "height", "sample_total", "sample_squares", "full_weight", "part_weight", "rest_weights", "merged", "comparisons")}
    for i in range(table.num_rows):
        rest = items("rest_items", i)
        out.append(Sealed(layout_k, plain["n"][i], items("full_items", i), plain["full_weight"][i], items("part_items", i), plain["part_weight"][i], [] if rest is None else list(rest), plain["rest_weights"][i], plain["weight_sum"][i], plain["collapses"][i], plain["height"][i], plain["sample_total"][i], int(plain["sample_squares"][i]), plain["merged"][i], plain["comparisons"][i]))
    return out


def _merged(table: pa.Table, k: int, buffers: int, seed: int) -> Merger:
    merger = Merger(k, buffers, seed)
    # By task, so that a retried reducer merges in the same order.
    for s in _unseal(table.sort_by("task"), k):
        merger.absorb(s)
    return merger


def _in_room(merger: Merger, room: int) -> None:
    """The layout's tolerance holds only while merging stays within the levels that it left room for."""
    if merger.merged > room:
        raise ValueError(f"{merger.merged} levels of merging, but the layout has room for {room}: state a greater number of tasks")


def local_sketches(df: DataFrame, columns: Sequence[str], layout: Layout, by: Sequence[str] = (), seed: int = 0, **options) -> DataFrame:
    """One row per task, group and column: the node's sealed sketch."""
    prepared, kind = _prepare(df, columns, by)
    schema = state_schema(df, by, kind)
    return prepared.mapInArrow(_local(list(columns), len(by), layout, seed, to_arrow_schema(schema), options), schema)


def merge_tier(sketches: DataFrame, layout: Layout, by: Sequence[str], fan_in: int, buffers: int = MERGE_BUFFERS, seed: int = 0) -> DataFrame:
    """A tier of collectors: each merges the sketches of about ``fan_in`` tasks into one."""
    schema = sketches.schema
    arrow, nkeys, k, room = to_arrow_schema(schema), len(by), layout.k, layout.h_merge

    def run(key, table):
        merger = _merged(table, k, buffers, seed)
        sealed = merger.seal()
        _in_room(merger, room)
        row = _rows([tuple(key[i].as_py() for i in range(nkeys))], [key[nkeys].as_py()], [min(table.column("task").to_pylist())], [sealed], [sum(table.column("n_null").to_pylist())], [sum(table.column("shipped").to_pylist()) + _size(sealed)], arrow, nkeys)
        return pa.Table.from_batches([row])

    return sketches.groupBy(*by, "column", F.floor(F.col("task") / fan_in).alias("__tier")).applyInArrow(lambda key, table: run(key, table), schema)


def finish(sketches: DataFrame, layout: Layout, phis: Sequence, by: Sequence[str], buffers: int = MERGE_BUFFERS, seed: int = 0, eps=None, delta=None) -> DataFrame:
    """(keys, column, phi, value, n, n_null, rank_bound, eps, delta): the last collector's answers."""
    kind = sketches.schema["full_items"].dataType.elementType
    wanted = [(float(rational(p)), rational(p)) for p in phis]
    eps, delta = float(eps if eps is not None else layout.eps), float(delta if delta is not None else layout.delta)
    schema = T.StructType([*[sketches.schema[b] for b in by], T.StructField("column", T.StringType()), T.StructField("phi", T.DoubleType()), T.StructField("value", kind), T.StructField("n", T.LongType()), T.StructField("n_null", T.LongType()), T.StructField("rank_bound", T.DoubleType()), T.StructField("eps", T.DoubleType()), T.StructField("delta", T.DoubleType())])
    arrow, nkeys, k, room = to_arrow_schema(schema), len(by), layout.k, layout.h_merge

    def run(key, table):
        merger = _merged(table, k, buffers, seed)
        _in_room(merger, room)
        values = output(merger.parts(), [p for _, p in wanted])
        m, nulls = len(wanted), sum(table.column("n_null").to_pylist())
        cols = [pa.array([key[i].as_py()] * m, arrow.field(i).type) for i in range(nkeys)]
        cols += [pa.array([key[nkeys].as_py()] * m, pa.string()), pa.array([f for f, _ in wanted]), _arrow(values, arrow.field("value").type), pa.array([merger.n] * m, pa.int64()), pa.array([nulls] * m, pa.int64()), pa.array([merger.certificate()] * m), pa.array([eps] * m), pa.array([delta] * m)]
        return pa.Table.from_arrays(cols, schema=arrow)

    return sketches.groupBy(*by, "column").applyInArrow(lambda key, table: run(key, table), schema)


def partitions_bound(df: DataFrame) -> int:
    """How many partitions the plan may have, without running any of it.

    Plans without an exchange tell; with one, the shuffles' own numbers count,
    twice for partitions that skew handling splits.
    """
    plan = df._jdf.queryExecution().executedPlan().toString()
    if "Exchange" not in plan:
        return df.rdd.getNumPartitions()
    stated = [int(x) for x in re.findall(r"(?i)(?:partitioning|passthrough)\((?:[^\n]*, )?(\d+)\)", plan)]
    return 2 * max([int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), *stated])


def merge_plan(tasks: int, fan_in: int | None = None) -> tuple[int, int | None]:
    """(levels to leave room for, fan-in of a first tier or None): one collector for up to 2000 tasks, else a tier before it."""
    if fan_in is None and tasks <= 2000:
        return 2, None
    fan = fan_in or int(np.ceil(np.sqrt(tasks)))
    # A tier's height counts its last COLLAPSE, for the next tier or the answer.
    return sizing.merge_height(fan, MERGE_BUFFERS) + sizing.merge_height(-(-tasks // fan), MERGE_BUFFERS), fan


def layout_for(eps, delta, p: int = 1, profile: str = "guaranteed", tasks: int = 2000, fan_in: int | None = None, more_levels: int = 0) -> tuple[Layout, int | None]:
    height, fan = merge_plan(tasks, fan_in)
    return sizing.solve(float(eps), float(delta), p, profile, height + more_levels), fan


def merged_sketches(df: DataFrame, columns: Sequence[str], layout: Layout, by: Sequence[str], fan_in: int | None, seed: int = 0) -> DataFrame:
    """One sketch a group and column, by one or two tiers of collectors."""
    sketches = local_sketches(df, columns, layout, by, seed)
    if fan_in:
        sketches = merge_tier(sketches, layout, by, fan_in, seed=seed)
    return merge_tier(sketches, layout, by, 1 << 30, seed=seed)


def approx_quantiles(df: DataFrame, col, phis: Sequence, eps, delta: float = 1e-4, by: Sequence[str] = (), profile: str = "guaranteed", seed: int = 0, tasks: int | None = None, fan_in: int | None = None, layout: Layout | None = None, **options) -> DataFrame:
    """Quantiles of one or more columns within ``eps`` of their ranks, all at once with probability 1 - delta.

    ``tasks`` bounds the number of partitions that the plan may have; by default
    the plan is asked. Beyond 2000 a tier of collectors is added. Should more
    sketches meet than the layout has room for, the query fails rather than give
    answers without their guarantee. Empty input gives no rows.
    """
    columns = [col] if isinstance(col, str) else list(col)
    if layout is None:
        layout, fan_in = layout_for(eps, delta, max(1, len(phis)), profile, tasks or max(2000, partitions_bound(df)), fan_in)
    sketches = local_sketches(df, columns, layout, by, seed, **options)
    if fan_in:
        sketches = merge_tier(sketches, layout, by, fan_in, seed=seed)
    return finish(sketches, layout, phis, by, seed=seed, eps=eps, delta=delta)


def group_quantiles(df: DataFrame, col: str, phis: Sequence, eps, delta: float = 1e-4, by: Sequence[str] = (), seed: int = 0, **more) -> DataFrame:
    """``approx_quantiles`` of one column for very many groups: those of at most k rows exactly and in the JVM, the others by sketches.

    A group of at most k rows would ship all of them anyway; here they are sorted
    as one array of at most k values. Groups are told apart by a count before;
    larger ones are at most N / k. Groups without values have null answers.
    """
    keys, wanted = list(by), [rational(p) for p in phis]
    layout, _ = layout_for(eps, delta, max(1, len(phis)), tasks=more.get("tasks") or max(2000, partitions_bound(df)))
    counts = cut(df.groupBy(*keys).agg(F.count(col).alias("n"), (F.count("*") - F.count(col)).alias("n_null")), "groups")
    small, large = counts.where(F.col("n") <= layout.k), counts.where(F.col("n") > layout.k)

    def of(groups: DataFrame) -> DataFrame:
        match = F.lit(True)
        for b in keys:
            match = match & F.col(f"d.{b}").eqNullSafe(F.col(f"g.{b}"))
        return df.alias("d").join(groups.select(*keys).alias("g"), match, "left_semi").select(*keys, col)

    some = not large.isEmpty()
    lists = (of(small) if some else df).groupBy(*keys).agg(F.sort_array(F.collect_list(col)).alias("v"), (F.count("*") - F.count(col)).alias("n_null"))
    n = F.size("v")
    answers = F.array(*[F.struct(F.lit(float(p)).alias("phi"), F.get("v", (F.greatest(F.floor((p.numerator * n + (p.denominator - 1)) / p.denominator), F.lit(1)) - 1).cast("int")).alias("value")) for p in wanted])
    exact = lists.select(*keys, F.lit(col).alias("column"), n.cast("long").alias("n"), "n_null", F.explode(answers).alias("a"))
    exact = exact.select(*keys, "column", "a.phi", "a.value", "n", "n_null", F.lit(0.0).alias("rank_bound"), F.lit(float(eps)).alias("eps"), F.lit(float(delta)).alias("delta"))
    return exact.unionByName(approx_quantiles(of(large), col, phis, eps, delta, keys, seed=seed, **more)) if some else exact


def quantile_grid(df: DataFrame, col: str, eps, delta: float = 1e-4, by: Sequence[str] = (), **more) -> DataFrame:
    """(keys, column, grid, n, eps): answers at eps/2, 3 eps/2, ..., each within eps/2, for any later phi."""
    e = rational(eps)
    points = -(-e.denominator // e.numerator)
    phis = [min((2 * j + 1) * e / 2, 1) for j in range(points)]
    height, fan = merge_plan(max(2000, partitions_bound(df)))
    layout = sizing.grid_layout(float(e), delta, h_merge=height)
    rows = approx_quantiles(df, col, phis, float(e) / 2, delta, by, layout=layout, fan_in=fan, **more)
    return rows.groupBy(*by, "column").agg(F.array_sort(F.collect_list(F.struct("phi", "value"))).alias("g"), F.max("n").alias("n")).select(*by, "column", F.col("g.value").alias("grid"), "n", F.lit(float(e)).alias("eps"))


def lookup(grid: str | Column, phi, eps) -> Column:
    """The grid's answer for phi: its nearest point."""
    f, e = rational(phi), rational(eps)
    points = -(-e.denominator // e.numerator)
    return F.get(F.col(grid) if isinstance(grid, str) else grid, F.lit(min(int(f / e), points - 1)))


# Forms that stay in SQL and can be checked value by value


def block_sample(df: DataFrame, col: str, position: str, block_len: int, seed: int = 0) -> DataFrame:
    """(block, value, weight): of each block of ``block_len`` positions (from 0) the row with the least md5 draw."""
    draw = F.md5(F.concat_ws(":", F.lit(str(seed)), F.col(position).cast("string")))
    block = F.floor(F.col(position) / block_len).cast("long")
    return df.groupBy(block.alias("block")).agg(F.min_by(F.col(col), F.struct(draw, F.col(position))).alias("value"), F.count("*").alias("weight"))


def collapse_df(buffers: DataFrame, k: int | None = None, high: bool = False, by: Sequence[str] = (), total: int | None = None) -> DataFrame:
    """(keys, j, value) of one COLLAPSE of rows (keys, buffer, weight, value) a group, k a buffer; an even weight takes the high middle if ``high``.

    ``total`` is the buffers' weight, where some are not full. A COLLAPSE has at
    most a few thousand rows, so one task orders those of a group.
    """
    from pyspark.sql import Window

    group = Window.partitionBy(*by) if by else Window.partitionBy(F.lit(0))
    weight = F.lit(total) if total else F.sum("weight").over(group) / k
    run = F.sum("weight").over(group.orderBy("value", "buffer").rowsBetween(Window.unboundedPreceding, 0))
    rows = buffers.select(*by, "value", "weight", run.alias("__run"), weight.cast("long").alias("w"))
    middle = F.when(F.col("w") % 2 == 1, (F.col("w") + 1) / 2).otherwise(F.col("w") / 2 + int(high)).cast("long")
    # Picks j with run - weight < j w + middle <= run.
    first = F.ceil((F.col("__run") - F.col("weight") + 1 - middle) / F.col("w"))
    last = F.floor((F.col("__run") - middle) / F.col("w"))
    first = F.greatest(first, F.lit(0))
    return rows.where(last >= first).select(*by, F.explode(F.sequence(first, last)).alias("j"), "value").withColumn("j", F.col("j").cast("int"))


def weighted_quantile(df: DataFrame, value: str, weight: str, phi, by: Sequence[str] = ()) -> DataFrame:
    """(keys, value, total_weight): the quantile of values repeated by integer weights, without repeating them.

    Equal values are summed before the shuffle; without keys only ranges that hold
    the target are numbered.
    """
    from pyspark.sql import Window

    from rankstream.operators.positions import owners

    f, keys = rational(phi), list(by)
    sums = df.where(F.col(value).isNotNull() & (F.col(weight) > 0)).groupBy(*keys, F.col(value).alias("value")).agg(F.sum(F.col(weight).cast("long")).alias("c"))
    if not keys:
        found, total = owners(sums, lambda n: [sizing.target_rank(f, n)])
        return found.select("value", F.lit(total).cast("long").alias("total_weight"))
    part = Window.partitionBy(*keys)
    run = F.sum("c").over(part.orderBy("value").rowsBetween(Window.unboundedPreceding, 0))
    at = sums.select(*keys, "value", run.alias("run"), F.sum("c").over(part).alias("total"))
    target = F.greatest(F.floor((f.numerator * F.col("total") + (f.denominator - 1)) / f.denominator), F.lit(1))
    return at.where(F.col("run") >= target).groupBy(*keys).agg(F.min("value").alias("value"), F.max("total").alias("total_weight"))
