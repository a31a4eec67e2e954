"""Queries beside DuckDB at the smallest scale, and properties of the distributed forms."""

import math

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from rankstream import measures as M
from rankstream import relational_queries, sizing, workloads
from rankstream.operators import apps, baselines, extreme
from rankstream.operators import sketch as K
from rankstream.sources import tables as S

ALL = workloads.QUERIES | relational_queries.QUERIES
SQL = workloads.SQL | relational_queries.SQL
#: One of each kind; the driver compares all of them.
SAMPLE = ["table1", "table2", "unknown_n_lineitem_l_extendedprice", "arrival_organ_pipe", "parallel_uneven", "parallel_two_tiers", "grouped_user", "multi_column", "short_input_exact", "small_group_exact", "exact_quantiles_lineitem_l_discount", "exact_by_selection", "exact_by_passes", "weighted_quantile", "block_sample_r4", "variable_rate_sample", "collapse_odd", "collapse_mixed_even", "output_partial", "grid_lookup", "known_n_onelevel", "known_n_random", "reservoir_bottom_s", "tail_high", "tail_by_group", "histogram_10", "distributed_sort", "rollup_quantiles", "measure_total_weight", "stream_prefix_running", "sliding_quantiles", "udtf_sizing", "j9_asof_join", "j10_interval_join", "w1_ranking", "w4_moving_range", "a4_pivot", "f2_dates", "table1_memory", "table1_guaranteed", "space_curve", "memory_trace", "collapse_tree", "allocation_schedule", "schedule_objectives", "tail_report", "tail_example", "tail_held", "measure_certificates", "measure_sampling_profile", "measure_shipped", "measure_comparisons", "measure_memory_ratio", "measure_memory_by_p", "reservoir_memory", "selectivity", "stream_tumbling", "stream_sliding", "stream_sessions", "stream_tail", "stream_live_histogram", "stream_join_stream", "stream_windowed_agg", "window_sliding", "window_session", "window_session_quantiles", "udf_stored_sketch", "udtf_quantile_table", "t1_sort", "f6_json", "group_quantiles_part", "group_quantiles_mixed"]


@pytest.fixture(scope="module")
def con(sf_dir):
    con = duckdb.connect()
    con.sql("set timezone = 'UTC'")
    for t in S.TABLES:
        con.sql(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    return con


def plain(v):
    if v is None or isinstance(v, float) and math.isnan(v):
        return "null"
    return repr(round(v, 9)) if isinstance(v, float) else v.isoformat()[:26] if hasattr(v, "isoformat") else str(v)


@pytest.mark.parametrize("name", SAMPLE)
def test_equals_sql(spark, con, sf_dir, name):
    df, want = ALL[name](spark, sf_dir), con.sql(SQL[name])
    cols = sorted(df.columns)
    assert cols == sorted(want.columns)
    at = [want.columns.index(c) for c in cols]
    assert sorted(tuple(plain(r[c]) for c in cols) for r in df.collect()) == sorted(tuple(plain(r[i]) for i in at) for r in want.fetchall())


def test_one_scan_and_no_shuffle_of_rows(spark, sf_dir):
    df = K.approx_quantiles(S.table(spark, sf_dir, "lineitem").where("l_quantity > 10"), ["l_extendedprice", "l_tax"], ["0.5"], "0.05")
    text = df._jdf.queryExecution().executedPlan().toString()
    assert M.scan_count(df) == 1 and "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity,10.0)]" in text
    assert text.index("Exchange") < text.index("MapInArrow")  # printed from the top: sketches are exchanged above the map
    assert text.count("Exchange") == 1


def test_types(spark, sf_dir):
    li = S.table(spark, sf_dir, "lineitem")
    base = li.select(F.col("l_orderkey") + F.lit(2**60), F.col("l_extendedprice").cast("decimal(20,4)"), "l_shipdate", F.to_date("l_shipdate"), "l_returnflag", F.when(F.col("l_tax") > 0.01, F.col("l_tax")).otherwise(float("nan"))).toDF("big", "dec", "ts", "day", "word", "nan")
    for c in base.columns:
        want = baselines.exact(base, c, ["0.5"]).first()["value"]
        got = K.approx_quantiles(base, c, ["0.5"], "0.001").first()["value"]
        assert str(got) == str(want) and type(got) is type(want), c
    with pytest.raises(TypeError):
        K.approx_quantiles(S.table(spark, sf_dir, "embeddings"), "embedding", ["0.5"], "0.1")


def test_nulls_empty_one_row_and_equal_rows(spark, sf_dir):
    li = S.table(spark, sf_dir, "lineitem")
    assert K.approx_quantiles(li.where("l_quantity < 0"), "l_quantity", ["0.5"], "0.1").count() == 0
    r = K.approx_quantiles(li.select(F.when(F.col("l_linenumber") == 1, F.col("l_tax")).alias("v")), "v", ["0.5"], "0.1").first()
    assert r["n"] + r["n_null"] == li.count() and r["n_null"] > 0
    assert K.approx_quantiles(li.limit(1), "l_tax", ["0.5"], "0.1").first()["n"] == 1
    assert K.approx_quantiles(li.select(F.lit(7).alias("v")), "v", ["0.01"], "0.01").first()["value"] == 7
    assert baselines.exact(li.where("l_quantity < 0"), "l_quantity", ["0.5"]).count() == 0


def test_same_seed_same_answer_and_doubling(spark, sf_dir):
    li = S.table(spark, sf_dir, "lineitem")
    f = lambda df: K.approx_quantiles(df, "l_extendedprice", ["0.5"], "0.1", seed=5).first()
    assert f(li)["value"] == f(li)["value"]
    assert f(li.union(li))["n"] == 2 * f(li)["n"]


def test_shipping_is_bounded(spark, sf_dir):
    lay, _ = K.layout_for(0.05, 1e-4)
    states = K.local_sketches(S.table(spark, sf_dir, "lineitem").repartition(16), ["l_extendedprice"], lay)
    r = M.shipped(states).first()
    assert r["sketches"] == 16 and r["elements"] <= 16 * (2 * lay.k + 1)


def test_histogram_and_tail_edges(spark, sf_dir):
    orders = S.table(spark, sf_dir, "orders")
    h = apps.equi_depth(orders, "o_totalprice", 7, "0.01").collect()
    assert sum(r["est_rows"] for r in h) == orders.count() and len(h) == 7
    assert extreme.tail_quantile(orders, "o_totalprice", "0.01", "0.02").first()["value"] == orders.agg(F.min("o_totalprice")).first()[0]


def test_stream_restart_keeps_state(spark, sf_dir, tmp_path):
    from rankstream.streaming import quantiles as Z

    events = S.table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    seen, out = tmp_path / "in", []
    for lo, hi in ((0, 500), (500, 1000)):
        events.where(F.col("event_id").between(lo, hi - 1)).coalesce(1).write.mode("append").parquet(str(seen))
        stream = Z.running_quantiles(S.stream_files(spark, str(seen), events.schema), "event_type", "value", ["0.5"], "0.05")
        q = S.sink_batch(stream, lambda df, i: out.extend(df.collect())).option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
        q.awaitTermination()
    assert sum({r["event_type"]: r["n"] for r in out}.values()) == 1000
    with pytest.raises(ValueError):
        Z.from_bytes(bytes([9]))


def test_layout_of_many_tasks():
    height, fan = K.merge_plan(800_000)
    assert fan and height == 4
    assert sizing.solve(0.01, 1e-4, 1, "guaranteed", height).elements == 5550


def test_every_prefix_of_the_stream_is_held_to_its_bounds(spark, sf_dir, monkeypatch):
    drain = workloads._drain

    def spoilt(stream, mode):
        """The first answer of each type is far off; the last is left alone."""
        rows = drain(stream, mode)
        got = rows.collect()
        first = {k: min(r["n"] for r in got if r["event_type"] == k) for k in {r["event_type"] for r in got}}
        assert all(sum(r["event_type"] == k for r in got) > 1 for k in first)
        return spark.createDataFrame([(*r[:2], -1e9 if r["n"] == first[r["event_type"]] else r["value"], r["n"]) for r in got], rows.schema)

    assert all(r["ok"] for r in ALL["stream_prefix_running"](spark, sf_dir).collect())
    monkeypatch.setattr(workloads, "_drain", spoilt)
    got = ALL["stream_prefix_running"](spark, sf_dir).collect()
    assert got and not any(r["ok"] for r in got)


def test_quantile_table_of_more_than_a_hundred_types(spark, tmp_path):
    rows = spark.range(101).select(F.concat(F.lit("t"), "id").alias("event_type"), F.col("id").cast("double").alias("value"))
    rows.coalesce(1).write.parquet(f"{tmp_path}/events.parquet")
    assert ALL["udtf_quantile_table"](spark, str(tmp_path)).count() == 101


def test_tables_on_the_way_are_removed(spark):
    from rankstream.plans import stage

    before = list(stage._MADE)
    out = stage.settled(spark, lambda: stage.cut(spark.range(5), "first").where("id > 1"), "second")
    assert out.count() == 3 and len(stage._MADE) == len(before) + 1
    stage.remove(spark, stage._MADE[len(before) :])
    assert stage._MADE == before


def test_extremes_hold_k_and_fail_seldom(spark):
    """Over seeds the answer leaves its range no more often than delta says; each task holds k and a little more."""
    s, k = sizing.tail_kl(0.05, 0.04, 0.05)
    df = spark.range(20_000).select(F.col("id").alias("key"), F.pmod(F.xxhash64("id"), F.lit(1 << 40)).alias("v")).repartition(6).cache()
    order = sorted(r["v"] for r in df.select("v").collect())
    failed = 0
    for seed in range(12):
        r = extreme.tail_quantile(df, "v", "0.05", "0.04", 0.05, "key", "kl", seed).first()
        assert r["held"] <= 6 * extreme.room(0.05, s) < 6 * s / 4 and r["kept"] == -(-r["sampled"] * 5 // 100)
        failed += not 0.01 * 20_000 <= order.index(r["value"]) + 1 <= 0.09 * 20_000
    assert failed <= 3


def test_extremes_by_group_of_words_and_of_rows_drawn_again(spark):
    df = spark.range(3000).select((F.col("id") % 3).alias("g"), F.format_string("w%05d", "id").alias("v"))
    got = {r["g"]: r["value"] for r in extreme.tail_quantile(df, "v", "0.02", "0.015", 1e-4, by=["g"]).collect()}
    assert got.keys() == {0, 1, 2} and all(v < "w00200" for v in got.values())
    again = extreme.tail_quantile(df, "v", "0.98", "0.015", 1e-4, replacement=True).first()
    assert again["value"] > "w02800"


def test_positions_by_ranges(spark, sf_dir):
    from rankstream.operators import positions

    li = S.table(spark, sf_dir, "lineitem")
    for c in ("l_extendedprice", "l_shipdate", "l_returnflag"):
        counts = li.groupBy(F.col(c).alias("value")).agg(F.count("*").alias("c"))
        rows, n = positions.owners(counts, lambda n: [1, n // 3, n], most=500)
        values = sorted(r[c] for r in li.select(c).collect())
        assert n == len(values)
        got = {x: r["value"] for r in rows.collect() for x in (1, n // 3, n) if r["lo"] <= x <= r["hi"]}
        assert got == {x: values[x - 1] for x in (1, n // 3, n)}


def test_bounds_hold_for_very_many_partitions_and_fail_loudly_otherwise(spark):
    df = spark.range(60_000, numPartitions=2600).select(F.pmod(F.xxhash64("id"), F.lit(1 << 30)).alias("v"))
    assert K.partitions_bound(df) == 2600 and K.partitions_bound(df.groupBy("v").count()) >= 4
    assert K.partitions_bound(df.repartition(3000)) >= 3000 and K.partitions_bound(df.repartition(5000, "v")) >= 5000
    got = K.approx_quantiles(df, "v", ["0.25", "0.5"], "0.05")
    assert all(r["ok"] for r in M.within(df, "v", got, "0.05").collect())
    layout = sizing.Layout(3, 5, 50, 0.5, 0.05, 1e-4, 1)
    with pytest.raises(Exception, match="levels of merging"):
        K.finish(K.local_sketches(df, ["v"], layout), layout, ["0.5"], []).collect()


def test_many_groups_in_bounded_memory(spark, monkeypatch):
    monkeypatch.setattr(K, "HELD", 5000)
    df = spark.range(40_000).select((F.col("id") % 4000).alias("g"), F.col("id").cast("double").alias("v")).repartition(2)
    got = K.approx_quantiles(df, "v", ["0.5"], "0.05", by=["g"]).collect()
    assert len(got) == 4000 and all(r["n"] == 10 for r in got)
    assert all(abs(r["value"] - (16_000 + r["g"])) <= 4000 for r in got)


def test_late_rows_are_counted(spark, sf_dir, tmp_path):
    from rankstream.streaming import quantiles as Z

    schema = "ts timestamp, v double"
    for day in (1, 9, 2):
        spark.sql(f"select timestamp '2024-01-0{day} 10:00:00' as ts, 1.0D as v").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        q = S.sink_batch(Z.windowed_agg(S.stream_files(spark, str(tmp_path / "in"), schema), "ts", "v", "1 day"), lambda df, i: df.collect(), "append").option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
        q.awaitTermination()
    assert Z.late_rows(q) == 1


def test_comparisons_and_trees(spark, sf_dir):
    layout = sizing.solve(0.1, 1e-4)
    rows = M.tree_trace(S.table(spark, sf_dir, "lineitem"), "l_extendedprice", layout).collect()
    assert all(r["parent"] == -1 or r["parent"] > r["node"] for r in rows)
    assert M.collapse_weight_bound([(1, 2), (2, 3)]) == 5


def test_broadcasts_are_bounded_by_bytes(spark):
    from rankstream.operators import relops as R

    wide = spark.range(40).select("id", F.repeat(F.lit("x"), 1000).alias("w"))
    assert 40_000 < R.bytes_of(wide, 100) < 45_000 and R.bytes_of(wide, 10) is None
    text = lambda most: R.broadcast_join(spark.range(9), wide, "id", most_bytes=most)._jdf.queryExecution().analyzed().toString()
    assert "broadcast" in text(1 << 20) and "broadcast" not in text(1 << 10)
    with pytest.raises(ValueError):
        R.cross_join(spark.range(3), wide, most_bytes=1 << 10)
    assert R.cross_join(spark.range(3), wide.where("id < 0")).count() == 0


def test_groups_of_any_size(spark):
    """Small groups exactly, a large one in bounds, null keys and groups without values as they are."""
    rows = spark.range(9000).select(F.when(F.col("id") % 3 == 0, 0).when(F.col("id") % 100 == 1, None).otherwise(F.col("id") % 50 + 1).alias("g"), F.when(F.col("id") % 50 != 7, F.col("id").cast("double")).alias("v"))
    got = {r["g"]: r for r in K.group_quantiles(rows, "v", ["0.5"], "0.05", by=["g"]).collect()}
    values = {}
    for r in rows.collect():
        values.setdefault(r["g"], []).append(r["v"])
    assert got.keys() == values.keys()
    layout, _ = K.layout_for(0.05, 1e-4)
    for g, vs in values.items():
        known = sorted(v for v in vs if v is not None)
        assert got[g]["n"] == len(known) and got[g]["n_null"] == len(vs) - len(known)
        if not known:
            assert got[g]["value"] is None
        elif len(known) <= layout.k:
            assert got[g]["value"] == known[-(-len(known) // 2) - 1]
        else:
            assert abs(known.index(got[g]["value"]) + 1 - len(known) / 2) <= 0.05 * len(known) + 1
    assert any(len([v for v in vs if v is not None]) > layout.k for vs in values.values()) and any(all(v is None for v in vs) for vs in values.values())


def test_inequality_counts_make_no_pairs(spark, monkeypatch):
    """150 000 rows on each side were refused; on awkward rows the counts are those of the pairs."""
    from rankstream.operators import relops as R

    side = lambda n, key, v: spark.range(n).select(F.col("id").alias(key), (F.pmod(F.xxhash64("id", F.lit(v)), F.lit(40_000)) / 4).alias(v))
    tables = {"supplier": side(150_000, "s_suppkey", "s_acctbal"), "customer": side(150_000, "c_custkey", "c_acctbal")}
    monkeypatch.setattr(relational_queries, "t", lambda s, d, name: tables[name])
    merge = "spark.sql.adaptive.coalescePartitions.enabled"
    before = spark.conf.get(merge)
    spark.conf.set(merge, "false")  # several ranges
    try:
        got = {r["s_suppkey"]: r["n"] for r in ALL["j7_theta_join"](spark, "").collect()}
    finally:
        spark.conf.set(merge, before)
    c = np.sort([r[0] for r in tables["customer"].select("c_acctbal").collect()])
    want = {r[0]: len(c) - int(np.searchsorted(c, r[1], "right")) for r in tables["supplier"].collect()}
    assert got == {k: n for k, n in want.items() if n}

    odd = [None, math.nan, -0.0, 0.0, 1.5, 1.5, -math.inf, math.inf, 2.0]
    a = spark.createDataFrame([(i // 2 if i else None, x) for i, x in enumerate(odd * 2)], "k int, x double")
    b = spark.createDataFrame([(x,) for x in [*odd, 1.75, 0.0]], "y double")
    for left, right in ((a, b), (a.limit(0), b), (a, b.limit(0))):
        pairs = R.theta_join(left, right, F.col("x") < F.col("y")).groupBy("k").agg(F.count("*").alias("n"))
        counts = R.theta_counts(left, right, ["k"], "x", "y")
        assert counts.dtypes == pairs.dtypes
        assert sorted(counts.collect(), key=str) == sorted(pairs.collect(), key=str)


def test_comparisons_of_long_and_short_inputs(spark, monkeypatch):
    """Sampled blocks leave fewer comparisons than every second element; a count off by far is still seen."""
    run = lambda n: monkeypatch.setattr(workloads, "t", lambda s, d, name: spark.range(n).select(F.xxhash64("id").cast("double").alias("l_extendedprice"))) or ALL["measure_comparisons"](spark, "").first()
    for n in (5, 20_000, 8_000_000):
        r = run(n)
        assert (r["column"], r["n"], r["ok"]) == ("l_extendedprice", n, True)
    made = M.comparisons(workloads._states(spark, "")).first()
    assert made["sketches"] == 8 and made["comparisons"] < made["n"] / 2
    states = workloads._states
    for factor in (0.05, 100):
        monkeypatch.setattr(workloads, "_states", lambda s, d, f=factor: states(s, d).withColumn("comparisons", F.col("comparisons") * f))
        assert not ALL["measure_comparisons"](spark, "").first()["ok"]


def test_sliding_windows_have_the_days_of_their_sql(spark, tmp_path):
    """Within half a second of midnight, on half seconds, and before 1970; the operator's own windows stay half open."""
    from rankstream.streaming import quantiles as Z

    at = ["2024-01-01 23:59:59.4", "2024-01-01 23:59:59.5", "2024-01-01 23:59:59.6", "2024-01-02 00:00:00", "2024-01-02 00:00:00.5", "2024-01-09 23:59:59.999999", "1969-12-31 23:59:59.5", "1969-12-31 10:00:00", "1969-12-29 00:00:00.5", "1969-12-28 23:59:59.7"]
    events = spark.createDataFrame([(a, float(i)) for i, a in enumerate(at)], "a string, value double").select(F.col("a").cast("timestamp_ntz").alias("ts"), "value")
    events.write.parquet(f"{tmp_path}/events.parquet")
    con = duckdb.connect()
    con.sql("set timezone = 'UTC'")
    con.sql(f"create view events as select * from '{tmp_path}/events.parquet/*.parquet'")
    df, want = ALL["sliding_quantiles"](spark, str(tmp_path)), con.sql(SQL["sliding_quantiles"])
    cols = [want.columns.index(c) for c in df.columns]
    assert sorted(tuple(r) for r in df.collect()) == sorted(tuple(r[i] for i in cols) for r in want.fetchall())
    days = {str(r["start"])[:10]: r["n"] for r in Z.sliding_quantiles(events, "ts", "value", 86400, 86400, ["0.5"], "0.05").where("start > '2000-01-01'").collect()}
    assert days == {"2024-01-01": 3, "2024-01-02": 2, "2024-01-09": 1}
