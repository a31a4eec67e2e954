"""Queries of the relational surface on the given tables, each with its SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankstream.operators import relops as R
from rankstream.plans.stage import shared_folder
from rankstream.sources import tables as S

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def same_sql(name: str, spark_sql: str, sql: str | None = None) -> None:
    """A query given as Spark SQL text over views of the tables; the same text serves DuckDB unless another is given."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        for t in S.TABLES:
            if t in spark_sql:
                S.table(spark, d, t).createOrReplaceTempView(t)
        return spark.sql(spark_sql)

    query(name, sql or spark_sql)(run)


def t(spark, d, name):
    return S.table(spark, d, name)


@query("s1_table_counts", "select 'nation' name, count(*) n from nation union all select 'events', count(*) from events union all select 'lineitem', count(*) from lineitem")
def _(spark, d):
    return spark.createDataFrame([(x, S.row_count(t(spark, d, x))) for x in ("nation", "events", "lineitem")], "name string, n long")


def _round_trip(fmt):
    def run(spark, d):
        nation, to = t(spark, d, "nation"), f"{shared_folder(spark)}/nation-{uuid.uuid4().hex}"
        S.write(nation, fmt, to, mode="overwrite", **({"header": "true"} if fmt == "csv" else {}))
        return S.read(spark, fmt, to, nation.schema, **({"header": "true"} if fmt == "csv" else {}))

    return run


for _fmt in ("csv", "json", "orc", "parquet"):
    query(f"s2_round_trip_{_fmt}", "select * from nation")(_round_trip(_fmt))


@query("s3_partitioned_write", "select year(o_orderdate)::int y, count(*) n from orders where year(o_orderdate) = 1997 group by 1")
def _(spark, d):
    to = f"{shared_folder(spark)}/orders-{uuid.uuid4().hex}"
    S.write(t(spark, d, "orders").withColumn("y", F.year("o_orderdate")), "parquet", to, ["y"], "overwrite")
    return S.read(spark, "parquet", to).where("y = 1997").groupBy("y").agg(F.count("*").alias("n"))


def _in_order(df: DataFrame, value) -> DataFrame:
    """(n, ordered): whether each row follows its predecessor in the frame's own order; every row is looked at."""
    placed = df.select(value.alias("x")).withColumn("at", F.monotonically_increasing_id()).withColumn("part", F.spark_partition_id())
    inside = placed.withColumn("before", F.lag("x").over(Window.partitionBy("part").orderBy("at")))
    by_part = inside.groupBy("part").agg(F.min("x").alias("lo"), F.max("x").alias("hi"), F.count("*").alias("n"), F.min(F.coalesce(F.col("before") <= F.col("x"), F.lit(True))).alias("good"))
    ends = by_part.withColumn("last", F.lag("hi").over(Window.partitionBy(F.lit(0)).orderBy("part")))  # a row a partition
    return ends.agg(F.sum("n").alias("n"), F.min(F.col("good") & F.coalesce(F.col("last") <= F.col("lo"), F.lit(True))).alias("ordered"))


@query("s8_arrange_desc", "select count(*) n, true ordered from lineitem")
def _(spark, d):
    return _in_order(S.arrange(t(spark, d, "lineitem").select("l_extendedprice"), "desc", "l_extendedprice"), -F.col("l_extendedprice"))


@query("t1_sort", "select count(*) n, true ordered from orders")
def _(spark, d):
    """A total order over all rows by two columns."""
    made = t(spark, d, "orders").orderBy(F.desc_nulls_last("o_totalprice"), "o_orderkey")
    return _in_order(made, F.struct((-F.col("o_totalprice")).alias("p"), F.col("o_orderkey").alias("k")))


same_sql("p1_project", "select l_orderkey, l_linenumber, l_extendedprice * (1 - l_discount) revenue from lineitem")
same_sql("p2_filter_cmp", "select l_orderkey, l_linenumber from lineitem where l_quantity between 10 and 20 and l_discount <> 0.05 and l_returnflag in ('A', 'R') and l_shipdate >= timestamp '1997-01-01 00:00:00'")
same_sql("p3_filter_text", "select p_partkey from part where p_type like '%BRASS%' or p_name like 'a%'")
query("p3_filter_regex", "select doc_id from documents where regexp_matches(text, '[0-9]{4}') and starts_with(lang, 'e') and contains(source, 'src1')")(lambda s, d: R.filter_text(t(s, d, "documents"), F.col("text").rlike("[0-9]{4}") & F.col("lang").startswith("e") & F.col("source").contains("src1")).select("doc_id"))
same_sql("p4_filter_null", "select count(*) n, count(v) known, sum(coalesce(v, 0)) total from (select nullif(l_discount, 0.0) v from lineitem) x")
same_sql("p5_case_when", "select case when o_totalprice > 400000 then 'high' when o_totalprice > 100000 then 'mid' else 'low' end class, count(*) n from orders group by 1")
query("p6_dedup", "select count(*) n from (select distinct text from documents)")(lambda s, d: R.dedup(t(s, d, "documents").select("text")).agg(F.count("*").alias("n")))
query("j1_hash_join", "select o_orderpriority, count(*) n from lineitem join orders on l_orderkey = o_orderkey group by 1")(lambda s, d: R.hash_join(t(s, d, "lineitem"), t(s, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n")))
query("j2_merge_join", "select o_orderstatus, count(*) n from lineitem join orders on l_orderkey = o_orderkey group by 1")(lambda s, d: R.merge_join(t(s, d, "orders"), t(s, d, "lineitem"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("n")))
query("j3_broadcast_join", "select r_name, count(*) n from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by 1")(
    lambda s, d: R.broadcast_join(R.broadcast_join(t(s, d, "customer"), t(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")), t(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name").agg(F.count("*").alias("n"))
)
query("j4_outer_join", "select count(*) n, count(o_orderkey) with_order, count(c_custkey) with_customer from customer full join orders on c_custkey = o_custkey")(
    lambda s, d: R.outer_join(t(s, d, "customer"), t(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey")).agg(F.count("*").alias("n"), F.count("o_orderkey").alias("with_order"), F.count("c_custkey").alias("with_customer"))
)
query("j5_semi_join", "select c_custkey from customer where c_custkey in (select o_custkey from orders)")(lambda s, d: R.semi_join(t(s, d, "customer"), t(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey")).select("c_custkey"))
query("j5_anti_join", "select c_custkey from customer where not exists (select 1 from orders where o_custkey = c_custkey)")(lambda s, d: R.anti_join(t(s, d, "customer"), t(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey")).select("c_custkey"))
query("j6_cross_join", "select r_name, n_name from region, nation")(lambda s, d: R.cross_join(t(s, d, "nation"), t(s, d, "region")).select("r_name", "n_name"))
query("j7_theta_join", "select s_suppkey, count(*) n from supplier join customer on s_acctbal < c_acctbal group by 1")(lambda s, d: R.theta_counts(t(s, d, "supplier"), t(s, d, "customer"), ["s_suppkey"], "s_acctbal", "c_acctbal"))
query("j8_range_join", "select (case when o_totalprice > 400000 then 3 when o_totalprice > 200000 then 2 when o_totalprice > 100000 then 1 else 0 end)::int bucket, count(*) n from orders group by 1")(
    lambda s, d: R.range_join(t(s, d, "orders"), "o_totalprice", [100000.0, 200000.0, 400000.0]).groupBy(F.col("bucket").cast("int").alias("bucket")).agg(F.count("*").alias("n"))
)
query("j9_asof_join", "select p.event_id, v.event_id last_view from (select * from events where event_type = 'purchase') p asof left join (select * from events where event_type = 'view') v on p.user_id = v.user_id and p.ts >= v.ts")(
    lambda s, d: R.asof_join(t(s, d, "events").where("event_type = 'purchase'").select("event_id", "user_id", "ts"), t(s, d, "events").where("event_type = 'view'").select("user_id", "ts", F.col("event_id").alias("view")), "user_id", "ts", "view").select("event_id", "last_view")
)
query("j10_interval_join", "select c.event_id l_event_id, p.event_id r_event_id from events c join events p on c.user_id = p.user_id and p.ts between c.ts and c.ts + interval 1 hour where c.event_type = 'click' and p.event_type = 'purchase'")(
    lambda s, d: R.interval_join(t(s, d, "events").where("event_type = 'click'"), t(s, d, "events").where("event_type = 'purchase'"), "user_id", "ts", 3600).select("l_event_id", "r_event_id")
)
query("j11_self_join", "select a.n_name a, b.n_name b from nation a join nation b on a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")(lambda s, d: R.self_join(t(s, d, "nation"), "n_regionkey", "n_nationkey").select(F.col("a.n_name").alias("a"), F.col("b.n_name").alias("b")))
query("a1_agg_basic", "select l_returnflag, sum(l_linenumber)::bigint total, count(*) n, min(l_linenumber) least, max(l_linenumber) most, round(avg(l_linenumber), 6) mean, round(stddev(l_linenumber), 6) sd, round(variance(l_linenumber), 6) var from lineitem group by 1")(
    lambda s, d: R.agg_basic(t(s, d, "lineitem"), ["l_returnflag"], "l_linenumber").withColumns({c: F.round(c, 6) for c in ("mean", "sd", "var")})
)
query("a2_agg_distinct", "select l_suppkey, count(distinct l_partkey) n from lineitem group by 1")(lambda s, d: R.agg_distinct(t(s, d, "lineitem"), ["l_suppkey"], "l_partkey"))
query("a2_approx_distinct", "select l_returnflag, count(distinct l_partkey) n, true near from lineitem group by 1")(
    lambda s, d: R.approx_distinct(t(s, d, "lineitem"), ["l_returnflag"], "l_partkey").join(R.agg_distinct(t(s, d, "lineitem"), ["l_returnflag"], "l_partkey").withColumnRenamed("n", "exact"), "l_returnflag").select("l_returnflag", F.col("exact").alias("n"), (F.abs(F.col("n") - F.col("exact")) <= 0.15 * F.col("exact")).alias("near"))
)
same_sql("a3_rollup", "select l_returnflag, l_linestatus, count(*) n from lineitem group by rollup (l_returnflag, l_linestatus)")
same_sql("a3_cube", "select l_returnflag, l_linestatus, count(*) n from lineitem group by cube (l_returnflag, l_linestatus)")
same_sql("a3_grouping_sets", "select l_returnflag, l_linestatus, count(*) n from lineitem group by grouping sets ((l_returnflag), (l_linestatus), ())")
query("a4_pivot", "select cast(ts as date) as day, count(*) filter (where event_type = 'click') click, count(*) filter (where event_type = 'purchase') purchase from events group by 1")(
    lambda s, d: R.pivot(t(s, d, "events").withColumn("day", F.to_date("ts")), ["day"], "event_type", ["click", "purchase"], F.count("event_id")).na.fill(0, ["click", "purchase"])
)
same_sql("a5_agg_filter", "select user_id, count(*) filter (where event_type = 'purchase') n from events group by 1")
query("a6_collect", "select conv_id, list_sort(list(role)) items from conversations group by 1")(lambda s, d: R.collect(t(s, d, "conversations"), ["conv_id"], "role"))
same_sql("a7_having", "select o_custkey, count(*) n from orders group by 1 having count(*) > 10")
query("a8_sort_agg", "select l_returnflag, arg_max(l_orderkey, (l_shipdate, l_orderkey, l_linenumber)) picked from lineitem group by 1")(lambda s, d: R.sort_agg(t(s, d, "lineitem").withColumn("m", F.struct("l_shipdate", "l_orderkey", "l_linenumber")), ["l_returnflag"], "l_orderkey", "m"))
_w = "partition by o_custkey order by o_orderdate, o_orderkey"
same_sql("w1_ranking", f"select o_orderkey, row_number() over ({_w}) rn, rank() over (partition by o_custkey order by o_orderpriority) rk, dense_rank() over (partition by o_custkey order by o_orderpriority) dr, ntile(4) over ({_w}) nt, percent_rank() over (partition by o_custkey order by o_orderpriority) pr, cume_dist() over (partition by o_custkey order by o_orderpriority) cd from orders", f"select o_orderkey, row_number() over ({_w})::int rn, rank() over (partition by o_custkey order by o_orderpriority)::int rk, dense_rank() over (partition by o_custkey order by o_orderpriority)::int dr, ntile(4) over ({_w})::int nt, percent_rank() over (partition by o_custkey order by o_orderpriority) pr, cume_dist() over (partition by o_custkey order by o_orderpriority) cd from orders")
same_sql("w2_analytic", "select event_id, lag(event_id) over (partition by user_id order by ts, event_id) before, lead(event_id) over (partition by user_id order by ts, event_id) after, first_value(event_id) over (partition by user_id order by ts, event_id) first_one, nth_value(event_id, 2) over (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following) other from events")
query("w3_running", "select o_orderkey, count(*) over (partition by o_custkey order by o_orderdate, o_orderkey rows unbounded preceding) running from orders")(lambda s, d: R.running(t(s, d, "orders").withColumn("one", F.lit(1)), ["o_custkey"], ["o_orderdate", "o_orderkey"], "one").select("o_orderkey", "running"))
query("w4_moving_rows", "select event_id, sum(event_id) over (partition by user_id order by ts, event_id rows between 3 preceding and current row)::bigint moving from events")(lambda s, d: R.moving_rows(t(s, d, "events"), ["user_id"], ["ts", "event_id"], "event_id", 3).select("event_id", "moving"))
query("w4_moving_range", "select event_id, count(*) over (partition by user_id order by epoch(date_trunc('second', ts))::bigint range between 604800 preceding and current row)::bigint moving from events")(
    lambda s, d: R.moving_range(t(s, d, "events").withColumn("one", F.lit(1)), ["user_id"], "ts", "one", 604800).select("event_id", "moving")
)
query("t2_top_k", "select l_orderkey, l_linenumber from lineitem order by l_extendedprice desc, l_orderkey, l_linenumber limit 10 offset 5")(lambda s, d: R.top_k(t(s, d, "lineitem"), [F.desc("l_extendedprice"), "l_orderkey", "l_linenumber"], 10, 5).select("l_orderkey", "l_linenumber"))
query("t3_top_k_by_group", "select c_mktsegment, c_custkey, (row_number() over (partition by c_mktsegment order by c_acctbal desc, c_custkey))::int place from customer qualify place <= 3")(lambda s, d: R.top_k_by_group(t(s, d, "customer"), ["c_mktsegment"], [F.desc("c_acctbal"), "c_custkey"], 3).select("c_mktsegment", "c_custkey", "place"))
for _op, _word in (("union_all", "union all"), ("union", "union"), ("intersect", "intersect"), ("intersect_all", "intersect all"), ("except", "except"), ("except_all", "except all")):
    query(f"u1_{_op}", f"select c_custkey k from customer {_word} select o_custkey k from orders")(lambda s, d, f=R.SET_OPS[_op]: f(t(s, d, "customer").select(F.col("c_custkey").alias("k")), t(s, d, "orders").select(F.col("o_custkey").alias("k"))))
query("u2_union_by_name", "select s_suppkey id, s_name name, null::varchar segment from supplier union all select c_custkey, c_name, c_mktsegment from customer")(
    lambda s, d: t(s, d, "supplier").select(F.col("s_suppkey").alias("id"), F.col("s_name").alias("name")).unionByName(t(s, d, "customer").select(F.col("c_mktsegment").alias("segment"), F.col("c_custkey").alias("id"), F.col("c_name").alias("name")), allowMissingColumns=True)
)
same_sql("q1_scalar_subquery", "select p_partkey from part where p_retailprice > (select avg(p_retailprice) from part)")
same_sql("q1_exists", "select s_suppkey from supplier where exists (select 1 from lineitem where l_suppkey = s_suppkey and l_quantity > 49)")
same_sql("q1_in_subquery", "select n_name from nation where n_regionkey in (select r_regionkey from region where r_name like 'A%')")
same_sql("q1_correlated", "select l_orderkey, l_linenumber from lineitem a where l_quantity > (select 1.5 * avg(l_quantity) from lineitem b where b.l_partkey = a.l_partkey)")
same_sql("q1_cte", "with big as (select o_custkey, sum(1) n from orders group by 1) select c_mktsegment, sum(n) n from big join customer on c_custkey = o_custkey group by 1", "with big as (select o_custkey, sum(1) n from orders group by 1) select c_mktsegment, sum(n)::bigint n from big join customer on c_custkey = o_custkey group by 1")
query("f1_strings", r"select page_id, length(url)::int n, upper(left(url, 5)) u, replace(url, 'https', 'http') r, split_part(url, '/', 3) host, lpad(page_id::varchar, 6, '0') pad, regexp_extract(url, '([a-z]+)$', 1) tail from pages")(
    lambda s, d: t(s, d, "pages").select("page_id", F.length("url").alias("n"), F.upper(F.left("url", F.lit(5))).alias("u"), F.replace("url", F.lit("https"), F.lit("http")).alias("r"), F.split_part("url", F.lit("/"), F.lit(3)).alias("host"), F.lpad(F.col("page_id").cast("string"), 6, "0").alias("pad"), F.regexp_extract("url", "([a-z]+)$", 1).alias("tail"))
)
query("f2_dates", "select o_orderkey, date_trunc('month', o_orderdate)::timestamp m, year(o_orderdate)::int y, quarter(o_orderdate)::int q, date_diff('day', date '1995-01-01', o_orderdate::date)::int gone, epoch_us(o_orderdate) us from orders")(
    lambda s, d: t(s, d, "orders").select("o_orderkey", F.date_trunc("month", "o_orderdate").alias("m"), F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q"), F.datediff(F.to_date("o_orderdate"), F.lit("1995-01-01").cast("date")).alias("gone"), F.unix_micros(F.col("o_orderdate").cast("timestamp")).alias("us"))
)
query("f3_maths", "select p_partkey, floor(p_retailprice)::bigint f, ceil(p_retailprice)::bigint c, round(sqrt(p_retailprice), 6) r, round(ln(p_retailprice), 6) l, greatest(p_size, 10) g, least(p_size, 10) s, (p_partkey % 7)::bigint m from part")(
    lambda s, d: t(s, d, "part").select("p_partkey", F.floor("p_retailprice").alias("f"), F.ceil("p_retailprice").alias("c"), F.round(F.sqrt("p_retailprice"), 6).alias("r"), F.round(F.log("p_retailprice"), 6).alias("l"), F.greatest("p_size", F.lit(10)).alias("g"), F.least("p_size", F.lit(10)).alias("s"), F.pmod("p_partkey", F.lit(7)).cast("long").alias("m"))
)
query("f4_arrays", "select label, i::int i, count(*) n, min(v) least, max(v) most from (select label, unnest(embedding) v, generate_subscripts(embedding, 1) - 1 i from embeddings) group by 1, 2")(
    lambda s, d: t(s, d, "embeddings").select("label", F.posexplode("embedding").alias("i", "v")).groupBy("label", "i").agg(F.count("*").alias("n"), F.min("v").alias("least"), F.max("v").alias("most"))
)
query("f5_maps", "select key, count(*) n from (select unnest(json_keys(props)) key from events) group by 1")(lambda s, d: t(s, d, "events").select(F.explode(F.map_keys(F.from_json("props", "map<string,string>"))).alias("key")).groupBy("key").agg(F.count("*").alias("n")))
query("f6_json", "select event_id, json_keys(props)[1] as first_key, json_extract_string(props, '$.' || json_keys(props)[1]) as first_value, json_extract_string(json_object('id', event_id, 'kind', event_type), '$.kind') as back from events where json_valid(props)")(
    lambda s, d: t(s, d, "events").withColumn("m", F.from_json("props", "map<string,string>")).where("m is not null").withColumn("k", F.get(F.json_object_keys("props"), F.lit(0))).select("event_id", F.col("k").alias("first_key"), F.expr("get_json_object(props, concat('$.', k))").alias("first_value"), F.get_json_object(F.to_json(F.struct(F.col("event_id").alias("id"), F.col("event_type").alias("kind"))), "$.kind").alias("back"))
)
query("f7_hashes", "select event_id, md5('42:' || event_id) m, sha256(event_type) h from events")(lambda s, d: t(s, d, "events").select("event_id", F.md5(F.concat_ws(":", F.lit("42"), F.col("event_id").cast("string"))).alias("m"), F.sha2("event_type", 256).alias("h")))
query("f8_casts", "select l_orderkey, l_linenumber, l_quantity::int q, l_extendedprice::decimal(12, 2) p, try_cast(l_returnflag as int) bad from lineitem")(lambda s, d: t(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.col("l_quantity").cast("int").alias("q"), F.col("l_extendedprice").cast("decimal(12,2)").alias("p"), F.col("l_returnflag").try_cast("int").alias("bad")))
