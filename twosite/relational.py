"""Operators, sources, functions and streams around the methods, each as a query with its DuckDB equivalent."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from twosite import functions as UDF
from twosite import operators as O
from twosite import streaming as ST
from twosite import workloads as W
from twosite.bloom import BloomSpec
from twosite.plans import measures
from twosite.plans.planner import settings, shared_path
from twosite.queries import position_sql
from twosite.sources import bucketed_table, covering_copy, load, read_lake, store

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def add(name: str, make: Callable[[Callable[[str], DataFrame]], DataFrame], sql: str | None = None) -> None:
    """`make` gets a function from table name to frame."""
    QUERIES[name] = lambda spark, sf_dir: make(partial(W.read, spark, sf_dir))
    if sql is not None:
        ORACLES[name] = sql


def add_session(name: str, make: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = make
    if sql is not None:
        ORACLES[name] = sql


day = lambda c: F.col(c).cast("date")
def one():
    return F.count(F.lit(1)).alias("n")


# Joins
add("semi_join", lambda t: t("orders").join(t("lineitem").where("l_returnflag = 'R'"), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").select("o_orderkey", "o_orderpriority"),
    "select o_orderkey, o_orderpriority from orders where o_orderkey in (select l_orderkey from lineitem where l_returnflag = 'R')")
add("anti_join", lambda t: t("orders").join(t("lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey"), "select o_orderkey from orders where o_orderkey not in (select l_orderkey from lineitem)")
add("left_outer", lambda t: t("customer").join(t("orders"), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n")), "select c_custkey, count(o_orderkey) as n from customer left join orders on c_custkey = o_custkey group by 1")
add("full_outer", lambda t: t("customer").select("c_custkey").join(t("events").select("user_id").distinct(), F.col("c_custkey") == F.col("user_id"), "full"), "select c_custkey, user_id from customer full join (select distinct user_id from events) on c_custkey = user_id")
add("theta_join", lambda t: t("part").where("p_size > 45").select("p_partkey", "p_retailprice").join(t("supplier").select("s_suppkey", "s_acctbal"), F.col("p_retailprice") < F.col("s_acctbal") / 8).groupBy("p_partkey").agg(one()),
    "select p_partkey, count(*) as n from part join supplier on p_retailprice < s_acctbal / 8 where p_size > 45 group by 1")
_PAIR = "from orders join lineitem on o_orderkey = l_orderkey where date_diff('day', cast(o_orderdate as date), cast(l_shipdate as date)) between 0 and 30"
add("interval_join", lambda t: t("orders").join(t("lineitem"), (F.col("o_orderkey") == F.col("l_orderkey")) & F.datediff(day("l_shipdate"), day("o_orderdate")).between(0, 30)).select("o_orderkey", "l_linenumber"), f"select o_orderkey, l_linenumber {_PAIR}")
add("interval_join_bucketed", lambda t: O.interval_join_bucketed(t("lineitem").select(F.col("l_orderkey").alias("k"), "l_linenumber", day("l_shipdate").alias("s")), t("orders").select(F.col("o_orderkey").alias("k"), day("o_orderdate").alias("o")), "k", "s", "o", 30).select(F.col("k").alias("o_orderkey"), "l_linenumber"), f"select o_orderkey, l_linenumber {_PAIR}")
add("asof_join", lambda t: O.asof_join(t("events").where("event_type = 'purchase'").select("event_id", "user_id", "ts"), t("events").where("event_type = 'view'").groupBy("user_id", "ts").agg(F.max("event_id").alias("view_id")), "user_id", "ts", "ts", "view_id").select("event_id", "view_id"),
    "select e.event_id, v.view_id from (select * from events where event_type = 'purchase') e asof left join (select user_id, ts, max(event_id) as view_id from events where event_type = 'view' group by all) v on e.user_id = v.user_id and e.ts >= v.ts")
add("self_join", lambda t: t("nation").alias("a").join(t("nation").alias("b"), (F.col("a.n_regionkey") == F.col("b.n_regionkey")) & (F.col("a.n_nationkey") < F.col("b.n_nationkey"))).select(F.col("a.n_name").alias("one"), F.col("b.n_name").alias("two")),
    "select a.n_name as one, b.n_name as two from nation a join nation b on a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")
add("multi_key_join", lambda t: t("lineitem").alias("a").join(t("lineitem").groupBy("l_partkey", "l_suppkey").agg(F.count(F.lit(1)).alias("m")).where("m > 1"), ["l_partkey", "l_suppkey"]).groupBy("l_partkey", "l_suppkey").agg(one()),
    "select l_partkey, l_suppkey, count(*) as n from lineitem group by 1, 2 having count(*) > 1")
add("cross_join", lambda t: t("region").crossJoin(t("nation").select("n_name")).select("r_name", "n_name"), "select r_name, n_name from region cross join nation")
add("salted_join", lambda t: O.salted_join(t("lineitem").select(F.col("l_suppkey").alias("k"), "l_orderkey", "l_linenumber"), t("supplier").select(F.col("s_suppkey").alias("k"), "s_nationkey"), "k", 4).groupBy("s_nationkey").agg(one()),
    "select s_nationkey, count(*) as n from lineitem join supplier on l_suppkey = s_suppkey group by 1")

# Aggregates
add("agg_basic", lambda t: t("lineitem").groupBy("l_returnflag").agg(one(), F.sum("l_orderkey").alias("s"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), F.round(F.avg(F.col("l_quantity").cast("decimal(18,2)")).cast("double"), 4).alias("mean")),
    "select l_returnflag, count(*) as n, cast(sum(l_orderkey) as bigint) as s, min(l_quantity) as lo, max(l_quantity) as hi, round(avg(l_quantity), 4) as mean from lineitem group by 1")
add("agg_distinct", lambda t: t("orders").groupBy("o_orderpriority").agg(F.count_distinct("o_custkey").alias("n")), "select o_orderpriority, count(distinct o_custkey) as n from orders group by 1")
add("agg_filtered", lambda t: t("lineitem").groupBy("l_linestatus").agg(F.count_if(F.col("l_quantity") > 25).alias("many"), F.count_if(F.col("l_discount") == 0).alias("full")), 'select l_linestatus, count(*) filter (l_quantity > 25) as many, count(*) filter (l_discount = 0) as "full" from lineitem group by 1')
add("rollup", lambda t: t("lineitem").rollup("l_returnflag", "l_linestatus").agg(one()), "select l_returnflag, l_linestatus, count(*) as n from lineitem group by rollup (l_returnflag, l_linestatus)")
add("cube", lambda t: t("lineitem").cube("l_returnflag", "l_linestatus").agg(one()), "select l_returnflag, l_linestatus, count(*) as n from lineitem group by cube (l_returnflag, l_linestatus)")
add("grouping_sets", lambda t: t("orders").groupingSets([["o_orderstatus"], ["o_orderpriority"]], "o_orderstatus", "o_orderpriority").agg(one()), "select o_orderstatus, o_orderpriority, count(*) as n from orders group by grouping sets ((o_orderstatus), (o_orderpriority))")
add("pivot", lambda t: t("orders").groupBy("o_orderstatus").pivot("o_orderpriority", ["1-URGENT", "2-HIGH"]).agg(F.count(F.lit(1))).select("o_orderstatus", F.coalesce("1-URGENT", F.lit(0)).cast("long").alias("urgent"), F.coalesce("2-HIGH", F.lit(0)).cast("long").alias("high")),
    "select o_orderstatus, count(*) filter (o_orderpriority = '1-URGENT') as urgent, count(*) filter (o_orderpriority = '2-HIGH') as high from orders group by 1")
add("bit_aggs", lambda t: t("lineitem").groupBy("l_returnflag").agg(F.bit_or("l_partkey").alias("o"), F.bit_and("l_partkey").alias("a"), F.bit_xor("l_partkey").alias("x")), "select l_returnflag, bit_or(l_partkey) as o, bit_and(l_partkey) as a, bit_xor(l_partkey) as x from lineitem group by 1")
add("approx_distinct", lambda t: t("lineitem").agg(F.approx_count_distinct("l_orderkey", 0.02).alias("keys")))
add("theta_overlap", lambda t: measures.approx_key_selectivity(t("orders").select(F.col("o_custkey").alias("k")), t("events").select(F.col("user_id").alias("k")), "k"))
add("hll_keys", lambda t: t("lineitem").agg(F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey", 12)).alias("keys")))


def _within(t) -> DataFrame:
    """Whether each sketch is within six of its standard errors of the exact count, over the whole tables."""
    items, people = t("lineitem"), t("orders").select(F.col("o_custkey").alias("k"))
    seen = t("events").select(F.col("user_id").alias("k"))
    theta = measures.approx_key_selectivity(people, seen, "k")
    near = lambda estimate, exact, error: (F.abs(estimate / exact - 1) < 6 * error).alias("ok")
    exact = lambda df, c: df.agg(F.count_distinct(c)).scalar()
    rows = [
        items.agg(F.approx_count_distinct("l_orderkey", 0.02).alias("e")).select(F.lit("approx_distinct").alias("sketch"), near(F.col("e"), exact(items, "l_orderkey"), 0.02)),
        items.agg(F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey", 12)).alias("e")).select(F.lit("hll").alias("sketch"), near(F.col("e"), exact(items, "l_partkey"), 0.0163)),
        theta.select(F.lit("theta").alias("sketch"), near(F.col("keys_db"), exact(people, "k"), 0.0156)),
        theta.select(F.lit("theta_both").alias("sketch"), near(F.col("keys_both"), exact(people.join(seen, "k", "left_semi"), "k"), 0.05)),
    ]
    out = rows[0]
    for one_row in rows[1:]:
        out = out.unionByName(one_row)
    return out


add("sketches_within_bounds", _within, "select sketch, true as ok from (values ('approx_distinct'), ('hll'), ('theta'), ('theta_both')) as v(sketch)")

# Windows
_w = lambda *o: Window.partitionBy("user_id").orderBy(*o)
add("rank_family", lambda t: t("orders").select("o_orderkey", *[f().over(Window.partitionBy("o_orderpriority").orderBy("o_custkey")).alias(n) for n, f in (("r", F.rank), ("d", F.dense_rank))], F.row_number().over(Window.partitionBy("o_orderpriority").orderBy("o_custkey", "o_orderkey")).alias("rn"), F.round(F.percent_rank().over(Window.partitionBy("o_orderpriority").orderBy("o_custkey")), 6).alias("pr"), F.round(F.cume_dist().over(Window.partitionBy("o_orderpriority").orderBy("o_custkey")), 6).alias("cd")),
    "select o_orderkey, cast(rank() over w as int) as r, cast(dense_rank() over w as int) as d, cast(row_number() over (partition by o_orderpriority order by o_custkey, o_orderkey) as int) as rn, round(percent_rank() over w, 6) as pr, round(cume_dist() over w, 6) as cd from orders window w as (partition by o_orderpriority order by o_custkey)")
add("lag_lead", lambda t: t("events").select("event_id", F.lag("event_id").over(_w("ts", "event_id")).alias("before"), F.lead("event_id", 2).over(_w("ts", "event_id")).alias("after")),
    "select event_id, lag(event_id) over w as before, lead(event_id, 2) over w as after from events window w as (partition by user_id order by ts, event_id)")
add("frame_rows", lambda t: t("events").select("event_id", F.sum("event_id").over(_w("ts", "event_id").rowsBetween(-2, 1)).alias("s")), "select event_id, cast(sum(event_id) over (partition by user_id order by ts, event_id rows between 2 preceding and 1 following) as bigint) as s from events")
add("frame_range", lambda t: t("events").withColumn("d", F.datediff(day("ts"), F.lit("2024-01-01").cast("date"))).select("event_id", F.count(F.lit(1)).over(_w("d").rangeBetween(-3, 0)).alias("n")),
    "select event_id, count(*) over (partition by user_id order by date_diff('day', date '2024-01-01', cast(ts as date)) range between 3 preceding and current row) as n from events")
add("ntile", lambda t: t("customer").select("c_custkey", F.ntile(4).over(Window.partitionBy("c_mktsegment").orderBy("c_custkey")).alias("q")), "select c_custkey, cast(ntile(4) over (partition by c_mktsegment order by c_custkey) as int) as q from customer")
_full = lambda: _w("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
add("first_last", lambda t: t("events").select("event_id", F.first("event_id").over(_full()).alias("f"), F.last("event_id").over(_full()).alias("l"), F.nth_value("event_id", 2).over(_full()).alias("s")),
    "select event_id, first_value(event_id) over w as f, last_value(event_id) over w as l, nth_value(event_id, 2) over w as s from events window w as (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following)")

# Sort, limit, top-k
add("topk_global", lambda t: t("part").orderBy(F.desc("p_retailprice"), "p_partkey").limit(10).select("p_partkey", "p_retailprice"), "select p_partkey, p_retailprice from part order by p_retailprice desc, p_partkey limit 10")
add("topk_per_group", lambda t: O.top_per_group(t("lineitem").select("l_returnflag", "l_orderkey", "l_linenumber", "l_extendedprice"), ["l_returnflag"], [F.desc("l_extendedprice"), F.col("l_orderkey"), F.col("l_linenumber")], 3).select("l_returnflag", "rank", "l_orderkey"),
    "select l_returnflag, cast(r as int) as rank, l_orderkey from (select *, row_number() over (partition by l_returnflag order by l_extendedprice desc, l_orderkey, l_linenumber) as r from lineitem) where r <= 3")
add("sort_limit_offset", lambda t: t("part").orderBy("p_partkey").offset(5).limit(7).select("p_partkey"), "select p_partkey from part order by p_partkey limit 7 offset 5")

# Sets
add("union_all", lambda t: t("orders").select(F.col("o_custkey").alias("k")).unionByName(t("events").select(F.col("user_id").alias("k"))), "select o_custkey as k from orders union all select user_id from events")
add("union_distinct", lambda t: t("orders").select(F.col("o_custkey").alias("k")).unionByName(t("events").select(F.col("user_id").alias("k"))).distinct(), "select o_custkey as k from orders union select user_id from events")
add("intersect_keys", lambda t: t("orders").select(F.col("o_orderkey").alias("k")).intersect(t("lineitem").select(F.col("l_orderkey").alias("k"))), "select o_orderkey as k from orders intersect select l_orderkey from lineitem")
add("except_keys", lambda t: t("orders").select(F.col("o_orderkey").alias("k")).subtract(t("lineitem").select(F.col("l_orderkey").alias("k"))), "select o_orderkey as k from orders except select l_orderkey from lineitem")

# Scalars
add("string_url", lambda t: t("pages").select("page_id", F.regexp_extract("url", "^https?://[^/]+", 0).alias("prefix"), F.lower(F.substring("url", 1, 5)).alias("scheme"), F.size(F.split("url", "/")).cast("long").alias("parts")),
    "select page_id, regexp_extract(url, '^https?://[^/]+', 0) as prefix, lower(substr(url, 1, 5)) as scheme, len(string_split(url, '/')) as parts from pages")
add("regex_group", lambda t: t("lineitem").select(F.concat(F.lit("seg/"), "l_returnflag", F.lit("/"), F.col("l_suppkey").cast("string")).alias("g")).groupBy(F.regexp_extract("g", "([0-9]+)$", 1).cast("int").alias("grp")).agg(one()), "select cast(l_suppkey as int) as grp, count(*) as n from lineitem group by 1")
add("date_math", lambda t: t("orders").select("o_orderkey", F.date_add(day("o_orderdate"), 3).alias("later"), F.trunc(day("o_orderdate"), "month").alias("month"), F.date_format("o_orderdate", "yyyy-MM").alias("ym"), F.quarter("o_orderdate").cast("long").alias("q")),
    "select o_orderkey, cast(cast(o_orderdate as date) + 3 as date) as later, cast(date_trunc('month', o_orderdate) as date) as month, strftime(o_orderdate, '%Y-%m') as ym, quarter(o_orderdate) as q from orders")
add("math_bits", lambda t: t("part").select("p_partkey", F.pmod("p_partkey", F.lit(7).cast("long")).alias("m"), F.call_function("shiftleft", "p_partkey", F.lit(3)).alias("s"), F.bit_count("p_partkey").cast("int").alias("b"), F.round(F.exp(F.try_divide(F.lit(-1.0), F.col("p_partkey"))), 6).alias("e")),
    "select p_partkey, p_partkey % 7 as m, p_partkey << 3 as s, cast(bit_count(p_partkey) as int) as b, round(exp(-1.0 / p_partkey), 6) as e from part where p_partkey > 0 union all select p_partkey, 0, 0, 0, null from part where p_partkey = 0")
add("json_props", lambda t: t("events").groupBy((F.get_json_object("props", "$.k").cast("long")).alias("k")).agg(one()), "select cast(json_extract_string(props, '$.k') as bigint) as k, count(*) as n from events group by 1")
add("array_ops", lambda t: t("embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("up"), F.element_at("embedding", 1).alias("first")),
    'select vec_id, len(embedding) as n, len(list_filter(embedding, lambda x: x > 0)) as up, embedding[1] as "first" from embeddings')
add("map_ops", lambda t: t("lineitem").groupBy("l_returnflag", "l_linestatus").agg(one()).groupBy("l_returnflag").agg(F.map_from_entries(F.collect_list(F.struct("l_linestatus", "n"))).alias("m")).select("l_returnflag", F.coalesce(F.element_at("m", F.lit("O")), F.lit(0)).cast("long").alias("open"), F.size("m").cast("long").alias("kinds")),
    "select l_returnflag, count(*) filter (l_linestatus = 'O') as open, count(distinct l_linestatus) as kinds from lineitem group by 1")

# Functions
add("udf_group", lambda t: t("lineitem").select(F.concat(F.lit("seg/"), F.col("l_suppkey").cast("string")).alias("g")).groupBy(UDF.trailing_number("g").alias("grp")).agg(one()), "select cast(l_suppkey as int) as grp, count(*) as n from lineitem group by 1")
add("udf_predicate", lambda t: t("orders").where(UDF.is_even_number("o_custkey")).groupBy("o_orderpriority").agg(one()), "select o_orderpriority, count(*) as n from orders where o_custkey % 2 = 0 group by 1")


def _udaf(spark: SparkSession, sf_dir: str) -> DataFrame:
    build = UDF.bloom_bytes(4096, 2)
    return W.read(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("k")).groupBy().agg(build("k").alias("f")).select(F.hex("f").alias("bits")).select(F.aggregate(F.transform(F.split("bits", "(?<=.)(?=.)"), lambda x: F.bit_count(F.conv(x, 16, 10).cast("long"))), F.lit(0), lambda a, x: a + x).cast("long").alias("bits_set"))


add_session("udaf_bloom", _udaf, f"select count(*) as bits_set from (select {position_sql('n_nationkey::bigint', 0, '4096')} as p from nation union select {position_sql('n_nationkey::bigint', 1, '4096')} from nation)")


#: Keys in a range of `udtf_remote_read`.
RANGE_KEYS = 5000


def _udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lake rows read range by range, as a table function hands them to parallel readers. The ranges go from the smallest to the largest key of the table."""
    UDF.register(spark)
    lake = W.read(spark, sf_dir, "lineitem")
    lake.createOrReplaceTempView("ts_lake")
    least, most = lake.agg(F.min("l_orderkey"), F.max("l_orderkey")).first()
    up = max(most or 0, 0) // RANGE_KEYS + 1
    down = -least // RANGE_KEYS + 1 if (least or 0) < 0 else 0
    # Division cuts towards zero, so the ranges below zero are those above it mirrored, and zero itself is above.
    ranges = spark.sql(f"select * from key_ranges({up * RANGE_KEYS}, {up}) union all select -part, 1 - high, least(1 - low, 0) from key_ranges({down * RANGE_KEYS}, {down})")
    rows = read_lake(spark, "ts_lake", "l_returnflag = 'R'", ["l_orderkey"])
    # The range's number is an equality, so that many ranges do not make a nested loop.
    inside = (F.expr(f"l_orderkey div {RANGE_KEYS}") == F.col("part")) & (F.col("l_orderkey") >= F.col("low")) & (F.col("l_orderkey") < F.col("high"))
    return rows.join(ranges, inside).groupBy("part").agg(one())


add_session("udtf_remote_read", _udtf, "select cast(l_orderkey // 5000 as int) as part, count(*) as n from lineitem where l_returnflag = 'R' and l_orderkey < 20000 group by 1")

# Sources and sinks
for _f in ("parquet", "csv", "orc", "json"):

    def _trip(spark: SparkSession, sf_dir: str, fmt: str = _f) -> DataFrame:
        source = W.read(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_returnflag", F.col("l_quantity").cast("decimal(12,2)").alias("l_quantity"))
        return load(spark, store(source, shared_path(spark, fmt), fmt), fmt, source.schema)

    add_session(f"roundtrip_{_f}", _trip, "select l_orderkey, l_linenumber, l_returnflag, cast(l_quantity as decimal(12,2)) as l_quantity from lineitem")


def _bucketed(spark: SparkSession, sf_dir: str) -> DataFrame:
    name = f"ts_bucketed_{abs(hash(sf_dir))}"
    return bucketed_table(W.read(spark, sf_dir, "orders"), name, "o_custkey", 8, shared_path(spark, "bucketed")).groupBy("o_custkey").agg(one())


add_session("bucketed_scan", _bucketed, "select o_custkey, count(*) as n from orders group by 1")
add_session("covering_copy_scan", lambda spark, d: covering_copy(W.read(spark, d, "orders"), shared_path(spark, "covering"), ["o_custkey", "o_orderkey"], ["o_custkey"]).where("o_custkey < 20"), "select o_custkey, o_orderkey from orders where o_custkey < 20")


def _custom(spark: SparkSession, sf_dir: str) -> DataFrame:
    from twosite.sources import RemoteTable

    spark.dataSource.register(RemoteTable)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    schema = W.read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderpriority").schema
    paths = ",".join(p.removeprefix("file://") for p in W.read(spark, sf_dir, "orders").inputFiles())
    return spark.read.format("remote_table").schema(schema).load(paths).where("o_orderpriority = '1-URGENT'").select("o_orderkey", "o_custkey")


add_session("custom_datasource", _custom, "select o_orderkey, o_custkey from orders where o_orderpriority = '1-URGENT'")


# Streams
def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """`events` as a stream of four groups of files."""
    source = W.read(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return ST.file_stream(spark, ST.split_files(source, "event_id", 4, shared_path(spark, "events")), source.schema)


def _plain(df: DataFrame) -> DataFrame:
    return df.withColumn("start", F.col("start").cast("timestamp_ntz"))


add_session("stream_tumbling", lambda spark, d: _plain(ST.run_to_table(ST.tumbling(_events(spark, d), "ts", "1 day", "event_type"), "complete")), "select date_trunc('day', ts) as start, event_type, count(*) as n from events group by all")
add_session("stream_sliding", lambda spark, d: _plain(ST.run_to_table(ST.sliding(_events(spark, d), "ts", "2 days", "1 day"), "complete")),
    "select start, count(*) as n from (select date_trunc('day', ts) as start from events union all select date_trunc('day', ts) - interval 1 day from events) group by 1")
add_session("stream_session", lambda spark, d: _plain(ST.run_to_table(ST.sessions(_events(spark, d), "ts", "6 hours", "user_id"), "complete")),
    """select min(ts) as start, user_id, count(*) as n from (select *, sum(new) over (partition by user_id order by ts, event_id rows unbounded preceding) as s from
       (select *, case when ts < lag(ts) over (partition by user_id order by ts, event_id) + interval 6 hours then 0 else 1 end as new from events)) group by user_id, s""")  # fmt: skip


def _static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    people = W.read(spark, sf_dir, "customer").where("c_mktsegment = 'BUILDING'").select(F.col("c_custkey").alias("user_id"), "c_nationkey")
    joined = ST.filtered_static_join(_events(spark, sf_dir), people, "user_id", BloomSpec.for_keys(max(1, people.count()), family="quad31"))
    return ST.run_to_table(joined.select("event_id", "user_id", "c_nationkey"))


add_session("stream_static_bloom_join", _static_join, "select event_id, user_id, c_nationkey from events join customer on c_custkey = user_id where c_mktsegment = 'BUILDING'")


def _stream_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    views = _events(spark, sf_dir).where("event_type = 'view'").select(F.col("event_id").alias("view_id"), "user_id", "ts")
    buys = _events(spark, sf_dir).where("event_type = 'purchase'").select(F.col("event_id").alias("buy_id"), "user_id", F.col("ts").alias("bought"))
    return ST.run_to_table(ST.interval_join(views, buys, "user_id", "ts", "bought", "1 day", "40 days").select("view_id", "buy_id"))


add_session("stream_interval_join", _stream_pairs, "select a.event_id as view_id, b.event_id as buy_id from events a join events b on a.user_id = b.user_id and a.event_type = 'view' and b.event_type = 'purchase' and b.ts between a.ts and a.ts + interval 1 day")


def _stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    source = W.read(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    twice = source.unionByName(source.where("event_id % 3 = 0"))
    stream = ST.file_stream(spark, ST.split_files(twice, "event_id", 4, shared_path(spark, "twice")), source.schema)
    return ST.run_to_table(ST.dedup(stream, "ts", "60 days", "event_id").select("event_id", "user_id"))


add_session("stream_dedup", _stream_dedup, "select event_id, user_id from events")


def _stream_zigzag(spark: SparkSession, sf_dir: str) -> DataFrame:
    from twosite.model import DB, LAKE, JoinQuery, TwoSiteTable

    people = TwoSiteTable(W.read(spark, sf_dir, "customer"), DB, "c_custkey")
    query = lambda batch: JoinQuery(people, TwoSiteTable(batch, LAKE), [("c_custkey", "user_id")], {"c_mktsegment": "c_mktsegment"}, {}, "c_acctbal > 0", "event_type = 'click'", None, {"c_mktsegment": "c_mktsegment"})
    out = ST.zigzag_batches(_events(spark, sf_dir), query, BloomSpec(1 << 14, 2, "quad31"))
    return out.groupBy("c_mktsegment").agg(F.sum("n").alias("n"))


add_session("stream_zigzag_batches", _stream_zigzag, "select c_mktsegment, count(*) as n from events join customer on c_custkey = user_id where c_acctbal > 0 and event_type = 'click' group by 1")


def _late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Windows behind a watermark of two days: rows older than it when they come are dropped, and with the last batch open windows stay open. What is late is
    judged by the watermark with which the batch before began, so two batches come before the late rows."""
    source = W.read(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    path = shared_path(spark, "late")
    for part in (source.where("day(ts) > 5 and event_id % 2 = 0"), source.where("day(ts) > 5 and event_id % 2 = 1"), source.where("day(ts) <= 5")):
        part.coalesce(1).write.mode("append").parquet(path)
    stream = ST.file_stream(spark, path, source.schema).withWatermark("ts", "2 days")
    return _plain(ST.run_to_table(ST.tumbling(stream, "ts", "1 day")))


add_session("stream_late_rows", _late, """select date_trunc('day', ts) as start, count(*) as n from events where day(ts) > 5 group by 1
having date_trunc('day', ts) + interval 1 day <= (select max(ts) from events where day(ts) > 5) - interval 2 day""")


def _rolling(spark: SparkSession, sf_dir: str) -> DataFrame:
    # Map state needs a store with column families.
    with settings(spark, spark__sql__streaming__stateStore__providerClass="org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"):
        return ST.run_to_table(ST.rolling_keys(_events(spark, sf_dir), "user_id", "ts", 4, 60), "update")


# No user falls out in 60 days of 30, so the last batch has all users of each shard.
add_session("stream_rolling_keys", _rolling, "select cast(user_id % 4 as integer) as shard, count(distinct user_id) as keys from events group by 1")
