"""Named queries of the relational, streaming and function surface around the recursive methods."""

from __future__ import annotations

from collections.abc import Callable
from datetime import timedelta
from uuid import uuid4

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from recurra.functions import udfs
from recurra.functions.hashing import sql_bucket
from recurra.model import dictionary_encode
from recurra.operators import joins
from recurra.runtime.storage import shared_dir
from recurra.sources import graph_sql as sql
from recurra.sources import graphs, readers
from recurra.streaming.closure import GrowingClosure, events_stream, run_to_table

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def add(name: str, f: Query, oracle: str | None = None) -> None:
    QUERIES[name] = f
    if oracle:
        ORACLES[name] = oracle


def scratch(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/recurra-{uuid4().hex}"


t = graphs.table
PARTS = sql.GRAPHS["part_dag"]


# Sources and sinks.
def round_trip(spark: SparkSession, sf: str, kind: str) -> DataFrame:
    path, e = scratch(spark), graphs.part_dag(spark, sf)
    if kind == "csv":
        e.write.option("header", True).csv(path)
        return readers.edges_csv(spark, path)
    if kind == "json":
        e.write.json(path)
        return readers.edges_json(spark, path)
    if kind == "text":
        e.select(F.concat_ws(" ", "src", "dst")).write.text(path)
        return readers.edges_text(spark, path)
    for k in range(2):
        readers.write_levels(e.where(F.col("src") % 2 == k), path, k)
    return spark.read.parquet(path).select("src", "dst")


for kind in ("csv", "json", "text"):
    add(f"src_edges_{kind}", lambda s, d, kind=kind: round_trip(s, d, kind), PARTS)
add("sink_roundtrip", lambda s, d: round_trip(s, d, "levels"), PARTS)
add("src_program_text", lambda s, d: _program(s, d), sql.closure(PARTS))
add("op_encode", lambda s, d: dictionary_encode(t(s, d, "part").select("p_brand"), "p_brand", "id").groupBy("p_brand").agg(F.countDistinct("id").alias("ids")), "SELECT p_brand, 1::BIGINT AS ids FROM part GROUP BY p_brand")


def _program(spark: SparkSession, sf: str) -> DataFrame:
    from recurra.datalog.evaluate import TRANSITIVE, evaluate

    path = scratch(spark)
    spark.createDataFrame([(TRANSITIVE["right"],)], "value string").coalesce(1).write.text(path)
    p = evaluate(readers.program_file(spark, path), {"E": graphs.part_dag(spark, sf)}).facts["P"]
    return p.select(F.col("a0").alias("src"), F.col("a1").alias("dst"))


# Projection and filters.
add(
    "op_filter_lineitem",
    lambda s, d: t(s, d, "lineitem").where(F.col("l_returnflag").isin("A", "R") & F.col("l_quantity").between(10, 12) & F.col("l_linestatus").eqNullSafe("F")).select("l_orderkey", "l_partkey", "l_quantity"),
    "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_returnflag IN ('A', 'R') AND l_quantity BETWEEN 10 AND 12 AND l_linestatus IS NOT DISTINCT FROM 'F'",
)
add("op_project_ids", lambda s, d: t(s, d, "customer").where(F.col("c_name").like("Customer%1")).select((F.col("c_nationkey") * 10**6 + F.col("c_custkey")).cast("long").alias("id")), "SELECT (c_nationkey * 1000000 + c_custkey)::BIGINT AS id FROM customer WHERE c_name LIKE 'Customer%1'")

# Joins.
JOINED = "SELECT o_orderkey, c_nationkey FROM orders JOIN customer ON c_custkey = o_custkey"
for hint in ("broadcast", "merge", "shuffle_hash"):
    add(f"op_join_{hint}", lambda s, d, h=hint: joins.hinted(t(s, d, "orders"), t(s, d, "customer"), F.col("c_custkey") == F.col("o_custkey"), h).select("o_orderkey", "c_nationkey"), JOINED)
add("op_join_salted", lambda s, d: joins.salted_join(t(s, d, "orders").select("o_orderkey", F.col("o_custkey").alias("k")), t(s, d, "customer").select(F.col("c_custkey").alias("k"), "c_nationkey"), "k", 4).select("o_orderkey", "c_nationkey"), JOINED)
rich = lambda s, d: t(s, d, "orders").where("o_totalprice > 400000").select(F.col("o_custkey").alias("c_custkey"))
add("op_semi", lambda s, d: t(s, d, "customer").join(rich(s, d), "c_custkey", "left_semi").select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 400000)")
add("op_anti", lambda s, d: t(s, d, "customer").join(rich(s, d), "c_custkey", "left_anti").select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_totalprice > 400000)")
add(
    "op_full",
    lambda s, d: t(s, d, "supplier").where("s_nationkey < 15").groupBy(F.col("s_nationkey").alias("k")).agg(F.count("*").alias("suppliers")).join(t(s, d, "customer").where("c_nationkey > 5").groupBy(F.col("c_nationkey").alias("k")).agg(F.count("*").alias("customers")), "k", "full").select(F.col("k").cast("long").alias("k"), "suppliers", "customers"),
    "SELECT coalesce(a.k, b.k)::BIGINT AS k, suppliers, customers FROM (SELECT s_nationkey AS k, count(*) AS suppliers FROM supplier WHERE s_nationkey < 15 GROUP BY 1) a FULL JOIN (SELECT c_nationkey AS k, count(*) AS customers FROM customer WHERE c_nationkey > 5 GROUP BY 1) b ON a.k = b.k",
)
add(
    "op_theta",
    lambda s, d: t(s, d, "nation").alias("a").join(t(s, d, "nation").alias("b"), (F.col("a.n_regionkey") == F.col("b.n_regionkey")) & (F.col("a.n_nationkey") < F.col("b.n_nationkey"))).select(F.col("a.n_name").alias("low"), F.col("b.n_name").alias("high")),
    "SELECT a.n_name AS low, b.n_name AS high FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey",
)
seconds = lambda c: F.unix_timestamp(F.col(c).cast("timestamp"))


def interval(spark: SparkSession, sf: str) -> DataFrame:
    e = t(spark, sf, "events").select("user_id", "event_id", "event_type", seconds("ts").alias("at"))
    clicks = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), "at")
    windows = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase"), (F.col("at") - 3600).alias("start"), F.col("at").alias("end"))
    return joins.interval_join(clicks, windows, "user_id", "at", "start", "end", 3600).select("user_id", "click", "purchase")


add("op_interval", interval, "SELECT a.user_id, a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND epoch(date_trunc('second', a.ts)) >= epoch(date_trunc('second', b.ts)) - 3600 AND epoch(date_trunc('second', a.ts)) < epoch(date_trunc('second', b.ts))")


def asof(spark: SparkSession, sf: str) -> DataFrame:
    e = t(spark, sf, "events").select("user_id", "event_id", "event_type", "ts")
    return joins.asof_join(e.where("event_type = 'purchase'").select("user_id", "event_id", "ts"), e.where("event_type = 'click'").select("user_id", F.col("ts").alias("clicked"), F.col("event_id").alias("click")), "user_id", "ts", "clicked", "click").select("event_id", "click")


add("op_asof", asof, "SELECT p.event_id, (SELECT max_by(c.event_id, c.ts) FROM events c WHERE c.user_id = p.user_id AND c.event_type = 'click' AND c.ts <= p.ts) AS click FROM events p WHERE p.event_type = 'purchase'")

# Aggregation.
add("op_group", lambda s, d: t(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"), F.count_if(F.col("l_tax") > 0.05).alias("taxed")), "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity) AS quantity, count_if(l_tax > 0.05)::BIGINT AS taxed FROM lineitem GROUP BY ALL")
add("op_distinct", lambda s, d: t(s, d, "orders").select("o_orderstatus", "o_orderpriority").distinct(), "SELECT DISTINCT o_orderstatus, o_orderpriority FROM orders")
total = lambda df: df.agg(F.count("*").alias("n"))
add("op_cube", lambda s, d: total(t(s, d, "orders").cube("o_orderstatus", "o_orderpriority")), "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
add("op_rollup", lambda s, d: total(t(s, d, "orders").rollup("o_orderstatus", "o_orderpriority")), "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
add("op_grouping_sets", lambda s, d: total(t(s, d, "orders").groupingSets([["o_orderstatus"], ["o_orderpriority"]], "o_orderstatus", "o_orderpriority")), "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))")
add("op_pivot", lambda s, d: t(s, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count("o_orderkey")), "SELECT o_orderpriority, nullif(count_if(o_orderstatus = 'F'), 0)::BIGINT AS F, nullif(count_if(o_orderstatus = 'O'), 0)::BIGINT AS O, nullif(count_if(o_orderstatus = 'P'), 0)::BIGINT AS P FROM orders GROUP BY o_orderpriority")
add("op_approx", lambda s, d: t(s, d, "lineitem").agg((F.abs(F.approx_count_distinct("l_partkey", 0.01) / F.countDistinct("l_partkey") - 1) < 0.05).alias("near")), "SELECT true AS near")
add("op_collect", lambda s, d: t(s, d, "nation").groupBy("n_regionkey").agg(F.concat_ws(",", F.array_sort(F.collect_set("n_name"))).alias("names")), "SELECT n_regionkey, string_agg(DISTINCT n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY n_regionkey")

# Windows, order, top.
by_customer = lambda: Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
add("op_rank", lambda s, d: t(s, d, "orders").select("o_orderkey", F.row_number().over(by_customer()).alias("rn"), F.rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")).alias("r"), F.dense_rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")).alias("dr"), F.ntile(3).over(by_customer()).alias("third")), "SELECT o_orderkey, (row_number() OVER w)::INT AS rn, (rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority))::INT AS r, (dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority))::INT AS dr, (ntile(3) OVER w)::INT AS third FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
add("op_lead_edges", graphs.order_next, sql.GRAPHS["order_next"])
add("op_running", lambda s, d: t(s, d, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(by_customer().rowsBetween(Window.unboundedPreceding, 0)), 2).alias("upto"), F.first("o_orderkey").over(by_customer()).alias("first")), "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS upto, first_value(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS first FROM orders")
add("op_range_frame", lambda s, d: t(s, d, "part").select("p_partkey", F.count("*").over(Window.partitionBy("p_brand").orderBy(F.col("p_size").cast("long")).rangeBetween(-3, 3)).alias("n")), "SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 3 PRECEDING AND 3 FOLLOWING) AS n FROM part")
add("op_topk_degree", lambda s, d: graphs.page_links(s, d).groupBy("src").agg(F.count("*").alias("degree")).orderBy(F.desc("degree"), "src").limit(10), f"SELECT src, count(*) AS degree FROM ({sql.GRAPHS['page_links']}) GROUP BY src ORDER BY degree DESC, src LIMIT 10")
add("op_topk_group", lambda s, d: joins.topk(t(s, d, "supplier").select("s_nationkey", "s_suppkey", "s_acctbal"), "s_nationkey", [F.desc("s_acctbal"), F.col("s_suppkey")], 2).select("s_nationkey", "s_suppkey"), "SELECT s_nationkey, s_suppkey FROM supplier QUALIFY row_number() OVER (PARTITION BY s_nationkey ORDER BY s_acctbal DESC, s_suppkey) <= 2")

# Sets.
one = lambda s, d: t(s, d, "orders").select(F.col("o_custkey").alias("k"))
two = lambda s, d: t(s, d, "lineitem").select(F.col("l_partkey").alias("k"))
A, B = "SELECT o_custkey AS k FROM orders", "SELECT l_partkey AS k FROM lineitem"
for name, f, word in (
    ("union", lambda a, b: a.unionByName(b).distinct(), "UNION"), ("union_all", lambda a, b: a.unionByName(b), "UNION ALL"), ("intersect", lambda a, b: a.intersect(b), "INTERSECT"),
    ("intersect_all", lambda a, b: a.intersectAll(b), "INTERSECT ALL"), ("except", lambda a, b: a.subtract(b), "EXCEPT"), ("except_all", lambda a, b: a.exceptAll(b), "EXCEPT ALL"),
):
    add(f"op_{name}", lambda s, d, f=f: f(two(s, d), one(s, d)), f"{B} {word} {A}")

# Functions.
add("op_page_links", graphs.page_links, sql.GRAPHS["page_links"])
add("op_strings", lambda s, d: t(s, d, "part").select("p_partkey", F.lower("p_name").alias("low"), F.split_part("p_type", F.lit(" "), F.lit(1)).alias("first"), F.length("p_name").cast("long").alias("n"), F.md5("p_brand").alias("h")), "SELECT p_partkey, lower(p_name) AS low, split_part(p_type, ' ', 1) AS first, length(p_name) AS n, md5(p_brand) AS h FROM part")
add("op_dates", lambda s, d: t(s, d, "orders").groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month")).agg(F.count("*").alias("n"), F.max(F.datediff(F.col("o_orderdate"), F.lit("1992-01-01").cast("date"))).cast("long").alias("days")), "SELECT strftime(o_orderdate, '%Y-%m') AS month, count(*) AS n, max(date_diff('day', DATE '1992-01-01', o_orderdate::DATE))::BIGINT AS days FROM orders GROUP BY 1")
add("op_bits", lambda s, d: t(s, d, "orders").select("o_orderkey", F.shiftright("o_orderkey", 3).alias("s"), F.col("o_orderkey").bitwiseAND(F.lit(7)).alias("a"), F.pmod(-F.col("o_orderkey"), F.lit(10)).alias("p"), F.greatest("o_orderkey", "o_custkey").alias("g")), "SELECT o_orderkey, o_orderkey >> 3 AS s, o_orderkey & 7 AS a, ((-o_orderkey % 10) + 10) % 10 AS p, greatest(o_orderkey, o_custkey) AS g FROM orders")
add("op_arrays", lambda s, d: t(s, d, "nation").select("n_nationkey", F.aggregate(F.transform(F.filter(F.sequence(F.lit(0), F.col("n_nationkey")), lambda x: x % 2 == 0), lambda x: x * x), F.lit(0), lambda a, x: a + x).cast("long").alias("squares")), "SELECT n_nationkey, coalesce(list_sum(list_transform(list_filter(range(n_nationkey + 1), lambda x: x % 2 = 0), lambda x: x * x)), 0)::BIGINT AS squares FROM nation")
add("op_maps", lambda s, d: t(s, d, "customer").groupBy("c_nationkey").agg(F.map_from_entries(F.array_sort(F.collect_set(F.struct("c_mktsegment", F.length("c_mktsegment").alias("n"))))).alias("m")).select("c_nationkey", F.size("m").cast("long").alias("n"), F.coalesce(F.col("m")["BUILDING"], F.lit(0)).cast("long").alias("b")), "SELECT c_nationkey, count(DISTINCT c_mktsegment) AS n, coalesce(max(CASE WHEN c_mktsegment = 'BUILDING' THEN 8 END), 0)::BIGINT AS b FROM customer GROUP BY c_nationkey")
add("op_json", lambda s, d: t(s, d, "events").select("event_id", F.from_json("props", "k int")["k"].cast("long").alias("k"), F.get_json_object("props", "$.k").alias("text")), "SELECT event_id, (props::JSON ->> 'k')::BIGINT AS k, props::JSON ->> 'k' AS text FROM events")
add("udf_bucket", lambda s, d: t(s, d, "orders").groupBy(udfs.md5_bucket("o_orderkey").alias("task")).agg(F.count("*").alias("n")), f"SELECT {sql_bucket('o_orderkey', 6)} AS task, count(*) AS n FROM orders GROUP BY ALL")
legs = lambda s, d: graphs.part_dag(s, d).select("src", F.col("dst").alias("mid"), (F.col("src") % 7).alias("a")).join(graphs.part_dag(s, d).select(F.col("src").alias("mid"), "dst", (F.col("dst") % 5).alias("b")), "mid")
LEGS = f"SELECT a.src, b.dst, min(a.src % 7 + b.dst % 5)::BIGINT AS dist FROM ({PARTS}) a JOIN ({PARTS}) b ON a.dst = b.src GROUP BY ALL"
add("udaf_min_plus", lambda s, d: legs(s, d).groupBy("src", "dst").agg(udfs.least_sum("a", "b").alias("dist")), LEGS)
add("op_min_plus", lambda s, d: udfs.min_plus(legs(s, d), ["src", "dst"]), LEGS)


def expand(spark: SparkSession, sf: str) -> DataFrame:
    udfs.register(spark)
    graphs.table(spark, sf, "nation").select("n_nationkey").createOrReplaceTempView("recurra_nation")
    return spark.sql("SELECT n.n_nationkey, b.bucket FROM recurra_nation n, LATERAL expand_bits(n.n_nationkey, 5, 4) b")


add("udtf_expand", expand, "SELECT n_nationkey, b::INT AS bucket FROM nation, (SELECT unnest(range(16)) AS b) WHERE (b & 5) = (n_nationkey & 5)")


def small_closures(spark: SparkSession, sf: str) -> DataFrame:
    udfs.register(spark)
    chains = graphs.turn_next(spark, sf).groupBy(F.floor(F.col("src") / 100).alias("conv")).agg(F.collect_list("src").alias("s"), F.collect_list("dst").alias("d"))
    chains.createOrReplaceTempView("recurra_chains")  # a conversation's turns: few by nature
    return spark.sql("SELECT c.src, c.dst FROM recurra_chains g, LATERAL small_closure(g.s, g.d) c")


add("udtf_closure", small_closures, sql.CHAINS["turn_next"])


# Streams.
def closure_batches(spark: SparkSession, sf: str) -> DataFrame:
    """The chain of turns in five files, the third of them twice."""
    base, e = scratch(spark), graphs.turn_next(spark, sf).withColumn("k", F.floor(F.col("src") / 100) % 5)
    for k in (0, 1, 2, 2, 3, 4):
        e.where(F.col("k") == k).select("src", "dst").coalesce(1).write.mode("append").parquet(f"{base}/in")
    grown = GrowingClosure(spark, f"{base}/out")
    grown.follow(f"{base}/in", f"{base}/state")
    grown.add(e.select("src", "dst"), 0)  # a batch number that is known: ignored
    return grown.read()


add("st_closure_batches", closure_batches, sql.CHAINS["turn_next"])


def by_day(spark: SparkSession, sf: str) -> str:
    """Event files by day, in order of time."""
    base = scratch(spark)
    e = t(spark, sf, "events").withColumn("day", F.to_date("ts"))
    e.repartitionByRange(4, "ts").sortWithinPartitions("ts").drop("day").write.parquet(f"{base}/in")
    return base


def bucketed(spark: SparkSession, sf: str) -> DataFrame:
    """Two tables bucketed by the shared key, joined without a shuffle."""
    orders, lines = (f"recurra_{uuid4().hex}" for _ in range(2))
    readers.write_bucketed(t(spark, sf, "orders").select(F.col("o_orderkey").alias("k"), "o_custkey"), orders, "k", 4)
    readers.write_bucketed(t(spark, sf, "lineitem").select(F.col("l_orderkey").alias("k"), "l_partkey"), lines, "k", 4)
    joined = spark.table(orders).join(spark.table(lines).hint("merge"), "k")
    return joined.groupBy("o_custkey").agg(F.count("*").alias("n"), F.sum("l_partkey").alias("parts"))


add("sink_bucketed", bucketed, "SELECT o_custkey, count(*) AS n, sum(l_partkey)::BIGINT AS parts FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_custkey")


def reported(spark: SparkSession, sf: str) -> DataFrame:
    """A report as one JSON file, read again."""
    path = f"{scratch(spark)}/report"
    readers.write_report(t(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.count("*").alias("n")), path)
    return spark.read.schema("l_returnflag string, n long").json(path)


add("sink_report", reported, "SELECT l_returnflag, count(*) AS n FROM lineitem GROUP BY l_returnflag")


def streamed_degrees(spark: SparkSession, sf: str) -> DataFrame:
    """Out-degrees of an edge stream, kept up over its files."""
    base = scratch(spark)
    graphs.part_dag(spark, sf).repartition(3).write.parquet(f"{base}/in")
    stream = readers.edges_stream(spark, f"{base}/in").groupBy("src").agg(F.count("*").alias("degree"))
    return run_to_table(stream, f"recurra_{uuid4().hex}", f"{base}/state", "complete")


add("st_edges", streamed_degrees, f"SELECT src, count(*) AS degree FROM ({sql.GRAPHS['part_dag']}) GROUP BY src")


def windowed(spark: SparkSession, sf: str, window, keys: list[str], columns: list) -> DataFrame:
    base = by_day(spark, sf)
    stream = events_stream(spark, f"{base}/in", 100).withWatermark("ts", "60 days").groupBy(window, *keys).agg(F.count("*").alias("n"))
    return run_to_table(stream, f"recurra_{uuid4().hex}", f"{base}/state", "complete").select(*columns)


hour = lambda c: F.unix_timestamp(c).cast("long")
add("st_tumbling", lambda s, d: windowed(s, d, F.window("ts", "1 day").alias("w"), ["event_type"], [hour("w.start").alias("start"), "event_type", "n"]), "SELECT epoch(date_trunc('day', ts))::BIGINT AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
add("st_sliding", lambda s, d: windowed(s, d, F.window("ts", "2 days", "1 day").alias("w"), [], [hour("w.start").alias("start"), "n"]), "SELECT epoch(date_trunc('day', ts))::BIGINT - k * 86400 AS start, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY ALL")
add("st_session", lambda s, d: windowed(s, d, F.session_window("ts", "12 hours").alias("w"), ["user_id"], ["user_id", hour("w.start").alias("start"), "n"]), """WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 12 HOUR THEN 0 ELSE 1 END AS cut FROM events),
s AS (SELECT user_id, ts, sum(cut) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, epoch(date_trunc('second', min(ts)))::BIGINT AS start, count(*) AS n FROM s GROUP BY user_id, k""")


def late(spark: SparkSession, sf: str) -> DataFrame:
    """Rows that come three days late are dropped, by one day's watermark; the rest are counted."""
    base = scratch(spark)
    e = t(spark, sf, "events").drop("props")
    newest = e.agg(F.max("ts")).first()[0]
    old = e.where(F.col("ts") < F.lit(newest - timedelta(days=3)))
    e.coalesce(1).write.mode("append").parquet(f"{base}/in")
    first = events_stream(spark, f"{base}/in", 1).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n"))
    run = lambda: first.writeStream.foreachBatch(lambda df, k: df.select(hour("w.start").alias("start"), "n").write.mode("append").parquet(f"{base}/out")).outputMode("append").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start().awaitTermination()
    run()
    old.coalesce(1).write.mode("append").parquet(f"{base}/in")
    run()
    return spark.read.schema("start long, n long").parquet(f"{base}/out")


add("st_late", late, "SELECT epoch(date_trunc('day', ts))::BIGINT AS start, count(*) AS n FROM events WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 DAY FROM events) GROUP BY ALL")


def dedupe(spark: SparkSession, sf: str) -> DataFrame:
    base = by_day(spark, sf)
    t(spark, sf, "events").coalesce(1).write.mode("append").parquet(f"{base}/in")
    stream = events_stream(spark, f"{base}/in", 100).select("event_id", "ts", "event_type").withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type")
    return run_to_table(stream, f"recurra_{uuid4().hex}", f"{base}/state")


add("st_dedupe", dedupe, "SELECT event_id, event_type FROM events")


def keyed_state(spark: SparkSession, sf: str) -> DataFrame:
    """Running maximum and count of each user's values, kept between micro-batches."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    base = by_day(spark, sf)

    def update(key, frames, state):
        n, most = state.get if state.exists else (0, float("-inf"))
        for f in frames:
            n, most = n + len(f), max(most, f["value"].max())
        state.update((int(n), float(most)))
        yield pd.DataFrame({"user_id": [key[0]], "n": [int(n)], "most": [float(most)]})

    stream = events_stream(spark, f"{base}/in", 1).groupBy("user_id").applyInPandasWithState(update, "user_id long, n long, most double", "n long, most double", "update", GroupStateTimeout.NoTimeout)
    found = run_to_table(stream, f"recurra_{uuid4().hex}", f"{base}/state", "update")
    return found.groupBy("user_id").agg(F.max("n").alias("n"), F.max("most").alias("most"))


add("st_state", keyed_state, "SELECT user_id, count(*) AS n, max(value) AS most FROM events GROUP BY user_id")
