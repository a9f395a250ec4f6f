"""Graphs derived from the given tables; every function takes (spark, sf_dir) and returns distinct (src, dst)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

REGION, NATION, CUSTOMER, SUPPLIER, ORDER = (k * 10**9 for k in range(1, 6))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _successor(df: DataFrame, group: list[str], order: list[str], node: str) -> DataFrame:
    w = Window.partitionBy(*group).orderBy(*order)
    return df.select(F.col(node).alias("src"), F.lead(node).over(w).alias("dst")).where("dst is not null")


def turn_next(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each turn of a conversation to its next one; node = conv_id * 100 + turn."""
    t = table(spark, sf_dir, "conversations").select("conv_id", "turn").distinct()
    a, b = t.alias("a"), t.alias("b")
    node = lambda s: (F.col(f"{s}.conv_id") * 100 + F.col(f"{s}.turn")).cast("long")
    return a.join(b, (F.col("a.conv_id") == F.col("b.conv_id")) & (F.col("a.turn") + 1 == F.col("b.turn"))).select(node("a").alias("src"), node("b").alias("dst"))


def order_next(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each order to the same customer's next one by date and key."""
    return _successor(table(spark, sf_dir, "orders"), ["o_custkey"], ["o_orderdate", "o_orderkey"], "o_orderkey")


def event_next(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event to the same user's next one by time and id."""
    return _successor(table(spark, sf_dir, "events"), ["user_id"], ["ts", "event_id"], "event_id")


def part_dag(spark: SparkSession, sf_dir: str, least: int = 45) -> DataFrame:
    """Parts in one order, both in quantity ``least`` or more, from the smaller key to the larger: acyclic."""
    t = table(spark, sf_dir, "lineitem").where(F.col("l_quantity") >= least).select("l_orderkey", "l_partkey").distinct()
    a, b = t.select("l_orderkey", F.col("l_partkey").alias("src")), t.select("l_orderkey", F.col("l_partkey").alias("dst"))
    return a.join(b, "l_orderkey").where("src < dst").select("src", "dst").distinct()


def handoff(spark: SparkSession, sf_dir: str, least: int = 120) -> DataFrame:
    """Purchases of ``least`` or more in order of time: a user to the next one's user, if another.

    Days are ordered apart and their ends stitched, so no task sorts all purchases.
    """
    t = table(spark, sf_dir, "events").where((F.col("event_type") == "purchase") & (F.col("value") >= least))
    t = t.select("user_id", "ts", "event_id", F.to_date("ts").alias("day"))
    w = Window.partitionBy("day").orderBy("ts", "event_id")
    within = t.select("user_id", "day", F.lead("user_id").over(w).alias("next"))
    ends = t.groupBy("day").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("first"), F.max_by("user_id", F.struct("ts", "event_id")).alias("last"))
    days = ends.select("first", "last", F.lead("first").over(Window.orderBy("day")).alias("next"))  # one row a day
    both = within.where("next is not null").select(F.col("user_id").alias("src"), F.col("next").alias("dst")).union(days.where("next is not null").select("last", "next"))
    return both.where("src <> dst").distinct()


def supplier_pass(spark: SparkSession, sf_dir: str, least: int = 49) -> DataFrame:
    """Per part, the supplier of each large line to that of the next by date and keys, if another."""
    t = table(spark, sf_dir, "lineitem").where(F.col("l_quantity") >= least)
    return _successor(t, ["l_partkey"], ["l_shipdate", "l_orderkey", "l_linenumber", "l_suppkey"], "l_suppkey").where("src <> dst").distinct()


def plain_word(c: Column) -> Column:
    return F.lower(F.regexp_replace(c, "[.,]", ""))


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A page to every other page whose title starts with a word that the page links to."""
    t = table(spark, sf_dir, "pages")
    words = t.select(F.col("page_id").alias("src"), F.explode(F.regexp_extract_all("html", F.lit(r'href="/([^"]*)"'), F.lit(1))).alias("w")).select("src", plain_word(F.col("w")).alias("w")).distinct()
    titles = t.select(F.col("page_id").alias("dst"), plain_word(F.regexp_extract("html", r"<h1>\s*([^\s<]+)", 1)).alias("w")).where("w <> ''")
    return words.join(titles, "w").where("src <> dst").select("src", "dst").distinct()


def nation_trade(spark: SparkSession, sf_dir: str, top: int | None = None) -> DataFrame:
    """Supplier nation to customer nation over all lines; ``top`` keeps the customer nations with most lines."""
    pairs = trade_lines(spark, sf_dir)
    if top is not None:
        w = Window.partitionBy("src").orderBy(F.col("n").desc(), "dst")
        pairs = pairs.withColumn("k", F.row_number().over(w)).where(F.col("k") <= top)
    return pairs.select("src", "dst")


def trade_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(src, dst, n): lines from a supplier nation to a customer nation."""
    line = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey")
    supplier = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").cast("long").alias("src"))
    order = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    customer = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").cast("long").alias("dst"))
    return line.join(supplier, "l_suppkey").join(order, "l_orderkey").join(customer, "o_custkey").groupBy("src", "dst").agg(F.count("*").alias("n"))


def geo_tree(spark: SparkSession, sf_dir: str, orders: bool = False) -> DataFrame:
    """Region to nation to customer and supplier, optionally to order; ids carry their level."""
    nation, customer, supplier = (table(spark, sf_dir, n) for n in ("nation", "customer", "supplier"))
    pair = lambda df, a, pa, b, pb: df.select((F.col(a).cast("long") + pa).alias("src"), (F.col(b).cast("long") + pb).alias("dst"))
    tree = pair(nation, "n_regionkey", REGION, "n_nationkey", NATION).union(pair(customer, "c_nationkey", NATION, "c_custkey", CUSTOMER)).union(pair(supplier, "s_nationkey", NATION, "s_suppkey", SUPPLIER))
    return tree.union(pair(table(spark, sf_dir, "orders"), "o_custkey", CUSTOMER, "o_orderkey", ORDER)) if orders else tree


def copy_cluster(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents of equal text, linked to the least of them in both directions."""
    t = table(spark, sf_dir, "documents").select("doc_id", F.md5("text").alias("h"))
    least = t.groupBy("h").agg(F.min("doc_id").alias("low"))
    pairs = t.join(least, "h").where("doc_id <> low").select(F.col("doc_id").alias("src"), F.col("low").alias("dst"))
    return pairs.union(pairs.select(F.col("dst").alias("src"), F.col("src").alias("dst")))


def nearest_neighbour(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each vector to the most similar other one of its label (cosine to six digits, ties by lower id): for small tables."""
    x = F.transform("embedding", lambda v: v.cast("double"))
    t = table(spark, sf_dir, "embeddings").select("vec_id", "label", x.alias("x"))
    dot = lambda p, q: F.aggregate(F.zip_with(p, q, lambda u, v: u * v), F.lit(0.0), lambda s, v: s + v)
    t = t.withColumn("norm", F.sqrt(dot("x", "x")))
    a, b = t.alias("a"), t.alias("b")
    near = F.round(dot("a.x", "b.x") / (F.col("a.norm") * F.col("b.norm")), 6)
    pairs = a.join(b, (F.col("a.label") == F.col("b.label")) & (F.col("a.vec_id") != F.col("b.vec_id"))).select(F.col("a.vec_id").alias("src"), F.col("b.vec_id").alias("dst"), near.alias("near"))
    return pairs.groupBy("src").agg(F.min_by("dst", F.struct(-F.col("near"), F.col("dst"))).alias("dst"))


def three_way(spark: SparkSession, sf_dir: str, least: int = 45) -> dict[str, DataFrame]:
    """Q(x, z): customer, order; R(z, w): order, part; S(w, y): part, supplier, of lines in quantity ``least`` or more."""
    line = table(spark, sf_dir, "lineitem").where(F.col("l_quantity") >= least)
    col = lambda df, a, b, x, y: df.select(F.col(a).alias(x), F.col(b).alias(y)).distinct()
    return {
        "Q": col(table(spark, sf_dir, "orders"), "o_custkey", "o_orderkey", "x", "z"),
        "R": col(line, "l_orderkey", "l_partkey", "z", "w"),
        "S": col(line, "l_partkey", "l_suppkey", "w", "y"),
    }
