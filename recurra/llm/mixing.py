"""Mixing sources to target weights with hash-threshold histograms, in DataFrame operations only.

Target words are shared by weight and stop at ``max_repeat`` times a source's words, the excess going to the others by weight.
A source takes every document as often as its target holds all of its words, and once more the documents whose hash lies
below a threshold. The threshold comes from a histogram of words by source and leading hash digit; the bucket where the
budget ends is refined by the next digit, and no other, until it holds one document. Thresholds of growing budgets are
nested, so raising a target only adds documents below it; one document past the threshold, the one whose size is nearest to
what is left, tops the source up. Documents are never sorted and no group is gathered: only sources are ordered, and the
histogram bars of a source.

Null texts have no words; a null source is a source of its own, last in order. Rows with equal id and text share their fate.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from recurra.llm.common import WORD, text_or_empty
from recurra.runtime.storage import cut, small

WEIGHTS = (1, 2, 3)
MAX_REPEAT = 3
DIGIT_BITS = 8
DIGITS = 8


def word_count(text: Column) -> Column:
    return F.regexp_count(text, F.lit(WORD)).cast("long")


def ranked(groups: DataFrame) -> DataFrame:
    """``groups`` (one row per source) with ``place``, the source's place by code point, null last: numbered per range, then shifted."""
    n = int(groups.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranges = cut(groups.repartitionByRange(n, F.col("source").asc_nulls_last()).withColumn("_part", F.spark_partition_id()))
    counts = ranges.groupBy("_part").count()  # a row a partition
    shift = counts.select("_part", (F.sum("count").over(Window.orderBy("_part")) - F.col("count")).alias("_shift"))
    own = Window.partitionBy("_part").orderBy(F.col("source").asc_nulls_last())
    return ranges.withColumn("_own", F.row_number().over(own) - 1).join(shift, "_part").select("source", "source_size", (F.col("_own") + F.col("_shift")).alias("place"))


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, max_repeat: int = MAX_REPEAT) -> DataFrame:
    """(source, source_size, target). Each round caps what is above its limit and shares the rest again; sums only reach the driver."""
    groups = ranked(sizes.groupBy("source").agg(F.sum("size").alias("source_size")))
    weight = F.element_at(F.array(*map(F.lit, map(float, weights))), (F.col("place") % len(weights) + 1).cast("int"))
    groups = cut(groups.select("source", "source_size", weight.alias("weight"), (F.col("source_size") * float(max_repeat)).alias("most")))
    total = float(groups.agg(F.sum("source_size")).first()[0] or 0)
    each = 0.0
    while True:
        over = F.col("weight") * F.lit(each) > F.col("most")
        capped, free = groups.agg(F.sum(F.when(over, F.col("most"))), F.sum(F.when(~over, F.col("weight")))).first()
        raised = max(each, (total - (capped or 0.0)) / free) if free else each
        if raised <= each * (1 + 1e-15):
            break
        each = raised
    return groups.select("source", "source_size", F.least(F.col("weight") * F.lit(each), F.col("most")).alias("target"))


def digit(depth: int) -> Column:
    return F.shiftrightunsigned("hash", 64 - DIGIT_BITS * (depth + 1)).bitwiseAND(F.lit((1 << DIGIT_BITS) - 1))


def thresholds(sizes: DataFrame, plan: DataFrame) -> tuple[DataFrame, int]:
    """``plan`` (source, source_size, target) with ``copies`` for all documents and the ``edge`` where one more ends, and the edge's bits.

    Documents whose leading hash bits are below ``edge`` are taken once more; ``budget`` is what they leave over. Each depth adds a
    histogram of at most 256 buckets a source, over the documents of the boundary buckets only, until those hold one each.
    """
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    state = plan.withColumn("copies", F.floor(ratio).cast("long")).withColumn("budget", F.col("target") - F.col("copies") * F.col("source_size"))
    state = cut(state.withColumn("edge", F.lit(0).cast("long")))
    inside = sizes.where("size > 0").select("source", "hash", "size")
    keep = ["source", "source_size", "target", "copies", "budget", "edge"]
    none = F.struct(F.lit(0).cast("long").alias("before"), F.lit(0).cast("long").alias("digit"), F.lit(0).cast("long").alias("words"), F.lit(0).cast("long").alias("docs"))
    for depth in range(DIGITS):
        if depth:
            known = state.select(F.col("source").alias("_source"), F.col("edge").alias("_edge"))
            inside = inside.join(small(known), F.col("source").eqNullSafe(F.col("_source")) & (F.shiftrightunsigned("hash", 64 - DIGIT_BITS * depth) == F.col("_edge"))).select("source", "hash", "size")
        bars = inside.groupBy("source", digit(depth).alias("digit")).agg(F.sum("size").alias("words"), F.count("*").alias("docs"))
        run = Window.partitionBy("source").orderBy("digit")
        bars = bars.select(F.col("source").alias("_source"), F.struct((F.sum("words").over(run) - F.col("words")).alias("before"), "digit", "words", "docs").alias("bar"))
        met = state.select(*keep).join(bars, F.col("source").eqNullSafe(F.col("_source")) & (F.col("bar.before") <= F.col("budget")), "left")
        at = F.coalesce(F.max("bar"), none).alias("at")
        state = cut(
            met.groupBy(*keep).agg(at).select(
                "source", "source_size", "target", "copies", (F.col("budget") - F.col("at.before")).alias("budget"),
                F.shiftleft("edge", DIGIT_BITS).bitwiseOR(F.col("at.digit")).alias("edge"), F.col("at.words").alias("words"), F.col("at.docs").alias("docs"),
            )
        )
        if (state.agg(F.max("docs")).first()[0] or 0) <= 1:
            break
    return state.select("source", "source_size", "target", "copies", "budget", "edge"), DIGIT_BITS * (depth + 1)


def toppings(sizes: DataFrame, plan: DataFrame, bits: int) -> DataFrame:
    """``plan`` with ``top``: the hash of the one document at or past the edge whose size is nearest to what the budget has left.

    Null when leaving the rest out is nearer. One partial aggregate by source.
    """
    known = plan.select(F.col("source").alias("_source"), "edge", "budget")
    past = sizes.where("size > 0").join(small(known), F.col("source").eqNullSafe(F.col("_source")) & (unsigned(F.shiftrightunsigned("hash", 64 - bits)) >= unsigned(F.col("edge"))))
    near = F.struct(F.abs(F.col("size") - F.col("budget")).alias("off"), F.col("hash").alias("top"))
    best = past.groupBy("_source").agg(F.min(near).alias("best"))
    top = F.when(F.col("best.off") < F.col("budget"), F.col("best.top"))
    return plan.join(best, F.col("source").eqNullSafe(F.col("_source")), "left").select("source", "source_size", "target", "copies", "edge", top.alias("top"))


def unsigned(x: Column) -> Column:
    """An order-preserving shift of an unsigned 64-bit value into the signed range."""
    return x.bitwiseXOR(F.lit(-(1 << 63)))


def sized(docs: DataFrame, id_col: str, text_col: str, source_col: str) -> DataFrame:
    text = text_or_empty(text_col)
    return docs.select(F.col(id_col).alias("id"), F.col(source_col).cast("string").alias("source"), word_count(text).alias("size"), F.xxhash64(F.col(id_col), text).alias("hash"))


def budget(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, max_repeat: int = MAX_REPEAT) -> tuple[DataFrame, int]:
    """One row per source: size, target, copies for all, the edge of one more, and the topping document; and the edge's bits."""
    plan, bits = thresholds(sizes, targets(sizes, weights, max_repeat))
    return cut(toppings(sizes, plan, bits).withColumnRenamed("source", "_source")), bits


def copies(size: Column, hash_: Column, bits: int, max_repeat: int, plan: str = "") -> Column:
    """How often a document is taken, from its size, hash and its source's row of the plan."""
    below = unsigned(F.shiftrightunsigned(hash_, 64 - bits)) < unsigned(F.col(f"{plan}edge"))
    once_more = (size > 0) & (below | F.coalesce(hash_ == F.col(f"{plan}top"), F.lit(False)))
    return F.least(F.col(f"{plan}copies") + once_more.cast("long"), F.lit(max_repeat))


def mix(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, max_repeat: int = MAX_REPEAT, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """(doc_id, size, source_size, target, taken, times): how often the mix takes each document, whole documents only."""
    sizes = cut(sized(docs, id_col, text_col, source_col))
    plan, bits = budget(sizes, weights, max_repeat)
    rows = sizes.join(small(plan), F.col("source").eqNullSafe(F.col("_source")))
    times = copies(F.col("size"), F.col("hash"), bits, max_repeat)
    return rows.select(F.col("id").alias(id_col), "size", "source_size", "target", (F.col("size") * times).alias("taken"), times.alias("times"))


def apply(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, max_repeat: int = MAX_REPEAT, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """The rows of ``docs`` as often as the mix takes them, columns as they are; documents without words go. Texts are not shuffled."""
    plan, bits = budget(cut(sized(docs, id_col, text_col, source_col)), weights, max_repeat)
    text = text_or_empty("row." + text_col)
    rows = docs.select(F.struct(*(F.col(c) for c in docs.columns)).alias("row")).join(small(plan), F.col(f"row.{source_col}").cast("string").eqNullSafe(F.col("_source")))
    worded = F.when(text.rlike(WORD), 1).otherwise(0)
    times = copies(worded, F.xxhash64(F.col(f"row.{id_col}"), text), bits, max_repeat) * worded
    again = F.when(times > 0, F.array_repeat(F.lit(1), times.cast("int"))).otherwise(F.array().cast("array<int>"))
    return rows.select("row", F.explode(again).alias("_n")).select("row.*")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = mix(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "source", "text"))
    return found.select("doc_id", "size", "source_size", "target", "taken")
