"""SimHash near-duplicates through deletion-variant signatures.

A 64-bit fingerprint is cut into ``max_bits // 2 + 1`` segments. Two fingerprints within ``max_bits`` agree in one segment up
to one bit, so each segment is indexed as it is and with each single bit left out; when ``max_bits`` is even the last segment
needs the exact entry only. Entries are joined by equality and pairs verified by their differing bits. Entries that more
than ``cap`` fingerprints share are not paired up: for two bits their members meet at every value one bit away instead, where
a group holds at most 65 fingerprints, all within two bits of each other. Copies share a fingerprint and are carried as one.

Null and word-less texts have fingerprint zero and are linked like any other; shorter texts than a shingle give their whole
word sequence as one shingle. Repeated rows share a component. No rows give no rows.
"""

from __future__ import annotations

from collections.abc import Callable
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from recurra.llm.common import arrow_map, fresh_name, slices
from recurra.operators.components import components, spread
from recurra.runtime.storage import cut

SHINGLE = 3
MAX_BITS = 2
SEED = 42
CAP = 64
WITHIN = 4  # bits for which larger entries meet around values: 65 of them for two bits, 2081 for four
BLOCK = 100_000


def fingerprint(text: str | None, shingle: int = SHINGLE, seed: int = SEED) -> int:
    """Signed 64-bit SimHash over word shingles, repeats included, in blocks so that long texts need no more memory."""
    return of_words((text or "").encode().lower().split(), shingle, seed)


def of_words(words: list[bytes], shingle: int = SHINGLE, seed: int = SEED) -> int:
    """The fingerprint of a text whose words are known."""
    if not words:
        return 0
    ones, total, digest = np.zeros(64, np.int64), 0, xxhash.xxh64_intdigest
    last = max(1, len(words) - shingle + 1)
    for a in range(0, last, BLOCK):
        part = words[a : min(a + BLOCK, last) + shingle - 1]
        grams = zip(*(part[i:] for i in range(shingle)), strict=False) if len(words) >= shingle else [words]
        h = np.array([digest(b" ".join(g), seed) for g in grams], dtype="<u8")
        total += len(h)
        ones += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(ones * 2 > total, bitorder="little").view("<i8")[0])


def fingerprints(docs: DataFrame, shingle: int = SHINGLE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fp): one narrow pass over the texts."""

    def work(batch):
        ids, texts = batch.column(0), batch.column(1).to_pylist()
        for a, b in slices(texts):
            yield {id_col: ids.slice(a, b - a), "fp": pa.array([fingerprint(t, shingle) for t in texts[a:b]], pa.int64())}

    kind = docs.schema[id_col].dataType.simpleString()
    return arrow_map(docs.select(id_col, F.col(text_col).cast("string").alias("text")), work, f"`{id_col}` {kind}, fp long")


def entries(max_bits: int) -> tuple[Column, int]:
    """The index entries of ``fp``, and the number of exact ones; an entry is its number and the kept bits of one segment."""
    segments = max_bits // 2 + 1
    bounds = [64 * i // segments for i in range(segments + 1)]
    exact, left_out = [], []
    for s, (a, b) in enumerate(zip(bounds, bounds[1:], strict=False)):
        part = F.shiftrightunsigned("fp", a).bitwiseAND(F.lit((1 << (b - a)) - 1 if b - a < 64 else -1))
        exact.append((part, F.lit(0)))
        if s < segments - 1 or max_bits % 2:
            for i in range(b - a):
                left_out.append((part.bitwiseAND(F.lit(~(1 << i) if i < 63 else (1 << 63) - 1)), F.shiftrightunsigned(part, i).bitwiseAND(F.lit(1)).cast("int")))
    rows = [F.struct(F.lit(k).alias("entry"), v.alias("bits"), bit.alias("bit")) for k, (v, bit) in enumerate(exact + left_out)]
    return F.array(*rows), len(exact)


def links(fps: DataFrame, max_bits: int = MAX_BITS, cap: int = CAP) -> DataFrame:
    """(a, b) pairs of fingerprints within ``max_bits`` that connect everything that is linked; ``fps`` holds each fingerprint once.

    Entries with up to ``cap`` members give all their pairs. For up to WITHIN bits, the fingerprints of larger entries are
    joined to the least fingerprint around each value near them, which loses no connection; for more bits they give all
    their pairs too. All joins are by sorted shuffles: Spark sizes a table by its input, and the entries multiply after that.
    """
    array, exact = entries(max_bits)
    # Dealt out before they multiply, whatever number of partitions the small table came in.
    dealt = fps.select("fp").repartition(int(fps.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    index = dealt.select("fp", F.explode(array).alias("e")).select("fp", "e.*")
    full = index.groupBy("entry", "bits").agg(F.count("*").alias("n"), F.min("bit").alias("low"), F.max("bit").alias("high"))
    full = full.where((F.col("n") > 1) & ((F.col("entry") < exact) | (F.col("low") < F.col("high")))).select("entry", "bits", "n")
    met = cut(index.join(full.hint("merge"), ["entry", "bits"]))
    small = met.where(F.col("n") <= cap) if max_bits <= WITHIN else met
    a, b = small.alias("a"), small.alias("b")
    near = F.bit_count(F.col("a.fp").bitwiseXOR(F.col("b.fp"))) <= max_bits
    pairs = a.join(b.hint("merge"), (F.col("a.entry") == F.col("b.entry")) & (F.col("a.bits") == F.col("b.bits")) & (F.col("a.fp") < F.col("b.fp")) & near)
    pairs = pairs.select(F.col("a.fp").alias("a"), F.col("b.fp").alias("b"))
    if max_bits <= WITHIN:
        pairs = pairs.union(around(met.where(F.col("n") > cap).select("fp").distinct(), max_bits))
    return pairs.distinct()


def around(fps: DataFrame, max_bits: int) -> DataFrame:
    """(a, b): fingerprints within ``max_bits`` that connect all that are.

    Of two fingerprints within k bits, one lies within k // 2 of some value and the other within (k + 1) // 2. So each
    meets, at every value within the larger radius, the least fingerprint within the smaller one: k bits away at most.
    """
    near, far = max_bits // 2, (max_bits + 1) // 2
    masks = [sum(1 << b for b in bits) for n in range(far + 1) for bits in combinations(range(64), n)]
    signed = F.lit([m - (1 << 64) if m >> 63 else m for m in masks]).cast("array<long>")
    spread = fps.select("fp", F.explode(signed).alias("mask")).select("fp", F.col("fp").bitwiseXOR(F.col("mask")).alias("value"), (F.bit_count("mask") <= near).alias("near"))
    least = spread.where("near").groupBy("value").agg(F.min("fp").alias("least"))
    return spread.join(least.hint("merge"), "value").where("least != fp").select(F.col("least").alias("a"), F.col("fp").alias("b"))


def near_duplicates(docs: DataFrame, shingle: int = SHINGLE, max_bits: int = MAX_BITS, cap: int = CAP, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fp, component_id): ``component_id`` is the least doc_id that links of at most ``max_bits`` bits reach."""
    marked = cut(fingerprints(docs, shingle, id_col, text_col))
    first = cut(marked.groupBy("fp").agg(F.min(id_col).alias("first")))
    return named(marked, first, components(links(first, max_bits, cap), "a", "b"), id_col)


def named(marked: DataFrame, first: DataFrame, reached: DataFrame, id_col: str) -> DataFrame:
    """(id, fp, component_id) of ``marked`` (id, fp), from the least id of each fp and the (node, component) of linked ones.

    Copies share an fp and members a component, so both are looked up with heavy values dealt out.
    """
    part = cut(first.join(reached.withColumnRenamed("node", "fp").hint("merge"), "fp", "left").select("fp", "first", F.coalesce("component", "fp").alias("component")))
    least = part.groupBy("component").agg(F.min("first").alias("component_id"))
    names = cut(spread(part, "component", least, "fp").select("fp", "component_id"))
    return spread(marked.withColumn("_deal", F.monotonically_increasing_id()), "fp", names, "_deal").select(id_col, "fp", "component_id")


def one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", find: Callable[..., DataFrame] = near_duplicates, **names: float) -> DataFrame:
    """One row of each component that ``find`` gives of ``docs``, that with the least doc_id (null last, then by text hash), columns as they are."""
    key = fresh_name(docs.columns, "key")
    rows = docs.withColumn(key, F.struct(F.col(id_col).isNull().alias("none"), F.col(id_col).alias("id"), F.xxhash64(text_col).alias("h")))
    found = find(rows, id_col=key, text_col=text_col, **names)
    first = cut(found.where(F.col(key) == F.col("component_id")).select(F.col(f"{key}.none").alias("_none"), F.col(f"{key}.id").alias("_id"), F.col(f"{key}.h").alias("_h")))
    same = (F.col(f"{key}.h") == F.col("_h")) & F.col(f"{key}.id").eqNullSafe(F.col("_id"))
    kept = rows.join(first.hint("merge"), same, "left_semi")
    if first.count() > first.distinct().count():  # rows equal in id and text
        kept = kept.dropDuplicates([key])
    return kept.drop(key)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
