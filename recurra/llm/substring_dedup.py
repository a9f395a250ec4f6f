"""Substring dedup by hashing lines and their sentences.

A unit is a sentence of a line, or the whole line where it has one; every unit with a letter or digit counts, however short.
Units are normalised (compatibility forms, lower case, single spaces, no outer punctuation) and digested to 128 bits. A
digest's earliest occurrence in (doc_id, unit) order stays; every later one is a repeat. Repeats are given when they, with the
repeats next to them, hold at least ``passage`` words (0: all of them), so chance agreements of single short lines stay out
while lists and verses in short lines are found. In scripts without blanks, two letters count as a word. Removed spans keep
their offsets in the original text.

Null texts have no units; rows without a doc_id rank last. Rows with equal id and text are one row with one set of spans.
Ids may be of any type that has an order. No rows give no rows.
"""

from __future__ import annotations

import re
import struct
import unicodedata

import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from recurra.llm.common import arrow_map, slices
from recurra.operators.components import deal
from recurra.runtime.storage import cut

PASSAGE = 25  # words of a removed run
OUTER = " \t\r\x0b\x0c.,;:!?\"'()[]*#。！？、"
#: Scripts that are written without blanks.
UNSPACED = regex.compile(r"[\p{Han}\p{Hiragana}\p{Katakana}\p{Thai}\p{Lao}\p{Khmer}\p{Myanmar}]")
ENDS = re.compile(r"(?<=[.!?])(?=[ \t])|(?<=[。！？])")
SIGN = re.compile(r"[^\W_]")


def units(text: str | None):
    """(number, start, end, words, high, low) of each unit; offsets are code points."""
    k, at, text = 0, 0, text or ""
    ascii_, digest_of, pair = text.isascii(), xxhash.xxh3_128_digest, struct.Struct("<qq").unpack
    for line in text.split("\n"):
        for part in ENDS.split(line) if line else ():
            words = part.split()
            if words:
                plain, n = " ".join(words), len(words)
                if not ascii_ and not plain.isascii():
                    plain = unicodedata.normalize("NFKC", plain)
                    n += len(UNSPACED.findall(plain)) // 2
                plain = plain.lower().strip(OUTER)
                if SIGN.search(plain):
                    start = at + len(part) - len(part.lstrip())
                    yield k, start, start + len(part.strip()), n, *pair(digest_of(plain.encode()))
                    k += 1
            at += len(part)
        at += 1


def unit_table(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per unit: doc, row (a hash of the text, to tell rows with one id apart), unit, start, end, words, high, low."""
    names = ("unit", "start", "end", "words", "high", "low")

    def work(batch):
        ids, texts = batch.column(0), batch.column(1).to_pylist()
        for a, b in slices(texts):
            at, rows, found = [], [], []
            for i in range(a, b):
                own = list(units(texts[i]))
                if own:
                    at += [i] * len(own)
                    rows += [xxhash.xxh3_64_intdigest(texts[i]) >> 1] * len(own)
                    found += own
            columns = list(zip(*found, strict=True)) if found else [()] * 6
            yield {"doc": ids.take(pa.array(at, pa.int64())), "row": pa.array(rows, pa.int64())} | {n: pa.array(c, pa.int64() if n in ("high", "low") else pa.int32()) for n, c in zip(names, columns, strict=True)}

    kind = docs.schema[id_col].dataType.simpleString()
    return arrow_map(docs.select(F.col(id_col).alias("doc"), F.col(text_col).cast("string").alias("text")), work, f"doc {kind}, row long, unit int, start int, end int, words int, high long, low long")


def repeats(docs: DataFrame, passage: int = PASSAGE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, start, end, n_words, kept_doc_id, kept_start): the removed spans, runs of neighbouring repeats joined.

    Digests are grouped with partial sums, so a unit that every document holds is one row from each task;
    in the join that brings repeats back, the units of very frequent digests are dealt out.
    """
    table = unit_table(docs, id_col, text_col)
    rank = F.struct(F.col("doc").isNull().alias("last"), F.col("doc").alias("doc"), F.col("row").alias("row"), F.col("unit").alias("unit"), F.col("start").alias("start"))
    grouped = table.groupBy("high", "low").agg(F.count("*").alias("n"), F.min(rank).alias("first")).where("n > 1")
    known = cut(grouped.select("high", "low", "n", F.col("first.doc").alias("kept"), F.col("first.row").alias("kept_row"), F.col("first.unit").alias("kept_unit"), F.col("first.start").alias("kept_start")))
    met = deal(table, known, ["high", "low"], ["doc", "row", "unit"])
    same = F.col("doc").eqNullSafe(F.col("kept")) & (F.col("row") == F.col("kept_row")) & (F.col("unit") == F.col("kept_unit"))
    later = met.where(~same).select("doc", "row", "unit", "start", "end", "words", "kept", "kept_start")
    own = Window.partitionBy("doc", "row").orderBy("unit")
    once = later.withColumn("again", F.row_number().over(Window.partitionBy("doc", "row", "unit").orderBy("start"))).where("again = 1")
    run = once.withColumn("run", F.col("unit") - F.row_number().over(own))
    spans = run.groupBy("doc", "row", "run").agg(
        F.min("start").alias("start"), F.max("end").alias("end"), F.sum("words").alias("n_words"),
        F.min(F.struct("unit", "kept", "kept_start")).alias("source"),
    )
    return spans.where(F.col("n_words") >= passage).select(F.col("doc").alias(id_col), "start", "end", "n_words", F.col("source.kept").alias(f"kept_{id_col}"), F.col("source.kept_start").alias("kept_start"))


def strip(text: str, spans: list[tuple[int, int]]) -> str:
    """``text`` without the spans."""
    out, at = [], 0
    for a, b in sorted(spans):
        out.append(text[at : max(at, a)])
        at = max(at, b)
    return "".join([*out, text[at:]])


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
