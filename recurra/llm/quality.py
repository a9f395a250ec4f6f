"""Quality rules with tokeniser fertility.

One pass measures each whole text: the base counts, and by public vocabularies the characters per token, the share of bytes
that a byte-fallback vocabulary spells out, and the entropy of the tokens over its greatest value for their number. A
document is rejected when a measure leaves the band of its cell: script, language and length class, since all three measures
narrow with length. Bands are the median and WIDTH robust deviations to either side, from exact histograms over all documents
that pass the base rules. A cell's edges are drawn, with the weight of SHRINK documents, towards the outer TAIL of its script
and length class over all languages, and those towards the outer tails of all documents: cells of any size are judged, and no
size makes a step.

A document with passages in another language lies between the languages in its characters per token: the upper edge of that
measure is the greatest one of the script's languages, and where the tokens are more varied than usual, as such passages make
them, the lower edge is the least one. Garbled text lies below that too.

Null texts count as empty (no words: they fail the base rules). Repeated rows are judged alike. No rows give no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from recurra.llm.bpe import WholeTexts, resolve
from recurra.llm.common import SPACES, arrow_map, fresh_name, slices
from recurra.runtime.storage import cut, small

TOKENIZER = "byte_bpe_50k.json"
FALLBACK = "piece_bpe_32k.model"
SYMBOLS = "#*$%&|<>"
LEAST_WORDS = 50
MOST_REPEATED = 50  # per cent
WIDTH = 5.0
SHRINK = 10
TAIL = 0.02
#: Bin width of each measure, and its least robust deviation.
FLOOR = {"chars_per_token": 0.03, "byte_share": 0.01, "entropy": 0.01}
BINS = {"chars_per_token": 1 / 128, "byte_share": 1 / 128, "entropy": 1 / 256}


def repeated_words(words: list[bytes], window: int = 3) -> int:
    """Words inside windows that occur twice or more in the text."""
    if len(words) <= window:
        return 0
    grams = [words[i:] for i in range(window)]
    if len(set(zip(*grams, strict=False))) == len(words) - window + 1:
        return 0
    number: dict[tuple[bytes, ...], int] = {}
    ids = np.fromiter((number.setdefault(g, len(number)) for g in zip(*grams, strict=False)), np.int64, len(words) - window + 1)
    again = np.flatnonzero(np.bincount(ids)[ids] > 1)
    mark = np.zeros(len(words), bool)
    for k in range(window):
        mark[again + k] = True
    return int(mark.sum())


def repeated_lines(text: str) -> int:
    lines = [x for x in text.split("\n") if x.strip(SPACES)]
    return len(lines) - len(set(lines))


class ByteFallback:
    """Bytes of each character that the vocabulary can only spell byte by byte, asked once per character."""

    _loaded: dict[str, ByteFallback] = {}

    def __init__(self, name: str):
        import sentencepiece

        self.pieces = sentencepiece.SentencePieceProcessor(model_file=resolve(name))
        self.cost: dict[str, int] = {}

    @classmethod
    def load(cls, name: str) -> ByteFallback:
        if name not in cls._loaded:
            cls._loaded[name] = cls(name)
        return cls._loaded[name]

    def bytes(self, text: str) -> int:
        total = 0
        for c in () if text.isascii() else set(text):
            if c not in self.cost:
                self.cost[c] = 0 if c.isascii() else sum(self.pieces.is_byte(i) for i in self.pieces.encode(c))
            if self.cost[c]:
                total += self.cost[c] * text.count(c)
        return total


def entropy(packed: bytes) -> float:
    n = len(packed) // 4
    if n < 2:
        return 0.0
    p = np.unique(np.frombuffer(packed, "<u4"), return_counts=True)[1] / n
    return float(-(p * np.log2(p)).sum() / np.log2(n))


KIND = "struct<lang:string,script:string,n_words:bigint,word_chars:bigint,n_symbols:bigint,n_dup_lines:bigint,n_repeat_words:bigint,chars_per_token:double,byte_share:double,entropy:double>"


def measures(docs: DataFrame, keep: list[str], tokenizer: str = TOKENIZER, fallback: str = FALLBACK, text_col: str = "text", lang_col: str = "lang", name: str = "m") -> DataFrame:
    """The columns ``keep`` and a struct ``name`` of language, script, base counts and the three measures; one narrow pass."""
    kept = [f for f in docs.schema if f.name in keep]
    lang = F.col(lang_col).cast("string") if lang_col in docs.columns else F.lit(None).cast("string")
    names = [f.name for f in kept]
    rows = docs.select(*(F.col(f"`{n}`") for n in names), F.col(text_col).cast("string").alias(fresh_name(names, "_text")), lang.alias(fresh_name(names, "_lang")))

    def work(batch):
        texts, langs = batch.column(len(kept)).to_pylist(), batch.column(len(kept) + 1)
        table, spelt = WholeTexts.load(tokenizer), ByteFallback.load(fallback)
        for a, b in slices(texts):
            out: dict[str, list] = {k: [] for k in ("script", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", *BINS)}
            for text, packed in zip((t or "" for t in texts[a:b]), table.packed(texts[a:b]), strict=True):
                raw = text.encode()
                words = raw.split()
                row = (
                    script(text), len(words), len(text) - sum(map(text.count, SPACES)), sum(map(text.count, SYMBOLS)), repeated_lines(text), repeated_words(words),
                    len(text) / max(1, len(packed) // 4), spelt.bytes(text) / max(1, len(raw)), entropy(packed),
                )
                for column, x in zip(out.values(), row, strict=True):
                    column.append(x)
            arrays = [langs.slice(a, b - a), *(pa.array(v, pa.string() if k == "script" else pa.float64() if k in BINS else pa.int64()) for k, v in out.items())]
            yield {f.name: batch.column(i).slice(a, b - a) for i, f in enumerate(kept)} | {name: pa.StructArray.from_arrays(arrays, names=["lang", *out])}

    return arrow_map(rows, work, ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in kept), f"`{name}` {KIND}"]))


def script(text: str) -> str:
    """Script of most letters of a text, by the first word of a letter's Unicode name."""
    import unicodedata
    from collections import Counter

    if text.isascii():
        return "LATIN"
    seen = Counter()
    for c in set(text):
        if c.isalpha():
            seen["LATIN" if c.isascii() else unicodedata.name(c, "OTHER").split()[0]] += text.count(c)
    return max(sorted(seen), key=seen.__getitem__, default="NONE")


def base_failed(at: str = "") -> Column:
    words, repeated = F.col(f"{at}n_words"), F.col(f"{at}n_repeat_words")
    return (words < LEAST_WORDS) | (repeated * 100 > words * MOST_REPEATED)


EDGES = [f"{m}_{c}" for m in BINS for c in ("low", "high")]
CELL = ("script", "lang", "length")


def cell(m: str) -> list[Column]:
    """Script, language and length class of a measured row."""
    length = F.floor(F.log2(F.greatest(F.col(f"{m}.n_words"), F.lit(1)))).cast("int")
    return [F.col(f"{m}.script").alias("script"), F.coalesce(f"{m}.lang", F.lit("")).alias("lang"), length.alias("length")]


def bands(rows: DataFrame, keys: list[str], tails: bool = False) -> DataFrame:
    """``keys`` with n documents and, by measure, the edges of the band; histograms of bounded bins, summed where the rows are.

    With ``tails`` a band reaches from tail to tail, which suits a mixture of languages, and WIDTH least deviations beyond.
    """
    each = F.array(*(F.struct(F.lit(m).alias("measure"), F.floor(F.col(m) / w).alias("bin")) for m, w in BINS.items()))
    stacked = rows.select(*keys, F.explode(each).alias("x")).select(*keys, "x.*")
    bars = stacked.groupBy(*keys, "measure", "bin").agg(F.count("*").alias("n"))
    own = Window.partitionBy(*keys, "measure")
    upto = bars.withColumn("upto", F.sum("n").over(own.orderBy("bin"))).withColumn("all", F.sum("n").over(own))
    of = lambda table: F.element_at(F.create_map(*(F.lit(x) for kv in table.items() for x in kv)), F.col("measure"))
    at = lambda q: F.min(F.when(F.col("upto") >= F.col("all") * q, (F.col("bin") + 0.5) * of(BINS)))
    cuts = upto.groupBy(*keys, "measure").agg(F.max("all").alias("n"), at(TAIL if tails else 0.25).alias("q1"), at(0.5).alias("q2"), at(1 - TAIL if tails else 0.75).alias("q3"))
    spread = of(FLOOR) * WIDTH if tails else F.greatest((F.col("q3") - F.col("q1")) / 1.349, of(FLOOR)) * WIDTH
    low, high = (F.col("q1"), F.col("q3")) if tails else (F.col("q2"), F.col("q2"))
    edges = cuts.select(*keys, "measure", "n", (low - spread).alias("low"), (high + spread).alias("high"))
    pick = lambda m, c: F.max(F.when(F.col("measure") == m, F.col(c)))
    return edges.groupBy(*keys).agg(F.max("n").alias("n"), *(pick(m, c).alias(f"{m}_{c}") for m in BINS for c in ("low", "high")))


def drawn(rows: DataFrame, wider: DataFrame, on: list[str]) -> DataFrame:
    """``rows`` with their edges drawn towards those of ``wider`` by the weight of SHRINK documents; without ``on`` it is one row."""
    if on:
        both = rows.join(wider.select(*on, *(F.col(e).alias(f"w_{e}") for e in EDGES)), on)
    else:
        one = wider.select(*EDGES).first()
        both = rows.withColumns({f"w_{e}": F.lit(one[e] if one else None).cast("double") for e in EDGES})
    keys = [c for c in rows.columns if c not in EDGES]
    return both.select(*keys, *(((F.col(e) * F.col("n") + F.col(f"w_{e}") * SHRINK) / (F.col("n") + SHRINK)).alias(e) for e in EDGES))


def fit_bands(measured: DataFrame) -> DataFrame:
    """A row for each cell with its edges, and the outer ones (``most_``) of characters per token in its script and length class.

    From rows with the struct ``m``.
    """
    rows = measured.where(~base_failed("m.")).select(*cell("m"), "m.chars_per_token", "m.byte_share", "m.entropy")
    wide = drawn(bands(rows, ["script", "length"], True), bands(rows, [], True), [])
    own = drawn(bands(rows, list(CELL)), wide, ["script", "length"])
    outer = Window.partitionBy("script", "length")
    return cut(own.select(*CELL, *EDGES, F.min("chars_per_token_low").over(outer).alias("most_low"), F.max("chars_per_token_high").over(outer).alias("most_high")))


def judged(measured: DataFrame, fitted: DataFrame, m: str = "m") -> DataFrame:
    """``measured`` with base_failed and kept inside its struct. Every document that passes the base rules has a cell."""
    rows = measured.select(F.struct(*(F.col(f"`{c}`") for c in measured.columns)).alias("row"), *cell(m)).join(small(fitted), list(CELL), "left")
    varied = F.col(f"row.{m}.entropy") > (F.col("entropy_low") + F.col("entropy_high")) / 2
    low = F.when(varied, F.col("most_low")).otherwise(F.col("chars_per_token_low"))
    inside = F.col(f"row.{m}.chars_per_token").between(low, F.col("most_high"))
    for b in ("byte_share", "entropy"):
        inside &= F.col(f"row.{m}.{b}").between(F.col(f"{b}_low"), F.col(f"{b}_high"))
    failed = base_failed(f"row.{m}.")
    verdict = F.col(f"row.{m}").withField("base_failed", failed).withField("kept", ~failed & F.coalesce(inside, F.lit(False)))
    return rows.select(*(verdict.alias(c) if c == m else F.col(f"row.`{c}`").alias(c) for c in measured.columns))


def judge(docs: DataFrame, id_col: str = "doc_id", **names: str) -> DataFrame:
    """(doc_id, base counts, base_failed, kept, measures), one row per document; the texts are read once."""
    measured = cut(measures(docs, [id_col], **names))
    rows = judged(measured, fit_bands(measured))
    counts = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")
    return rows.select(id_col, *(F.col(f"m.{c}").alias(c) for c in (*counts, *BINS)))


def keep_good(docs: DataFrame, **names: str) -> DataFrame:
    """The rows of ``docs`` that are kept, all columns as they are. Texts are measured twice instead of being shuffled."""
    fitted = fit_bands(cut(measures(docs, [], **names)))
    mark = fresh_name(docs.columns, "m")
    return judged(measures(docs, docs.columns, name=mark, **names), fitted, mark).where(F.col(f"{mark}.kept")).select(*(F.col(f"`{c}`") for c in docs.columns))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang"))
