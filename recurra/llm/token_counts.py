"""Token counts of whole texts by the whole-token shortcut (see :mod:`recurra.llm.bpe`).

Null texts count as empty; repeated rows are counted each; other columns of the input are ignored, whatever their names.
Vocabularies that are not plain byte-level BPE (``.model`` files, lower-casing ones) are counted by their own library.
"""

from __future__ import annotations

from collections.abc import Callable

import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from recurra.llm.bpe import WholeTokens, resolve
from recurra.llm.common import arrow_map, slices

TOKENIZER = "byte_bpe_50k.json"
LIMIT = 1024


def counter(name: str) -> Callable[[list[str | None]], list[int]]:
    """Counts of a list of texts, for any of the public vocabularies."""
    if name.endswith(".model"):
        import sentencepiece

        pieces = sentencepiece.SentencePieceProcessor(model_file=resolve(name))
        return lambda texts: [len(pieces.encode(t or "", num_threads=1)) for t in texts]
    try:
        table = WholeTokens.load(name)
    except ValueError:
        from tokenizers import Tokenizer

        library = Tokenizer.from_file(resolve(name))
        return lambda texts: [len(e.ids) for e in library.encode_batch([t or "" for t in texts], add_special_tokens=False)]
    return lambda texts: [len(b) // 4 for b in table.packed(texts)]


def token_counts(docs: DataFrame, tokenizer: str = TOKENIZER, limit: int = LIMIT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_bytes, n_tokens, over_limit), one row per input row; one narrow pass, no shuffle."""

    def work(batch):
        count = counter(tokenizer)
        ids, texts = batch.column(0), batch.column(1)
        sizes = pc.fill_null(pc.binary_length(texts), 0).cast("int64").to_pylist()
        for a, b in slices_of(texts):
            part = texts.slice(a, b - a).to_pylist()
            n = count(part)
            yield {id_col: ids.slice(a, b - a), "n_bytes": sizes[a:b], "n_tokens": n, "over_limit": [x > limit for x in n]}

    kind = docs.schema[id_col].dataType.simpleString()
    return arrow_map(docs.select(id_col, F.col(text_col).cast("string").alias("text")), work, f"`{id_col}` {kind}, n_bytes long, n_tokens long, over_limit boolean")


def slices_of(texts):
    return slices(texts.to_pylist())


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
