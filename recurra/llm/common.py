"""Small helpers shared by the corpus operators."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Words of the contracts: runs of anything but the six ASCII white-space characters.
WORD = r"[^\x20\x09-\x0D]+"
SPACES = " \t\n\x0b\x0c\r"


def arrow_map(df: DataFrame, work: Callable[[pa.RecordBatch], Iterable[dict]], schema: str) -> DataFrame:
    """mapInArrow where ``work`` turns one batch into dicts of column lists, in the order of ``schema``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for columns in work(batch):
                yield pa.RecordBatch.from_pydict(columns)

    return df.mapInArrow(run, schema)


def slices(texts: list[str | None], limit: int = 2_000_000) -> Iterator[tuple[int, int]]:
    """Cut a batch into runs of about ``limit`` characters, so that working memory does not follow the batch size."""
    start = size = 0
    for i, text in enumerate(texts):
        if size >= limit:
            yield start, i
            start, size = i, 0
        size += len(text or "")
    if start < len(texts):
        yield start, len(texts)


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name).cast("string"), F.lit(""))


def fresh_name(taken: Iterable[str], wanted: str) -> str:
    """``wanted``, with underscores added until no column has it."""
    names = {x.lower() for x in taken}
    while wanted.lower() in names:
        wanted = f"{wanted}_"
    return wanted
