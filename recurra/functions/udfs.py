"""User functions: an Arrow scalar hash, a min-plus aggregate, and table functions, for what built-in functions do not express."""

from __future__ import annotations

import hashlib

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import arrow_udf, pandas_udf, udtf

from recurra.model import EDGE


@pandas_udf(T.LongType())
def md5_bucket(values: pd.Series) -> pd.Series:
    """The leading six md5 bits of a value, as the built-in form has them."""
    return values.map(lambda v: int(hashlib.md5(str(v).encode()).hexdigest()[:8], 16) >> 26)


@arrow_udf(T.LongType())
def node_hash(values: pa.Array) -> pa.Array:
    """A custom 63-bit node hash of a column, batch by batch."""
    return pa.array([int.from_bytes(hashlib.blake2b(str(v).encode(), digest_size=8).digest(), "little") >> 1 for v in values.to_pylist()], pa.int64())


def min_plus(paths: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, dist): least sum of the two legs ``a`` and ``b``, as partial and final aggregation."""
    return paths.groupBy(*keys).agg(F.min(F.col("a") + F.col("b")).alias("dist"))


@pandas_udf(T.LongType())
def least_sum(a: pd.Series, b: pd.Series) -> int:
    """The same as a grouped Arrow aggregate."""
    return int((a + b).min())


@udtf(returnType=T.StructType([T.StructField("bucket", T.IntegerType())]))
class ExpandBits:
    """Every bucket number that agrees with the known bits where the mask is set."""

    def eval(self, known: int, mask: int, bits: int):
        for b in range(1 << bits):
            if b & mask == known & mask:
                yield (b,)


@udtf(returnType=EDGE)
class SmallClosure:
    """Closure of one small component, given as parallel lists of ends."""

    def eval(self, src: list, dst: list):
        out: dict[int, set[int]] = {}
        for a, b in zip(src, dst, strict=True):
            out.setdefault(a, set()).add(b)
        for a in sorted(out):
            todo, seen = list(out[a]), set()
            while todo:
                x = todo.pop()
                if x not in seen:
                    seen.add(x)
                    todo.extend(out.get(x, ()))
            for x in sorted(seen):
                yield a, x


def register(spark: SparkSession) -> None:
    """Make the functions known to SQL."""
    spark.udf.register("md5_bucket", md5_bucket)
    spark.udtf.register("expand_bits", ExpandBits)
    spark.udtf.register("small_closure", SmallClosure)
