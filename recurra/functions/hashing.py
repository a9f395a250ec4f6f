"""Hash values of 32 bits and their leading bits, as task numbers.

``md5`` values are the same in any SQL engine; ``xxhash64`` is the fast choice. Buckets are unsigned prefixes, so a task with
k bits splits into the two tasks with k + 1 bits that extend its number.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

BITS = 32


def hash32(column: Column, kind: str = "md5") -> Column:
    """Unsigned 32-bit hash as a long."""
    if kind == "md5":
        return F.conv(F.substring(F.md5(column.cast("string")), 1, 8), 16, 10).cast("long")
    if kind == "xxhash64":
        return F.shiftrightunsigned(F.xxhash64(column), 32)
    raise ValueError(f"unknown hash {kind}")


def bucket(column: Column, bits: int, kind: str = "md5") -> Column:
    """The leading bits of the hash: a task number below 2 ** bits."""
    if not 0 <= bits <= BITS:
        raise ValueError("bits must lie between 0 and 32")
    return F.shiftrightunsigned(hash32(column, kind), BITS - bits).cast("int") if bits else F.lit(0)


def pair_bucket(src: Column, dst: Column, bits: int, kind: str = "md5") -> Column:
    return bucket(F.concat_ws(",", src.cast("string"), dst.cast("string")), bits, kind)


def sql_hash32(expression: str) -> str:
    """DuckDB text of the md5 form."""
    return f"('0x' || substr(md5(CAST({expression} AS VARCHAR)), 1, 8))::BIGINT"


def sql_bucket(expression: str, bits: int) -> str:
    return f"({sql_hash32(expression)} >> {BITS - bits})" if bits else "0"
