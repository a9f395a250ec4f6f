"""Shapes of the relations: directed graphs (src, dst), bags with a multiplicity m, weighted relations."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

EDGE = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType())])
COUNT = "decimal(38,0)"


def require_schema(df: DataFrame, wanted: T.StructType) -> DataFrame:
    """``df`` cut down to the wanted columns, in order; refuses missing columns and other types."""
    have = {f.name: f.dataType for f in df.schema}
    for f in wanted:
        if f.name not in have:
            raise ValueError(f"column {f.name} is missing; there are {sorted(have)}")
        if have[f.name] != f.dataType:
            raise TypeError(f"column {f.name} is {have[f.name].simpleString()}, not {f.dataType.simpleString()}")
    return df.select(*wanted.fieldNames())


def edge_set(edges: DataFrame, check_nulls: bool = True) -> DataFrame:
    """Distinct (src, dst) as long integers; a null end is an error, raised where the row is read."""
    e = require_schema(edges.select(F.col("src").cast("long"), F.col("dst").cast("long")), EDGE)
    if check_nulls:
        kept = lambda c: F.coalesce(F.col(c), F.raise_error(F.lit(f"an edge has a null {c}")).cast("long")).alias(c)
        e = e.select(kept("src"), kept("dst"))
    return e.distinct()


def nodes(edges: DataFrame) -> DataFrame:
    """(node) of every end of an edge."""
    return edges.select(F.explode(F.array("src", "dst")).alias("node")).distinct()


def dictionary_encode(df: DataFrame, column: str, id_col: str) -> DataFrame:
    """``df`` with a 64-bit hash of a string column as node id; refuses a collision instead of merging two nodes."""
    coded = df.withColumn(id_col, F.xxhash64(column))
    clash = coded.select(column, id_col).distinct().groupBy(id_col).count().where("count > 1").limit(1)
    if clash.count():
        raise ValueError(f"two values of {column} share a hash")
    return coded
