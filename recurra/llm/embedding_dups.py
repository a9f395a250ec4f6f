"""Near-duplicate vectors by PCA-ordered tiled comparison.

Vectors are compared only within a label and dimension. Equal vectors are carried as one class with a count. All classes are
turned onto the principal axes of the unit vectors (second moments of every row, summed where the rows are) and put in order
of label and of their cell in a grid over the two leading coordinates, as wide as two linked vectors can lie apart. Runs of
that order are tiles. A tile knows its cells and the range of its leading coordinates: only tiles with neighbouring cells of
one label meet, and of these, pairs whose ranges lie too far apart are skipped before any vector is copied. In a tile pair
the leading coordinates are multiplied first; the rest of each product is bounded by the suffix norms, and pairs that cannot
reach the threshold stop there. What is left is decided by the cosine of the vectors as they came, in double precision.
A tile pair returns one row per linked class: the vectors it links to and the least class of its part.

Vectors that are null, empty, zero or hold null or non-finite components, and rows without a label, link with nothing.
Repeated rows are vectors of their own. No rows give no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from recurra.operators.components import components, deal
from recurra.runtime.storage import cut

THRESHOLD = 0.98
TILE = 1024
LEAD = 16
SLACK = 1e-9  # the bounds are kept by this much more than rounding can take


def matrix(column: pa.Array, dim: int) -> np.ndarray:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return np.asarray(column.flatten(), dtype=np.float64).reshape(-1, dim)


def axes(classes: DataFrame) -> dict[int, np.ndarray]:
    """Principal axes for each dimension, strongest first. d * d sums for a dimension d reach the driver, whatever the rows."""

    def moments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            dims, vectors = batch.column(0).to_numpy(), batch.column(1)
            for d in np.unique(dims).tolist():
                x = matrix(vectors.filter(pa.array(dims == d)), d)
                x = x / norms(x)[:, None]
                sums[d] = sums.get(d, 0) + x.T @ x
        for d, s in sums.items():
            yield pa.RecordBatch.from_pydict({"dim": pa.array([d] * d * d, pa.int32()), "cell": pa.array(range(d * d), pa.int32()), "s": s.ravel()})

    total: dict[int, np.ndarray] = {}
    summed = classes.select("dim", "vector").mapInArrow(moments, "dim int, cell int, s double").groupBy("dim", "cell").agg(F.sum("s").alias("s"))
    for r in summed.collect():
        total.setdefault(r.dim, np.zeros(r.dim * r.dim))[r.cell] = r.s
    out = {}
    for d, s in total.items():
        out[d] = np.linalg.eigh(s.reshape(d, d))[1][:, ::-1].copy()
    return out


def norms(x: np.ndarray) -> np.ndarray:
    return np.sqrt(np.einsum("nd,nd->n", x, x))


def linked(x: np.ndarray, y: np.ndarray, threshold: float, lead: int = LEAD) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs whose product may reach the threshold; ``x`` and ``y`` are unit rows on the principal axes."""
    dim = x.shape[1]
    got = x[:, :lead] @ y[:, :lead].T
    rest = norms(x[:, lead:])[:, None] * norms(y[:, lead:])[None, :]
    i, j = np.nonzero(got + rest >= threshold - SLACK)
    part = got[i, j]
    for a in range(lead, dim, lead):
        b = min(a + lead, dim)
        part = part + np.einsum("nd,nd->n", x[i, a:b], y[j, a:b])
        left = norms(x[:, b:])[i] * norms(y[:, b:])[j] if b < dim else 0
        on = part + left >= threshold - SLACK
        i, j, part = i[on], j[on], part[on]
    return i, j


def decided(x: np.ndarray, y: np.ndarray, i: np.ndarray, j: np.ndarray, threshold: float) -> np.ndarray:
    """Which of the pairs reach the threshold, by the vectors as they came."""
    return np.einsum("nd,nd->n", x[i], y[j]) / (norms(x)[i] * norms(y)[j]) >= threshold


def settle(n: int, i: np.ndarray, j: np.ndarray, names: np.ndarray) -> np.ndarray:
    """The least name that each of n nodes reaches over the pairs; labels hook and jump, so rounds are few on chains too."""
    root = np.arange(n)
    while True:
        new = root.copy()
        both = np.minimum(root[i], root[j])
        for end in (i, j):
            np.minimum.at(new, end, both)
            np.minimum.at(new, root[end], both)
        new = new[new]
        if (new == root).all():
            break
        root = new
    least = names.copy()
    np.minimum.at(least, root, names)
    return least[root]


ORDER = ("dim", "label", "c0", "c1", "x2", "cid")


def ordered(classes: DataFrame, basis: dict[int, np.ndarray], width: float) -> DataFrame:
    """``classes`` with their grid cell (c0, c1), dealt and sorted in ORDER."""

    def places(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            dims, vectors = batch.column(3).to_numpy(), batch.column(4)
            at = np.zeros((len(dims), 3))
            for d in np.unique(dims).tolist():
                own = dims == d
                x = matrix(vectors.filter(pa.array(own)), d)
                at[own, : min(3, d)] = (x @ basis[d][:, :3]) / norms(x)[:, None]
            cells = np.floor(at[:, :2] / width).astype(np.int32)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(cells[:, 0]), pa.array(cells[:, 1]), pa.array(at[:, 2])], names=[*batch.schema.names, "c0", "c1", "x2"])

    rows = classes.select("cid", "n", "label", "dim", "vector").mapInArrow(places, f"cid long, n long, label string, dim int, vector {kind_of(classes)}, c0 int, c1 int, x2 double")
    n = int(classes.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return rows.repartitionByRange(n, *ORDER).sortWithinPartitions(*ORDER)


def kind_of(classes: DataFrame) -> str:
    return classes.schema["vector"].dataType.simpleString()


def tiles(classes: DataFrame, basis: dict[int, np.ndarray], width: float, tile: int, lead: int = LEAD) -> DataFrame:
    """The ordered rows with their tile: runs of one dimension with ``tile`` rows at most. A tile's last row also carries the
    tile's cells, and the least and greatest of its leading coordinates on the principal axes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        number, held, part = 0, [], TaskContext.get().partitionId()

        def flush():
            table = pa.Table.from_batches(held).combine_chunks()
            d, n = table.column("dim")[0].as_py(), len(table)
            x = matrix(table.column("vector").chunk(0), d)
            x = (x / norms(x)[:, None]) @ basis[d][:, :lead]
            cells = sorted(set(zip(*(table.column(c).to_pylist() for c in ("label", "c0", "c1")), strict=True)))
            none = [None] * (n - 1)
            box = {
                "cells": pa.array([*none, [dict(zip(("label", "c0", "c1"), c, strict=True)) for c in cells]], pa.list_(pa.struct([("label", pa.string()), ("c0", pa.int32()), ("c1", pa.int32())]))),
                "low": pa.array([*none, x.min(axis=0).tolist()], pa.list_(pa.float64())), "high": pa.array([*none, x.max(axis=0).tolist()], pa.list_(pa.float64())),
            }
            names = ("cid", "n", "label", "dim", "vector")
            yield pa.RecordBatch.from_arrays([*(table.column(c).chunk(0) for c in names), pa.array([(part << 32) + number] * n, pa.int64()), *box.values()], names=[*names, "tile", *box])

        size, dim = 0, None
        for batch in batches:
            dims, at = batch.column(3).to_numpy(), 0
            while at < len(dims):
                if held and (size == tile or dims[at] != dim):
                    yield from flush()
                    number, held, size = number + 1, [], 0
                dim = dims[at]
                end = min(at + tile - size, len(dims))
                other = np.flatnonzero(dims[at:end] != dim)
                end = at + int(other[0]) if len(other) else end
                held.append(batch.slice(at, end - at))
                size, at = size + end - at, end
        if held:
            yield from flush()

    kind = f"cid long, n long, label string, dim int, vector {kind_of(classes)}, tile long, cells array<struct<label:string,c0:int,c1:int>>, low array<double>, high array<double>"
    return ordered(classes, basis, width).mapInArrow(run, kind)


def meetings(boxes: DataFrame, threshold: float) -> DataFrame:
    """(a, b) tile pairs, a <= b, that share a neighbourhood of cells and whose ranges of leading coordinates lie near enough."""
    cells = boxes.select("tile", "dim", "low", "high", F.explode("cells").alias("cell")).select("tile", "dim", "low", "high", "cell.*")
    around = F.array(*(F.struct((F.col("c0") + i).alias("c0"), (F.col("c1") + j).alias("c1")) for i in (-1, 0, 1) for j in (-1, 0, 1)))
    a = cells.select(F.col("tile").alias("a"), "dim", "label", F.explode(around).alias("at")).select("a", "dim", "label", "at.*")
    pairs = a.join(cells.select(F.col("tile").alias("b"), "dim", "label", "c0", "c1"), ["dim", "label", "c0", "c1"]).where("a <= b").select("a", "b").distinct()
    box = lambda end: boxes.select(F.col("tile").alias(end), F.col("low").alias(f"low_{end}"), F.col("high").alias(f"high_{end}"))
    gap = F.zip_with(
        F.zip_with("low_a", "high_b", lambda x, y: x - y), F.zip_with("low_b", "high_a", lambda x, y: x - y), lambda x, y: F.greatest(x, y, F.lit(0.0))
    )
    apart = F.aggregate(gap, F.lit(0.0), lambda s, g: s + g * g)
    return pairs.join(box("a"), "a").join(box("b"), "b").where(apart <= 2 - 2 * threshold + SLACK).select("a", "b")


def links(classes: DataFrame, threshold: float = THRESHOLD, tile: int = TILE) -> DataFrame:
    """(cid, links, meets) by tile pair: vectors that a class links to in other classes, and the least class of its part."""
    basis = axes(classes)
    width = math.sqrt(2 - 2 * threshold) * (1 + 1e-9) if threshold < 1 else 1e-6
    stored = cut(tiles(classes, basis, width, tile))
    pairs = cut(meetings(stored.where("cells is not null"), threshold))
    rows = stored.select("tile", "cid", "n", "label", "dim", "vector")
    first = pairs.join(rows, F.col("a") == F.col("tile")).select("a", "b", F.lit(0).alias("side"), *rows.columns[1:])
    second = pairs.where("a < b").join(rows, F.col("b") == F.col("tile")).select("a", "b", F.lit(1).alias("side"), *rows.columns[1:])

    def compare(key, table):
        same = key[0].as_py() == key[1].as_py()
        dim = table.column("dim")[0].as_py()
        cid, n, side = (table.column(c).to_numpy() for c in ("cid", "n", "side"))
        label = table.column("label").combine_chunks().dictionary_encode()
        label = (label.combine_chunks() if isinstance(label, pa.ChunkedArray) else label).indices.to_numpy()
        raw = matrix(table.column("vector").combine_chunks(), dim)
        x = raw / norms(raw)[:, None] @ basis[dim]
        one = np.flatnonzero(side == 0)
        two = one if same else np.flatnonzero(side == 1)
        a, b = linked(x[one], x[two], threshold)
        a, b = one[a], two[b]
        on = label[a] == label[b]
        if same:
            on &= a < b
        a, b = a[on], b[on]
        on = decided(raw, raw, a, b, threshold)
        a, b = a[on], b[on]
        count = np.bincount(a, weights=n[b], minlength=len(cid)) + np.bincount(b, weights=n[a], minlength=len(cid))
        meets = settle(len(cid), a, b, cid)
        on = count > 0
        return pa.table({"cid": cid[on], "links": count[on].astype(np.int64), "meets": meets[on]})

    return first.unionByName(second).groupBy("a", "b").applyInArrow(compare, "cid long, links long, meets long")


def near_duplicates(vectors: DataFrame, threshold: float = THRESHOLD, tile: int = TILE, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label") -> DataFrame:
    """(vec_id, n_links, component_id, kept), one row per input row; rows without an id count as vectors but name no component."""
    single = vectors.schema[vector_col].dataType.simpleString() == "array<float>"
    v = F.col(vector_col) if single else F.col(vector_col).cast("array<double>")
    rows = vectors.select(F.col(id_col).alias("vec_id"), F.col(label_col).cast("string").alias("label"), v.alias("vector"))
    bad = F.exists("vector", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == F.lit(float("inf"))))
    fit = F.col("label").isNotNull() & F.col("vector").isNotNull() & (F.size("vector") > 0) & ~bad & F.exists("vector", lambda x: x != 0)
    rows = rows.withColumn("fit", F.coalesce(fit, F.lit(False))).withColumn("h1", F.xxhash64("vector")).withColumn("h2", F.xxhash64(F.lit("second"), "vector"))
    good = rows.where("fit")
    key = ["label", "h1", "h2"]
    classes = good.groupBy(*key).agg(F.count("*").alias("n"), F.coalesce(F.min("vec_id"), F.min("h1")).alias("cid"), F.first("vector").alias("vector"))
    classes = cut(classes.withColumn("dim", F.size("vector")))
    found = cut(links(classes, threshold, tile))
    total = found.groupBy("cid").agg(F.sum("links").alias("links"))
    part = components(found.select("cid", "meets"), "cid", "meets").withColumnRenamed("node", "cid")
    named = cut(
        classes.select(*key, "cid", "n").join(total, "cid", "left").join(part, "cid", "left")
        .select(*key, "n", (F.col("n") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"), F.coalesce("component", "cid").alias("component_id"))
    )
    linked_rows = good.select("vec_id", *key).join(named, key).select("vec_id", "n_links", "component_id")
    alone = rows.where("not fit").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    out = linked_rows.union(alone)
    return out.select(F.col("vec_id").alias(id_col), "n_links", "component_id", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(False)).alias("kept"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding", "label"))


#: Brute force over all pairs of a label, for small tables; components by linear recursion over the links.
ORACLE_SQL = """
WITH RECURSIVE v AS (
  SELECT vec_id, label, embedding::DOUBLE[] AS x, sqrt(list_inner_product(embedding::DOUBLE[], embedding::DOUBLE[])) AS norm
  FROM embeddings WHERE label IS NOT NULL
), link AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id
  WHERE list_inner_product(a.x, b.x) / (a.norm * b.norm) >= 0.98
), reach(a, b) AS (
  SELECT a, b FROM link UNION SELECT r.a, l.b FROM reach r JOIN link l ON r.b = l.a
), least AS (SELECT a, min(b) AS low FROM reach GROUP BY a), degree AS (SELECT a, count(*) AS n FROM link GROUP BY a)
SELECT e.vec_id, coalesce(d.n, 0)::BIGINT AS n_links, least(e.vec_id, coalesce(l.low, e.vec_id)) AS component_id,
       e.vec_id = least(e.vec_id, coalesce(l.low, e.vec_id)) AS kept
FROM embeddings e LEFT JOIN degree d ON d.a = e.vec_id LEFT JOIN least l ON l.a = e.vec_id
"""
