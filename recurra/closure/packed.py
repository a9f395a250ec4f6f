"""Search from blocks of sources, 64 of them to a word, where the edges are few enough to lie in every task.

A task holds the edges and, for its own block of sources, a row of bits for each node: which sources have found it. A step
joins the newest bits with the edges, sums the candidates by node with ``or`` and drops what is known: the rounds of the linear
form, of which no pair is stored or shuffled. Found pairs leave the task as they are found. Memory of a task is bounded by
STATE whatever the number of nodes; more edges than EDGES are refused by :func:`pack`, and callers go on by relational rounds.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

EDGES = 500_000  # edges that every task may hold
STATE = 32_000_000  # bytes of bits of one task
WORDS = 16  # words of sources in a block at most
ROWS = 500_000  # rows of a batch
Graph = tuple[np.ndarray, np.ndarray, np.ndarray]  # nodes in order; by place, where the edges of a node start, and their ends


def csr(src: np.ndarray, dst: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    order = np.argsort(src, kind="stable")
    return np.searchsorted(src[order], np.arange(n + 1)), dst[order]


def pack(edges: DataFrame, most: int = EDGES) -> Graph | None:
    """The distinct, stored ``edges`` as arrays; None where there are more than ``most``."""
    if edges.limit(most + 1).count() > most:
        return None
    table = edges.select("src", "dst").toArrow()
    nodes, place = np.unique(np.concatenate([table.column(c).to_numpy() for c in ("src", "dst")]), return_inverse=True)
    return nodes, *csr(place[: table.num_rows], place[table.num_rows :], len(nodes))


def reverse(graph: Graph) -> Graph:
    nodes, starts, ends = graph
    return nodes, *csr(ends, np.repeat(np.arange(len(nodes)), np.diff(starts)), len(nodes))


def search(graph: Graph, first: int, last: int, words: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Round by round, the nodes that sources ``first`` to ``last`` newly find, and the bits of these sources; a source knows itself."""
    nodes, starts, ends = graph
    known = np.zeros((len(nodes), words), np.uint64)
    at = np.arange(first, last)
    known[at, (at - first) // 64] = np.uint64(1) << ((at - first) % 64).astype(np.uint64)
    bits = known[at]
    while len(at):
        degree = starts[at + 1] - starts[at]
        here = np.repeat(np.arange(len(at)), degree)
        edge = np.arange(len(here)) + np.repeat(starts[at] - np.cumsum(degree) + degree, degree)
        if not len(edge):
            return
        order = np.argsort(ends[edge], kind="stable")
        target = ends[edge][order]
        new = np.flatnonzero(np.append(True, target[1:] != target[:-1]))
        at = target[new]
        bits = np.bitwise_or.reduceat(bits[here[order]], new, axis=0) & ~known[at]
        some = bits.any(axis=1)
        at, bits = at[some], bits[some]
        known[at] |= bits
        if len(at):
            yield at, bits


def blocks(df: DataFrame, graph: Graph, found: Callable[[Graph, int, int, int], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    """What ``found`` gives for each block of sources, a task each; ``df`` names the session."""
    n = len(graph[0])
    words = max(1, min(WORDS, STATE // (8 * max(n, 1))))
    spark, size = df.sparkSession, 64 * words
    shared = spark.sparkContext.broadcast(graph)

    def run(batches):
        for batch in batches:
            for k in batch.column(0).to_pylist():
                yield from found(shared.value, k * size, min(n, (k + 1) * size), words)

    many = -(-n // size)
    return spark.range(0, many, 1, max(1, many)).mapInArrow(run, schema)


def distances(df: DataFrame, graph: Graph, max_depth: int | None = None) -> DataFrame:
    """(src, dst, dist) of different nodes."""

    def found(graph, first, last, words):
        held, rows = [], 0
        for dist, (at, bits) in enumerate(search(graph, first, last, words), 1):
            if max_depth is not None and dist > max_depth:
                break
            node, word = np.nonzero(bits)
            for i in range(0, len(node), ROWS // 64):
                part, of = node[i : i + ROWS // 64], word[i : i + ROWS // 64]
                row, bit = np.nonzero(np.unpackbits(bits[part, of].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little"))
                held.append((graph[0][first + 64 * of[row] + bit], graph[0][at[part[row]]], np.full(len(row), dist, np.int32)))
                rows += len(row)
                if rows >= ROWS:
                    yield batch(held)
                    held, rows = [], 0
        if rows:
            yield batch(held)

    def batch(held):
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*held, strict=True)], names=["src", "dst", "dist"])

    return blocks(df, graph, found, "src long, dst long, dist int")


def mutual(df: DataFrame, graph: Graph) -> DataFrame:
    """(node, component): the closure of a block of sources intersected with the reverse one's, and the least node of what is in both."""

    def found(graph, first, last, words):
        both = []
        for g in (graph, reverse(graph)):
            closed = np.zeros((len(graph[0]), words), np.uint64)
            for at, bits in search(g, first, last, words):
                closed[at] |= bits
            both.append(closed)
        met = both[0] & both[1]
        least = np.arange(first, last)
        for w in range(-(-(last - first) // 64)):
            rows = np.flatnonzero(met[:, w])
            if len(rows):
                set_ = np.unpackbits(met[rows, w].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
                low = np.where(set_.any(axis=0), rows[set_.argmax(axis=0)], len(met))[: last - first - 64 * w]
                part = slice(64 * w, 64 * w + len(low))
                least[part] = np.minimum(least[part], low)
        yield pa.RecordBatch.from_arrays([pa.array(graph[0][first:last]), pa.array(graph[0][least])], names=["node", "component"])

    return blocks(df, graph, found, "node long, component long")
