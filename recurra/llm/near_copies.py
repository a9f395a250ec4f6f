"""Near copies by Jaccard similarity of word shingles: SimHash pairs, and min-hash bands for those too far apart for SimHash.

Texts meet by the SimHash fingerprints of their shingles first, through deletion variants. Pairs of similarity 0.8 are ten
bits apart, give or take three; segments that find these have a few bits, which every document shares with a large part of the
corpus. So the pairs beyond a few bits come from min-hash bands: BANDS values of ROWS minima each, of which a pair of
similarity 0.8 shares one with a chance of 0.9993. Every pair that meets, by either way, is verified by the Jaccard similarity
of its shingle sets. Word sequences that are equal share a digest and are carried as one.

Groups are not paired up. Every text first meets the least text of one of its groups; where a group still has members in
several components, these meet members of its largest component. Texts that are apart after that are compared with all
members of other components of the group, in tiles and without a row for each pair, so no pair that meets in a band is left
out. A group of copies costs a few pairs for each member; only texts that are like the group but below the threshold cost more. Joins are by
sorted shuffles, whatever size Spark expects.

Null and word-less texts are copies of each other; texts shorter than a shingle give their whole word sequence as one
shingle. Shingles are compared by 32-bit hashes. No rows give no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurra.llm.common import arrow_map, slices
from recurra.llm.simhash import MAX_BITS, links, named, of_words
from recurra.operators.components import components, spread
from recurra.runtime.storage import cut

SHINGLE = 5
SIMILARITY = 0.8
BANDS, ROWS = 64, 10
SEED = 42
BLOCK = 1024
HEADS = 4  # members of a group's largest component that a text meets
TILE = 512  # members of a group that are compared in one task's memory
FACTORS = np.random.default_rng(SEED).integers(0, 1 << 63, BANDS * ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def shingles(words: list[bytes], shingle: int = SHINGLE) -> np.ndarray:
    """64-bit hashes of the distinct shingles."""
    grams = set(zip(*(words[i:] for i in range(shingle)), strict=False)) if len(words) >= shingle else {tuple(words)}
    return np.array([xxhash.xxh64_intdigest(b" ".join(g), SEED) for g in grams], np.uint64)


def bands(hashes: np.ndarray) -> list[int]:
    """Signed 64-bit values of the bands; the number of a band is part of its value."""
    least = np.full(len(FACTORS), np.iinfo(np.uint64).max, np.uint64)
    for a in range(0, len(hashes), BLOCK):
        np.minimum(least, (hashes[a : a + BLOCK, None] * FACTORS).min(axis=0), out=least)
    return [int(np.uint64(xxhash.xxh64_intdigest(row.tobytes(), k)).astype(np.int64)) for k, row in enumerate(least.reshape(BANDS, ROWS))]


def digest(words: list[bytes]) -> int:
    return int(np.uint64(xxhash.xxh3_64_intdigest(b" ".join(words))).astype(np.int64))


def similarity(a: bytes, b: bytes) -> float:
    """Jaccard similarity of two packed shingle sets."""
    x, y = np.frombuffer(a, "<u4"), np.frombuffer(b, "<u4")
    both = len(np.intersect1d(x, y, assume_unique=True))
    return both / (len(x) + len(y) - both)


def _words(text: str | None) -> list[bytes]:
    return (text or "").encode().lower().split()


def marks(docs: DataFrame, shingle: int, id_col: str, text_col: str) -> DataFrame:
    """(id, fp, sim, bands): one narrow pass over the texts; ``sim`` is the SimHash fingerprint."""

    def work(batch):
        ids, texts = batch.column(0), batch.column(1).to_pylist()
        for a, b in slices(texts):
            words = [_words(t) for t in texts[a:b]]
            yield {
                id_col: ids.slice(a, b - a),
                "fp": pa.array(map(digest, words), pa.int64()),
                "sim": pa.array((of_words(w, shingle) for w in words), pa.int64()),
                "bands": pa.array((bands(shingles(w, shingle)) for w in words), pa.list_(pa.int64())),
            }

    kind = docs.schema[id_col].dataType.simpleString()
    return arrow_map(docs.select(id_col, F.col(text_col).cast("string").alias("text")), work, f"`{id_col}` {kind}, fp long, sim long, bands array<long>")


def simhash_pairs(texts: DataFrame, max_bits: int) -> DataFrame:
    """(a, b) of the stored ``texts`` (fp, sim) that SimHash links: those of one fingerprint with the least of them, and these
    with each other by deletion variants. In pairs that many texts share an end with, that end is ``a``."""
    first = cut(texts.groupBy("sim").agg(F.min("fp").alias("a")))
    same = spread(texts, "sim", first, "fp").where("fp != a").select("a", F.col("fp").alias("b"))
    met = cut(links(first.select(F.col("sim").alias("fp")), max_bits).select(F.col("a").alias("sim"), F.col("b").alias("other")))
    ends = spread(met, "sim", first, "other").select("a", "other")
    return cut(same.union(ends.join(first.select(F.col("sim").alias("other"), F.col("a").alias("b")).hint("merge"), "other").select("a", "b")))


def shingle_sets(docs: DataFrame, shingle: int, text_col: str) -> DataFrame:
    """(fp, shingles): the packed shingle set of every text."""

    def work(batch):
        texts = batch.column(0).to_pylist()
        for a, b in slices(texts):
            words = [_words(t) for t in texts[a:b]]
            packed = (np.unique(shingles(w, shingle) >> np.uint64(32)).astype("<u4").tobytes() for w in words)
            yield {"fp": pa.array(map(digest, words), pa.int64()), "shingles": pa.array(packed, pa.binary())}

    return arrow_map(docs.select(F.col(text_col).cast("string").alias("text")), work, "fp long, shingles binary")


def verified(pairs: DataFrame, sets: DataFrame, least: float) -> DataFrame:
    """The (a, b) pairs whose shingle sets have a Jaccard similarity of ``least`` or more."""

    def work(batch):
        a, b, x, y = (batch.column(i) for i in range(4))
        near = pa.array([i for i in range(len(a)) if similarity(x[i].as_py(), y[i].as_py()) >= least], pa.int64())
        yield {"a": a.take(near), "b": b.take(near)}

    one, two = (sets.select(F.col("fp").alias(n), F.col("shingles").alias(f"of_{n}")) for n in "ab")
    met = spread(cut(pairs.distinct()), "a", one, "b")
    return cut(arrow_map(met.join(two.hint("merge"), "b").select("a", "b", "of_a", "of_b"), work, "a long, b long"))


def grouped(index: DataFrame, sets: DataFrame, least: float, near: DataFrame) -> DataFrame:
    """(node, component) of what is connected by the verified pairs ``near`` and pairs that meet in ``index`` (value, fp, first) and are similar.

    ``first`` is the least fp with that value. In pairs that many texts share an end with, that end is ``a``.
    """
    star = index.where("fp != first").groupBy(F.col("fp").alias("b")).agg(F.min("first").alias("a")).select("a", "b")
    found = verified(star, sets, least)
    apart = divided(index.select("value", "fp"), found.groupBy(F.col("b").alias("fp")).agg(F.min("a").alias("part")))
    heads = apart.where("part = main").groupBy("value").agg(F.min("fp").alias("a"))
    met = apart.where("part != main").select("value", F.col("fp").alias("b")).join(heads.hint("merge"), "value").groupBy("b").agg(F.slice(F.array_sort(F.collect_set("a")), 1, HEADS).alias("a"))
    found = cut(near.union(found).union(verified(met.select(F.explode("a").alias("a"), "b"), sets, least)))
    reached = components(found, "a", "b")
    parts = reached.select(F.col("node").alias("fp"), F.col("component").alias("part"))
    apart = divided(index.select("value", "fp"), parts)
    more = compared(apart, sets, least)
    return reached if more.isEmpty() else components(found.union(more), "a", "b")


def compared(groups: DataFrame, sets: DataFrame, least: float, tile: int = TILE) -> DataFrame:
    """The verified (a, b) pairs of ``groups`` (value, fp, part, main) that join different parts of a value's members.

    Members are compared where they lie together, without a row for each pair: a group in tiles of bounded size, tile by tile,
    and small groups many to a task's batch. Members that a pair before has joined are not compared again.
    """
    of = lambda inside: F.ceil(F.count_if(inside) / tile).cast("int")
    sizes = groups.groupBy("value").agg(of(F.col("part") == F.col("main")).alias("inner"), of(F.col("part") != F.col("main")).alias("outer"), F.count("*").alias("n"))
    batches = max(1, groups.count() // (4 * tile))
    # Tiles of the main part come first and are not paired with each other.
    inner, every = F.col("inner"), F.col("inner") + F.col("outer")
    own = F.when(F.col("part") == F.col("main"), F.pmod(F.xxhash64("fp"), inner)).otherwise(inner + F.pmod(F.xxhash64("fp"), F.col("outer"))).cast("int")
    upto = F.sequence(F.lit(0), every - 1)
    place = lambda key, i, j, side: F.struct(key.alias("key"), i.alias("i"), j.alias("j"), F.lit(side).alias("side"))
    pairs = F.concat(
        F.transform(F.filter(upto, lambda j: (j >= own) & (j >= inner)), lambda j: place(F.col("value"), own, j, 0)),
        F.transform(F.filter(upto, lambda i: (i < own) & (own >= inner)), lambda i: place(F.col("value"), i, own, 1)),
    )
    alone = F.array(place(F.pmod(F.xxhash64("value"), F.lit(batches)), F.lit(-1), F.lit(-1), 0))
    rows = groups.join(sizes.hint("merge"), "value").withColumn("at", F.when(F.col("n") <= tile, alone).otherwise(pairs)).select("value", "fp", "part", "main", F.explode("at").alias("at"))
    rows = rows.select("value", "fp", "part", "main", "at.*").join(sets.hint("merge"), "fp")

    def compare(key, table):
        i, j = key[1].as_py(), key[2].as_py()
        value, fp, part, main, side = (table.column(c).to_numpy() for c in ("value", "fp", "part", "main", "side"))
        shingles = table.column("shingles").to_pylist()
        out: list[tuple[int, int]] = []
        order = np.argsort(value, kind="stable")
        for run in np.split(order, np.flatnonzero(np.diff(value[order])) + 1):
            up = {x: x for x in part[run].tolist()}

            def find(x, up=up):
                while up[x] != x:
                    up[x] = up[up[x]]
                    x = up[x]
                return x

            run = run.tolist()
            for n, x in enumerate(run):
                for y in run[n + 1 :]:
                    if (i != j and side[x] == side[y]) or (part[x] == main[x] and part[y] == main[y]):
                        continue
                    one, two = find(int(part[x])), find(int(part[y]))
                    if one != two and similarity(shingles[x], shingles[y]) >= least:
                        up[one] = two
                        out.append((int(fp[x]), int(fp[y])))
        return pa.table({"a": pa.array([x for x, _ in out], pa.int64()), "b": pa.array([y for _, y in out], pa.int64())})

    return cut(rows.groupBy("key", "i", "j").applyInArrow(compare, "a long, b long"))


def divided(index: DataFrame, parts: DataFrame) -> DataFrame:
    """(value, fp, part, main) of the values whose members are in several parts (fp, part); ``main`` is the largest one."""
    rows = index.join(parts.hint("merge"), "fp", "left").withColumn("part", F.coalesce("part", "fp"))
    sizes = rows.groupBy("value", "part").agg(F.count("*").alias("size"))
    main = sizes.groupBy("value").agg(F.max_by("part", F.struct("size", "part")).alias("main"), F.count("*").alias("parts")).where("parts > 1").drop("parts")
    return cut(rows.join(main.hint("merge"), "value").select("value", "fp", "part", "main"))


def near_copies(docs: DataFrame, shingle: int = SHINGLE, least: float = SIMILARITY, id_col: str = "doc_id", text_col: str = "text", max_bits: int = MAX_BITS) -> DataFrame:
    """(doc_id, fp, component_id): ``component_id`` is the least doc_id that links of similarity ``least`` or more reach."""
    marked = cut(marks(docs, shingle, id_col, text_col))
    first = cut(marked.groupBy("fp").agg(F.min(id_col).alias("first"), F.min("sim").alias("sim")))
    met = simhash_pairs(first.select("fp", "sim"), max_bits)
    entries = marked.select("fp", "bands").dropDuplicates(["fp"]).select("fp", F.explode("bands").alias("value"))
    full = entries.groupBy("value").agg(F.count("*").alias("n"), F.min("fp").alias("first")).where("n > 1")
    index = cut(entries.join(full.hint("merge"), "value"))
    members = index.select("fp").union(met.select("a")).union(met.select("b")).distinct()
    sets = cut(shingle_sets(docs, shingle, text_col).join(members.hint("merge"), "fp", "left_semi").dropDuplicates(["fp"]))
    return named(marked.select(id_col, "fp"), first, grouped(index, sets, least, verified(met, sets, least)), id_col)
