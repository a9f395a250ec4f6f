"""Connected components by hooking and shortcutting on a parent table.

Each round every node hooks itself and its parent to the least grandparent among its neighbours and then jumps to its own
grandparent, so paths shrink geometrically and the number of rounds is logarithmic. State is one row per node, never a group.
A hub, and the root that a settled component has in common, would be one join key with as many rows as the component: keys
above a share of all rows are counted and their rows dealt over salts, so a join's largest task holds about that share.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurra.runtime.storage import cut

SHARE = 256  # a key with more than this part of all rows is dealt out; at most so many keys can be
LEAST = 64


def components(edges: DataFrame, src: str = "src", dst: str = "dst", max_rounds: int = 64) -> DataFrame:
    """(node, component) for every end of an edge; ``component`` is the least node of the connected component.

    Direction, loops, repeated edges and rows with a null end do not matter; no edges give no rows.
    """
    ends = edges.select(F.col(src).alias("u"), F.col(dst).alias("v")).where("u is not null and v is not null")
    links = cut(ends.union(ends.select(F.col("v").alias("u"), F.col("u").alias("v"))).distinct())
    first = cut(links.groupBy(F.col("u").alias("node")).agg(F.least(F.col("node"), F.min("v")).alias("up"), F.count("*").alias("degree")))
    rows, widest = first.agg(F.coalesce(F.sum("degree"), F.lit(0)), F.coalesce(F.max("degree"), F.lit(0))).first()
    hubs = heavy(links, "v", max(LEAST, rows // SHARE)) if widest > max(LEAST, rows // SHARE) else None
    parent = first.select("node", "up")
    total, nodes, most = _weight(parent)
    for _ in range(max_rounds):
        limit = max(LEAST, nodes // SHARE)
        roots = heavy(parent, "up", limit) if most > limit else None
        nxt = cut(_round(links, hubs, parent, roots))
        now, _, most = _weight(nxt)
        parent = nxt
        if now == total:
            return parent.select("node", F.col("up").alias("component"))
        total = now
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")


Heavy = tuple[list, int]  # keys and the salts that their rows are dealt over


def heavy(rows: DataFrame, key: str, limit: int) -> Heavy:
    """The keys with more than ``limit`` rows, fewer than all rows divided by ``limit``, and salts that bring each below it."""
    found = rows.groupBy(key).agg(F.count("*").alias("n")).where(F.col("n") > limit).collect()
    return [r[0] for r in found if r[0] is not None], max((-(-r.n // limit) for r in found), default=1)


def lookup(rows: DataFrame, key: str, table: DataFrame, keys: Heavy | None, by: str) -> DataFrame:
    """``rows`` joined with ``table``, which holds each value of ``key`` once; rows of the heavy ``keys`` are dealt by ``by``.

    The join is by sorted shuffles, never by a broadcast that would grow with the nodes.
    """
    if not keys:
        return rows.join(table.hint("merge"), key)
    hot = F.col(key).isin(keys[0])
    dealt = rows.withColumn("salt", F.when(hot, F.pmod(F.xxhash64(by), F.lit(keys[1])).cast("int")).otherwise(0))
    copied = table.withColumn("salt", F.explode(F.when(hot, F.sequence(F.lit(0), F.lit(keys[1] - 1))).otherwise(F.array(F.lit(0)))))
    return dealt.join(copied.hint("merge"), [key, "salt"]).drop("salt")


def deal(rows: DataFrame, table: DataFrame, on: list[str], by: list[str]) -> DataFrame:
    """``rows`` joined with ``table`` on ``on``; the table is stored and says in ``n`` how many rows each of its keys has.

    Rows of keys above the share are dealt over salts by the columns ``by``; such keys are told by the first column of ``on``.
    """
    total, most = table.agg(F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.max("n"), F.lit(0))).first()
    limit = max(LEAST, total // SHARE)
    if most <= limit:
        return rows.join(table, on)
    hot = F.col(on[0]).isin([r[0] for r in table.where(F.col("n") > limit).select(on[0]).collect()])
    salts = -(-most // limit)
    dealt = rows.withColumn("salt", F.when(hot, F.pmod(F.xxhash64(*by), F.lit(salts)).cast("int")).otherwise(0))
    copied = table.withColumn("salt", F.explode(F.when(hot, F.sequence(F.lit(0), F.lit(salts - 1))).otherwise(F.array(F.lit(0)))))
    return dealt.join(copied, [*on, "salt"]).drop("salt")


def spread(rows: DataFrame, key: str, table: DataFrame, by: str) -> DataFrame:
    """``rows`` joined with ``table``, which holds each value of ``key`` once, however many rows share a value.

    ``rows`` should be stored: they are counted first.
    """
    count = rows.groupBy(key).agg(F.count("*").alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.max("n"), F.lit(0))).first()
    limit = max(LEAST, count[0] // SHARE)
    return lookup(rows, key, table, heavy(rows, key, limit) if count[1] > limit else None, by)


def _round(links: DataFrame, hubs: Heavy | None, parent: DataFrame, roots: Heavy | None) -> DataFrame:
    grand = lookup(parent, "up", parent.select(F.col("node").alias("up"), F.col("up").alias("top")), roots, "node")
    best = lookup(links, "v", grand.select(F.col("node").alias("v"), "top"), hubs, "u").groupBy("u").agg(F.min("top").alias("best"))
    seen = grand.join(best.hint("merge"), grand.node == best.u)
    offers = seen.select(
        F.explode(
            F.array(
                F.struct(F.col("node"), F.least("up", "top", "best").alias("up")),
                F.struct(F.col("up").alias("node"), F.least("top", "best").alias("up")),
            )
        ).alias("o")
    ).select("o.*")
    return offers.groupBy("node").agg(F.min("up").alias("up"))


def _weight(parent: DataFrame):
    """A sum that falls until nothing changes, the number of nodes, and the most nodes under one parent."""
    under = parent.groupBy("up").agg(F.count("*").alias("n"))
    row = under.agg(F.sum(F.col("up").cast("decimal(38,0)") * F.col("n")), F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.max("n"), F.lit(0))).first()
    return (row[0], row[1]), row[1], row[2]
