"""Best-fit packing of token sequences by bin completion over the histogram of lengths.

Lengths are integers up to the capacity, so a corpus of any size is a histogram of at most ``capacity`` counts: the plan is
found on that histogram and consists of patterns with multiplicities. Best-fit decreasing gives the incumbent; bin
completion branches over the undominated fillings around the largest remaining piece, drawn lazily, applies each filling as
often as the histogram allows and also less often, and prunes on the waste that the incumbent leaves. The search ends when
the incumbent meets the lower bound, when it is exhausted, or with its node budget. Pieces get ranks within their length,
partition by partition, and look their place up in the plan.
"""

from __future__ import annotations

import math
import struct
import zlib
from bisect import bisect_left, bisect_right
from collections import Counter, defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from recurra.llm.bpe import WholeTexts
from recurra.llm.common import arrow_map, slices
from recurra.runtime.storage import cut

TOKENIZER = "byte_bpe_50k.json"
CAPACITY = 1024
END = 2
BUDGET = 20_000  # nodes of the search
Plan = list[tuple[tuple[int, ...], int]]


def lower_bound(hist: dict[int, int], capacity: int) -> int:
    """Fewest bins any packing needs: by volume, and by pieces that cannot share a bin (all thresholds of the classical cut)."""
    total = sum(n * c for n, c in hist.items())
    best = -(-total // capacity)
    for k in range(0, capacity // 2 + 1):
        large = sum(c for n, c in hist.items() if n > capacity - k)
        middle = [(n, c) for n, c in hist.items() if capacity / 2 < n <= capacity - k]
        small = sum(n * c for n, c in hist.items() if k <= n <= capacity / 2)
        room = sum(c * (capacity - n) for n, c in middle)
        best = max(best, large + sum(c for _, c in middle) + max(0, -(-(small - room) // capacity)))
    return best


def best_fit(hist: dict[int, int], capacity: int) -> Plan:
    """Best-fit decreasing on counts: open bins with equal contents move together."""
    open_bins: dict[int, dict[tuple[int, ...], int]] = defaultdict(lambda: defaultdict(int))
    for size in sorted((n for n in hist if n > 0), reverse=True):
        left = hist[size]
        while left:
            room = min((r for r, g in open_bins.items() if r >= size and g), default=None)
            if room is None:
                each = capacity // size
                full, rest = divmod(left, each)
                if full:
                    open_bins[capacity - each * size][(size,) * each] += full
                if rest:
                    open_bins[capacity - rest * size][(size,) * rest] += 1
                break
            group = open_bins[room]
            content, bins = next(iter(group.items()))
            each = min(room // size, left)
            take = min(bins, left // each)
            group[content] -= take
            if not group[content]:
                del group[content]
            if not group:
                del open_bins[room]
            open_bins[room - each * size][content + (size,) * each] += take
            left -= take * each
    return [(content, bins) for group in open_bins.values() for content, bins in group.items()]


def fillings(hist: dict[int, int], largest: int, capacity: int, waste: int) -> Iterator[tuple[int, ...] | None]:
    """All undominated completions of a bin around ``largest`` that waste no more than ``waste``, lazily, fullest first.

    A completion is dominated when a piece that is left over fits into the room that remains, or would fit in the place of one
    smaller piece, or of several pieces that are no larger together: the other filling leaves easier pieces. None stands for a
    dominated one, so that the caller can count the work. Sums that the sizes cannot make are never tried.
    """
    room = capacity - largest
    have = {n: c - (n == largest) for n, c in hist.items() if c - (n == largest) > 0 and n <= room}
    sizes = sorted(have, reverse=True)
    up = sizes[::-1]
    mask, makes = (1 << (room + 1)) - 1, [1]
    for n in up:  # sums that sizes[i:] can make, as bits; how often a size is there is looked at below
        sums, step = makes[-1], n
        while step <= room:
            sums, step = sums | (sums << step) & mask, step * 2
        makes.append(sums)
    makes.reverse()

    def undominated(chosen: tuple[int, ...], rest: int) -> bool:
        used = Counter(chosen)
        spare = lambda low, high: any(have[n] > used[n] for n in up[bisect_left(up, low) : bisect_right(up, high)])
        if rest and spare(1, rest):
            return False
        sums = {0: 0}  # total of some chosen pieces: the fewest that make it
        for n in chosen:
            for t, k in list(sums.items()):
                sums[t + n] = min(sums.get(t + n, 99), k + 1)
        return not any(spare(t + (k == 1), t + rest) for t, k in sums.items() if k)

    def exact(at: int, chosen: tuple[int, ...], left: int) -> Iterator[tuple[int, ...]]:
        if not left:
            yield chosen
            return
        for i in range(max(at, bisect_left(sizes, -left, key=lambda n: -n)), len(sizes)):
            if not makes[i] >> left & 1:
                return
            n = sizes[i]
            if makes[i] >> (left - n) & 1 and have[n] > chosen.count(n):
                yield from exact(i, (*chosen, n), left - n)

    for total in range(room, max(-1, room - waste - 1), -1):
        if makes[0] >> total & 1:
            for f in exact(0, (), total):
                yield f if undominated(f, room - total) else None


def complete(hist: dict[int, int], capacity: int, budget: int = BUDGET) -> Plan:
    """Bin completion branch and bound; the best plan seen within ``budget`` nodes, never worse than best fit.

    A node is a filling of the bins around the largest piece left, as often as the pieces allow and then less often. The search
    is exhaustive when it ends before the budget; the fillings of a node are drawn lazily, so memory follows the depth.
    """
    hist = {n: c for n, c in hist.items() if c > 0 and n > 0}
    if not hist:
        return []
    best = best_fit(hist, capacity)
    bins = lambda plan: sum(m for _, m in plan)
    most, bound = bins(best), lower_bound(hist, capacity)
    total, nodes = sum(n * c for n, c in hist.items()), 0

    def children(left: dict[int, int], plan: Plan, used: int, waste: int) -> Iterator[tuple[dict[int, int], Plan, int, int] | None]:
        largest = max(left)
        for f in fillings(left, largest, capacity, (most - 1) * capacity - total - waste):
            if f is None:
                yield None
                continue
            need = Counter((largest, *f))
            # After fewer uses the largest piece remains and another filling of it follows.
            for times in dict.fromkeys((min(left[n] // k for n, k in need.items()), 1)):
                lost = waste + times * (capacity - largest - sum(f))
                if lost <= (most - 1) * capacity - total:
                    rest = {n: c - times * need.get(n, 0) for n, c in left.items()}
                    yield {n: c for n, c in rest.items() if c}, [*plan, ((largest, *f), times)], used + times, lost

    stack = [iter([(hist, [], 0, 0)])]
    while stack and most > bound and nodes < budget:
        node = next(stack[-1], ())
        if node == ():
            stack.pop()
            continue
        nodes += 1
        if node is None:
            continue
        left, plan, used, waste = node
        if not left:
            if used < most:
                best, most = plan, used
            continue
        if waste > (most - 1) * capacity - total or used + lower_bound_volume(left, capacity) >= most:
            continue
        if nodes % 8 == 1:
            finished = best_fit(left, capacity)
            if used + bins(finished) < most:
                best, most = plan + finished, used + bins(finished)
        stack.append(children(left, plan, used, waste))
    return best


def lower_bound_volume(left: dict[int, int], capacity: int) -> int:
    return -(-sum(n * c for n, c in left.items()) // capacity)


class Places:
    """Where the r-th piece of a length goes: at most one entry per pattern and slot, bounded by the plan, not the corpus."""

    def __init__(self, plan: Plan):
        rows: dict[int, list[tuple[int, int, int]]] = defaultdict(list)
        rank: dict[int, int] = defaultdict(int)
        first = 0
        for content, times in plan:
            at = 0
            for n in content:
                rows[n].append((rank[n], first, at))
                rank[n] += times
                at += n
            first += times
        self.by_length = {n: tuple(np.array(x, dtype=np.int64) for x in zip(*r, strict=True)) for n, r in rows.items()}

    def find(self, lengths: np.ndarray, ranks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        sequence, offset = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
        order = np.argsort(lengths, kind="stable")
        values, starts = np.unique(lengths[order], return_index=True)
        for n, part in zip(values.tolist(), np.split(order, starts[1:]), strict=True):
            low, first, at = self.by_length[n]
            k = np.searchsorted(low, ranks[part], side="right") - 1
            sequence[part], offset[part] = first[k] + ranks[part] - low[k], at[k]
        return sequence, offset


def pieces(docs: DataFrame, tokenizer: str = TOKENIZER, capacity: int = CAPACITY, end: int = END, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32): each text's ids and the end id, cut only where they exceed the capacity.

    A long text's first piece takes the remainder and the others are full. Null texts count as empty: one piece of the end id.
    """
    tail = struct.pack("<I", end)

    def work(batch):
        ids, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
        table = WholeTexts.load(tokenizer)
        for a, b in slices(texts):
            out: dict[str, list] = {id_col: [], "piece": [], "start": [], "length": [], "ids_crc32": []}
            for doc, packed in zip(ids[a:b], table.packed(texts[a:b]), strict=True):
                view = memoryview(packed + tail)
                n = len(view) // 4
                at, k = 0, 0
                while at < n:
                    size = (n % capacity or capacity) if not at else capacity
                    for c, x in zip(out.values(), (doc, k, at, size, zlib.crc32(view[4 * at : 4 * (at + size)])), strict=True):
                        c.append(x)
                    at, k = at + size, k + 1
            yield {id_col: pa.array(out[id_col], batch.schema.field(0).type), "piece": pa.array(out["piece"], pa.int32()), "start": pa.array(out["start"], pa.int64()), "length": pa.array(out["length"], pa.int64()), "ids_crc32": pa.array(out["ids_crc32"], pa.int64())}

    kind = docs.schema[id_col].dataType.simpleString()
    return arrow_map(docs.select(id_col, F.col(text_col).cast("string").alias("text")), work, f"`{id_col}` {kind}, piece int, start long, length long, ids_crc32 long")


def pack(parts: DataFrame, capacity: int = CAPACITY, budget: int = BUDGET, length: str = "length") -> DataFrame:
    """``parts`` with sequence_id and offset. Only the histogram of lengths (at most ``capacity`` rows) reaches the driver.

    Ranks within a length are numbered per partition of the stored pieces and shifted by the counts of the partitions before,
    so a length that holds a third of all rows is numbered by as many tasks as hold it. No rows give no rows.
    """
    stored = cut(parts.withColumn("_part", F.spark_partition_id()))
    counts = stored.groupBy(length, "_part").agg(F.count("*").alias("_n"))
    hist = {r[0]: r[1] for r in counts.groupBy(length).agg(F.sum("_n")).collect()}
    places = Places(complete(hist, capacity, math.ceil(budget)))
    before = counts.select(
        F.col(length).alias("_length"), F.col("_part").alias("_of"),
        (F.sum("_n").over(Window.partitionBy(length).orderBy("_part")) - F.col("_n")).alias("_before"),
    )
    local = F.row_number().over(Window.partitionBy("_part", length).orderBy(*[c for c in parts.columns if c != length])) - 1
    ranked = stored.withColumn("_local", local).join(before, (F.col(length) == F.col("_length")) & (F.col("_part") == F.col("_of"))).select(
        *parts.columns, (F.col("_local") + F.col("_before")).alias("_rank")
    )
    names = parts.columns

    def place(batches):
        for batch in batches:
            got = places.find(batch.column(names.index(length)).to_numpy(), batch.column(len(names)).to_numpy())
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], *map(pa.array, got)], names=[*names, "sequence_id", "offset"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in parts.schema)
    return ranked.mapInArrow(place, f"{schema}, sequence_id long, offset long")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(pieces(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")))
