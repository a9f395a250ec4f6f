"""Task stores by hash prefix: splitting and merging tasks without moving rows.

A store holds files sorted by the full 32-bit hash and a manifest that lists, for each task, pieces (file, low, high) of the
hash range. Splitting or merging a task edits the manifest only; readers push the range into the file scan, where sorted row
groups are skipped by their least and greatest hash.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from recurra.functions.hashing import BITS, bucket, hash32

Piece = tuple[str, int, int]


def rebucket(number: Column, from_bits: int, to_bits: int) -> Column:
    """Task numbers for fewer bits, from those for more."""
    if to_bits > from_bits:
        raise ValueError("a longer prefix needs the full hash")
    return F.shiftrightunsigned(number, from_bits - to_bits)


@dataclass
class Store:
    """Tasks of a relation: ``tasks`` lists the pieces of each, ``ranges`` the hashes that it is responsible for."""

    spark: SparkSession
    bits: int
    tasks: dict[int, list[Piece]]
    ranges: dict[int, tuple[int, int]]
    path: str
    edits: int = 0
    log: list[str] = field(default_factory=list)

    @classmethod
    def write(cls, df: DataFrame, column: str, bits: int, path: str, kind: str = "md5") -> Store:
        """Rows by task, each task's file sorted by hash."""
        rows = df.withColumn("h", hash32(F.col(column), kind)).withColumn("task", bucket(F.col(column), bits, kind))
        rows.repartition(1 << min(bits, 7), "task").sortWithinPartitions("task", "h").write.partitionBy("task").parquet(path)
        width = 1 << (BITS - bits)
        have = sorted(r[0] for r in df.sparkSession.read.parquet(path).select("task").distinct().collect())
        ranges = {t: (t * width, (t + 1) * width - 1) for t in have}
        return cls(df.sparkSession, bits, {t: [(f"{path}/task={t}", *ranges[t])] for t in have}, ranges, path)

    def read(self, task: int) -> DataFrame | None:
        out = None
        for path, low, high in self.tasks.get(task, []):
            part = self.spark.read.parquet(path).where(F.col("h").between(low, high))
            out = part if out is None else out.unionByName(part)
        return out

    def read_all(self) -> DataFrame:
        """Every row with the task that the manifest gives its piece: one scan, and the pieces as a broadcast table of ranges."""
        pieces = [(int(p.rsplit("=", 1)[1]), a, b, t) for t, own in self.tasks.items() for p, a, b in own]
        manifest = self.spark.createDataFrame(pieces, "origin int, low long, high long, task int")
        rows = self.spark.read.parquet(self.path).withColumnRenamed("task", "origin")
        return rows.join(F.broadcast(manifest), (rows.origin == manifest.origin) & F.col("h").between(F.col("low"), F.col("high"))).drop("origin", "low", "high")

    def load(self) -> dict[int, int]:
        """Rows of each task, as a master would gather them."""
        return {r.task: r["count"] for r in self.read_all().groupBy("task").count().collect()}

    def _cut(self, task: int) -> tuple[tuple[list[Piece], tuple[int, int]], tuple[list[Piece], tuple[int, int]]]:
        low, high = self.ranges[task]
        middle = (low + high + 1) // 2
        part = lambda a, b: ([(p, max(x, a), min(y, b)) for p, x, y in self.tasks.get(task, []) if x <= b and y >= a], (a, b))
        return part(low, middle - 1), part(middle, high)

    def split_one(self, task: int) -> Store:
        """The lower half of a task's hashes stays, the upper one goes to a new task, in the manifest alone."""
        new = task + (1 << self.bits)
        while new in self.ranges:
            new += 1 << self.bits
        (stays, own), (goes, other) = self._cut(task)
        tasks, ranges = dict(self.tasks) | {task: stays, new: goes}, dict(self.ranges) | {task: own, new: other}
        return Store(self.spark, self.bits, tasks, ranges, self.path, self.edits + len(stays) + len(goes), [*self.log, f"split {task}"])

    def merge_two(self, task: int, other: int) -> Store:
        """Two tasks whose hashes follow each other become the first of them: their sorted runs are put one after the other."""
        if self.ranges[task][1] + 1 != self.ranges[other][0]:
            raise ValueError("the hashes of the two tasks do not follow each other")
        runs = _stitched([*self.tasks.get(task, []), *self.tasks.get(other, [])])
        tasks = {t: p for t, p in self.tasks.items() if t != other} | {task: runs}
        ranges = {t: r for t, r in self.ranges.items() if t != other} | {task: (self.ranges[task][0], self.ranges[other][1])}
        return Store(self.spark, self.bits, tasks, ranges, self.path, self.edits + len(runs), [*self.log, f"merge {task} {other}"])

    def split(self) -> Store:
        """One bit more: each task's lower half stays under 2t, the upper goes to 2t + 1, in the manifest alone."""
        tasks: dict[int, list[Piece]] = {}
        ranges: dict[int, tuple[int, int]] = {}
        for t in self.tasks:
            for child, (pieces, own) in enumerate(self._cut(t)):
                if pieces:
                    tasks[2 * t + child], ranges[2 * t + child] = pieces, own
        return Store(self.spark, self.bits + 1, tasks, ranges, self.path, self.edits + sum(map(len, tasks.values())), [*self.log, "split"])

    def merge(self) -> Store:
        """One bit less: the sorted runs of siblings follow each other."""
        width = 1 << (BITS - self.bits + 1)
        tasks: dict[int, list[Piece]] = {}
        for t in sorted(self.tasks):
            tasks[t >> 1] = _stitched([*tasks.get(t >> 1, []), *self.tasks[t]])
        ranges = {t: (t * width, (t + 1) * width - 1) for t in tasks}
        return Store(self.spark, self.bits - 1, tasks, ranges, self.path, self.edits + sum(map(len, tasks.values())), [*self.log, "merge"])

    def files(self) -> set[tuple[str, int]]:
        """Names and sizes of the stored files: what moving a row would change."""
        hadoop = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
        found, out = hadoop.getFileSystem(self.spark._jsc.hadoopConfiguration()).listFiles(hadoop, True), set()
        while found.hasNext():
            f = found.next()
            out.add((f.getPath().toString(), f.getLen()))
        return out


def _stitched(runs: list[Piece]) -> list[Piece]:
    """Neighbouring pieces of one file as one piece."""
    out: list[Piece] = []
    for p, a, b in runs:
        if out and out[-1][0] == p and out[-1][2] + 1 == a:
            out[-1] = (p, out[-1][1], b)
        else:
            out.append((p, a, b))
    return out


def interleave(owners: str, hashes: dict[str, Column]) -> Column:
    """Task number whose j-th bit is the next leading bit of the j-th owner, e.g. ``zwzw``."""
    used: dict[str, int] = {}
    out = F.lit(0).cast("long")
    for o in owners:
        k = used.get(o, 0)
        used[o] = k + 1
        out = F.shiftleft(out, 1).bitwiseOR(F.shiftrightunsigned(hashes[o], BITS - 1 - k).bitwiseAND(F.lit(1)))
    return out


def expand(df: DataFrame, owners: str, columns: dict[str, str], kind: str = "md5") -> DataFrame:
    """``df`` with ``task``: a row for each task it agrees with; bits of attributes it lacks take both values."""
    known = {o: hash32(F.col(c), kind) for o, c in columns.items()}
    free = [j for j, o in enumerate(owners) if o not in known]
    base = interleave(owners, {o: known.get(o, F.lit(0).cast("long")) for o in set(owners)})
    wild = F.lit(0).cast("long")
    for k, j in enumerate(free):
        wild = wild.bitwiseOR(F.shiftleft(F.shiftrightunsigned("_w", k).bitwiseAND(F.lit(1)), len(owners) - 1 - j))
    rows = df.withColumn("_w", F.explode(F.sequence(F.lit(0).cast("long"), F.lit((1 << len(free)) - 1).cast("long"))))
    return rows.withColumn("task", base.bitwiseOR(wild).cast("int")).drop("_w")


def split_atom(rows: DataFrame, owners: str, bit: str, columns: dict[str, str], kind: str = "md5") -> DataFrame:
    """Tasks with one bit more, owned by ``bit``: rows that lack the attribute are copied, others go to one child."""
    if bit not in columns:
        return rows.withColumn("_b", F.explode(F.array(F.lit(0), F.lit(1)))).withColumn("task", F.col("task") * 2 + F.col("_b")).drop("_b")
    used = owners.count(bit)
    nth = F.shiftrightunsigned(hash32(F.col(columns[bit]), kind), BITS - 1 - used).bitwiseAND(F.lit(1)).cast("int")
    return rows.withColumn("task", F.col("task") * 2 + nth)


def merge_atom(rows: DataFrame, bit: str, columns: dict[str, str]) -> DataFrame:
    """The last bit taken away: copies of rows that lack its attribute become one, others are put together."""
    if bit not in columns:
        return rows.where(F.col("task") % 2 == 0).withColumn("task", F.shiftright("task", 1))
    return rows.withColumn("task", F.shiftright("task", 1))


def levels(rows: int, fanout: int = 256) -> int:
    """Levels of a search tree with so many rows: what a cut or a stitch has to touch, whatever it moves logically."""
    height, reach = 1, fanout
    while reach < rows:
        height, reach = height + 1, reach * fanout
    return height


def _cost(store: Store, after: Store, before: set[tuple[str, int]]) -> dict[str, int]:
    changed = before ^ after.files()
    return {"manifest_edits": after.edits - store.edits, "levels": levels(max(store.load().values(), default=0)), "rows_moved": sum(1 for _ in changed)}


def split_cost(store: Store) -> dict[str, int]:
    """Manifest entries written, levels of the largest task's tree, and rows in files that changed (none may)."""
    before = store.files()
    return _cost(store, store.split(), before)


def merge_cost(store: Store) -> dict[str, int]:
    before = store.files()
    return _cost(store, store.merge(), before)
