"""Sharding by a minimax contiguous partition of atomic groups.

Texts that are equal form one atomic group, so copies never part. Groups stand in the order of a hash of their text; a shard is
a stretch of that order. The smallest shard capacity is found by binary search: a capacity is feasible if filling shards
greedily needs no more than the given number, and the cuts of that filling are the shards. The driver knows the order as sums
over cells (ranges of the hash); only a cell in which a cut would fall is divided further, so it holds a bounded number of sums
whatever the number of groups, and the result is exact to the single group.

Law: `bytes`. Defined results: null and empty texts form one group of rows of size 1; a group larger than an even share makes a
shard as large as itself; fewer groups than shards leave shards empty; repeated rows are members of one group; no rows give no
rows.
"""

from __future__ import annotations

from bisect import bisect_right
from dataclasses import dataclass
from functools import reduce
from itertools import accumulate
from operator import or_
from typing import NamedTuple

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .shared import Workspace, read_table

POSITION_BITS = 63


@dataclass(frozen=True)
class ShardSpec:
    shards: int = 8
    bits: int = 12  # a cell is divided into 2**bits
    splits: int = 16  # slot numbering divides each cell once more, by document, so that a large group is spread


class Cell(NamedTuple):
    low: int  # first group in it
    high: int  # last group in it
    size: int
    prefix: int  # its groups' positions begin with these bits
    shift: int  # and have so many bits more

    @property
    def atomic(self) -> bool:
        return self.low == self.high


class Order:
    """Cells in order. divide(cells) -> the cells that they consist of."""

    def __init__(self, cells: list[Cell], divide):
        self.divide = divide
        self._set(cells)

    def _set(self, cells: list[Cell]) -> None:
        self.cells = sorted(cells)
        self.sums = [0, *accumulate(c.size for c in self.cells)]

    def fill(self, capacity: int, shards: int) -> list[int] | None:
        """Cells at which shards 1, 2, ... end if filled greedily; None if that takes more shards."""
        while True:
            at, start, cuts, inside = 0, 0, [], []
            for _ in range(shards):
                end = bisect_right(self.sums, start + capacity, lo=at) - 1
                if end < len(self.cells) and not self.cells[end].atomic and start + capacity > self.sums[end]:
                    inside.append(self.cells[end])
                    at, start = end, start + capacity  # a guess at where the next ones end, to divide those at once too
                else:
                    at, start = end, self.sums[end]
                cuts.append(end)
            if not inside:
                return cuts if cuts[-1] == len(self.cells) else None
            gone = set(inside)
            self._set([c for c in self.cells if c not in gone] + self.divide(list(gone)))

    def best(self, shards: int, largest: int) -> tuple[int, list[int]]:
        """Smallest feasible capacity, and the first group of each shard but the first."""
        low = max(-(-self.sums[-1] // shards), largest)
        step = max(1, low // 4096)
        high = low
        while self.fill(high, shards) is None:  # the answer lies near the even share unless groups are large
            low, high, step = high + 1, high + step, step * 4
        while low < high:
            mid = (low + high) // 2
            if self.fill(mid, shards) is None:
                low = mid + 1
            else:
                high = mid
        cuts = self.fill(high, shards) or []
        return high, [self.cells[c].low if c < len(self.cells) else (1 << POSITION_BITS) - 1 for c in cuts[:-1]]


def minimax_cuts(groups: DataFrame, spec: ShardSpec) -> tuple[int, list[int]]:
    """groups(g, size), g from 0 to 2**63 - 1 -> the smallest capacity, and the first g of each shard but the first."""

    def cells(rows: DataFrame, shift: int) -> list[Cell]:
        found = rows.groupBy(F.shiftright("g", shift).alias("p")).agg(F.min("g").alias("a"), F.max("g").alias("b"), F.sum("size").alias("s"))
        return [Cell(r.a, r.b, int(r.s), r.p, shift) for r in found.collect()]

    def divide(wide: list[Cell]) -> list[Cell]:
        out = []
        for shift in sorted({c.shift for c in wide}):
            some = [c for c in wide if c.shift == shift]
            inside = reduce(or_, (F.col("g").between(c.low, c.high) for c in some))
            out += cells(groups.where(inside), max(0, shift - spec.bits))
        return out

    first = cells(groups, POSITION_BITS - spec.bits)
    if not first:
        return 0, []
    largest = groups.agg(F.max("size")).first()[0]
    return Order(first, divide).best(spec.shards, int(largest))


def sharded(docs: DataFrame, spec: ShardSpec = ShardSpec(), work: Workspace | None = None) -> DataFrame:
    """docs(doc_id, text) -> doc_id, size, text_crc32, law, shard, slot, grown_shard, group."""
    work = work or Workspace(docs.sparkSession, "shards")
    t = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select("doc_id", (F.octet_length(t) + 1).cast("long").alias("size"), F.crc32(t.cast("binary")).alias("text_crc32"), F.shiftrightunsigned(F.xxhash64(t), 1).alias("g"))
    rows = work.write(rows, "rows")
    # written by range of g, so that a look at a few cells reads a few row groups
    groups = work.write(rows.groupBy("g").agg(F.sum("size").alias("size")).repartitionByRange("g").sortWithinPartitions("g"), "groups")
    _, cuts = minimax_cuts(groups, spec)
    work.drop("groups")
    shard = reduce(lambda a, b: a + b, ((F.col("g") >= F.lit(c)).cast("int") for c in cuts), F.lit(0))
    keys = ["shard", "cell", "split"]
    rows = rows.select("*", shard.alias("shard"), F.shiftright("g", POSITION_BITS - spec.bits).cast("int").alias("cell"), F.pmod(F.xxhash64("doc_id"), F.lit(spec.splits)).cast("int").alias("split"))
    # at most (2**bits + shards) * splits counts, whatever the number of rows: these may go to every task
    counts = rows.groupBy(*keys).agg(F.count("*").alias("n"))
    before = Window.partitionBy("shard").orderBy("cell", "split").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select(*keys, F.coalesce(F.sum("n").over(before), F.lit(0)).alias("skip"))
    within = F.row_number().over(Window.partitionBy(*keys).orderBy("g", "doc_id"))
    out = rows.withColumn("r", within).join(F.broadcast(offsets), keys)
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", (F.col("skip") + F.col("r") - 1).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"), F.col("g").alias("group"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharded(read_table(spark, sf_dir, "documents").select("doc_id", "text"))
