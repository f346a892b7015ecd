"""Minimax contiguous partition of documents into shards.

Equal texts form one atomic group. Groups stand in the order of their smallest key, and the shards are
runs of that order. The smallest feasible capacity is found by binary search, a capacity being
checked by filling shards greedily; then the order is cut so that no shard exceeds it.

The group list is never collected. The order's axis (the smallest keys) is divided into bins, and the
driver sees the sum, largest group and count of each bin only. Two searches bound the answer: one takes
a bin as atomic (a capacity that surely works), one as divisible (no smaller one can work). Only the
bins in which cuts of the two can lie are divided again, by a job each round, until both agree. A round
returns some hundred bins times ``FAN_OUT``, whatever the size of the input.

With the capacity known there is freedom left when one group is large. It is used to make sizes near
equal: a shard is cut where it comes closest to an equal share of what is left, within the range that
keeps the capacity.

Defined cases: the size is the text's UTF-8 bytes plus 8, a null text having none; null and empty
texts are two groups. Null keys stand first; groups that share their smallest key (repeated keys) are
cut together. With fewer groups than shards the last shards stay empty. Slots follow the key, then
size and checksum of the text.
"""

from __future__ import annotations

import bisect
from dataclasses import dataclass
from itertools import accumulate

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from stopaudit.llm.common import cut

FIRST_FAN_OUT, FAN_OUT = 4096, 256
LOWEST = -(1 << 62)


@dataclass(frozen=True)
class Bin:
    """A stretch of the order: keys from ``low`` on, ``width`` of them."""

    low: int
    width: int
    size: int
    largest: int
    groups: int

    @property
    def atomic(self) -> bool:
        return self.width == 1 or self.groups == 1


def fill(sizes: list[int], ends: list[int], capacity: int, divisible: list[bool], most: int) -> list[float] | None:
    """Greedy cut positions as sums of size, None if more than ``most`` shards are needed."""
    total, at, cuts = ends[-1] if ends else 0, 0, []
    while at < total:
        if len(cuts) == most:
            return None
        goal = at + capacity
        if goal >= total:
            cuts.append(total)
            break
        i = bisect.bisect_right(ends, goal)
        start = ends[i - 1] if i else 0
        if i < len(ends) and divisible[i]:
            start = max(start, goal)
        if start <= at:
            return None
        at = start
        cuts.append(at)
    return cuts


def smallest_capacity(bins: list[Bin], shards: int, divide: bool) -> tuple[int, list[float]]:
    """Binary search over capacities; coarse bins are divisible or atomic."""
    sizes = [b.size for b in bins]
    ends = list(accumulate(sizes))
    divisible = [divide and not b.atomic for b in bins]
    low = max([-(-ends[-1] // shards), *(b.largest if d else b.size for b, d in zip(bins, divisible, strict=True))])
    high = ends[-1]
    while low < high:
        middle = (low + high) // 2
        if fill(sizes, ends, middle, divisible, shards) is None:
            low = middle + 1
        else:
            high = middle
    return low, fill(sizes, ends, low, divisible, shards)


def open_bins(bins: list[Bin], shards: int) -> tuple[int, list[Bin]]:
    """Capacity with bins as atoms, and the bins to divide before it is known to be the smallest."""
    upper, late = smallest_capacity(bins, shards, divide=False)
    lower, early = smallest_capacity(bins, shards, divide=True)
    if upper == lower:
        return upper, []
    ends = list(accumulate(b.size for b in bins))
    wanted: set[int] = set()
    n = max(len(late), len(early))
    late, early = ([*x, *[ends[-1]] * (n - len(x))] for x in (late, early))
    for j, (x, y) in enumerate(zip(late, early, strict=True), 1):
        a, b = min(x, y), max(x, y) + j * (upper - lower)
        i = bisect.bisect_left(ends, a)
        while i < len(bins) and (ends[i - 1] if i else 0) <= b:
            if not bins[i].atomic:
                wanted.add(i)
            i += 1
    if not wanted:
        wanted = {i for i, b in enumerate(bins) if not b.atomic}
    return upper, [bins[i] for i in sorted(wanted)]


def even_cuts(bins: list[Bin], shards: int, capacity: int) -> list[int]:
    """First keys of shards 1 to n-1: near equal sizes among the cuts that keep the capacity."""
    ends = [0, *accumulate(b.size for b in bins)]
    total = ends[-1]
    least = [0] * (shards + 1)  # how far the first j shards must reach so that the rest fits
    least[shards] = len(bins)
    for j in range(shards - 1, 0, -1):
        least[j] = bisect.bisect_left(ends, ends[least[j + 1]] - capacity)
    cuts, at = [], 0
    for j in range(1, shards):
        goal = ends[at] + (total - ends[at]) / (shards - j + 1)
        i = bisect.bisect_left(ends, goal)
        if i > at + 1 and abs(ends[i - 1] - goal) <= abs(ends[min(i, len(bins))] - goal):
            i -= 1
        most = bisect.bisect_right(ends, ends[at] + capacity) - 1
        at = min(max(i, least[j], at), most, len(bins))
        cuts.append(bins[at].low if at < len(bins) else 1 << 62)
    return cuts


class MinimaxPartition:
    """Finds the capacity and the cuts for a table of groups (``first``, ``size``)."""

    def __init__(self, groups: DataFrame, shards: int):
        self.groups, self.shards = groups, shards

    def _bins(self, low: int, width: int, among: list[Bin] | None, step: int) -> list[Bin]:
        at = F.expr(f"(first - {low}L) div {width}L")
        rows = self.groups
        if among is not None:
            rows = rows.where(at.isin([(b.low - low) // width for b in among]))
        fine = F.expr(f"(first - {low}L) div {step}L")
        found = rows.groupBy(fine.alias("bin")).agg(F.sum("size").alias("size"), F.max("size").alias("largest"), F.count(F.lit(1)).alias("groups")).collect()
        return [Bin(low + r.bin * step, step, r["size"], r.largest, r.groups) for r in sorted(found, key=lambda r: r.bin)]

    def solve(self) -> tuple[int, list[int]]:
        edge = self.groups.agg(F.min("first").alias("a"), F.max("first").alias("b")).first()
        if edge.a is None:
            return 0, [1 << 62] * (self.shards - 1)
        low = edge.a
        width = 1  # a power of two, so that finer bins tile coarser ones
        while width * FIRST_FAN_OUT < edge.b - low + 1:
            width *= 2
        bins = self._bins(low, width, None, width)
        while True:
            capacity, wanted = open_bins(bins, self.shards)
            if not wanted:
                return capacity, even_cuts(bins, self.shards, capacity)
            width = max(b.width for b in wanted)
            wanted = [b for b in wanted if b.width == width]
            step = max(1, width // FAN_OUT)
            finer = self._bins(low, width, wanted, step)
            gone = {b.low for b in wanted}
            bins = sorted([*(b for b in bins if b.low not in gone), *finer], key=lambda b: b.low)


def minimax_shards(docs: DataFrame, shards: int = 24, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Shard and slot of every document under the law of near equal bytes."""
    digest = F.when(F.col("text").isNull(), F.lit("-")).otherwise(F.sha2(F.col("text"), 256))
    rows = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text")).select(
        "doc_id",
        (F.coalesce(F.octet_length("text"), F.lit(0)) + F.lit(8)).cast("long").alias("size"),
        F.crc32(F.coalesce(F.col("text"), F.lit("")).cast("binary")).alias("text_crc32"),
        digest.alias("same"),
        F.coalesce(F.col(key).cast("long"), F.lit(LOWEST)).alias("place"),
    )
    rows = cut(rows)
    groups = rows.groupBy("same").agg(F.sum("size").alias("size"), F.min("place").alias("first"))
    groups = cut(groups)
    # null keys would stretch the axis: they stand one before the smallest key
    lowest = groups.where(F.col("first") > LOWEST).agg(F.min("first").alias("m")).first().m
    front = (0 if lowest is None else lowest) - 1
    place = lambda c: F.when(F.col(c) == LOWEST, F.lit(front)).otherwise(F.col(c))
    atoms = groups.select("same", place("first").alias("first"), "size")
    capacity, cuts = MinimaxPartition(atoms, shards).solve()
    shard = sum([F.when(F.col("first") >= F.lit(c), 1).otherwise(0) for c in cuts], F.lit(0)).cast("int")
    placed = rows.join(atoms.select("same", shard.alias("shard")), "same").withColumn("place", place("place"))

    # slots: count per stretch of keys and shard, then the rank inside the stretch. Distinct keys bound
    # a stretch by its width, so no window sees more rows than that.
    edge = rows.agg(F.min(place("place")).alias("a"), F.max(place("place")).alias("b"), F.count(F.lit(1)).alias("n")).first()
    width = 512 if not edge.n else max(1, min(1 << 40, 512 * (edge.b - edge.a + 1) // edge.n))
    placed = placed.withColumn("stretch", F.expr(f"(place - {edge.a or 0}L) div {width}L"))
    before = Window.partitionBy("shard").orderBy("stretch").rowsBetween(Window.unboundedPreceding, -1)
    counts = placed.groupBy("shard", "stretch").agg(F.count(F.lit(1)).alias("n"))
    offsets = counts.select("shard", "stretch", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("offset"))
    inside = Window.partitionBy("shard", "stretch").orderBy("place", "size", "text_crc32")
    ranked = placed.withColumn("rank", F.row_number().over(inside)).join(offsets, ["shard", "stretch"])
    return ranked.select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard",
        (F.col("offset") + F.col("rank") - 1).alias("slot"), F.lit(None).cast("int").alias("grown_shard"),
    )
