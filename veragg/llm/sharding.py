"""Sharding into contiguous ranges of ordered atomic groups, the largest shard as small as possible.

Equal texts have equal digests and form atomic groups, ordered by digest. A binary search finds the smallest capacity for which
a greedy pass over the groups needs no more shards than asked for; the cuts are placed there, each as near to even as the
capacity lets it. A row's shard then follows from its digest by comparison with the cuts: texts are never shuffled.

The sizes that the search looks at are exact, but few. First groups are summed by the first digits of their digests. What the
cuts can be is bounded from these sums on both sides; only the bins that such bounds touch are opened, by further digits, until
each is one group. A bin that no cut can fall into stays closed, so what reaches the driver is some thousand sums, whatever the
number of groups, and the capacity and cuts are those of the whole list of groups.

Defined cases. A null text has no bytes. A group larger than a shard's even part makes a shard of its own as far as order
allows. Empty tables have no rows; with fewer groups than shards some shards are empty. Slots follow doc_id within parts
dealt by hash; repeated rows get slots of their own. Columns other than doc_id and text are not looked at.
"""

from __future__ import annotations

import math
from bisect import bisect_left, bisect_right
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import let, settle

#: Hex digits of a digest by which groups are summed first, and by how many more a bin is opened.
FIRST, MORE, DIGITS = 3, 2, 64
#: What is greater than every digest.
PAST = "g"


def text_size(text: Column) -> Column:
    return (F.coalesce(F.octet_length(text), F.lit(0)) + 1).cast("long")


def group_of(text: Column) -> Column:
    """The digest by which equal texts are one group: SHA-256 in hex."""
    return F.sha2(F.coalesce(text, F.lit("")).cast("binary"), 256)


@dataclass(frozen=True)
class Bin:
    """Groups whose digests begin with place: the sum of their sizes, how many they are, and the size of the largest."""

    place: str
    size: int
    groups: int
    largest: int


def smallest_capacity(sizes: list[int], shards: int) -> int:
    """The least capacity at which a greedy pass over the ordered sizes fills no more than shards."""
    totals = _totals(sizes)

    def fits(capacity: int) -> bool:
        at = 0
        for _ in range(shards):
            at = bisect_right(totals, totals[at] + capacity) - 1
            if at == len(sizes):
                return True
        return False

    low, high = max([1, *sizes, -(-totals[-1] // shards)]), max(1, totals[-1])
    while low < high:
        middle = (low + high) // 2
        low, high = (low, middle) if fits(middle) else (middle + 1, high)
    return low


def _totals(sizes: list[int]) -> list[int]:
    out = [0]
    for s in sizes:
        out.append(out[-1] + s)
    return out


def cuts(sizes: list[int], shards: int) -> list[int]:
    """shards - 1 positions; shard i holds the groups from cut i-1 up to cut i. No shard exceeds the smallest capacity, and
    each cut is as near to its even share as that allows."""
    capacity, totals, n = smallest_capacity(sizes, shards), _totals(sizes), len(sizes)
    # From the right: the first position from which the rest fits into the shards that remain.
    least, at = [n], n
    for _ in range(shards - 1):
        at = bisect_left(totals, totals[at] - capacity)
        least.append(at)
    least = least[1:][::-1]
    out, at = [], 0
    for i in range(1, shards):
        most = bisect_right(totals, totals[at] + capacity) - 1
        goal = totals[-1] * i / shards
        near = bisect_left(totals, goal)
        if near > 0 and goal - totals[near - 1] < totals[min(near, n)] - goal:
            near -= 1
        at = min(max(near, least[i - 1], at), most)
        out.append(at)
    return out


def _fluid_capacity(bins: list[Bin], shards: int) -> int:
    """A capacity below which no partition of the groups can be: no shard can hold less than its even part, nor less than the
    largest group."""
    total = sum(b.size for b in bins)
    return max([1, -(-total // shards), *(b.largest for b in bins)])


def open_bins(bins: list[Bin], shards: int) -> list[str]:
    """Places of the bins of several groups into which a cut can fall. The smallest capacity lies between that of the bins as
    they are and the bound that no partition can beat; with each of the two, greedy passes from the left and from the right
    that may end inside a bin, or must end before it, enclose every position that a cut can have. Even shares are enclosed, too,
    as cuts go there if they may."""
    sizes = [b.size for b in bins]
    totals, n = _totals(sizes), len(bins)
    low, high = _fluid_capacity(bins, shards), smallest_capacity(sizes, shards)
    found: set[int] = set()

    def mark(a: int, b: int) -> None:
        """The bins that hold bytes a to b."""
        first = max(0, bisect_right(totals, a) - 1)
        found.update(range(first, min(n, bisect_left(totals, b) + 1)))

    whole = totals[-1]
    left_low = left_high = 0
    right_low = right_high = whole
    for i in range(1, shards):
        # A pass with the lesser capacity that stops before the bin it would end in, and one with the greater that ends inside.
        left_low = totals[bisect_right(totals, min(whole, left_low + low)) - 1]
        left_high = min(whole, left_high + high)
        right_high = totals[bisect_left(totals, max(0, right_high - low))]
        right_low = max(0, right_low - high)
        mark(left_low, left_high)
        mark(right_low, right_high)
        mark(whole * i // shards, whole * i // shards)
    return [bins[i].place for i in sorted(found) if bins[i].groups > 1 and len(bins[i].place) < DIGITS]


def summed(groups: DataFrame, digits: int, within: list[str] | None = None) -> list[Bin]:
    """The bins of a number of digits, of those places only that are asked for: a few thousand rows at most."""
    rows = groups
    if within is not None:
        rows = rows.where(F.substring("digest", 1, len(within[0])).isin(within))
    sums = rows.groupBy(F.substring("digest", 1, digits).alias("place")).agg(F.sum("size").alias("size"), F.count(F.lit(1)).alias("groups"), F.max("size").alias("largest"))
    return [Bin(r["place"], int(r["size"]), r["groups"], int(r["largest"])) for r in sums.orderBy("place").collect()]


def plan(docs: DataFrame, shards: int = 8, first: int = FIRST, more: int = MORE) -> list[str]:
    """The digests, or their first digits, at which shards 1, 2, ... begin."""
    text = F.col("text")
    # The groups are written once: 72 bytes for each different text.
    groups = settle(docs.select(group_of(text).alias("digest"), text_size(text).alias("size")).groupBy("digest").agg(F.sum("size").alias("size")))
    bins = summed(groups, first)
    while to_open := open_bins(bins, shards) if bins else []:
        inner = []
        for length in sorted({len(p) for p in to_open}):
            inner += summed(groups, min(DIGITS, length + more), [p for p in to_open if len(p) == length])
        opened = set(to_open)
        bins = sorted([b for b in bins if b.place not in opened] + inner, key=lambda b: b.place)
    return [bins[c].place if c < len(bins) else PAST for c in cuts([b.size for b in bins], shards)] if bins else [PAST] * (shards - 1)


def assigned(docs: DataFrame, begins: list[str]) -> DataFrame:
    """docs with shard: how many shards begin at or before the row's group."""
    if not begins:
        return docs.withColumn("shard", F.lit(0))
    shard = let(group_of(F.col("text")), lambda p: F.size(F.filter(F.array(*[F.lit(b) for b in begins]), lambda b: b <= p)))
    return docs.withColumn("shard", shard.cast("int"))


def slots(rows: DataFrame, rows_each: int = 2048) -> DataFrame:
    """rows (doc_id, text_crc32, size, shard) with slot, gapless from 0 in each shard. Rows are dealt into parts by a hash of
    the row; a part's first slot is the count of the parts before it. Parts hold about the root of the number of rows, rows_each
    at least, so neither a window over a part nor one over a shard's parts sees more than that."""
    n = rows.count()
    parts = n // max(rows_each, math.isqrt(n)) + 1
    dealt = rows.withColumn("part", F.pmod(F.xxhash64("doc_id", "text_crc32", F.lit("slot")), F.lit(parts)).cast("int"))
    sums = dealt.groupBy("shard", "part").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("shard").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    first = sums.select(F.col("shard").alias("s"), F.col("part").alias("p"), F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first"))
    own = F.row_number().over(Window.partitionBy("shard", "part").orderBy(F.col("doc_id").asc_nulls_first(), "text_crc32"))
    numbered = dealt.withColumn("own", own)
    out = numbered.join(first, (F.col("shard") == F.col("s")) & (F.col("part") == F.col("p")))
    return out.withColumn("slot", (F.col("first") + F.col("own") - 1).cast("long")).drop("s", "p", "first", "own", "part")


def sharded(docs: DataFrame, shards: int = 8) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard under the law `bytes`."""
    begins = plan(docs, shards)
    text = F.col("text")
    rows = assigned(docs.select("doc_id", "text"), begins)
    rows = rows.select("doc_id", text_size(text).alias("size"), F.crc32(F.coalesce(text, F.lit("")).cast("binary")).alias("text_crc32"), "shard")
    out = slots(rows)
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
