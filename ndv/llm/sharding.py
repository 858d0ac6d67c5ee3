"""Sharding by minimax contiguous partition.

Rows with equal texts form a group; groups, ordered by the hash of their text, are the atomic units. A binary search
finds the smallest capacity for which a greedy pass over the groups needs no more than the wanted number of shards.

The driver never sees all groups. It starts from ranges of hashes, at most ``2**order_bits`` sums, and looks where
cuts may fall: for every shard between the greedy pass at the least conceivable capacity that takes whole ranges
only, and that at a feasible capacity that may also take the range it ends in. Ranges there that hold several groups
are split by further bits of the hash, until only single groups are left in doubt. The capacity found is then that
of the groups themselves. Cuts keep to that capacity and, within it, near each shard's fair share of what is left. The
rows find their shard by comparing their hash with the cuts, inside the scan.

Defined results: null text has no bytes and shares the group of the empty text; an empty table gives an empty
result; repeated rows and repeated ids are rows of their own, each with its own slot; a group larger than the fair
share gets a shard of its own and the others are balanced around it; other columns of the input are left behind.
"""

from __future__ import annotations

import bisect
from itertools import accumulate

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ndv.llm.common import cut

#: Bits of the hash that order groups, those of the first ranges, and by which a range in doubt is split.
KEY_BITS, ORDER_BITS, MORE_BITS = 63, 17, 8
ROW_OVERHEAD = 16


def shards_needed(sizes: list[int], capacity: int) -> int:
    """Shards that a greedy pass over the ordered sizes fills; ``capacity`` is at least the largest size."""
    ends, n, at, base = list(accumulate(sizes)), 0, 0, 0
    while at < len(sizes):
        at = bisect.bisect_right(ends, base + capacity, lo=at)
        base = ends[at - 1]
        n += 1
    return n


def smallest_capacity(parts: list[list[int]], shards: int) -> int:
    """Smallest capacity for which the parts, each cut on its own, fit in ``shards`` shards together."""
    low = max(max((max(p) for p in parts if p), default=0), -(-sum(map(sum, parts)) // max(shards, 1)))
    high = max(low, sum(map(sum, parts)))
    while low < high:
        mid = (low + high) // 2
        if sum(shards_needed(p, mid) for p in parts) <= shards:
            high = mid
        else:
            low = mid + 1
    return low


def parts_of(sizes: list[int], shards: int) -> tuple[list[tuple[int, int]], list[int], int, int]:
    """(parts, alone, left, capacity): runs of units that ``left`` shards of the capacity take, and units alone.

    A unit as large as the whole capacity gets a shard of its own and the search goes on with what stands before
    and after it, so that one huge group does not leave the other shards unequal.
    """
    parts, left, alone = [(0, len(sizes))], shards, []
    while True:
        lists = [sizes[a:b] for a, b in parts]
        capacity = smallest_capacity(lists, left)
        top = max((max(p) for p in lists if p), default=0)
        if left <= 1 or top < capacity or sum(map(sum, lists)) <= capacity:
            return parts, alone, left, capacity
        split = []
        at = next(i for a, b in parts for i in range(a, b) if sizes[i] == top)
        for a, b in parts:
            split += [(a, at), (at + 1, b)] if a <= at < b else [(a, b)]
        split = [(a, b) for a, b in split if b > a]
        if len(split) > left - 1:
            return parts, alone, left, capacity
        parts, left, alone = split, left - 1, [*alone, at]


def minimax_cuts(sizes: list[int], shards: int) -> list[int]:
    """First unit of each shard after the first, ascending; at most ``shards - 1`` of them."""
    parts, alone, left, capacity = parts_of(sizes, shards)
    starts = set(alone)
    lists = [sizes[a:b] for a, b in parts]
    needs = [shards_needed(p, capacity) for p in lists]
    spare = left - sum(needs)
    for k, (a, b) in enumerate(parts):
        more = round(spare * sum(lists[k]) / max(1, sum(sum(x) for x in lists[k:])))
        more = max(0, min(spare, more, b - a - needs[k]))
        spare -= more
        starts |= {a} | {a + i for i in even_cuts(lists[k], needs[k] + more, capacity)}
    return sorted(starts - {0})


def in_doubt(sizes: list[int], shards: int) -> set[int]:
    """Units inside which a cut of the best partition of what they hold may fall, and those as large as a shard."""
    parts, alone, left, capacity = parts_of(sizes, shards)
    least = -(-sum(sum(sizes[a:b]) for a, b in parts) // max(left, 1))
    doubt = set(alone) | {i for i, x in enumerate(sizes) if x > least}
    for a, b in parts:
        ends = list(accumulate(sizes[a:b]))
        low = high = low_base = high_base = 0
        while low < len(ends):
            # whole units at the least capacity, and at the feasible one with the unit in which it ends
            low = max(low, bisect.bisect_right(ends, low_base + least, lo=low))
            high = min(len(ends), bisect.bisect_right(ends, high_base + capacity, lo=high) + 1)
            doubt |= set(range(a + max(0, low - 1), a + min(high + 1, len(ends))))
            if low < len(ends) and (low == 0 or ends[low - 1] <= low_base):
                low += 1  # a unit above the least capacity is in doubt as a whole
            low_base, high_base = ends[low - 1], ends[high - 1]
    return doubt


def even_cuts(sizes: list[int], shards: int, capacity: int) -> list[int]:
    """Cuts into ``shards`` runs of at most ``capacity``, each near its fair share of what is left."""
    ends, cuts, at, base = list(accumulate(sizes)), [], 0, 0
    for left in range(shards, 1, -1):
        fair = base + (ends[-1] - base) / left
        to = bisect.bisect_left(ends, fair, lo=at) + 1
        if to - 1 > at and to - 1 < len(ends) and ends[to - 1] - fair > fair - ends[to - 2]:
            to -= 1
        to = min(to, bisect.bisect_right(ends, base + capacity, lo=at))
        while to < len(sizes) and shards_needed(sizes[to:], capacity) > left - 1:
            to += 1  # what is left would not fit: take more, which the capacity allows
        if to >= len(sizes):
            break
        cuts.append(to)
        at, base = to, ends[to - 1]
    return cuts


def place(key: Column, cuts: list[int]) -> Column:
    """Shard of a key: how many cuts stand at or before it."""
    if not cuts:
        return F.lit(0)
    return F.size(F.filter(F.array(*[F.lit(c).cast("long") for c in cuts]), lambda c: c <= key)).cast("int")


def cut_keys(rows: DataFrame, shards: int, order_bits: int = ORDER_BITS, more_bits: int = MORE_BITS) -> list[int]:
    """First key of each shard after the first, of rows ``key, size``."""

    def sums(of: DataFrame, bits: int) -> list[tuple[int, int, int, bool]]:
        """(first key, bits, size, whether it is one group) of the ranges that hold rows."""
        unit = F.shiftright("key", KEY_BITS - bits).alias("unit")
        found = of.groupBy(unit).agg(F.sum("size").alias("size"), (F.min("key") == F.max("key")).alias("one")).collect()
        return [(r["unit"] << (KEY_BITS - bits), bits, r["size"], r["one"]) for r in found]

    units = sorted(sums(rows, order_bits))
    while True:
        sizes = [u[2] for u in units]
        split = [units[i] for i in sorted(in_doubt(sizes, shards)) if not units[i][3]]
        if not split:
            return [units[i][0] for i in minimax_cuts(sizes, shards)]
        gone = {u[:2] for u in split}
        units = [u for u in units if u[:2] not in gone]
        for bits in sorted({u[1] for u in split}):
            mine = [(u[0] >> (KEY_BITS - bits),) for u in split if u[1] == bits]
            wanted = F.broadcast(rows.sparkSession.createDataFrame(mine, "wanted long"))  # ranges in doubt: at most 2**order_bits
            of = rows.join(wanted, F.shiftright("key", KEY_BITS - bits) == F.col("wanted"), "left_semi")
            units += sums(of, min(KEY_BITS, bits + more_bits))
        units.sort()


def shard(
    docs: DataFrame, shards: int = 40, id_col: str = "doc_id", text_col: str = "text", order_bits: int = ORDER_BITS, more_bits: int = MORE_BITS
) -> DataFrame:
    """``id_col, size, text_crc32, shard, slot`` for every row; sizes of the shards are as equal as groups allow."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = cut(
        docs.select(
            F.col(id_col).alias("id"),
            (F.octet_length(text) + F.lit(ROW_OVERHEAD)).cast("long").alias("size"),
            F.crc32(text.cast("binary")).alias("text_crc32"),
            F.shiftrightunsigned(F.xxhash64(text), 64 - KEY_BITS).alias("key"),
        )
    ).withColumn("part", F.spark_partition_id())
    cuts = cut_keys(rows.select("key", "size"), shards, order_bits, more_bits)
    rows = rows.withColumn("shard", place(F.col("key"), cuts))
    # a slot is what earlier partitions put into the shard, plus the rank inside the partition's own part of it
    before = Window.partitionBy("shard").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = (
        rows.groupBy("shard", "part")
        .agg(F.count(F.lit(1)).alias("n"))
        .select("shard", "part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("offset"))
    )
    own = Window.partitionBy("part", "shard").orderBy("id", "text_crc32")
    return (
        rows.withColumn("rank", F.row_number().over(own) - 1)
        .join(offsets, ["part", "shard"])
        .select(
            F.col("id").alias(id_col), "size", "text_crc32", "shard", (F.col("offset") + F.col("rank")).alias("slot")
        )
    )
