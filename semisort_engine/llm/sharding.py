"""Minimax contiguous sharding.

Atomic groups (rows with equal texts) stand in one order: groups larger than an even share first, then by the hash of
their text. A shard takes a contiguous run of
groups; the largest shard is made as small as that allows: a binary search over the capacity, each trial checked
greedily (fill a shard until the next group would overflow it), then cuts that keep the smallest feasible capacity, each
as near to its even place as it can be.

The groups never meet in one place. A first aggregate sums sizes by the leading bits of the hash (a fixed number of
cells) and bounds the capacity from both sides; the greedy cuts of every capacity between those bounds fall into few
cells, and only these cells' groups are then looked at one by one, by distributed running sums.

Law ``bytes``: shard sizes as near equal as whole groups allow. Nulls: a null text counts as empty: no bytes,
size 1. Rows with equal ids and texts each take a slot; ties are in no fixed order among
themselves. An empty table gives no rows. Other columns of the input are ignored.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from itertools import accumulate

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from semisort_engine.llm.common import fan_out, settled

#: Cells of the first aggregate: four hexadecimal digits of the group's hash.
CELL_DIGITS = 4
#: Digits of a group's hash, and what stands behind all hashes.
KEY_DIGITS, BEHIND = 32, "g"
#: Rows in open cells up to which their groups are looked at singly; above, cells are cut finer first.
GROUPS_AT_ONCE = 500_000


def greedy_cuts(sizes: list[int], capacity: int, shards: int) -> list[int] | None:
    """Where shards 1, 2, ... begin when each is filled up to ``capacity``; None if ``shards`` don't hold all."""
    ends, cuts, at, base = list(accumulate(sizes)), [], 0, 0
    for _ in range(shards):
        nxt = bisect_right(ends, base + capacity, lo=at)
        if nxt == len(sizes):
            return cuts
        if nxt == at:
            return None
        cuts.append(nxt)
        at, base = nxt, ends[nxt - 1]
    return None


def even_cuts(sizes: list[int], capacity: int, shards: int) -> list[int]:
    """Cuts that keep ``capacity``, which must be feasible, each as near to its even place as that allows."""
    ends = list(accumulate(sizes))
    starts, total, n = [0, *ends], ends[-1], len(sizes)
    # The first place of each cut from which the shards behind it still hold the rest.
    first, at = [0] * (shards + 1), n
    for k in range(shards - 1, 0, -1):
        at = bisect_left(starts, starts[at] - capacity) if starts[at] > capacity else 0
        first[k] = at
    cuts, before = [], 0
    for k in range(1, shards):
        last = bisect_right(starts, starts[before] + capacity) - 1
        low, want = max(first[k], before), k * total / shards
        place = min(max(bisect_left(starts, want), low), last)
        if place > low and want - starts[place - 1] < starts[place] - want:
            place -= 1
        cuts.append(place)
        before = place
    return cuts


def smallest_capacity(sizes: list[int], shards: int, low: int = 0, high: int | None = None) -> int:
    """The least capacity at which ``shards`` contiguous runs hold ``sizes`` (all positive)."""
    low, high = max(low, max(sizes, default=0), -(-sum(sizes) // shards)), sum(sizes) if high is None else high
    while low < high:
        mid = (low + high) // 2
        low, high = (low, mid) if greedy_cuts(sizes, mid, shards) is not None else (mid + 1, high)
    return low


def _reachable_cells(cells: list[tuple[str, int]], low: int, high: int, shards: int) -> list[str]:
    """Cells in which a greedy cut of some capacity from ``low`` to ``high`` can fall.

    The cut before shard k moves only forward as the capacity grows; before it lie at least what k shards of ``low``
    hold when each loses up to a group at its end, and at most k times ``high``.
    """
    names, ends = [c for c, _ in cells], list(accumulate(s for _, s in cells))
    starts, inside = [0, *ends[:-1]], set()
    least = most = 0
    for _ in range(1, shards):
        # the earliest cut: fill to `low` and stop at the first cell that doesn't fit whole
        at = bisect_right(ends, least + low)
        least = starts[at] if at < len(names) else ends[-1]
        most = min(most + high, ends[-1])
        first, last = bisect_right(ends, least), min(bisect_right(starts, most), len(names))
        inside.update(names[first:last])
    # A cell larger than the least capacity has a cut inside, wherever it stands.
    return sorted(inside | {c for c, s in cells if s > low})


def assign_groups(rows: DataFrame, shards: int) -> tuple[list[str], int]:
    """The hash from which each of shards 1 to ``shards`` - 1 begins (as a prefix or whole), and the capacity.

    ``rows``: ``gkey`` (hexadecimal hash of the group) and ``size``.
    """

    def sums(part: DataFrame, digits: int) -> list[tuple[str, int]]:
        cell = F.substring("gkey", 1, digits).alias("cell")
        return [(r.cell, r.size) for r in part.groupBy(cell).agg(F.sum("size").alias("size")).collect()]

    digits = CELL_DIGITS
    cells = sorted(sums(rows, digits))
    if not cells:
        return [], 0
    n, total = rows.count(), sum(s for _, s in cells)
    # The largest group and the even share can't be beaten; whole cells as groups can only need more.
    low = max(rows.groupBy("gkey").agg(F.sum("size").alias("size")).agg(F.max("size")).head()[0], -(-total // shards))
    while digits < KEY_DIGITS:
        high = smallest_capacity([s for _, s in cells], shards)
        inside = [c for c in _reachable_cells(cells, low, high, shards) if len(c) == digits]
        share = sum(s for c, s in cells if c in set(inside)) / total
        part = rows.filter(F.substring("gkey", 1, digits).isin(inside))
        digits = KEY_DIGITS if n * share <= GROUPS_AT_ONCE else digits + 3
        closed = set(inside)
        cells = sorted([*sums(part, digits), *((c, s) for c, s in cells if c not in closed)])
    sizes = [s for _, s in cells]
    capacity = smallest_capacity(sizes, shards)
    return [cells[i][0] if i < len(cells) else BEHIND for i in even_cuts(sizes, capacity, shards)], capacity


def large_groups(rows: DataFrame, shards: int) -> list[str]:
    """Groups larger than an even share of what is left: fewer than ``shards``. They come first in the order, one to a
    shard, so that the others still share the rest evenly."""
    sums = rows.groupBy("gkey").agg(F.sum("size").alias("size"))
    top = sums.orderBy(F.desc("size"), "gkey").limit(shards).collect()
    total, own = rows.agg(F.sum("size")).head()[0] or 0, []
    for r in top:
        if len(own) == shards - 1 or r.size * (shards - len(own)) <= total:
            break
        own.append(r.gkey)
        total -= r.size
    return own


def slots(rows: DataFrame, n: int, rows_each: int = 20_000) -> DataFrame:
    """Adds ``slot``, gapless from 0 in each ``shard``, by two steps: counts of small cells, then places in them. ``rows``
    are settled: a row's place in them, which stays the same, deals rows that are equal throughout over the cells."""
    width = max(1, fan_out(rows.sparkSession, n, rows_each))
    rows = rows.withColumn("cell", F.pmod(F.xxhash64("doc_id", "gkey", F.monotonically_increasing_id()), F.lit(width)))
    counts = rows.groupBy("shard", "cell").agg(F.count("*").alias("n"))
    before = W.partitionBy("shard").orderBy("cell").rowsBetween(W.unboundedPreceding, -1)
    bases = counts.select("shard", "cell", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    place = F.row_number().over(W.partitionBy("shard", "cell").orderBy("doc_id", "gkey")) - 1
    return rows.withColumn("place", place).join(bases, ["shard", "cell"]).withColumn("slot", F.col("base") + F.col("place"))


def shard_documents(df: DataFrame, shards: int = 16, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, size, text_crc32, law, shard, slot, grown_shard``; see the module's text."""
    text = F.coalesce(F.col(text_col), F.lit("")).cast("binary")
    rows = settled(
        df.select(
            F.col(id_col).cast("bigint").alias("doc_id"),
            (F.octet_length(text) + 1).cast("bigint").alias("size"),
            F.crc32(text).alias("text_crc32"),
            F.md5(text).alias("gkey"),
        )
    )
    own = large_groups(rows, shards)
    cuts, _ = assign_groups(rows.filter(~F.col("gkey").isin(own)) if own else rows, shards - len(own))
    shard = sum((F.when(F.col("gkey") >= c, 1).otherwise(0) for c in cuts), F.lit(len(own)))
    for i, k in enumerate(own):
        shard = F.when(F.col("gkey") == k, i).otherwise(shard)
    placed = slots(rows.withColumn("shard", shard.cast("int")), rows.count())
    return placed.select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", F.col("slot").cast("bigint").alias("slot"), F.lit(None).cast("int").alias("grown_shard")
    )
