"""Slot placement as the shared-memory method does it, for measuring probes, clusters, rounds and overflow.

The production route needs no slots: the exchange places records. Here each bucket is an array of slots.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from semisort_engine.functions.keys import h60
from semisort_engine.session import settled, shuffle_width

#: Records that a task places by rounds at once, on average.
TASK_ROWS = 1_000_000


def home_slot(rid: Column, capacity: Column, seed: int) -> Column:
    return F.pmod(h60(F.concat(F.lit(f"home{seed}:"), rid.cast("string"))), capacity)


def probe_slots(rows: DataFrame) -> DataFrame:
    """Linear probing of ``bucket, rid, home, capacity``, without iteration: adds ``slot`` and ``probes``.

    Probing fills, in order of home, the first free slot from there on: the i-th of a bucket ends at i + max over
    earlier j of (home_j - j). Arrays wrap around, so each is laid out twice and the second lap is kept.
    """
    laps = rows.withColumn("lap", F.explode(F.array(F.lit(0), F.lit(1)))).withColumn("at", F.col("home") + F.col("lap") * F.col("capacity"))
    order = W.partitionBy("bucket").orderBy("at", "rid")
    laps = laps.withColumn("i", F.row_number().over(order) - 1)
    laps = laps.withColumn("end", F.col("i") + F.max(F.col("at") - F.col("i")).over(order.rowsBetween(W.unboundedPreceding, W.currentRow)))
    out = laps.filter("lap = 1").withColumn("slot", F.pmod("end", "capacity")).withColumn("probes", F.col("end") - F.col("at"))
    return out.drop("lap", "at", "i", "end")


def place_in_block(block: str, rid: str) -> Column:
    """A record's place among its block's, from 0."""
    return F.row_number().over(W.partitionBy(block).orderBy(rid)) - 1


def clusters(placed: DataFrame) -> DataFrame:
    """``bucket, first_slot, length``: runs of occupied slots (a run over the wrap counts as two)."""
    order = W.partitionBy("bucket").orderBy("slot")
    runs = placed.withColumn("g", F.col("slot") - F.row_number().over(order))
    return runs.groupBy("bucket", "g").agg(F.min("slot").alias("first_slot"), F.count("*").alias("length")).drop("g")


def place_rounds(rows: DataFrame, block_rows: int, seed: int = 0, most: int = 200) -> tuple[DataFrame, int]:
    """Random placement in rounds. ``rows``: ``bucket, rid, capacity, block, place`` (place in the block from 0).

    Each round the first waiting record of each block tries a random slot; of several on one free slot the least rid
    wins. Gives ``bucket, rid, slot, round`` and the number of rounds. For accuracy tests on small inputs.
    """
    waiting, done, rounds = settled(rows), None, 0
    while rounds < most:
        head = waiting.groupBy("block").agg(F.min("place").alias("place"))
        tries = waiting.join(head, ["block", "place"]).withColumn("slot", F.pmod(h60(F.concat(F.lit(f"r{seed}.{rounds}:"), F.col("rid").cast("string"))), F.col("capacity")))
        if done is not None:
            tries = tries.join(done.select("bucket", "slot"), ["bucket", "slot"], "left_anti")
        won = tries.withColumn("k", F.row_number().over(W.partitionBy("bucket", "slot").orderBy("rid"))).filter("k = 1").select("bucket", "rid", "slot", F.lit(rounds).alias("round"))
        done = settled(won if done is None else done.union(won))
        rounds += 1
        if rounds % 5 == 0 or rounds >= block_rows:
            waiting = settled(waiting.join(done.select("rid"), "rid", "left_anti"))
            if not waiting.head(1):
                break
        else:
            waiting = waiting.join(done.select("rid"), "rid", "left_anti")
    return done, rounds


def place_rounds_in_tasks(rows: DataFrame, n: int, block_rows: int, seed: int = 0) -> DataFrame:
    """The same rounds on ``bucket, rid, capacity``, with blocks that don't cross tasks: as all of a bucket's records are in
    one task, rounds need no exchange. Gives ``bucket, rid, slot, round``. No bucket may have more records than its
    capacity, or more than a task holds."""
    schema = rows.select("bucket", "rid").schema.add("slot", "long").add("round", "integer")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(batches)
        if not held:
            return
        t = pa.Table.from_batches(held)
        bucket, capacity, turn = (t.column(c).to_numpy() for c in ("bucket", "capacity", "turn"))
        _, one, code = np.unique(bucket, return_index=True, return_inverse=True)
        ends = np.cumsum(capacity[one].astype(np.int64))
        base, wide, word = (ends - capacity[one])[code], capacity.astype(np.uint64), turn.view(np.uint64)
        taken, slot, found = np.zeros(ends[-1], bool), np.empty(len(t), np.int64), np.empty(len(t), np.int32)
        at = np.arange(0, len(t), block_rows)
        last, tried = np.minimum(at + block_rows, len(t)), 0
        while len(at):
            x = word[at] + np.uint64((0x9E3779B97F4A7C15 * (1 + tried) + 0xD6E8FEB86659FD93 * seed) & (1 << 64) - 1)
            x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
            x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
            spot = base[at] + ((x ^ (x >> np.uint64(31))) % wide[at]).astype(np.int64)
            free = np.flatnonzero(~taken[spot])
            won = free[np.unique(spot[free], return_index=True)[1]]
            taken[spot[won]] = True
            slot[at[won]], found[at[won]] = spot[won] - base[at[won]], tried
            at[won] += 1
            at, last, tried = at[at < last], last[at < last], tried + 1
        out = t.select(["bucket", "rid"]).append_column("slot", pa.array(slot)).append_column("round", pa.array(found))
        yield from out.combine_chunks().to_batches(max_chunksize=65_536)

    parts = max(shuffle_width(rows.sparkSession), -(-n // TASK_ROWS))
    # By a hash, so that blocks hold records of any bucket.
    dealt = rows.select("bucket", "rid", "capacity", F.xxhash64("rid").alias("turn")).repartition(parts, "bucket").sortWithinPartitions("turn", "rid")
    return dealt.mapInArrow(run, schema)
