"""What the semisort is compared with. All take a frame with ``_ss_h`` (see ``with_key_hash``).

Sorting rivals give a full order of the hashes; the sequential ones run in one task, as one thread did; the last are the
least any method must do, and Spark's own shuffle.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from semisort_engine.functions.keys import HASH
from semisort_engine.operators import primitives
from semisort_engine.operators.intsort import bottom_up_int_sort
from semisort_engine.session import shuffle_width


def unsigned(h: str = HASH):
    """A column that orders hashes as unsigned numbers."""
    return F.col(h).bitwiseXOR(F.lit(-(1 << 63)).cast("bigint"))


def digit_sort(h: np.ndarray, width: int = 64, bits: int = 8) -> tuple[np.ndarray, int]:
    """Order of ``h`` (unsigned) by a top-down radix sort, and how many records its passes moved.

    A pass deals the records of every bucket that still has several by their next digit, stably; buckets of one record,
    or of one value, are done and aren't touched again.
    """
    order, moved = np.arange(len(h)), 0
    bucket = np.zeros(len(h), np.int64)
    open_ = np.arange(len(h) if len(h) > 1 else 0)
    for shift in range(width - bits, -bits, -bits):
        if not len(open_):
            break
        word = h[order[open_]]
        digit = ((word >> np.uint64(max(shift, 0))) & np.uint64((1 << (bits + min(shift, 0))) - 1)).astype(np.int64)
        # Buckets lie side by side in ascending order, so one stable deal serves them all.
        dealt = np.argsort((bucket[open_] << bits) | digit, kind="stable")
        order[open_] = order[open_][dealt]
        moved += len(open_)
        joined = ((bucket[open_] << bits) | digit)[dealt]
        starts = np.concatenate(([True], joined[1:] != joined[:-1]))
        label = np.cumsum(starts) - 1
        sizes = np.bincount(label)
        bucket[open_] = label
        open_ = open_[sizes[label] > 1]
        if len(open_):
            # A bucket of one value has nothing left to sort.
            word, label = h[order[open_]], bucket[open_]
            firsts = np.flatnonzero(np.concatenate(([True], label[1:] != label[:-1])))
            runs = np.cumsum(np.concatenate(([True], label[1:] != label[:-1]))) - 1
            mixed = np.maximum.reduceat(word, firsts) != np.minimum.reduceat(word, firsts)
            open_ = open_[mixed[runs]]
    return order, moved


def radix_sort(df: DataFrame, bits_per_pass: int = 8, width: int = 64) -> tuple[DataFrame, int]:
    """Top-down radix sort by digits of ``bits_per_pass`` bits. The first digit deals records to partitions, where the
    others are sorted digit by digit inside ever smaller buckets. Gives the sorted frame and the most passes a record
    can take."""
    passes = -(-width // bits_per_pass)
    parts = 1 << bits_per_pass
    top = F.shiftrightunsigned(HASH, width - bits_per_pass).bitwiseAND(F.lit(parts - 1).cast("bigint")).cast("int")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(batches)
        if held:
            table = pa.Table.from_batches(held)
            order, _ = digit_sort(table.column(HASH).to_numpy().view("u8"), width - bits_per_pass, bits_per_pass)
            yield from table.take(pa.array(order)).combine_chunks().to_batches(max_chunksize=65_536)

    return df.repartitionById(parts, top).mapInArrow(run, df.schema), passes


def radix_moves(df: DataFrame, bits_per_pass: int = 8, width: int = 64) -> DataFrame:
    """``moved``: how many records the passes of the top-down radix sort move, the first deal included."""
    parts = 1 << bits_per_pass
    top = F.shiftrightunsigned(HASH, width - bits_per_pass).bitwiseAND(F.lit(parts - 1).cast("bigint")).cast("int")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(batches)
        if held:
            h = pa.Table.from_batches(held).column(HASH).to_numpy().view("u8")
            _, moved = digit_sort(h, width - bits_per_pass, bits_per_pass)
            yield pa.RecordBatch.from_pydict({"moved": pa.array([moved + len(h)], pa.int64())})

    dealt = df.select(HASH).repartitionById(parts, top)
    return dealt.mapInArrow(run, "moved bigint").agg(F.coalesce(F.sum("moved"), F.lit(0)).alias("moved"))


def global_sort(df: DataFrame) -> DataFrame:
    """The library's parallel sort."""
    return df.orderBy(unsigned())


def sample_sort(df: DataFrame, oversample: int = 32, parts: int | None = None, seed: int = 0) -> DataFrame:
    """Splitters from an ordered sample, one exchange by splitter, then local sorts. The sample is bounded:
    ``oversample`` hashes for each partition."""
    parts = parts or shuffle_width(df.sparkSession)
    n = max(df.count(), 1)
    share = min(1.0, oversample * parts / n)
    picked = df.filter(F.shiftrightunsigned(F.xxhash64(F.lit(seed), HASH, F.monotonically_increasing_id()), 1) < F.lit(int(share * ((1 << 63) - 1))).cast("bigint"))
    keys = np.sort(np.array([r[0] for r in picked.select(HASH).limit(2 * oversample * parts).collect()], np.int64))
    splitters = keys[oversample::oversample][: parts - 1]
    at = F.lit(0)
    step = 1 << max(0, len(splitters).bit_length() - 1)
    if len(splitters):
        table = F.lit(splitters)
        steps = []
        while step:
            steps.append(step)
            step >>= 1
        at = F.aggregate(F.array(*[F.lit(s) for s in steps]), F.lit(0), lambda a, s: F.when(F.get(table, a + s - 1) <= F.col(HASH), a + s).otherwise(a))
    return df.repartitionById(parts, at).sortWithinPartitions(HASH)


def _one_task(df: DataFrame, order: Callable[[np.ndarray], np.ndarray]) -> DataFrame:
    """All rows in one task, reordered by what ``order`` gives for their hashes."""
    schema = df.schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(list(batches))
        if table.num_rows:
            at = order(table.column(HASH).to_numpy())
            yield from table.take(pa.array(at)).combine_chunks().to_batches(max_chunksize=65_536)

    return df.coalesce(1).mapInArrow(run, schema)


def _chains(h: np.ndarray) -> np.ndarray:
    """A table from key to a chain of records, each a link to the one before."""
    head: dict[int, int] = {}
    link = np.full(len(h), -1, np.int64)
    for i, k in enumerate(h.tolist()):
        link[i], head[k] = head.get(k, -1), i
    out, at = np.empty(len(h), np.int64), 0
    for i in head.values():
        while i >= 0:
            out[at], at, i = i, at + 1, int(link[i])
    return out


def _vectors(h: np.ndarray) -> np.ndarray:
    """A table from key to a growing list."""
    lists: dict[int, list[int]] = {}
    for i, k in enumerate(h.tolist()):
        lists.setdefault(k, []).append(i)
    return np.array([i for v in lists.values() for i in v], np.int64)


def _open_chains(h: np.ndarray) -> np.ndarray:
    """Open addressing over distinct keys; equal records hang on their key's slot."""
    size = 1 << max(4, (2 * len(h)).bit_length())
    slot_key, slot_head = [None] * size, [-1] * size
    link = np.full(len(h), -1, np.int64)
    for i, k in enumerate(h.tolist()):
        s = (k * 0x9E3779B97F4A7C15 >> 20) & (size - 1)
        while slot_key[s] is not None and slot_key[s] != k:
            s = (s + 1) & (size - 1)
        slot_key[s] = k
        link[i], slot_head[s] = slot_head[s], i
    out, at = np.empty(len(h), np.int64), 0
    for i in slot_head:
        while i >= 0:
            out[at], at, i = i, at + 1, int(link[i])
    return out


def hash_chain(df: DataFrame) -> DataFrame:
    return _one_task(df, _chains)


def hash_vectors(df: DataFrame) -> DataFrame:
    return _one_task(df, _vectors)


def hash_open_chain(df: DataFrame) -> DataFrame:
    return _one_task(df, _open_chains)


def hash_int_sort(df: DataFrame) -> DataFrame:
    """Integer sort of hashes in one task."""
    return _one_task(df, lambda h: np.argsort(h, kind="stable"))


def count_then_place(df: DataFrame, keys: list[str], rid: str) -> DataFrame:
    """Two phases: count every key, allot its exact range, then write each record to its place. Adds ``pos``."""
    counts = df.groupBy(HASH, *keys).agg(F.count("*").alias("_ss_n"))
    bases, _ = primitives.prefix_sum(counts, "_ss_n", [HASH, *keys])
    place = F.row_number().over(W.partitionBy(HASH, *keys).orderBy(rid)) - 1
    named = bases.select(F.col(HASH).alias("_ss_bh"), *[F.col(k).alias(f"_ss_k{i}") for i, k in enumerate(keys)], F.col("before").alias("_ss_base"))
    on = F.col(HASH) == F.col("_ss_bh")
    for i, k in enumerate(keys):
        on = on & F.col(k).eqNullSafe(F.col(f"_ss_k{i}"))
    out = df.withColumn("_ss_in", place).join(named, on).withColumn("pos", F.col("_ss_base") + F.col("_ss_in"))
    return out.select(*df.columns, "pos")


def named_int_sort(df: DataFrame, keys: list[str], rid: str) -> tuple[DataFrame, int]:
    """Range reduction first: names for keys, then the bottom-up integer sort of names. Adds ``pos``."""
    named = primitives.name_keys(df, keys)
    n = df.count()
    top = named.agg(F.max("name")).head()[0] or 0
    out, passes = bottom_up_int_sort(named, "name", rid, n, top)
    return out.drop("name"), passes


def scatter_pack(df: DataFrame, rid: str, parts: int | None = None) -> DataFrame:
    """Each record to a random place, then packed: moves all records once and looks at no key."""
    from semisort_engine.operators.semisort import dense_positions

    return dense_positions(df.repartition(parts or shuffle_width(df.sparkSession), F.xxhash64(rid)))


def hash_exchange(df: DataFrame, keys: list[str], parts: int | None = None) -> DataFrame:
    """Spark's own: hash-partition by key and sort in place. A heavy key fills one task."""
    return df.repartition(parts or shuffle_width(df.sparkSession), *keys).sortWithinPartitions(*keys)
