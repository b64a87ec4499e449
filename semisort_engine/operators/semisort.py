"""The parallel semisort: hash, sample, plan, one exchange, local sort, and dense positions on request."""

from __future__ import annotations

import time
import warnings
from collections.abc import Iterator
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from semisort_engine.functions.estimate import auto_probability, default_range_bits, planned_range_bits
from semisort_engine.functions.keys import HASH, WIDTH, key_hash, range_index, validate_keys
from semisort_engine.operators import placement, primitives
from semisort_engine.plans import sampling
from semisort_engine.plans.placement_plan import PlacementPlan, plan_from_counts
from semisort_engine.session import settled, shuffle_width

#: An independent second word of the hash.
HASH2, SECOND_SEED = "_ss_h2", 0x5BD1E995
#: A partition is planned for at most so many rows, whatever the session's width.
MOST_ROWS = 4_000_000

CHOICES = {
    "sample_mode": ("bernoulli", "strata"),
    "placement": ("exchange", "probe", "rounds"),
    "local": ("sort", "bucket", "naming", "hybrid"),
    "hash_mode": tuple(WIDTH),
    "bits": (64, 128),
    "pack_mode": ("counts", "intervals"),
}


@dataclass(frozen=True)
class SemisortOptions:
    """``p`` None: 1/16, or less on more rows than that pays for. ``light_ranges`` None: about n / log^2 n, but no more
    than even partitions need. ``target_rows`` None: two partitions for each of the session's shuffle partitions.

    ``placement``: ``exchange`` lets the shuffle place records; ``probe`` and ``rounds`` give every record a slot of its
    bucket's array first, as shared memory does, and need a bucket to keep its capacity. ``bits`` 128: ties of the hash
    are told apart by a second hash in place of the keys, for long keys. ``slices``: may a heavy key be dealt over
    several partitions?
    """

    p: float | None = None
    delta: int = 16
    strict: bool = True
    sample_mode: str = "bernoulli"
    light_ranges: int | None = None
    merge_small: bool = True
    alpha: float = 1.1
    c: float = 1.25
    pow2: bool = True
    placement: str = "exchange"
    local: str = "sort"
    split: bool = True
    hash_mode: str = "xx"
    bits: int = 64
    exact_ties: bool = True
    las_vegas: bool = False
    max_attempts: int = 3
    stable: bool = False
    with_pos: bool = False
    pack_mode: str = "counts"
    target_rows: int | None = None
    slices: bool = True
    max_heavy_broadcast: int = 1 << 20
    hard_limit_rows: int | None = None
    row_id: str | None = None
    seed: int = 0
    keep_internal: bool = False

    def __post_init__(self) -> None:
        for name, known in CHOICES.items():
            if getattr(self, name) not in known:
                raise ValueError(f"{name} is one of {known}, not {getattr(self, name)!r}")
        if self.pack_mode == "intervals" and self.placement == "exchange":
            raise ValueError("intervals pack the slots of an array: choose placement 'probe' or 'rounds'")

    @classmethod
    def published(cls) -> SemisortOptions:
        """The constants of the published implementation."""
        return cls(p=1 / 16, sample_mode="strata", light_ranges=1 << 16, placement="probe", pack_mode="intervals")

    @classmethod
    def theory(cls, n: int) -> SemisortOptions:
        """Those of the analysis, with all hidden constants 1."""
        lg = float(np.log2(max(n, 4)))
        return cls(p=min(1.0, 1 / lg), delta=max(1, int(lg)), strict=False, light_ranges=1 << default_range_bits(n), placement="rounds", local="naming")


@dataclass
class SemisortResult:
    """``df``: rows in semisorted partition order. ``report``: what was planned and found, and which way was taken."""

    df: DataFrame
    plan: PlacementPlan
    report: dict
    phases: dict = field(default_factory=dict)


def even_target(df: DataFrame, n: int, most: int = MOST_ROWS) -> int:
    """Rows of a partition when ``n`` are dealt over twice the session's shuffle partitions."""
    return int(min(most, max(1, -(-n // (2 * shuffle_width(df.sparkSession))))))


def second_hash(df: DataFrame, keys: list[str], opts: SemisortOptions) -> Column:
    return key_hash(df, keys, "xx", opts.seed + SECOND_SEED)


def make_plan(hashed: DataFrame, keys: list[str], n: int, opts: SemisortOptions, seed: int) -> tuple[PlacementPlan, float]:
    """The plan and the sampling chance. One job over the keys alone."""
    p = opts.p or auto_probability(n, opts.delta)
    target = opts.target_rows or even_target(hashed, n)
    bits = int(opts.light_ranges).bit_length() - 1 if opts.light_ranges else planned_range_bits(n, -(-n // target))
    pruned = hashed.select(*([opts.row_id] if opts.row_id else []), HASH, second_hash(hashed, keys, opts).alias(HASH2))
    sample = sampling.draw_sample(pruned, p, opts.sample_mode, seed, opts.row_id, opts.hash_mode == "portable")
    counts = sample.groupBy(F.col(HASH).alias("h")).agg(F.count("*").alias("s"), F.min(HASH2).alias("h2"))
    plan = plan_from_counts(
        counts, n, p, bits, WIDTH[opts.hash_mode], opts.delta, opts.strict, opts.split, opts.max_heavy_broadcast,
        merge=opts.merge_small, alpha=opts.alpha, c=opts.c, pow2=opts.pow2, target_rows=target, slices=opts.slices,
    )
    return plan, p


def heavy_map(plan: PlacementPlan, df: DataFrame) -> DataFrame:
    """The heavy keys' hashes, buckets and partitions; ``max_heavy_broadcast`` bounds them."""
    rows = [(b.h_lo, plan.second[b.h_lo], b.bucket, b.part_lo, b.part_width) for b in plan.heavy]
    return df.sparkSession.createDataFrame(rows, "_ss_hh bigint, _ss_hh2 bigint, _ss_hb int, _ss_hlo int, _ss_hwide int")


def order_is_repeatable(df: DataFrame) -> bool:
    """Does a repeated task see its rows in the same order? After a shuffle it may not."""
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    return not any(x in plan for x in ("Repartition", "Join", "Aggregate", "Sort", "Window", "InMemoryRelation", "Sample", "MapIn", "Distinct", "Union"))


def slice_of(hashed: DataFrame, opts: SemisortOptions) -> Column:
    """Which of a heavy key's slices a record goes to. A function of the record itself, so that a repeated task chooses
    alike; only where the rows' order is repeatable their place serves too, which deals equal rows over the slices."""
    if opts.row_id:
        return F.xxhash64(opts.row_id)
    place = [F.monotonically_increasing_id()] if order_is_repeatable(hashed) else []
    return F.xxhash64(*[F.col(c) for c in hashed.columns if c != HASH and not _has_map(hashed, c)], *place)


def route(hashed: DataFrame, keys: list[str], plan: PlacementPlan, opts: SemisortOptions, with_bucket: bool = True) -> DataFrame:
    """Adds ``_ss_part`` and, if asked for, ``_ss_bucket`` and ``_ss_kind``. Heavy keys by a broadcast map, light ones by
    a constant array with a number for each range.

    A record is heavy only if both its hashes are the heavy key's, so a rival of equal first hash goes to its light range,
    where the keys themselves are sort columns.
    """
    parts = np.array([b.part_lo for b in plan.buckets], np.int32)
    at = range_index(F.col(HASH), plan.bits, plan.width)
    light_part = F.get(primitives.constant_array(parts[plan.range_bucket], "int"), at)
    light_bucket = F.get(primitives.constant_array(plan.range_bucket, "int"), at)
    added = [light_bucket.alias("_ss_bucket"), F.lit("light").alias("_ss_kind")] if with_bucket else []
    if not plan.heavy:
        return hashed.select(*hashed.columns, light_part.alias("_ss_part"), *added)
    wide = any(b.part_width > 1 for b in plan.heavy)
    tagged = hashed.select(*hashed.columns, second_hash(hashed, keys, opts).alias(HASH2))
    same = (F.col(HASH) == F.col("_ss_hh")) & (F.col(HASH2) == F.col("_ss_hh2"))
    joined = tagged.join(F.broadcast(heavy_map(plan, hashed)), same, "left")
    is_heavy = F.col("_ss_hb").isNotNull()
    heavy_part = F.col("_ss_hlo")
    if wide:
        heavy_part = heavy_part + F.when(F.col("_ss_hwide") > 1, F.pmod(slice_of(hashed, opts), F.col("_ss_hwide"))).otherwise(0).cast("int")
    if with_bucket:
        added = [F.when(is_heavy, F.col("_ss_hb")).otherwise(light_bucket).alias("_ss_bucket"), F.when(is_heavy, "heavy").otherwise("light").alias("_ss_kind")]
    return joined.select(*hashed.columns, F.when(is_heavy, heavy_part).otherwise(light_part).alias("_ss_part"), *added)


def _has_map(df: DataFrame, c: str) -> bool:
    return "map<" in df.schema[c].dataType.simpleString()


def exchange(routed: DataFrame, partitions: int) -> DataFrame:
    """The one exchange of whole rows: each to the partition it names. A wrong number would go elsewhere silently."""
    checked = F.when((F.col("_ss_part") >= 0) & (F.col("_ss_part") < partitions), F.col("_ss_part"))
    checked = F.coalesce(checked, F.raise_error(F.lit("a record has no partition")).cast("int"))
    return routed.repartitionById(partitions, checked)


def _introsort(df: DataFrame, hashes: list[str]) -> DataFrame:
    """Each partition's rows by numpy's introsort of their hash; ties of the first hash by the second. Holds a partition,
    which the plan bounds."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(batches)
        if not held:
            return
        rows = pa.Table.from_batches(held)
        first, second = (rows.column(c).to_numpy() for c in hashes)
        order = np.argsort(first, kind="quicksort")
        f, s = first[order], second[order]
        tied = f[1:] == f[:-1]
        if (tied & (s[1:] != s[:-1])).any():
            order = np.lexsort((second, first))
        yield from rows.take(pa.array(order)).combine_chunks().to_batches(max_chunksize=65_536)

    return df.mapInArrow(run, df.schema)


def local_semisort(df: DataFrame, keys: list[str], opts: SemisortOptions, plan: PlacementPlan, ties: list[Column] | None = None) -> DataFrame:
    """Equal keys side by side inside each partition.

    ``sort``: the library's sort by hash. ``bucket``: first by bucket and the next bits of the hash, then the rest.
    ``naming``: labels within each bucket, then by the label's low and high half. ``hybrid``: numpy's introsort over the
    hashes of a partition. Ties of the hash end with the keys themselves (128 bits: with the second hash). ``ties``: what
    orders rows of one key.
    """
    ties = ties or []
    word = F.col(HASH) if HASH in df.columns else key_hash(df, keys, opts.hash_mode, opts.seed)
    exact = [second_hash(df, keys, opts)] if opts.bits == 128 else [F.col(k) for k in keys] if opts.exact_ties else []
    if opts.local == "bucket":
        inner = F.shiftrightunsigned(word, 16).bitwiseAND(F.lit(255))
        return df.sortWithinPartitions("_ss_bucket", inner, word, *exact, *ties)
    if opts.local == "naming":
        named = primitives.name_keys(df, keys, within="_ss_bucket")
        half = F.col("name").bitwiseAND(F.lit(255))
        return exchange(named, plan.partitions).sortWithinPartitions("_ss_bucket", F.shiftright("name", 8), half, *ties).drop("name")
    if opts.local == "hybrid":
        tagged = df.withColumns({HASH: word, HASH2: second_hash(df, keys, opts)})
        if ties:
            tagged = tagged.sortWithinPartitions(*ties)
        return _introsort(tagged, [HASH, HASH2])
    return df.sortWithinPartitions(word, *exact, *ties)


def part_counts(routed: DataFrame, plan: PlacementPlan) -> np.ndarray:
    """Rows of each partition, counted before they move."""
    counts = np.zeros(plan.partitions, np.int64)
    for r in routed.groupBy("_ss_part").agg(F.count("*").alias("n")).collect():
        counts[r[0]] = r.n
    return counts


def in_partition() -> Column:
    """A row's place inside its partition."""
    return F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))


def planned_positions(df: DataFrame, counts: np.ndarray) -> DataFrame:
    """Adds ``pos``: what the partitions before a row's own hold, and its place inside it. No second pass over rows."""
    bases = np.concatenate(([0], np.cumsum(counts)[:-1])).astype(np.int64)
    return df.withColumn("pos", F.get(primitives.constant_array(bases), F.col("_ss_part")) + in_partition())


def dense_positions(df: DataFrame) -> DataFrame:
    """Adds ``pos`` to rows in any layout, which is settled first: a count for each partition and the place inside it."""
    placed = settled(df.withColumns({"_ss_pid": F.spark_partition_id(), "_ss_in": in_partition()}))
    bases, _ = primitives.part_bases(placed, F.lit(1))
    return placed.withColumn("pos", primitives.base_column(bases) + F.col("_ss_in")).drop("_ss_pid", "_ss_in")


def collisions(hashed: DataFrame, keys: list[str]) -> int:
    """How many hashes stand for more than one key."""
    rep = F.struct(*[F.col(k) for k in keys])
    return hashed.groupBy(HASH).agg(F.min(rep).alias("a"), F.max(rep).alias("b")).filter(~F.col("a").eqNullSafe(F.col("b"))).count()


def overflows(routed: DataFrame, plan: PlacementPlan) -> int:
    """How many buckets hold more records than their capacity."""
    caps = plan.to_df(routed.sparkSession).select(F.col("bucket").alias("_ss_bucket"), "capacity")
    return routed.groupBy("_ss_bucket").agg(F.count("*").alias("n")).join(caps, "_ss_bucket").filter("n > capacity").count()


def in_slots(routed: DataFrame, plan: PlacementPlan, opts: SemisortOptions, n: int) -> tuple[DataFrame, int]:
    """Adds ``_ss_slot``, a slot of the one large array, by linear probing or by rounds; also gives extra probes or rounds."""
    routed = settled(routed.withColumn("_ss_rid", F.col(opts.row_id) if opts.row_id else F.monotonically_increasing_id()))
    arrays = plan.to_df(routed.sparkSession).select("bucket", "capacity", "slot_offset")
    rows = routed.select(F.col("_ss_bucket").alias("bucket"), F.col("_ss_rid").alias("rid")).join(F.broadcast(arrays), "bucket")
    if opts.placement == "probe":
        placed = settled(placement.probe_slots(rows.withColumn("home", placement.home_slot(F.col("rid"), F.col("capacity"), opts.seed))))
        cost = placed.agg(F.sum("probes")).head()[0] or 0
    else:
        block = max(1, int(np.log2(max(n, 2))))
        # Buckets that a task may not hold take their rounds by exchanges.
        large = [b.bucket for b in plan.buckets if b.upper > MOST_ROWS]
        placed = settled(placement.place_rounds_in_tasks(rows.filter(~F.col("bucket").isin(large)), n, block, opts.seed))
        cost = 1 + (placed.agg(F.max("round")).head()[0] or 0)
        if large:
            dealt = rows.filter(F.col("bucket").isin(large)).withColumn("block", F.pmod(F.xxhash64("rid"), F.lit(-(-n // block) or 1)))
            dealt = dealt.withColumn("place", placement.place_in_block("block", "rid"))
            more, rounds = placement.place_rounds(dealt.select("bucket", "rid", "capacity", "block", "place"), block, opts.seed)
            placed, cost = placed.union(more.select(*placed.columns)), max(cost, rounds)
        placed = placed.join(F.broadcast(arrays.select("bucket", "slot_offset")), "bucket")
    slots = placed.select(F.col("rid").alias("_ss_rid"), (F.col("slot_offset") + F.col("slot")).alias("_ss_slot"))
    return routed.join(slots, "_ss_rid"), cost


def _hashed(df: DataFrame, keys: list[str], opts: SemisortOptions, seed: int) -> DataFrame:
    if opts.hash_mode == "named":
        named = primitives.name_keys(df, keys)
        return named.withColumn(HASH, F.xxhash64(F.lit(seed), "name")).drop("name")
    return df.withColumn(HASH, key_hash(df, keys, opts.hash_mode, seed))


def semisort(df: DataFrame, keys: list[str] | str, opts: SemisortOptions | None = None, profile: bool = False, **more) -> SemisortResult:
    """Rows of ``df`` with equal ``keys`` contiguous in partition order.

    Monte Carlo by default, with real keys as last sort columns, so that colliding hashes don't mix. ``las_vegas``
    checks hashes and capacities and restarts with a new seed.
    """
    keys = [keys] if isinstance(keys, str) else list(keys)
    opts = replace(opts or SemisortOptions(), **more)
    validate_keys(df, keys)
    phases: dict[str, float] = {}
    attempts, c = 0, opts.c
    slotted = opts.placement != "exchange"
    with_bucket = opts.keep_internal or opts.with_pos or opts.las_vegas or slotted or opts.local in ("bucket", "naming")
    n = df.count()
    while True:
        attempts += 1
        at = time.time()
        hashed = _hashed(df, keys, opts, opts.seed)
        bad = collisions(hashed, keys) if opts.las_vegas else 0
        plan, p = make_plan(hashed, keys, n, replace(opts, c=c), opts.seed)
        phases["sample_and_plan"] = time.time() - at
        routed = route(hashed, keys, plan, opts, with_bucket)
        over = overflows(routed, plan) if opts.las_vegas or slotted else 0
        if opts.hard_limit_rows:
            over += int((part_counts(routed, plan) > opts.hard_limit_rows).sum())
        if not (over and slotted or opts.las_vegas and (bad or over)) or attempts >= opts.max_attempts:
            break
        opts, c = replace(opts, seed=opts.seed + 1), 2 * max(c, 1e-3)
    crowded = max((b.s for b in plan.light), default=0) / p
    if opts.hash_mode == "identity" and crowded > 2 * (opts.target_rows or even_target(df, n)):
        warnings.warn(f"unhashed keys crowd: one range has about {crowded:.0f} records", stacklevel=2)
    if over and slotted:
        raise ValueError(f"{over} buckets hold more records than their arrays, after {attempts} attempts")
    trials = 0
    if slotted:
        routed, trials = in_slots(routed, plan, opts, n)
    # What the sort recomputes needn't be moved.
    light_row = routed if opts.hash_mode not in ("xx", "identity") or opts.keep_internal else routed.drop(HASH)
    moved = exchange(light_row, plan.partitions)
    if profile:
        at = time.time()
        moved = settled(moved)
        phases["scatter"] = time.time() - at
    ties = [F.col(opts.row_id)] if opts.stable and opts.row_id else []
    if slotted:
        ties = ties or [F.col("_ss_slot")]
    elif opts.with_pos and not ties:
        # Rows of one key in an order that a repeated task finds again.
        ties = [F.xxhash64(*[F.col(x) for x in df.columns if not _has_map(df, x)])]
    out = local_semisort(moved, keys, opts, plan, ties)
    if profile:
        at = time.time()
        out = settled(out)
        phases["local_sort"] = time.time() - at
    if opts.with_pos:
        at = time.time()
        if opts.pack_mode == "intervals":
            out = pack_array(out, plan)
        elif profile:
            out = dense_positions(out)
        else:
            out = planned_positions(out, part_counts(routed, plan))
        if profile:
            out = settled(out)
        phases["pack"] = time.time() - at
    if not opts.keep_internal:
        out = out.withColumnsRenamed({"_ss_bucket": "bucket", "_ss_kind": "kind"}) if opts.with_pos else out
        out = out.drop(*[x for x in out.columns if x.startswith("_ss_")])
    report = {
        "n": n,
        "p": p,
        "n_heavy_keys": len(plan.heavy),
        "n_light_buckets": len(plan.light),
        "n_sample": sum(b.s for b in plan.buckets),
        "heavy_sample": sum(b.s for b in plan.heavy),
        "sum_upper": sum(b.upper for b in plan.buckets),
        "sum_capacity": sum(b.capacity for b in plan.buckets),
        "space_ratio": plan.space_ratio(),
        "partitions": plan.partitions,
        "collisions": bad,
        "overflow_buckets": over,
        "attempts": attempts,
        "trials": trials,
        "path": "/".join([opts.hash_mode, str(opts.bits), opts.sample_mode, opts.placement, opts.local, opts.pack_mode if opts.with_pos else "none"]),
    }
    return SemisortResult(out, plan, report, phases)


def pack_array(df: DataFrame, plan: PlacementPlan) -> DataFrame:
    """Adds ``pos``: the heavy arrays, which come first, are squeezed by intervals of their slots; light records, sorted
    in their partitions already, are only numbered behind them."""
    df = settled(df.withColumns({"_ss_pid": F.spark_partition_id(), "_ss_place": in_partition()}))
    heavy_slots = max((b.slot_offset + b.capacity for b in plan.heavy), default=0)
    is_heavy = F.col("_ss_kind") == "heavy"
    packed = primitives.pack_intervals(df.filter(is_heavy).withColumn("slot", F.col("_ss_slot")), max(heavy_slots, 1)).drop("slot")
    bases, _ = primitives.part_bases(df, F.lit(1))
    light = df.filter(~is_heavy).withColumn("pos", primitives.base_column(bases) + F.col("_ss_place"))
    return packed.select(*light.columns).union(light).drop("_ss_pid", "_ss_place")
