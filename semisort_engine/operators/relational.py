"""Joins, group-bys, per-group functions and set operations on top of one semisort plan."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import replace

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from semisort_engine.functions.estimate import auto_probability
from semisort_engine.functions.keys import HASH, key_hash, validate_keys
from semisort_engine.operators.semisort import HASH2, SemisortOptions, even_target, make_plan, route, second_hash, semisort, slice_of
from semisort_engine.plans.sampling import draw_sample


def semisort_agg(df: DataFrame, keys: list[str], *aggs: Column, opts: SemisortOptions | None = None) -> DataFrame:
    """Aggregates by a semisort plan. Rows of light keys move once, to as many even partitions as the plan has for them,
    and are grouped there without a further exchange. Rows of heavy keys don't move: they are combined where they are
    read, and only what each task has combined of each heavy key is exchanged and merged.

    For aggregates that Spark can combine well before the exchange ``hash_agg`` moves less.
    """
    validate_keys(df, keys)
    opts = opts or SemisortOptions()
    hashed = df.withColumn(HASH, key_hash(df, keys, opts.hash_mode, opts.seed))
    plan, _ = make_plan(hashed, keys, df.count(), opts, opts.seed)
    routed = route(hashed, keys, plan, opts, with_bucket=True).select(*df.columns, "_ss_kind")
    # Spark's own hash partitioning serves as the ranges of the light keys: it knows that equal keys then share a partition.
    light = routed.filter("_ss_kind = 'light'").drop("_ss_kind").repartition(plan.partitions - plan.first_light, *keys)
    out = light.groupBy(*keys).agg(*aggs)
    if not plan.heavy:
        return out
    return out.union(routed.filter("_ss_kind = 'heavy'").groupBy(*keys).agg(*aggs))


def hash_agg(df: DataFrame, keys: list[str], *aggs: Column) -> DataFrame:
    """Partial aggregate, exchange, final aggregate."""
    return df.groupBy(*keys).agg(*aggs)


def _sampled(df: DataFrame, keys: list[str], n: int, opts: SemisortOptions) -> tuple[DataFrame, float]:
    """``h, h2, rows``: estimated rows of the hashes that are heavy in a sample; null keys, which join with nothing,
    aside. The sampling chance bounds their number."""
    p = auto_probability(n, opts.delta)
    known = df.dropna(subset=keys).select(key_hash(df, keys).alias("h"), second_hash(df, keys, opts).alias("h2"))
    counts = draw_sample(known, p).groupBy("h", "h2").agg(F.count("*").alias("s"))
    return counts.filter(F.col("s") > opts.delta).select("h", "h2", (F.col("s") / p).alias("rows")), p


def _join_slices(left: DataFrame, right: DataFrame, keys: list[str], target: int | None, opts: SemisortOptions) -> list[tuple[int, int, int, int]]:
    """(hash, second hash, slices of the left, slices of the right) of the keys that are more than a partition on a side.

    There are at most as many as partitions, so they fit a broadcast.
    """
    n_left, n_right = left.count(), right.count()
    most = target or even_target(left, max(n_left, n_right))
    a, b = (_sampled(df, keys, n, opts)[0] for df, n in ((left, n_left), (right, n_right)))
    both = a.select("h", "h2", F.col("rows").alias("l"), F.lit(0.0).alias("r")).union(b.select("h", "h2", F.lit(0.0), F.col("rows")))
    both = both.filter((F.col("l") > most) | (F.col("r") > most)).groupBy("h", "h2").agg(F.sum("l").alias("l"), F.sum("r").alias("r"))
    wide = lambda c: F.greatest(F.ceil(F.col(c) / most), F.lit(1)).cast("int")
    return [tuple(r) for r in both.select("h", "h2", wide("l"), wide("r")).collect()]


def _to_cells(df: DataFrame, keys: list[str], slices: list[tuple[int, int, int, int]], is_left: bool, spread_nulls: int, opts: SemisortOptions, counted: str | None = None) -> DataFrame:
    """Adds ``_ss_cell``, which joins beside the keys, and ``_ss_l`` or ``_ss_r``: is the key sliced on the other side?

    A sliced key has a cell for each slice of the left and each of the right; a row is in the cells of its slice. Rows
    with a null key match nothing and are dealt evenly. ``counted``: only the keys and, under this name, how many rows a
    slice has go to its cells; rows are counted where they are read.
    """
    mark = "_ss_l" if is_left else "_ss_r"
    no_match = F.lit(False)
    for k in keys:
        no_match = no_match | F.col(k).isNull()
    rows = df.select("*", slice_of(df, opts).alias("_ss_turn"))
    alone = F.when(no_match, F.pmod("_ss_turn", F.lit(spread_nulls)).cast("int")).otherwise(0)
    kept = [*keys, counted] if counted else df.columns
    if not slices:
        rows = rows.select(*df.columns, alone.alias("_ss_cell"), F.lit(False).alias(mark))
        return rows.groupBy(*keys, "_ss_cell", mark).agg(F.count("*").alias(counted)) if counted else rows
    table = F.broadcast(df.sparkSession.createDataFrame(slices, "_ss_hh bigint, _ss_hh2 bigint, _ss_a int, _ss_b int"))
    tagged = rows.select("*", key_hash(df, keys).alias(HASH), second_hash(df, keys, opts).alias(HASH2))
    joined = tagged.join(table, (F.col(HASH) == F.col("_ss_hh")) & (F.col(HASH2) == F.col("_ss_hh2")), "left")
    mine, other = ("_ss_a", "_ss_b") if is_left else ("_ss_b", "_ss_a")
    is_sliced = F.col("_ss_hh").isNotNull() & ~no_match
    placed = joined.select("*", F.when(is_sliced, F.pmod("_ss_turn", F.col(mine)).cast("int")).otherwise(alone).alias("_ss_at"), is_sliced.alias("_ss_sliced"))
    if counted:
        placed = placed.groupBy(*keys, "_ss_at", "_ss_sliced", "_ss_a", "_ss_b").agg(F.count("*").alias(counted))
    at = F.col("_ss_at")
    others = F.sequence(F.lit(0), F.col(other) - 1)
    cell = (lambda x: at * F.col("_ss_b") + x) if is_left else (lambda x: x * F.col("_ss_b") + at)
    cells = F.when(F.col("_ss_sliced"), F.transform(others, cell)).otherwise(F.array(at))
    return placed.select(*kept, F.explode(cells).alias("_ss_cell"), F.coalesce(F.col(other) > 1, F.lit(False)).alias(mark))


def semisort_join(left: DataFrame, right: DataFrame, keys: list[str], how: str = "inner", target_rows: int | None = None) -> DataFrame:
    """Joins two frames on ``keys`` (same names and types; nulls never match) by one plan from samples of both sides and
    one exchange a side.

    A key with more rows than a partition on one side is cut there into slices, and its rows of the other side go to each
    slice; with too many on both, to a grid of slices. No task holds a whole heavy key of either side. Where a key is
    sliced on one side it surely has rows there, so rows of the other side that miss it in some cell are no unmatched
    rows, and all outer kinds come out of the same plan. Semi and anti joins need the right side's distinct keys only.
    """
    validate_keys(left, keys)
    validate_keys(right, keys)
    opts = SemisortOptions()
    kind = {"inner": "inner", "left": "left", "right": "right", "full": "full", "semi": "left_semi", "anti": "left_anti"}[how]
    if how in ("semi", "anti"):
        right = right.select(*keys).dropna().distinct()
    slices = _join_slices(left, right, keys, target_rows, opts)
    spread = left.sparkSession.conf.get("spark.sql.shuffle.partitions")
    l_rows, r_rows = (_to_cells(df, keys, slices, i == 0, 2 * int(spread), opts) for i, df in enumerate((left, right)))
    joined = l_rows.join(r_rows, ["_ss_cell", *keys], kind)
    if how in ("left", "full"):
        joined = joined.filter(F.col("_ss_r").isNotNull() | ~F.coalesce("_ss_l", F.lit(False)))
    if how in ("right", "full"):
        joined = joined.filter(F.col("_ss_l").isNotNull() | ~F.coalesce("_ss_r", F.lit(False)))
    others = [] if how in ("semi", "anti") else [c for c in right.columns if c not in keys]
    return joined.select(*keys, *[c for c in left.columns if c not in keys], *others)


def semisort_join_count(left: DataFrame, right: DataFrame, keys: list[str], target_rows: int | None = None) -> DataFrame:
    """``keys, n``: how many pairs of rows the inner join on ``keys`` has for each key, by the join's own plan: a slice of
    the left and one of the right meet in their cell as two counts, whose product is the number of the cell's pairs."""
    validate_keys(left, keys)
    validate_keys(right, keys)
    opts = SemisortOptions()
    slices = _join_slices(left, right, keys, target_rows, opts)
    l_rows, r_rows = (_to_cells(df.dropna(subset=keys), keys, slices, i == 0, 1, opts, f"_ss_n{i}") for i, df in enumerate((left, right)))
    pairs = l_rows.drop("_ss_l").join(r_rows.drop("_ss_r"), ["_ss_cell", *keys])
    return pairs.groupBy(*keys).agg(F.sum(F.col("_ss_n0") * F.col("_ss_n1")).alias("n"))


def semisort_apply(
    df: DataFrame, keys: list[str], fn: Callable[[pd.DataFrame], pd.DataFrame], schema: str, opts: SemisortOptions | None = None, mergeable: bool = False, many: bool = False
) -> DataFrame:
    """``fn`` on each group of equal keys, streamed over a semisorted partition.

    A group is handed over whole and must fit a task, so a heavy key has a partition of its own; light keys share many
    partitions. ``mergeable`` allows functions that may see a heavy key in several slices and whose results the caller
    merges. ``many``: ``fn`` takes frames of many whole groups, one call a batch in place of one a group.
    """
    rows = semisort(df, keys, replace(opts or SemisortOptions(), slices=mergeable)).df

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[pd.DataFrame] = []
        for batch in batches:
            if not len(batch):
                continue
            changes = (batch[keys].ne(batch[keys].shift()) & ~(batch[keys].isna() & batch[keys].shift().isna())).any(axis=1)
            # The last group may go on in the next batch; a group over many batches is put together once.
            goes_on = bool(held) and _same_key(held[-1], batch, keys)
            if many:
                starts = changes.to_numpy().nonzero()[0]
                if goes_on and len(starts) == 1:
                    held.append(batch)
                    continue
                whole = pd.concat([*held, batch.iloc[: starts[-1]]], ignore_index=True)
                if len(whole):
                    yield fn(whole)
                held = [batch.iloc[starts[-1] :]]
                continue
            run_id = changes.cumsum()
            for _, group in batch.groupby(run_id, sort=False):
                if held and not goes_on:
                    yield fn(pd.concat(held, ignore_index=True))
                    held = []
                held.append(group)
                goes_on = False
        if held:
            yield fn(pd.concat(held, ignore_index=True))

    return rows.mapInPandas(run, schema)


def _same_key(a: pd.DataFrame, b: pd.DataFrame, keys: list[str]) -> bool:
    x, y = a[keys].iloc[-1], b[keys].iloc[0]
    return bool(((x == y) | (x.isna() & y.isna())).all())


def map_reduce(df: DataFrame, mapper: Callable[[DataFrame], DataFrame], keys: list[str], *aggs: Column) -> DataFrame:
    """``mapper`` makes key rows, which are brought together and reduced; sums are combined before they move."""
    return hash_agg(mapper(df), keys, *aggs)


def map_reduce_groups(
    df: DataFrame,
    mapper: Callable[[DataFrame], DataFrame],
    keys: list[str],
    reducer: Callable[[pd.DataFrame], pd.DataFrame],
    schema: str,
    combiner: Callable[[pd.DataFrame], pd.DataFrame] | None = None,
    many: bool = False,
) -> DataFrame:
    """``mapper`` makes key rows, a semisort makes their groups contiguous, and ``reducer`` takes each whole group.

    ``combiner`` (of the same columns in and out) first reduces the groups inside each batch, so that a hot key doesn't
    move, or meet the reducer, row by row. ``many``: both take frames of many groups and group them themselves; a call
    for each group costs about a millisecond, which small groups don't repay.
    """
    rows = mapper(df)
    if combiner:
        names = list(rows.columns)

        def combine(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for batch in batches:
                parts = [combiner(batch)] if many else [combiner(g) for _, g in batch.groupby(keys, sort=False, dropna=False)]
                if parts:
                    yield pd.concat(parts, ignore_index=True)[names]

        rows = rows.mapInPandas(combine, rows.schema)
    return semisort_apply(rows, keys, reducer, schema, many=many)


def semisort_distinct(df: DataFrame, keys: list[str]) -> DataFrame:
    """One row for each key: the first of each run, found where its rows meet; heavy keys are combined before they move."""
    return semisort_agg(df.select(*keys), keys, F.count("*").alias("_n")).drop("_n")


def semisort_setop(a: DataFrame, b: DataFrame, kind: str) -> DataFrame:
    """``intersect``, ``except`` or ``union`` of distinct rows, and with ``_all`` of rows with their repeats: both inputs
    tagged, semisorted together, and each run's tags counted."""
    cols = a.columns
    both = a.select(*cols, F.lit(1).alias("in_a"), F.lit(0).alias("in_b")).union(b.select(*cols, F.lit(0), F.lit(1)))
    seen = semisort_agg(both, cols, F.sum("in_a").alias("x"), F.sum("in_b").alias("y"))
    x, y = F.col("x"), F.col("y")
    copies = {
        "intersect": F.when((x > 0) & (y > 0), 1).otherwise(0),
        "except": F.when((x > 0) & (y == 0), 1).otherwise(0),
        "union": F.lit(1),
        "intersect_all": F.least(x, y),
        "except_all": F.greatest(x - y, F.lit(0)),
        "union_all": x + y,
    }[kind]
    if kind.endswith("_all"):
        seen = seen.filter(copies > 0).withColumn("_n", F.explode(F.sequence(F.lit(1).cast("bigint"), copies)))
        return seen.select(*cols)
    return seen.filter(copies > 0).select(*cols)


def gather(df: DataFrame, keys: list[str], value: str) -> DataFrame:
    """``keys, values``: sorted values of each key, as a graph's edges are gathered at their vertices."""
    return df.groupBy(*keys).agg(F.array_sort(F.collect_list(value)).alias("values"))


def key_histogram(df: DataFrame, keys: list[str]) -> DataFrame:
    """``copies, n_keys``: how many keys have how many records."""
    return df.groupBy(*keys).agg(F.count("*").alias("copies")).groupBy("copies").agg(F.count("*").alias("n_keys"))


def heavy_hitters(df: DataFrame, keys: list[str], rid: str, p: float, delta: int, seed: int = 0, strict: bool = True) -> DataFrame:
    """``keys, s, estimate, upper``: keys that a sample finds heavy, with likely and highest counts."""
    from semisort_engine.functions.estimate import size_bound
    from semisort_engine.plans.sampling import draw_sample

    n = df.count()
    s = draw_sample(df, p, "bernoulli", seed, rid, portable=True).groupBy(*keys).agg(F.count("*").alias("s"))
    s = s.filter(F.col("s") > delta if strict else F.col("s") >= delta)
    return s.select(*keys, "s", (F.col("s") / p).alias("estimate"), size_bound(F.col("s"), n, p).alias("upper"))


def as_of_join(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, value: str) -> DataFrame:
    """Each left row with the last ``value`` of its key at or before its time: one union, one ordered pass per key."""
    l_rows = left.select("*", F.col(left_time).alias("_t"), F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.lit(1).alias("_side"))
    r_rows = right.select(F.col(key), F.col(right_time).alias("_t"), F.col(value).alias("_v"), F.lit(0).alias("_side"))
    both = r_rows.unionByName(l_rows, allowMissingColumns=True)
    order = W.partitionBy(key).orderBy("_t", "_side").rowsBetween(W.unboundedPreceding, W.currentRow)
    seen = both.withColumn(f"last_{value}", F.last("_v", ignorenulls=True).over(order)).filter("_side = 1")
    return seen.select(*left.columns, f"last_{value}")


def interval_join(a: DataFrame, b: DataFrame, key: str, time: str, seconds: int) -> DataFrame:
    """Pairs of ``key`` with ``b``'s time from ``a``'s on, at most ``seconds`` later: both meet by key and bins of that
    length, ``a`` in its own and the next, so a key with many rows is cut by time. Columns of ``b`` get the prefix ``b_``."""
    bin_of = lambda c: F.floor(F.unix_timestamp(F.col(c).cast("timestamp")) / seconds)
    left = a.withColumn("_bin", F.explode(F.array(bin_of(time), bin_of(time) + 1)))
    right = b.select(F.col(key), *[F.col(c).alias(f"b_{c}") for c in b.columns if c != key]).withColumn("_bin", bin_of(f"b_{time}"))
    gap = F.col(f"b_{time}").cast("timestamp").cast("double") - F.col(time).cast("timestamp").cast("double")
    return left.join(right, [key, "_bin"]).filter((gap >= 0) & (gap <= seconds)).drop("_bin")


#: Rows of the smaller side of a product.
PRODUCT_ROWS = 10_000


def product(a: DataFrame, b: DataFrame, condition: Column | None = None, most: int = PRODUCT_ROWS) -> DataFrame:
    """All pairs of ``a`` with a small table ``b``, or those of them that meet ``condition``; refused when ``b`` is not small."""
    n = b.count()
    if n > most:
        raise ValueError(f"the smaller side of a product has {n} rows, over {most}")
    side = F.broadcast(b)
    return a.crossJoin(side) if condition is None else a.join(side, condition)


def range_join(points: DataFrame, spans: DataFrame, at: str, lo: str, hi: str, width: float) -> DataFrame:
    """Points inside half-open spans: both are cut into bins of ``width`` and meet by bin, then by exact bounds."""
    binned = spans.withColumn("_bin", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor((F.col(hi)) / width))))
    return points.withColumn("_bin", F.floor(F.col(at) / width)).join(binned, "_bin").filter((F.col(at) >= F.col(lo)) & (F.col(at) < F.col(hi))).drop("_bin")
