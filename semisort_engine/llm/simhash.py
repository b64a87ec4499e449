"""Near-duplicate detection by SimHash and the generalised pigeonhole principle.

Fingerprints link when they differ in at most ``tau`` of 64 bits. The bits are grouped into partitions, correlated bits
together, and partition i gets a threshold t_i of its own (-1: not used) with sum(t_i + 1) = tau + 1: of two
fingerprints within ``tau`` some partition i differs in at most t_i bits, else there would be more than ``tau``
differences. The split of these units is found by dynamic programming on the expected cost of each choice, which rests
on counts over all fingerprints. Every fingerprint stands under its own value in each used partition and probes all
values within the threshold; what meets is verified on all 64 bits.

Texts with equal fingerprints collapse before the search. Inside a bucket links are reduced to a spanning forest, so
dense groups of near copies don't become all their pairs; components come from distributed star contraction.

Nulls: a null text counts as empty. A text without a word has fingerprint zero and links like any other. Rows with
equal ids count as separate texts of that id; rows with a null id link but never name a component. An empty table gives
no rows. Other columns of the input are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import partial
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from semisort_engine.llm import shingle_sets
from semisort_engine.llm.common import fan_out, hot_join, long_array, settled, text_rows
from semisort_engine.llm.components import connected_components

BITS, SEED = 64, 42
#: Cost of one bucket entry against one comparison of two fingerprints.
ENTRY_COST, PAIR_COST = 1000.0, 4.0
#: Entries of one bucket that a task takes at once; larger buckets are dealt out in blocks against blocks.
BUCKET_ROWS = 200_000
#: The bit of a bucket's number at which its partition's number begins.
PART_AT = 58
#: Comparisons done in one numpy step.
STEP = 1 << 18
#: Candidates of the pipeline's stage: bits that may differ of the fingerprint, and of it and the check word.
NEAR_BITS, NEAR_CHECK_BITS = 12, 25


def shingle_hashes(text: str, k: int) -> np.ndarray:
    """XXH64 of every run of ``k`` words (fewer words: of all), A-Z lower-cased, words between ASCII blanks."""
    words = text.encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.empty(0, "<u8")
    whole = b" ".join(words)
    if len(words) <= k:
        return np.array([xxhash.xxh64_intdigest(whole, SEED)], "<u8")
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))[: len(words) - k + 1]
    digest = xxhash.xxh64_intdigest
    return np.fromiter((digest(whole[a:b], SEED) for a, b in zip(starts.tolist(), ends[k - 1 :].tolist())), "<u8", len(starts))


def majority(hashes: np.ndarray) -> int:
    """The bits that are set in over half of ``hashes``."""
    if not len(hashes):
        return 0
    ones = np.zeros(BITS, np.int64)
    for at in range(0, len(hashes), 1 << 14):
        part = np.ascontiguousarray(hashes[at : at + (1 << 14)])
        ones += np.unpackbits(part.view("u1").reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.uint32)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<u8")[0])


_MIX = np.uint64(0x9E3779B97F4A7C15)


def _remixed(hashes: np.ndarray) -> np.ndarray:
    """A second, independent hash of each shingle."""
    x = hashes * _MIX
    x ^= x >> np.uint64(29)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(32))


def fingerprints(df: DataFrame, k: int = 4, second: bool = False) -> DataFrame:
    """``doc_id, fp`` of every whole text; ``second`` adds ``check``, 64 further bits that verification may use."""
    names = ["doc_id", "fp", *(["check"] if second else [])]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps, more = np.empty(len(b), "<u8"), np.empty(len(b), "<u8")
            for i, text in enumerate(b.column(1)):
                hashes = shingle_hashes(text.as_py(), k)
                fps[i] = majority(hashes)
                more[i] = majority(_remixed(hashes)) if second else 0
            columns = [b.column(0), pa.array(fps.view("<i8")), *([pa.array(more.view("<i8"))] if second else [])]
            yield pa.RecordBatch.from_arrays(columns, names)

    return text_rows(df).mapInArrow(run, ", ".join(f"{n} bigint" for n in names))


@dataclass(frozen=True)
class Plan:
    """Bits of each used partition, its threshold, and the expected cost of the whole."""

    groups: tuple[tuple[int, ...], ...]
    thresholds: tuple[int, ...]
    cost: float


def bit_products(fps: DataFrame) -> tuple[int, np.ndarray]:
    """How many fingerprints there are, and how many have bits i and j both set: over all rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n, total = 0, np.zeros((BITS, BITS))
        for b in batches:
            values = np.asarray(b.column(0)).astype("<i8").view("u1").reshape(-1, 8)
            x = np.unpackbits(values, axis=1, bitorder="little").astype(np.float32)
            n, total = n + len(x), total + (x.T @ x).astype(np.float64)
        cells = np.concatenate((total.ravel(), [n]))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(cells))), pa.array(cells.astype(np.int64))], ["cell", "n"])

    rows = fps.select("fp").mapInArrow(run, "cell bigint, n bigint").groupBy("cell").agg(F.sum("n").alias("n")).collect()
    cells = np.zeros(BITS * BITS + 1)
    for r in rows:
        cells[r.cell] = r.n
    return int(cells[-1]), cells[:-1].reshape(BITS, BITS)


def group_bits(n: int, products: np.ndarray, parts: int) -> list[list[int]]:
    """``parts`` groups of even size: each begins with the bit most correlated with the rest, and takes its nearest."""
    mean = np.diag(products) / max(n, 1)
    spread = np.sqrt(np.maximum(mean * (1 - mean), 1e-9))
    near = np.abs((products / max(n, 1) - np.outer(mean, mean)) / np.outer(spread, spread))
    np.fill_diagonal(near, 0)
    left, groups = list(range(BITS)), []
    for p in range(parts):
        size = BITS // parts + (p < BITS % parts)
        seed = max(left, key=lambda b: (near[b, left].sum(), -b))
        group = [seed]
        left.remove(seed)
        while len(group) < size:
            nxt = max(left, key=lambda b: (near[b, group].sum(), -b))
            group.append(nxt)
            left.remove(nxt)
        groups.append(sorted(group))
    return groups


def within(mismatch: np.ndarray) -> np.ndarray:
    """P(at most t mismatches), t = 0, 1, ...: bits mismatch independently with these chances."""
    p = np.ones(1)
    for q in mismatch:
        p = np.convolve(p, [1 - q, q])
    return np.cumsum(p)


def balls(width: int, most: int) -> list[int]:
    """How many values lie within t bits of a value of ``width`` bits, t = 0 to ``most``."""
    out, c = [1], 1
    for t in range(1, most + 1):
        c = c * (width - t + 1) // t
        out.append(out[-1] + c)
    return out


def allocate(costs: list[list[float]], units: int) -> tuple[float, list[int]]:
    """``costs[i][u]``: of giving partition i ``u`` units (threshold u - 1). The cheapest split of all ``units``."""
    best = {0: (0.0, [])}
    for row in costs:
        nxt: dict[int, tuple[float, list[int]]] = {}
        for used, (cost, split) in best.items():
            for u in range(min(units - used, len(row) - 1) + 1):
                if (c := cost + row[u]) < nxt.get(used + u, (np.inf,))[0]:
                    nxt[used + u] = (c, [*split, u])
        best = nxt
    return best.get(units, (np.inf, []))


def make_plan(fps: DataFrame, tau: int, partitions: range = range(2, 9)) -> Plan:
    """The grouping and thresholds of least expected cost, from statistics over all fingerprints."""
    n, products = bit_products(fps)
    mean = np.diag(products) / max(n, 1)
    mismatch = 2 * mean * (1 - mean)
    tried = {m: group_bits(n, products, m) for m in partitions}
    # Exact counts of pairs that agree on a whole partition, for all groupings at once.
    values = [F.struct(F.lit(m * 100 + i).alias("g"), gathered(F.col("fp"), g).alias("v")) for m, gs in tried.items() for i, g in enumerate(gs)]
    same = (
        fps.select(F.explode(F.array(*values)).alias("x")).groupBy("x.g", "x.v").agg(F.count("*").alias("c")).groupBy("g").agg(F.sum(F.col("c") * (F.col("c") - 1) / 2).alias("pairs")).collect()
    )
    pairs = {r.g: r.pairs for r in same}
    best = Plan((), (), np.inf)
    for m, groups in tried.items():
        costs = []
        for i, g in enumerate(groups):
            chance, most = within(mismatch[g]), min(len(g), tau)
            agree = max(pairs.get(m * 100 + i, 0.0), n * n / 2 * chance[0])
            ball = balls(len(g), most)
            row = [0.0]
            for t in range(most + 1):
                # Values that probe and values that stand meet both ways once t > 0.
                met = agree * chance[t] / max(chance[0], 1e-300) * (2 if t else 1)
                row.append(n * ball[t] * ENTRY_COST + met * PAIR_COST)
            costs.append(row)
        cost, split = allocate(costs, tau + 1)
        if cost < best.cost:
            used = [(tuple(g), u - 1) for g, u in zip(groups, split) if u]
            best = Plan(tuple(g for g, _ in used), tuple(t for _, t in used), cost)
    return best


def gathered(fp: Column, bits: list[int] | tuple[int, ...]) -> Column:
    """The value of ``bits`` of ``fp``, as one number. Runs of neighbouring bits are taken at once."""
    out, at, i = F.lit(0).cast("bigint"), 0, 0
    while i < len(bits):
        j = i
        while j + 1 < len(bits) and bits[j + 1] == bits[j] + 1:
            j += 1
        width = j - i + 1
        piece = F.shiftrightunsigned(fp, bits[i]).bitwiseAND(F.lit((1 << width) - 1 if width < 64 else -1).cast("bigint"))
        out, at, i = out.bitwiseOR(F.shiftleft(piece, at)), at + width, j + 1
    return out


def entries(fps: DataFrame, plan: Plan) -> DataFrame:
    """``bucket, stands, fp[, check]``: own value of each partition (stands) and the values probed around it."""
    own = F.array(*[gathered(F.col("fp"), bits).bitwiseOR(F.lit(i << PART_AT).cast("bigint")) for i, bits in enumerate(plan.groups)])
    flips = [(i << PART_AT) + sum(1 << b for b in c) for i, (bits, t) in enumerate(zip(plan.groups, plan.thresholds)) for r in range(t + 1) for c in combinations(range(len(bits)), r)]
    rest = [c for c in fps.columns if c != "fp"]
    mask = F.col("flip").bitwiseAND(F.lit((1 << PART_AT) - 1).cast("bigint"))
    bucket = F.get("own", F.shiftright("flip", PART_AT).cast("int")).bitwiseXOR(mask)
    spread = fps.select("fp", *rest, own.alias("own")).select("fp", *rest, "own", F.explode(long_array(flips)).alias("flip"))
    return spread.select(bucket.alias("bucket"), (mask == 0).alias("stands"), "fp", *rest)


def in_blocks(rows: DataFrame) -> DataFrame:
    """Adds ``block``: a bucket of over ``BUCKET_ROWS`` entries is dealt out as all blocks of its standing entries
    against all blocks of its entries, which together compare the same pairs."""
    large = rows.groupBy("bucket").agg(F.count("*").alias("n")).filter(F.col("n") > BUCKET_ROWS)
    large = settled(large.select("bucket", F.ceil(F.col("n") / BUCKET_ROWS).cast("int").alias("s")))
    found = large.count()
    if not found:
        return rows.select(F.lit(0).alias("block"), "bucket", "stands", F.lit(True).alias("is_any"), *[c for c in rows.columns if c not in ("bucket", "stands")])
    # At most (entries / BUCKET_ROWS) rows.
    side = F.broadcast(large) if found < 1_000_000 else large
    dealt = rows.join(side, "bucket", "left").withColumn("s", F.coalesce("s", F.lit(1)))
    mine = F.pmod(F.xxhash64("fp"), F.col("s")).cast("int")
    others = F.sequence(F.lit(0), F.col("s") - 1)
    # block = standing part * s + other part; an entry is in a block as the one, the other or both
    as_any = F.transform(others, lambda x: F.struct((x * F.col("s") + mine).alias("block"), ((x == mine) & F.col("stands")).alias("stands"), F.lit(True).alias("is_any")))
    as_standing = F.transform(
        F.when(F.col("stands"), F.filter(others, lambda x: x != mine)).otherwise(F.array().cast("array<int>")),
        lambda x: F.struct((mine * F.col("s") + x).alias("block"), F.lit(True).alias("stands"), F.lit(False).alias("is_any")),
    )
    rest = [c for c in rows.columns if c not in ("bucket", "stands")]
    return dealt.select("bucket", *rest, F.explode(F.concat(as_any, as_standing)).alias("e")).select("e.block", "bucket", "e.stands", "e.is_any", *rest)


def forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A spanning forest of the links a-b: each node with its component's smallest."""
    nodes, at = np.unique(np.concatenate((a, b)), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    label = np.arange(len(nodes))
    while True:
        low = np.minimum(label[x], label[y])
        before = label.copy()
        np.minimum.at(label, x, low)
        np.minimum.at(label, y, low)
        label = label[label]
        if (label == before).all():
            break
    keep = label != np.arange(len(nodes))
    return nodes[keep], nodes[label[keep]]


def bucket_links(fp: np.ndarray, stands: np.ndarray, other: np.ndarray, tau: int, check: np.ndarray | None, check_tau: int) -> tuple[np.ndarray, np.ndarray]:
    """Links between a standing and any entry of one bucket, as a forest once there are many."""
    s, o = np.flatnonzero(stands), np.flatnonzero(other)
    left, right, held = [], [], 0
    rows = max(1, STEP // max(1, len(o)))
    for at in range(0, len(s), rows):
        mine = s[at : at + rows]
        apart = np.bitwise_count(fp[mine, None] ^ fp[o][None, :])
        i, j = np.nonzero(apart <= tau)
        i, j = mine[i], o[j]
        keep = fp[i] != fp[j] if check is None else i != j
        i, j = i[keep], j[keep]
        if check is not None:
            keep = np.bitwise_count(fp[i] ^ fp[j]).astype(int) + np.bitwise_count(check[i] ^ check[j]) <= check_tau
            i, j = i[keep], j[keep]
        if len(i):
            left.append(fp[i])
            right.append(fp[j])
            held += len(i)
            if held > 4 * len(fp) + 1000:
                a, b = forest(np.concatenate(left), np.concatenate(right))
                left, right, held = [a], [b], 0
    none = np.empty(0, fp.dtype)
    return (np.concatenate(left), np.concatenate(right)) if left else (none, none)


def _bucket_task(tau: int, check_tau: int, has_check: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] | None = None

        def links(cols: list[np.ndarray]) -> pa.RecordBatch | None:
            block, bucket, stands, other, fp, check = cols
            starts = np.flatnonzero(np.concatenate(([True], (bucket[1:] != bucket[:-1]) | (block[1:] != block[:-1]))))
            ends = np.concatenate((starts[1:], [len(bucket)]))
            out_a, out_b = [], []
            any_stands = np.add.reduceat(stands.astype(np.int64), starts) if len(starts) else np.empty(0)
            for a, b in zip(starts[any_stands > 0].tolist(), ends[any_stands > 0].tolist()):
                if b - a > 1:
                    x, y = bucket_links(fp[a:b], stands[a:b], other[a:b], tau, check[a:b] if has_check else None, check_tau)
                    if len(x):
                        out_a.append(x)
                        out_b.append(y)
            if not out_a:
                return None
            a, b = forest(np.concatenate(out_a), np.concatenate(out_b))
            return pa.RecordBatch.from_arrays([pa.array(a.view("<i8")), pa.array(b.view("<i8"))], ["a", "b"])

        for batch in batches:
            cols = [np.asarray(batch.column(0)), np.asarray(batch.column(1)), *(batch.column(i).to_numpy(zero_copy_only=False) for i in (2, 3)), np.asarray(batch.column(4)).view("<u8")]
            cols.append(np.asarray(batch.column(5)).view("<u8") if has_check else np.empty(len(cols[0]), "<u8"))
            if held is not None:
                cols = [np.concatenate(x) for x in zip(held, cols)]
            # the last bucket may go on in the next batch
            last = int(np.flatnonzero((cols[1] != cols[1][-1]) | (cols[0] != cols[0][-1]))[-1]) + 1 if ((cols[1] != cols[1][-1]) | (cols[0] != cols[0][-1])).any() else 0
            held = [x[last:] for x in cols]
            if last and (out := links([x[:last] for x in cols])) is not None:
                yield out
        if held is not None and len(held[0]) and (out := links(held)) is not None:
            yield out

    return run


def links(fps: DataFrame, tau: int, check_tau: int | None = None) -> DataFrame:
    """``a, b``: links whose transitive closure is that of all links between the (distinct) fingerprints ``fps``."""
    plan = make_plan(fps, tau)
    if not plan.groups:
        return fps.sparkSession.createDataFrame([], "a bigint, b bigint")
    rows = in_blocks(entries(fps, plan))
    n = fps.count() * sum(balls(len(g), t)[t] for g, t in zip(plan.groups, plan.thresholds))
    parts = fan_out(fps.sparkSession, n, 400_000)
    dealt = rows.repartition(parts, "bucket", "block").sortWithinPartitions("bucket", "block")
    return dealt.mapInArrow(_bucket_task(tau, check_tau or 0, check_tau is not None), "a bigint, b bigint").distinct()


def near_duplicates(df: DataFrame, k: int = 4, tau: int = 4, check_tau: int | None = None) -> DataFrame:
    """``doc_id, fp, component_id`` of each row: the smallest id that links reach from it.

    ``check_tau``: also asks that 128 bits (the fingerprint and 64 more) differ in at most so many; for looser ``tau``.
    """
    rows = settled(fingerprints(df, k, second=check_tau is not None))
    # One row for each fingerprint (and check word): exact copies end here, and a hot one is summed before it is moved.
    keys = ["fp"] if check_tau is None else ["fp", "check"]
    first = settled(rows.groupBy(*keys).agg(F.min("doc_id").alias("first")))
    distinct = first.select(*keys)
    found = connected_components(links(distinct, tau, check_tau))
    label = F.coalesce("root", "fp")
    named = settled(first.join(found.withColumnRenamed("node", "fp"), "fp", "left").select("fp", label.alias("root"), "first"))
    names = named.groupBy("root").agg(F.min("first").alias("component_id"))
    linked = settled(hot_join(named, settled(names), "root", "component_id").groupBy("fp").agg(F.min("component_id").alias("component_id")))
    return hot_join(rows.select("doc_id", "fp"), linked, "fp", "component_id").select("doc_id", "fp", "component_id")


def components(df: DataFrame) -> DataFrame:
    """Rows of the query: fingerprints in hexadecimal."""
    found = near_duplicates(df)
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def both_words(hashes: np.ndarray) -> tuple[int, int]:
    """The fingerprint and the check word."""
    return majority(hashes), majority(_remixed(hashes))


def candidate_links(nodes: DataFrame) -> DataFrame:
    """``a, b``: links of ``nodes`` (``node, size, fp, check``) whose closure is that of all pairs with fingerprints (and
    check words) that differ in few bits, by the pigeonhole search. A fingerprint's least node stands for it."""
    words = nodes.filter("size > 0").select("node", "fp", "check")
    heads = settled(words.groupBy("fp").agg(F.min("node").alias("head"), F.count("*").alias("n")))
    near = settled(links(settled(words.select("fp", "check").distinct()), NEAR_BITS, NEAR_CHECK_BITS))
    a, b = (heads.select(F.col("fp").alias(x), F.col("head").alias(f"{x}_head")) for x in ("a", "b"))
    apart = near.join(a, "a").join(b, "b").select(F.col("a_head").alias("a"), F.col("b_head").alias("b"))
    equal = hot_join(words, heads.filter("n > 1"), "fp", "head").filter("head is not null").select(F.col("node").alias("a"), F.col("head").alias("b"))
    return apart.union(equal)


def keep_first(df: DataFrame, k: int = 5) -> DataFrame:
    """``df`` without the documents that have a near copy with a smaller id; one document of each group stays.

    Near copies are texts whose sets of five-word shingles have a Jaccard similarity of at least 0.8. Candidates come from
    the pigeonhole search over the sets' fingerprints, and each link is tested on the whole sets. Hamming distance can't
    reach all such pairs: at 0.8 it takes 19 of 64 bits to miss one pair in a thousand, and so many make the search one of
    all pairs. MinHash bands add the candidates beyond ``NEAR_BITS``.

    A row is known by its id and its text's hash: different texts that share an id are separate documents, and rows equal
    in both are one (of those that differ in other columns the least stays). A null id comes after all others. Of a group
    the row with the smallest id stays, of equal ids that with the smallest hash.
    """
    hashes, th = partial(shingle_hashes, k=k), "text_hash_of_row"
    rows = text_rows(df).withColumn("th", F.xxhash64("text"))
    found = settled(shingle_sets.sketches(rows, hashes, both_words))
    label = F.coalesce("root", "node").alias("root")
    linked = settled(shingle_sets.components(rows, found, hashes, candidate_links))
    named = settled(hot_join(found.select("doc_id", "th", "node"), linked, "node", "root").select("doc_id", "th", label))
    firsts = named.groupBy("root").agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "th")).alias("first"))
    stays = F.col("doc_id").eqNullSafe(F.col("first.doc_id")) & (F.col("th") == F.col("first.th"))
    losers = hot_join(named, settled(firsts), "root", "first").filter(~stays).select("doc_id", "th").distinct()
    keyed = df.withColumn(th, F.xxhash64(F.coalesce("text", F.lit(""))))

    def matched(left: DataFrame, keys: DataFrame, how: str) -> DataFrame:
        return left.join(keys, (left[th] == keys.th) & left.doc_id.cast("bigint").eqNullSafe(keys.doc_id), how)

    kept = matched(keyed, losers, "left_anti")
    repeated = settled(found.groupBy("doc_id", "th").agg(F.count("*").alias("n")).filter("n > 1").select("doc_id", "th"))
    if repeated.isEmpty():
        return kept.select(*df.columns)
    equal = matched(kept, repeated, "left_semi").groupBy("doc_id", th).agg(F.min(F.struct(*df.columns)).alias("row")).select("row.*")
    return matched(kept, repeated, "left_anti").select(*df.columns).unionByName(equal)
