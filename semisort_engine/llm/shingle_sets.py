"""Groups of texts whose sets of word shingles have an exact Jaccard similarity of at least ``ALIKE``.

Texts with equal sets are one node. Candidates come from the caller's own search, and from bands for pairs that it can't
reach: nodes that agree on all ``ROWS`` MinHash values of one of ``BANDS``
bands and on at least ``AGREE`` of all ``BANDS * ROWS`` values (their lowest bytes): a pair alike by exactly 0.8 shares
no band with chance (1 - 0.8^5)^20, 4 in ten thousand, and agrees on fewer values with chance 1 in ten thousand,
whatever its length; a more alike pair is missed less often. Candidates that hang together form groups, to which each
node's whole set is sent once; inside a group all pairs that nothing joins yet are tested on the whole sets, so every
link is exact and a group's components are those of all its alike pairs.

Groups (and buckets of a band) of over ``LIMIT`` nodes are dealt out. First each part is closed by itself, together with
a few pivots that all parts share, which joins a large group of near copies without all its pairs. Then only the nodes
outside the group's largest component meet all others, part by part.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from semisort_engine.llm.common import fan_out, hot_join, settled
from semisort_engine.llm.components import connected_components

#: The similarity that links, as a fraction.
ALIKE = (4, 5)
BANDS, ROWS, AGREE = 20, 5, 64
#: Nodes of a group that meet in one task, and pivots of a larger one.
LIMIT, PIVOTS = 512, 8
#: Shingles whose MinHash values are worked out, or that are looked up, in one numpy step.
STEP, LOOKED_UP = 1 << 12, 1 << 20

_RNG = np.random.default_rng(20)
_MULTIPLY = _RNG.integers(0, 1 << 63, BANDS * ROWS, "<u8") * np.uint64(2) + np.uint64(1)
_COMBINE = _RNG.integers(0, 1 << 63, (BANDS, ROWS), "<u8") * np.uint64(2) + np.uint64(1)
_BAND = _RNG.integers(0, 1 << 63, BANDS, "<u8")


def minima(shingles: np.ndarray) -> np.ndarray:
    """The MinHash values of a set of hashes."""
    least = np.full(BANDS * ROWS, np.iinfo(np.uint64).max, "<u8")
    for at in range(0, len(shingles), STEP):
        np.minimum(least, (shingles[at : at + STEP, None] * _MULTIPLY).min(axis=0), out=least)
    return least ^ (least >> np.uint64(31))


def band_keys(least: np.ndarray) -> np.ndarray:
    """One key for each band."""
    return (least.reshape(BANDS, ROWS) * _COMBINE).sum(axis=1, dtype=np.uint64) ^ _BAND


def sketches(rows: DataFrame, hashes: Callable[[str], np.ndarray], prints: Callable[[np.ndarray], tuple[int, int]]) -> DataFrame:
    """``doc_id, th, node, size, bands, signature, fp, check`` of ``rows`` (``doc_id, th, text``); ``node`` stands for the
    text's set, of which ``prints`` gives the two last words. An empty set has no band."""
    schema = "doc_id bigint, th bigint, node bigint, size bigint, bands array<bigint>, signature binary, fp bigint, check bigint"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            node, size, bands, signature = np.empty(len(b), "<u8"), np.empty(len(b), np.int64), [], []
            words = np.empty((2, len(b)), "<u8")
            for i, text in enumerate(b.column(2)):
                s = np.unique(hashes(text.as_py()))
                least = minima(s)
                node[i], size[i] = xxhash.xxh64_intdigest(s.tobytes()), len(s)
                bands.append(band_keys(least).view("<i8") if len(s) else [])
                signature.append(least.astype(np.uint8).tobytes())
                words[:, i] = prints(s)
            columns = [b.column(0), b.column(1), pa.array(node.view("<i8")), pa.array(size), pa.array(bands, pa.list_(pa.int64())), pa.array(signature, pa.binary())]
            columns += [pa.array(w.view("<i8")) for w in words]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", "th", "node", "size", "bands", "signature", "fp", "check"])

    return rows.select("doc_id", "th", "text").mapInArrow(run, schema)


def _sets(rows: DataFrame, hashes: Callable[[str], np.ndarray]) -> DataFrame:
    """``node, shingles`` of ``rows`` (``node, text``)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [np.unique(hashes(t.as_py())).tobytes() for t in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(found, pa.binary())], ["node", "shingles"])

    return rows.select("node", "text").mapInArrow(run, "node bigint, shingles binary")


class Nodes:
    """Nodes of one group in one task: ``near(u, others)`` tells which of ``others`` are near to node ``u``."""

    def __init__(self, size: np.ndarray, signature: list[bytes], shingles: list[np.ndarray] | None) -> None:
        self.size, self.shingles = size, shingles
        self.signature = np.frombuffer(b"".join(signature), np.uint8).reshape(len(size), BANDS * ROWS)

    def near(self, u: int, others: np.ndarray) -> np.ndarray:
        small, large = np.minimum(self.size[others], self.size[u]), np.maximum(self.size[others], self.size[u])
        found = small * ALIKE[1] >= large * ALIKE[0]
        found[found] = (self.signature[others[found]] == self.signature[u]).sum(axis=1) >= AGREE
        if self.shingles is not None:
            at = np.flatnonzero(found)
            ends = np.cumsum(self.size[others[at]])
            begin = 0
            while begin < len(at):
                end = max(begin + 1, int(np.searchsorted(ends, (ends[begin - 1] if begin else 0) + LOOKED_UP, "right")))
                found[at[begin:end]] = self._alike(u, others[at[begin:end]])
                begin = end
        return found

    def _alike(self, u: int, others: np.ndarray) -> np.ndarray:
        mine, theirs = self.shingles[u], np.concatenate([self.shingles[i] for i in others])
        place = np.searchsorted(mine, theirs)
        place[place == len(mine)] = 0
        sizes = self.size[others]
        starts = np.cumsum(sizes) - sizes
        both = np.add.reduceat((mine[place] == theirs).astype(np.int64), starts)
        return both * ALIKE[1] >= (len(mine) + sizes - both) * ALIKE[0]

    def closure(self, label: np.ndarray) -> np.ndarray:
        """The label of each node when near nodes, and those of equal ``label``, hang together. Pairs that are joined
        already aren't tested."""
        out, rest = label.copy(), np.arange(len(label))
        while len(rest) > 1:
            own = label[rest] == label[rest[0]]
            first, todo, rest = label[rest[0]], rest[own].tolist(), rest[~own]
            while todo and len(rest):
                hit = self.near(todo.pop(), rest)
                if hit.any():
                    hit = np.isin(label[rest], label[rest[hit]])
                    out[rest[hit]] = first
                    todo += rest[hit].tolist()
                    rest = rest[~hit]
        return out


def _by_group(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """Runs of rows with equal ``key`` and ``block``, which may lie in several batches."""
    held: list[pa.RecordBatch] = []
    last = None
    for b in batches:
        if not len(b):
            continue
        key, block = np.asarray(b.column(0)), np.asarray(b.column(1))
        cuts = np.flatnonzero((key[1:] != key[:-1]) | (block[1:] != block[:-1])) + 1
        for x, y in zip([0, *cuts.tolist()], [*cuts.tolist(), len(b)]):
            if held and (key[x], block[x]) != last:
                yield pa.Table.from_batches(held)
                held = []
            held.append(b.slice(x, y - x))
            last = (key[x], block[x])
    if held:
        yield pa.Table.from_batches(held)


def _closed(rows: DataFrame) -> DataFrame:
    """``a, b``: of each run of ``key, block`` links of every node to one of its component. ``rows``: also ``node, label,
    size, signature`` and, for an exact test, ``shingles``. Nodes of one ``label`` are joined beforehand."""
    exact = "shingles" in rows.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        left, right, held = [], [], 0
        for t in _by_group(batches):
            node, label, size = (t.column(c).to_numpy() for c in ("node", "label", "size"))
            if len(node) < 2:
                continue
            shingles = [np.frombuffer(x.as_buffer(), "<u8") for x in t.column("shingles")] if exact else None
            found = Nodes(size, t.column("signature").to_pylist(), shingles).closure(label)
            new = found != label
            left.append(label[new])
            right.append(found[new])
            held += int(new.sum())
            if held > 100_000:
                yield pa.RecordBatch.from_pydict({"a": np.concatenate(left), "b": np.concatenate(right)})
                left, right, held = [], [], 0
        if held:
            yield pa.RecordBatch.from_pydict({"a": np.concatenate(left), "b": np.concatenate(right)})

    names = ["key", "block", "node", "label", "size", "signature", *(["shingles"] if exact else [])]
    return rows.select(*names).mapInArrow(run, "a bigint, b bigint")


def _part(parts: Column, turn: int) -> Column:
    return F.pmod(F.xxhash64("node", F.lit(turn)), parts).cast("int")


def _dealt(rows: DataFrame, n: int) -> DataFrame:
    return rows.repartition(fan_out(rows.sparkSession, n, 20_000), "key", "block").sortWithinPartitions("key", "block")


def links_within(rows: DataFrame, n: int, most: int) -> DataFrame:
    """``a, b``: links whose components are those of all near pairs that share a ``key``. ``rows``: ``key, n_key, node,
    size, signature`` and, for an exact test, ``shingles``; ``n_key`` of the ``n`` rows have a row's key, ``most`` at most."""
    parts = F.ceil(F.col("n_key") / LIMIT).cast("int")
    is_pivot = F.pmod(F.xxhash64("node", F.lit(7)), F.col("n_key")) < PIVOTS
    blocks = F.when(F.col("n_key") <= LIMIT, F.array(F.lit(0))).when(is_pivot, F.sequence(F.lit(0), parts - 1)).otherwise(F.array(_part(parts, 1)))
    found = _closed(_dealt(rows.withColumn("label", F.col("node")).withColumn("block", F.explode(blocks)), n))
    if most <= LIMIT:
        return found
    found = settled(found)
    large = rows.filter(F.col("n_key") > LIMIT)
    labelled = hot_join(settled(large.select("key", "n_key", "node")), connected_components(found), "node", "root")
    labelled = settled(labelled.select("key", "node", F.coalesce("root", "node").alias("label")))
    sizes = labelled.groupBy("key", "label").agg(F.count("*").alias("n"))
    largest = sizes.groupBy("key").agg(F.max(F.struct("n", "label")).alias("most"), F.sum("n").alias("n")).filter("most.n < n")
    # At most one row for ``LIMIT`` rows.
    largest = settled(largest.select("key", F.col("most.label").alias("main"), F.ceil((F.col("n") - F.col("most.n")) / LIMIT).cast("int").alias("rest")))
    if largest.isEmpty():
        return found
    i, j, rest = _part(parts, 1), _part(F.col("rest"), 2), F.col("rest")
    as_any = F.transform(F.sequence(F.lit(0), rest - 1), lambda x: i * rest + x)
    as_rest = F.when(F.col("label") != F.col("main"), F.transform(F.sequence(F.lit(0), parts - 1), lambda y: y * rest + j)).otherwise(F.array().cast("array<int>"))
    met = large.join(F.broadcast(largest), "key").join(labelled.select(F.col("key").alias("k"), F.col("node").alias("m"), "label"), (F.col("key") == F.col("k")) & (F.col("node") == F.col("m")))
    met = met.withColumn("block", F.explode(F.array_distinct(F.concat(as_any, as_rest))))
    return found.union(_closed(_dealt(met, n)))


def components(rows: DataFrame, found: DataFrame, hashes: Callable[[str], np.ndarray], search: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """``node, root`` of each node with a link. ``found`` is ``sketches(rows)``, settled; ``search`` gives candidate links
    ``a, b`` of nodes (``node, size, fp, check``)."""
    nodes = settled(found.groupBy("node").agg(F.min(F.struct("doc_id", "th", "size", "bands", "signature", "fp", "check")).alias("x")).select("node", "x.*"))
    candidates = search(nodes.select("node", "size", "fp", "check"))
    # Nodes that share a bucket; most buckets have one node and end here.
    spread = nodes.select("node", F.explode("bands").alias("key"))
    shared = spread.groupBy("key").agg(F.count("*").alias("n_key")).filter("n_key > 1")
    pairs = settled(hot_join(spread, shared, "key", "n_key").filter("n_key is not null"))
    about = pairs.agg(F.count("*").alias("n"), F.max("n_key").alias("most")).head()
    if about.n:
        candidates = candidates.union(links_within(pairs.join(nodes.select("node", "size", "signature"), "node"), about.n, about.most))
    grouped = connected_components(candidates)
    sizes = grouped.groupBy("root").agg(F.count("*").alias("n_key"))
    grouped = settled(hot_join(settled(grouped), sizes, "root", "n_key").select(F.col("root").alias("key"), "n_key", "node"))
    about = grouped.agg(F.count("*").alias("n"), F.max("n_key").alias("most")).head()
    if not about.n:
        return grouped.select("node", F.col("key").alias("root"))
    # Each node's set from one of its rows.
    needed = grouped.join(nodes.select("node", "doc_id", "th", "size", "signature"), "node")
    here = (rows.th == needed.th) & rows.doc_id.eqNullSafe(needed.doc_id)
    texts = rows.join(needed.select("node", "doc_id", "th"), here).select("node", "text").dropDuplicates(["node"])
    sets = needed.select("key", "n_key", "node", "size", "signature").join(_sets(texts, hashes), "node")
    if about.most > LIMIT:
        sets = settled(sets)
    return connected_components(links_within(sets, about.n, about.most))
