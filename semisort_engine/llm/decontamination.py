"""Benchmark decontamination: size-partitioned MinHash search for contained items, verified exactly.

Sets are shingles of five words (lower-cased letters and digits). Items are partitioned by size: class c holds items of
2^(c-1) < q <= 2^c shingles and searches windows of u = 2^(c+1) shingles that start every u / 2, so an item copied into
a text of any length lies whole inside some window. The containment threshold t becomes a Jaccard threshold for the
class, at least t q / (u + (1 - t) q), and the number of MinHash functions is what finds a set at that threshold with a
chance of missing it below ``MISS``; each function is a band of its own.

Only windows that can collide are signed: two sets agree on a function only if the item's least shingle under it is in
the window, so texts are first probed for the items' least shingles, and for windows with one the function's minimum is
compared. Candidates are then verified by exact containment of the item's shingles in the whole text.

An item of one to four words is one shingle of that width, and is held by every text in which its words follow each
other: texts are probed at each width that such items have.

Items are signed once, by all tasks, and joined with all texts in blocks of at most ``ITEMS_AT_ONCE``, which bounds what
is broadcast; a text's hits name a shingle and a function, not the items that share them. Nulls: a null text counts as
empty; texts and items without a word match nothing. Rows with equal ids, or without one, are separate texts; ``leaks``
reports a pair of ids once, with its largest containment, and ``clean`` drops the very rows that leak. Empty tables
give no rows. Other columns are ignored.
"""

from __future__ import annotations

from functools import reduce
from math import ceil, log

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from semisort_engine.llm.common import settled, text_rows

WORDS, LEAST, MISS = 5, 0.8, 1e-6
ITEMS_AT_ONCE = 20_000


def words_of(text: Column) -> Column:
    return F.filter(F.split(F.lower(text), "[^\\p{L}\\p{N}]+"), lambda w: w != "")


def shingles_of(words: Column, width: int = WORDS) -> Column:
    """Hashes of all runs of ``width`` words; none where there are fewer."""
    n = F.size(words)
    runs = F.transform(F.sequence(F.lit(0), F.greatest(n - width, F.lit(0))), lambda i: F.xxhash64(*[F.get(words, i + j) for j in range(width)]))
    return F.when(n >= width, runs).otherwise(F.array().cast("array<bigint>"))


def add_shingles(rows: DataFrame) -> DataFrame:
    return rows.withColumn("words", words_of(F.col("text"))).withColumn("shingles", shingles_of(F.col("words"))).drop("words")


def n_functions(least: float = LEAST, miss: float = MISS) -> int:
    """Enough for the smallest item of a class: q = u / 4."""
    jaccard = least * 0.25 / (1 + (1 - least) * 0.25)
    return ceil(log(miss) / log(1 - jaccard))


def signed_items(items: DataFrame, least: float = LEAST) -> DataFrame:
    """``item_id, q, set, window, sig, width``: the item's shingles, its class's window, and the MinHash of each function.
    Items of fewer than ``WORDS`` words have their number of words as ``width``, one shingle and no window."""
    spark = items.sparkSession
    rows = text_rows(items, "item_id").withColumnRenamed("doc_id", "item_id")
    # A file of items may be one split, and signing is work.
    rows = rows.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), F.xxhash64("item_id", "text"))
    rows = rows.withColumn("words", words_of(F.col("text"))).withColumn("width", F.least(F.size("words"), F.lit(WORDS))).filter("width > 0")
    short = [F.when(F.col("width") == w, shingles_of(F.col("words"), w)) for w in range(1, WORDS)]
    rows = rows.withColumn("set", F.array_distinct(F.coalesce(*short, shingles_of(F.col("words"))))).withColumn("q", F.size("set"))
    window = F.pow(F.lit(2.0), F.ceil(F.log2("q")) + 1).cast("int")
    sig = F.transform(
        F.sequence(F.lit(0), F.lit(n_functions(least) - 1)),
        lambda f: F.array_min(F.transform("set", lambda s: F.struct(F.xxhash64(s, f).alias("low"), s.alias("shingle"), f.alias("f")))),
    )
    return settled(rows.select("item_id", "q", "set", F.when(F.col("width") == WORDS, window).alias("window"), F.when(F.col("width") == WORDS, sig).alias("sig"), "width"))


def _short_items(docs: DataFrame, items: DataFrame, widths: list[int]) -> DataFrame:
    """Texts (``doc_id, row``) that hold an item of fewer than ``WORDS`` words: its words in a row."""

    def runs_of(w: int) -> Column:
        return F.transform(shingles_of(F.col("words"), w), lambda h: F.xxhash64(h, F.lit(w)))

    # Numbers, as distinct structures would be compared pair by pair.
    runs = F.flatten(F.array(*[runs_of(w) for w in widths]))
    found = docs.withColumn("words", words_of(F.col("text"))).select("doc_id", "row", F.explode_outer(F.array_distinct(runs)).alias("h"))
    one = items.select("item_id", F.xxhash64(F.get("set", F.lit(0)), "width").alias("h"))
    hits = found.join(F.broadcast(one), "h")
    return hits.select("doc_id", "row", "item_id", F.lit(1).cast("bigint").alias("n_shingles"), F.lit(1).cast("bigint").alias("n_shared"))


def _search(docs: DataFrame, items: DataFrame, least: float) -> DataFrame:
    """``items``: one block of signed items, small enough to broadcast. ``docs``: ``doc_id, row, text``."""
    least_of = items.select("item_id", "window", F.explode("sig").alias("s")).select("item_id", "window", "s.*")
    least_of = least_of.withColumn("group", F.xxhash64("shingle", "window", "f"))
    # Items that share a least shingle under a function share its value too: what a text meets is a shingle's functions
    # and windows, however many items have them.
    probes = least_of.select("shingle", "window", "f", "low", "group").distinct().groupBy("shingle").agg(F.collect_list(F.struct("window", "f", "low", "group")).alias("who"))
    # Outer explodes: for others the optimizer infers a filter that works out the arrays a second time, word by word.
    hits = (
        add_shingles(docs)
        .select("doc_id", "row", F.posexplode_outer("shingles").alias("at", "shingle"))
        .join(F.broadcast(probes), "shingle")
        .groupBy("doc_id", "row")
        .agg(F.collect_list(F.struct("at", "who")).alias("hits"))
    )
    # Only texts with a hit are taken up again.
    found = add_shingles(docs.alias("d").join(hits.alias("h"), F.col("d.doc_id").eqNullSafe(F.col("h.doc_id")) & (F.col("d.row") == F.col("h.row"))).select("d.doc_id", "d.row", "d.text", "h.hits"))

    def agrees(start: Column, who: Column) -> Column:
        """Is the item's minimum also the minimum of the window that starts there?"""
        inside = F.slice(F.col("shingles"), start + 1, who.window)
        return (start >= 0) & F.forall(inside, lambda x: F.xxhash64(x, who.f) >= who.low)

    def colliding(hit: Column) -> Column:
        def start(who: Column) -> Column:
            half = (who.window / 2).cast("int")
            return (F.floor(hit["at"] / half) * half).cast("int")

        fits = F.filter(hit.who, lambda w: agrees(start(w), w) | (F.when(start(w) >= (w.window / 2).cast("int"), agrees(start(w) - (w.window / 2).cast("int"), w)).otherwise(F.lit(False))))
        return F.transform(fits, lambda w: w.group)

    # Settled, as a filter on it would be pushed down and work the words out again for each shingle.
    met = settled(found.select("doc_id", "row", F.array_distinct("shingles").alias("whole"), F.array_distinct(F.flatten(F.transform("hits", colliding))).alias("met")))
    # The items behind what was met, each once a text.
    one = F.broadcast(least_of.select("group", "item_id"))
    candidates = met.select("doc_id", "row", F.explode_outer("met").alias("group")).join(one, "group").select("doc_id", "row", "item_id").distinct()
    sets = F.broadcast(items.select("item_id", "q", "set"))
    whole = met.select(F.col("doc_id").alias("i"), F.col("row").alias("r"), "whole")
    shared = F.size(F.array_intersect("set", "whole"))
    return (
        candidates.join(whole, F.col("doc_id").eqNullSafe(F.col("i")) & (F.col("row") == F.col("r")))
        .join(sets, "item_id")
        .select("doc_id", "row", "item_id", F.col("q").cast("bigint").alias("n_shingles"), shared.cast("bigint").alias("n_shared"))
        .filter(F.col("n_shared") >= least * F.col("n_shingles"))
    )


def _found(docs: DataFrame, benchmark: DataFrame, least: float, items_at_once: int) -> DataFrame:
    """``doc_id, row, item_id, n_shingles, n_shared``; ``row``, a hash of the text, tells rows of one id apart."""
    items = signed_items(benchmark, least)
    widths = {r.width: r.n for r in items.groupBy("width").agg(F.count("*").alias("n")).collect()}
    rows = text_rows(docs).withColumn("row", F.xxhash64("text"))
    blocks = max(1, -(-sum(widths.values()) // items_at_once))
    block = F.pmod(F.xxhash64("item_id"), F.lit(blocks))
    short = sorted(w for w in widths if w < WORDS)
    parts = []
    for i in range(blocks):
        here = items.filter(block == i) if blocks > 1 else items
        if WORDS in widths or not short:
            parts.append(_search(rows, here.filter(F.col("width") == WORDS), least))
        if short:
            parts.append(_short_items(rows, here.filter(F.col("width") < WORDS), short))
    return reduce(DataFrame.union, parts)


def leaks(docs: DataFrame, benchmark: DataFrame, least: float = LEAST, items_at_once: int = ITEMS_AT_ONCE) -> DataFrame:
    """``doc_id, item_id, n_shingles, n_shared, containment``: items of which a text holds at least ``least``."""
    found = _found(docs, benchmark, least, items_at_once).groupBy("doc_id", "item_id", "n_shingles").agg(F.max("n_shared").alias("n_shared"))
    return found.withColumn("containment", F.col("n_shared") / F.col("n_shingles"))


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """``docs`` without the rows that hold a benchmark item."""
    found = _found(docs, benchmark, LEAST, ITEMS_AT_ONCE).select(F.col("doc_id").alias("leak_id_"), F.col("row").alias("leak_row_")).distinct()
    text = F.coalesce(docs["text"], F.lit(""))
    return docs.join(found, docs["doc_id"].cast("bigint").eqNullSafe(F.col("leak_id_")) & (F.xxhash64(text) == F.col("leak_row_")), "left_anti")
