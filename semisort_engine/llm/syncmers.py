"""Document fingerprints from closed syncmers.

A k-mer of a text is kept as an *anchor* when the smallest of its inner s-mers (by hash) stands at its first or last
place. Whether a k-mer is kept depends on that k-mer alone, never on what surrounds it, so texts that share a passage
share all the anchors inside it and the anchors' positions tell where the passage lies in each text.

Letters of a k-mer are words; inside words of at least ``LONG`` code points (scripts without blanks, encoded data) they
are code points. A text whose anchors don't fill a sketch has too few words, whatever its length, and also gets anchors
over all its code points. A fingerprint keeps the ``SKETCH`` smallest anchor hashes of each kind: the bottom-k sketch of
the anchor set, from which the Jaccard likeness of two anchor sets is estimated, by code points if both texts have them.

Nulls: a null text counts as empty. An empty text has an empty fingerprint, equal only to another empty one
(likeness 1) and unlike any other (0). A text too short for a k-mer has one anchor, the hash of the whole text. Rows
are ordered by id (nulls first), then by text hash, and the first of them follows the last. Other columns of the input
are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from semisort_engine.llm.common import fan_out, id_boundaries, long_array, range_of, text_rows

#: Words (or code points) in an s-mer and s-mers in a k-mer: words 2 of 5, code points 3 of 6.
WORD_S, CHAR_S, INNER = 2, 3, 4
SKETCH, LONG = 64, 24
BLANKS = "[ \\t\\n\\x0B\\f\\r]+"


def words_of(text: Column) -> Column:
    return F.filter(F.split(text, BLANKS), lambda w: w != "")


def _word_smers(words: Column) -> Column:
    return F.transform(
        F.sequence(F.lit(0), F.greatest(F.size(words) - WORD_S, F.lit(0))),
        lambda i: F.xxhash64(F.get(words, i), F.get(words, i + 1)),
    )


def _char_smers(texts: Column) -> Column:
    """For each of an array of texts the hashes of its runs of ``CHAR_S`` code points.

    Code points are written as four bytes each, so that a place is found without a scan; a transform of its own does that
    once for a text, where an expression inside the inner lambda would be worked out for every place.
    """
    points = F.transform(texts, lambda t: F.encode(t, "UTF-32"))
    return F.transform(
        points,
        lambda b: F.transform(
            F.sequence(F.lit(0), F.greatest((F.octet_length(b) / 4).cast("int") - CHAR_S, F.lit(0))),
            lambda i: F.xxhash64(F.substring(b, i * 4 + 1, F.lit(4 * CHAR_S))),
        ),
    )


def _is_closed(smers: Column, i: Column) -> Column:
    a, b, c, d = (F.get(smers, i + j) for j in range(INNER))
    return (a <= F.least(b, c, d)) | (d <= F.least(a, b, c))


def _starts(smers: Column) -> Column:
    return F.filter(
        F.when(F.size(smers) >= INNER, F.sequence(F.lit(0), F.size(smers) - INNER)).otherwise(F.array().cast("array<int>")),
        lambda i: _is_closed(smers, i),
    )


def _kmer(smers: Column, i: Column) -> Column:
    return F.xxhash64(*[F.get(smers, i + j) for j in range(INNER)])


def _lowest(hashes: Column, whole: Column) -> Column:
    """The bottom of a set of 32-bit hashes; a text without an anchor has its own hash."""
    all_of_it = F.when((F.size(hashes) == 0) & (F.length(whole) > 0), F.array(F.xxhash64(whole))).otherwise(hashes)
    short = F.transform(all_of_it, lambda h: F.shiftrightunsigned(h, 32))
    return F.slice(F.array_sort(F.array_distinct(short)), 1, SKETCH)


def _kmers(smers: Column) -> Column:
    return F.transform(_starts(smers), lambda i: _kmer(smers, i))


def add_sketches(df: DataFrame, text_col: str, prefix: str) -> DataFrame:
    """Adds ``{prefix}_words`` and ``{prefix}_chars`` (null for texts whose words fill a sketch), both ``array<bigint>``
    ascending.

    Each step is a projection of its own: the arrays are computed once and referred to.
    """
    text = F.col(text_col)
    w, s, c, long, k = (f"{prefix}_{x}" for x in ("w", "s", "c", "long", "k"))
    words, chars = f"{prefix}_words", f"{prefix}_chars"
    return (
        df.withColumn(w, words_of(text))
        .withColumn(s, _word_smers(F.col(w)))
        .withColumn(long, _char_smers(F.filter(w, lambda x: F.length(x) >= LONG)))
        .withColumn(k, F.concat(_kmers(F.col(s)), F.flatten(F.transform(long, _kmers))))
        .withColumn(words, _lowest(F.col(k), text))
        .withColumn(c, F.when(F.size(words) < SKETCH, F.get(_char_smers(F.array(text)), F.lit(0))))
        .withColumn(chars, F.when(F.col(c).isNotNull(), _kmers(F.col(c))))
        .withColumn(chars, F.when(F.col(c).isNotNull(), _lowest(F.col(chars), text)))
        .drop(w, s, c, long, k)
    )


def _as_text(prefix: str) -> Column:
    def hexes(c: str) -> Column:
        return F.array_join(F.transform(c, lambda h: F.lower(F.lpad(F.hex(h), 8, "0"))), "")

    chars = F.coalesce(hexes(f"{prefix}_chars"), F.lit(""))
    return F.when(F.size(f"{prefix}_words") == 0, F.lit("")).otherwise(F.concat(F.lit("w"), hexes(f"{prefix}_words"), F.lit("c"), chars))


def _jaccard(a: Column, b: Column) -> Column:
    """Of two bottom sketches: the share of the lowest hashes of both that are in both."""
    lowest = F.slice(F.array_sort(F.array_union(a, b)), 1, SKETCH)
    return F.size(F.array_intersect(lowest, F.array_intersect(a, b))) / F.size(lowest)


def likeness(a: str, b: str) -> Column:
    """Estimated Jaccard likeness, 0 to 1, of the fingerprints with prefixes ``a`` and ``b``."""
    by_chars = F.col(f"{a}_chars").isNotNull() & F.col(f"{b}_chars").isNotNull()
    kind = lambda p: F.when(by_chars, F.col(f"{p}_chars")).otherwise(F.col(f"{p}_words"))
    none = (F.size(f"{a}_words") == 0) & (F.size(f"{b}_words") == 0)
    return F.when(none, F.lit(1.0)).otherwise(_jaccard(kind(a), kind(b))).cast("double")


def fingerprints(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_chars, fingerprint`` of every whole text."""
    rows = add_sketches(text_rows(df, id_col, text_col), "text", "a")
    return rows.select("doc_id", F.length("text").cast("bigint").alias("n_chars"), _as_text("a").alias("fingerprint"))


def anchors(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, position, anchor``: every word anchor of every whole text; position counts words from 0."""
    rows = text_rows(df, id_col, text_col).withColumn("w", words_of(F.col("text"))).withColumn("s", _word_smers(F.col("w")))
    rows = rows.withColumn("at", _starts(F.col("s")))
    return rows.select(
        "doc_id", F.explode_outer(F.transform("at", lambda i: F.struct(i.alias("position"), _kmer(F.col("s"), i).alias("anchor")))).alias("x")
    ).select("doc_id", "x.position", "x.anchor").filter("anchor is not null")


def positional_matches(queries: DataFrame, corpus: DataFrame, least: int = 3) -> DataFrame:
    """Where texts of ``queries`` recur in texts of ``corpus``: ``query_id, doc_id, shift, n_anchors, first, last``.

    Both inputs are ``anchors()``. Anchors of one passage share a diagonal (``shift`` = place in the document less place
    in the query); a diagonal with at least ``least`` common anchors is a match. ``queries`` is a stated set that is
    joined with all rows on the anchor, so the work follows the matches.
    """
    q = queries.select(F.col("doc_id").alias("query_id"), F.col("position").alias("q_at"), "anchor")
    both = corpus.join(q, "anchor").filter("doc_id <> query_id")
    return (
        both.groupBy("query_id", "doc_id", (F.col("position") - F.col("q_at")).alias("shift"))
        .agg(F.count("*").alias("n_anchors"), F.min("q_at").alias("first"), F.max("q_at").alias("last"))
        .filter(F.col("n_anchors") >= least)
    )


def with_next_text(docs: DataFrame) -> DataFrame:
    """Adds ``next_text``, the text of the next row by ascending id (after the last: the first), by one exchange.

    Rows go to even ranges of ids. The row on which a range begins is also sent, as a guest, to the range before it, so
    that each range holds the successor of its last row; no range waits for another.
    """
    spark = docs.sparkSession
    about = docs.agg(F.count("*").alias("n"), F.min("doc_id").alias("first"), F.count("doc_id").alias("known")).head()
    bounds = id_boundaries(docs, "doc_id", fan_out(spark, about.n, 4000))
    own = range_of(F.col("doc_id"), bounds)
    heads = long_array(bounds)
    begins = (F.col("own") > 0) & (F.get(heads, F.col("own") - 1) == F.col("doc_id")) if bounds else F.lit(False)
    is_first = F.col("doc_id") == F.lit(about.first).cast("bigint")
    if about.known < about.n:
        # Rows without an id come first; of them the one with the least hash.
        least = docs.filter("doc_id is null").agg(F.min(F.xxhash64("text"))).head()[0]
        is_first = F.col("doc_id").isNull() & (F.xxhash64("text") == least)
    place = lambda at, guest, lap: F.struct(at.alias("part"), F.lit(guest).alias("guest"), F.lit(lap).alias("lap"))
    places = F.filter(
        F.array(
            place(F.col("own"), 0, 0),
            F.when(begins, place(F.col("own") - 1, 1, 0)),
            F.when(is_first, place(F.lit(len(bounds)), 1, 1)),
        ),
        lambda x: x.isNotNull(),
    )
    dealt = docs.withColumn("own", own).select("doc_id", "text", F.explode(places).alias("at")).select("doc_id", "text", "at.*")
    order = W.partitionBy("part").orderBy("lap", "doc_id", F.xxhash64("text"), "guest")
    return dealt.withColumn("next_text", F.lead("text").over(order)).filter("guest = 0").select("doc_id", "text", F.coalesce("next_text", "text").alias("next_text"))


def edited_likeness(df: DataFrame) -> DataFrame:
    """Fingerprints of each text and of the text with its last quarter taken from the next document's beginning."""
    n = F.length("text")
    quarter = F.floor(n / 4).cast("int")
    rows = with_next_text(text_rows(df)).withColumn(
        "edited", F.concat(F.substring(F.col("text"), F.lit(1), n - quarter), F.substring(F.col("next_text"), F.lit(1), quarter))
    )
    for text, prefix in (("text", "a"), ("edited", "e"), ("next_text", "x")):
        rows = add_sketches(rows, text, prefix)
    return rows.select(
        "doc_id",
        n.cast("bigint").alias("n_chars"),
        F.sha2("edited", 256).alias("edited_sha256"),
        _as_text("a").alias("fingerprint"),
        _as_text("e").alias("edited_fingerprint"),
        likeness("a", "e").alias("near_edited"),
        likeness("a", "x").alias("near_next"),
    )
