"""URL filters by lists that change over time.

A list is a log of dated entries: on a day a pattern is added to a category or removed from it. Patterns are a host with
all hosts under it (``host``) or a host and a path's beginning (``path``). The log becomes validity intervals: an
addition opens one that the pattern's next entry of the category closes. A capture is evaluated against the entries
active when it was fetched, by an as-of join: of each key of the capture (its host, the hosts above it, and its path's
beginnings under each) the last entry at or before the fetch decides.

Intervals of one pattern and category never overlap, so the join gives at most one row for each key and category;
intervals are cut at ``BIN_DAYS`` bins and joined on key and bin, so a pattern with a long history costs a capture only
the entries of its bin. Categories of a capture are gathered by a partial aggregate.

Nulls: a capture with a null URL or fetch day matches nothing and is kept; log rows with a null in pattern, category or
day are ignored. Several entries of one day: a removal wins. Equal entries count once. Hosts match without regard to
case and port; a trailing dot is dropped. Rows with equal ids are separate captures of one id; their answers are joined
on id, URL and day. Empty tables: no captures give no rows, no entries keep all. Other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

BIN_DAYS = 64
#: Rows, one for each bin of each interval, that may be broadcast; a longer list is joined by shuffle.
BROADCAST_ROWS = 500_000

# The dated list used by the query. (day, action, kind, pattern, category)
LIST_LOG = (
    ("2024-01-01", "add", "host", "casino-win.example.com", "gambling"),
    ("2024-05-01", "remove", "host", "casino-win.example.com", "gambling"),
    ("2024-08-15", "add", "host", "casino-win.example.com", "gambling"),
    ("2024-02-10", "add", "host", "free-bets.example.com", "gambling"),
    ("2024-03-01", "add", "host", "cheap-pills.example.com", "pharma"),
    ("2024-11-01", "remove", "host", "cheap-pills.example.com", "pharma"),
    ("2024-06-01", "add", "host", "example.org", "test-domain"),
    ("2024-09-01", "remove", "host", "example.org", "test-domain"),
    ("2024-04-01", "add", "path", "tiontion.example.net/en", "mirror"),
    ("2024-10-01", "remove", "path", "tiontion.example.net/en", "mirror"),
    ("2024-01-15", "add", "host", "blog.tionsh.example.com", "blog"),
    ("2024-07-01", "add", "path", "blog.tionsh.example.com/fr", "mirror"),
)


def list_log(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(LIST_LOG, "day string, action string, kind string, pattern string, category string").withColumn("day", F.to_date("day"))


def intervals(log: DataFrame) -> DataFrame:
    """``key, category, opens, closes`` (exclusive; null: still open) of each time a pattern was listed."""
    log = log.select("day", "action", F.lower("pattern").alias("key"), "category").filter("day is not null and key is not null and category is not null")
    days = log.groupBy("key", "category", "day").agg(F.max(F.col("action") == "remove").alias("removed"))
    order = W.partitionBy("key", "category").orderBy("day")
    state = days.withColumn("before", F.lag("removed").over(order)).filter("before is null or before <> removed")
    state = state.withColumn("closes", F.lead("day").over(order))
    return state.filter("not removed").select("key", "category", F.col("day").alias("opens"), "closes")


def _bin(day: Column) -> Column:
    return F.floor(F.datediff(day, F.lit("1970-01-01")) / BIN_DAYS)


def keys_of(url: Column, levels: int) -> Column:
    """Every host at or above the URL's, alone and with the beginnings of its path, to ``levels``: no pattern has more."""
    host = F.regexp_replace(F.regexp_replace(F.lower(F.regexp_extract(url, "^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#@]*@)?([^/?#]*)", 1)), ":\\d*$", ""), "\\.$", "")
    labels = F.split(host, "\\.")
    hosts = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    parts = F.filter(F.split(F.regexp_extract(url, "^[a-zA-Z][a-zA-Z0-9+.-]*://[^/?#]*([^?#]*)", 1), "/"), lambda p: p != "")
    paths = F.transform(
        F.when(F.least(F.size(parts), F.lit(levels)) > 0, F.sequence(F.lit(1), F.least(F.size(parts), F.lit(levels)))).otherwise(F.array().cast("array<int>")),
        lambda i: F.lower(F.array_join(F.slice(parts, 1, i), "/")),
    )
    with_paths = F.flatten(F.transform(hosts, lambda h: F.transform(paths, lambda p: F.concat(h, F.lit("/"), p))))
    return F.when(host != "", F.array_distinct(F.concat(hosts, with_paths))).otherwise(F.array().cast("array<string>"))


def evaluate(captures: DataFrame, log: DataFrame) -> DataFrame:
    """``page_id, url, fetched, blocked, categories`` of each capture (``page_id, url, fetched``)."""
    captures = captures.select("page_id", "url", "fetched")
    spans = intervals(log)
    last = captures.agg(F.max("fetched").alias("d")).head().d
    until = F.coalesce(F.date_sub("closes", 1), F.lit(last).cast("date"))
    bins = F.greatest(F.lit(0), _bin(until) - _bin(F.col("opens")) + 1)
    about = spans.agg(F.sum(bins).alias("n"), F.max(F.size(F.split("key", "/")) - 1).alias("levels")).head()
    n, levels = about.n or 0, about.levels or 0
    binned = spans.filter(F.lit(last is not None)).withColumn("until", until).filter("until >= opens").withColumn("bin", F.explode(F.sequence(_bin(F.col("opens")), _bin(F.col("until")))))
    if n <= BROADCAST_ROWS:
        binned = F.broadcast(binned)
    keyed = captures.select("page_id", "url", "fetched", F.explode_outer(keys_of(F.col("url"), levels)).alias("key")).withColumn("bin", _bin(F.col("fetched")))
    active = keyed.join(binned, ["key", "bin"], "left")
    listed = (F.col("opens") <= F.col("fetched")) & (F.col("closes").isNull() | (F.col("closes") > F.col("fetched")))
    found = active.filter(listed).groupBy("page_id", "url", "fetched").agg(F.collect_set("category").alias("c"))
    # Only captures that are listed come back, once for each different one; every capture has its answer.
    found = found.select(F.col("page_id").alias("i"), F.col("url").alias("u"), F.col("fetched").alias("f"), "c")
    same = F.col("page_id").eqNullSafe(F.col("i")) & (F.col("url") == F.col("u")) & (F.col("fetched") == F.col("f"))
    answered = captures.join(found, same, "left").withColumn("c", F.coalesce("c", F.array().cast("array<string>")))
    return answered.select("page_id", "url", "fetched", (F.size("c") > 0).alias("blocked"), F.array_join(F.array_sort("c"), ",").alias("categories"))


def dated(pages: DataFrame) -> DataFrame:
    """The given pages have no fetch day: one in 2024 follows from the id."""
    return pages.select("page_id", "url", F.date_add(F.lit("2024-01-01").cast("date"), F.pmod(F.col("page_id") * 7919, F.lit(366)).cast("int")).alias("fetched"))


def filtered_pages(pages: DataFrame, log: DataFrame) -> DataFrame:
    """Rows of the query."""
    return evaluate(dated(pages), log).select("page_id", "url", F.date_format("fetched", "yyyy-MM-dd").alias("fetched"), "blocked", "categories")


def _values() -> str:
    return ", ".join(f"(DATE '{d}', '{a}', '{p}', '{c}')" for d, a, _, p, c in LIST_LOG)


#: The same answers by another way: for each capture and pattern the state on the day, found by its last entry.
SQL = f"""
WITH log(day, action, pattern, category) AS (VALUES {_values()}),
cap AS (SELECT page_id, url, DATE '2024-01-01' + CAST((page_id * 7919) % 366 AS INTEGER) AS fetched,
               lower(regexp_extract(url, '^[a-z]+://([^/?#]*)', 1)) AS host,
               lower(regexp_extract(url, '^[a-z]+://[^/?#]*([^?#]*)', 1)) AS path FROM pages),
pat AS (SELECT DISTINCT pattern, category, split_part(pattern, '/', 1) AS phost,
               CASE WHEN pattern LIKE '%/%' THEN substr(pattern, strpos(pattern, '/')) ELSE '' END AS ppath FROM log),
hit AS (SELECT c.page_id, p.category,
               (SELECT max_by(l.action, l.day) FROM log l WHERE l.pattern = p.pattern AND l.category = p.category AND l.day <= c.fetched) AS state
        FROM cap c JOIN pat p ON (c.host = p.phost OR ends_with(c.host, '.' || p.phost))
             AND (p.ppath = '' OR c.path = p.ppath OR starts_with(c.path, p.ppath || '/'))),
got AS (SELECT page_id, string_agg(DISTINCT category, ',' ORDER BY category) AS categories FROM hit WHERE state = 'add' GROUP BY page_id)
SELECT c.page_id, c.url, strftime(c.fetched, '%Y-%m-%d') AS fetched, g.categories IS NOT NULL AS blocked, coalesce(g.categories, '') AS categories
FROM cap c LEFT JOIN got g USING (page_id)
"""
