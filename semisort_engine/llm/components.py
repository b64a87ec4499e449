"""Connected components by star contraction, distributed, for links that don't fit the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semisort_engine.llm.common import settled

#: Links of a node from which it may be a hub.
HUB = 100
#: Links that a task takes.
TASK_LINKS = 50_000


def _both_ways(links: DataFrame) -> DataFrame:
    return links.select("a", "b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b")))


def _large_star(links: DataFrame, n_links: int, tasks: int) -> DataFrame:
    """Each node hands its larger neighbours to the least of its neighbours and itself."""
    near = _both_ways(links)
    least = near.groupBy("a").agg(F.count("*").alias("n"), F.least(F.min("b"), F.col("a")).alias("m"))
    # A hub's links go to the least by a broadcast: there are few hubs, and no task gets one whole.
    width = int(links.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    hub = F.col("n") > max(HUB, 2 * n_links // (8 * width))
    hubs = settled(least.filter(hub).select("a", F.col("m").alias("hub_m")).coalesce(tasks))
    up = near.filter("b > a").join(F.broadcast(hubs), "a", "left")
    plain = up.filter("hub_m is null").join(least.filter(~hub), "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    moved = plain.coalesce(tasks).union(up.filter("hub_m is not null").select(F.col("b"), F.col("hub_m")))
    return moved.filter("a <> b").distinct().coalesce(tasks)


def _small_star(links: DataFrame, tasks: int) -> DataFrame:
    """Each node hands itself and its smaller neighbours to the least of them."""
    down = links.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = down.groupBy("a").agg(F.min("b").alias("m"))
    moved = down.join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    own = least.select("a", F.col("m").alias("b"))
    return moved.coalesce(tasks).union(own.coalesce(tasks)).filter("a <> b").distinct().coalesce(tasks)


def connected_components(links: DataFrame) -> DataFrame:
    """``node, root``: every node that occurs in ``links`` (``a``, ``b``) and the smallest of its component.

    Rounds of large and small stars until the links don't change, which is when each node hangs on its root. A round's
    sums are partial aggregates and nodes with very many links are joined by a broadcast, so none fills a task. Rounds run
    in a task for each ``TASK_LINKS`` links, as rounds of few links would else write mostly empty files. Lineage is cut
    each round by a checkpoint in the shared folder.
    """

    def mark(df: DataFrame) -> tuple:
        return tuple(df.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).head())

    links = settled(links.filter("a <> b"))
    before = mark(links)
    tasks = max(1, -(-before[0] // TASK_LINKS))
    links = links.coalesce(tasks)
    while before[0]:
        # The large stars are used twice by the small ones.
        links = settled(_small_star(settled(_large_star(links, before[0], tasks)), tasks))
        now = mark(links)
        if now == before:
            break
        before = now
    return links.select(F.col("a").alias("node"), F.col("b").alias("root")).union(links.select(F.col("b"), F.col("b"))).distinct().coalesce(tasks)
