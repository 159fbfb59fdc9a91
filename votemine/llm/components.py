"""Connected components of a link table by repeated minimum exchange (star contraction)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from votemine.session import stored


def _with_least(rows: DataFrame, key: str, least: DataFrame, most: int) -> DataFrame:
    """`rows` with m of `least(key, m, n)`. Nodes with over `most` rows are looked up by a broadcast, so none of them fills a task."""
    hubs = least.where(F.col("n") > most).select(key, F.col("m").alias("hub_m"))
    near = rows.join(F.broadcast(hubs), key, "left")
    others = near.where("hub_m is null").drop("hub_m").join(least.where(F.col("n") <= most).select(key, "m"), key)
    return near.where("hub_m is not null").withColumnRenamed("hub_m", "m").unionByName(others)


def components(links: DataFrame, rounds: int = 60, most_hubs: int = 100_000) -> DataFrame:
    """node, root for every node of `links(a, b)`; root is the smallest node of its component.

    Each round joins every node's neighbours to the smallest node it knows (larger neighbours
    first, then smaller ones), until nothing changes: O(log n) rounds for chains. Keys are
    pre-aggregated, links are deduplicated before they are shuffled, and the neighbours of a node with a huge number
    of them stay where they are (at most 2 x `most_hubs` such nodes are broadcast). Every round is written to the checkpoint folder.
    """
    files = lambda rows: 1 + rows // 200_000  # noqa: E731  small tables are one file
    edges = stored(links.where("a != b").select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")).distinct(), files(links.count()))
    for _ in range(rounds):
        rows = edges.count()
        most = max(256, rows // most_hubs)
        both = edges.select(F.col("hi").alias("u"), F.col("lo").alias("v")).unionByName(edges.select(F.col("lo").alias("u"), F.col("hi").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n")).withColumn("m", F.least("u", "m"))
        # large star: larger neighbours of u go to u's minimum
        large = stored(_with_least(both.where("v > u"), "u", least, most).select(F.col("v").alias("hi"), F.col("m").alias("lo")).distinct(), files(2 * rows))
        # small star: u and its smaller neighbours go to the smallest of them
        floor = large.groupBy("hi").agg(F.min("lo").alias("m"), F.count("*").alias("n"))
        small = (
            _with_least(large, "hi", floor, most).select(F.col("lo").alias("hi"), F.col("m").alias("lo")).where("hi != lo")
            .unionByName(floor.select("hi", F.col("m").alias("lo"))).distinct()
        )
        after = stored(small, files(2 * rows))
        # finished when every node hangs on a root that hangs on nothing
        chained = after.join(after.select(F.col("hi").alias("lo")).distinct(), "lo", "left_semi").select("hi")
        forked = after.groupBy("hi").agg(F.count("*").alias("n")).where("n > 1").select("hi")
        edges = after
        if chained.unionByName(forked).isEmpty():
            break
    else:
        raise RuntimeError("components did not settle")
    stars = edges.select(F.col("hi").alias("node"), F.col("lo").alias("root"))
    return stars.unionByName(edges.select(F.col("lo").alias("node"), F.col("lo").alias("root")).distinct())
