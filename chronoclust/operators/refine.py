"""Suggestions for a query keyword, and its partners over time."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def suggest(assoc: DataFrame, keyword: str, interval: int | None = None, k: int = 10, clusters: DataFrame | None = None) -> DataFrame:
    """Strongest partners of a keyword; with ``clusters`` the rest of each cluster that holds it, by rho if linked."""
    sides = assoc.select("interval_id", F.col("u").alias("keyword"), F.col("v").alias("partner"), "rho").unionByName(assoc.select("interval_id", F.col("v").alias("keyword"), F.col("u").alias("partner"), "rho"))
    mine = sides.where(F.col("keyword") == keyword)
    mine = mine.where(F.col("interval_id") == interval) if interval is not None else mine
    if clusters is not None:
        rest = clusters.where(F.array_contains("keywords", keyword)).select("interval_id", F.explode("keywords").alias("partner")).where(F.col("partner") != keyword).distinct()
        rest = rest.where(F.col("interval_id") == interval) if interval is not None else rest
        mine = rest.join(mine, ["interval_id", "partner"], "left").select("interval_id", "partner", "rho")
    order = Window.partitionBy("interval_id").orderBy(F.desc_nulls_last("rho"), "partner")
    return mine.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("interval_id", "partner", F.round("rho", 6).alias("rho"), "rank")


def track(assoc: DataFrame, keyword: str) -> DataFrame:
    """Partners of a keyword in each interval with the change of rho since the partner's last interval."""
    got = suggest(assoc, keyword, k=1_000_000)
    return got.select("interval_id", "partner", "rho", F.round(F.col("rho") - F.lag("rho").over(Window.partitionBy("partner").orderBy("interval_id")), 6).alias("change"))


def drift(path: DataFrame, clusters: DataFrame) -> DataFrame:
    """For each hop of each ranked path: numbers of kept, gained and lost keywords and the Jaccard value."""
    hops = path.select("rank", F.posexplode("path").alias("hop", "x")).select("rank", "hop", F.col("x.itv").alias("interval_id"), F.col("x.node").alias("cluster_id")).join(clusters.select("interval_id", "cluster_id", "keywords"), ["interval_id", "cluster_id"])
    order = Window.partitionBy("rank").orderBy("hop")
    both = hops.withColumn("before", F.lag("keywords").over(order)).where("before is not null")
    kept = F.size(F.array_intersect("before", "keywords"))
    return both.select("rank", "hop", "interval_id", kept.alias("kept"), (F.size("keywords") - kept).alias("gained"), (F.size("before") - kept).alias("lost"), F.round(kept / F.size(F.array_union("before", "keywords")), 6).alias("jaccard"))


def vanished(clusters: DataFrame, graph: DataFrame) -> DataFrame:
    """Clusters without a successor."""
    return clusters.select("interval_id", "cluster_id").join(graph.select(F.col("src_itv").alias("interval_id"), F.col("src").alias("cluster_id")).distinct(), ["interval_id", "cluster_id"], "left_anti")


def last_seen(clusters: DataFrame) -> DataFrame:
    """For each clustered keyword the last earlier interval in which it clustered: diagnoses gaps."""
    seen = clusters.select("interval_id", F.explode("keywords").alias("keyword")).distinct()
    return seen.withColumn("last_interval", F.lag("interval_id").over(Window.partitionBy("keyword").orderBy("interval_id")))
