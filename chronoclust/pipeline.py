"""From posts to clusters, graphs and stories, for all intervals in one plan."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .functions.text import remove_stopwords, stem, tokenize
from .operators import affinity, association, bicomponents, cooccur, paths, tiles
from .plans.durable import cut


def associations(posts: DataFrame, pattern: str = r"\p{L}+", min_len: int = 4, min_df: int = 5, stop_langs: tuple[str, ...] = (), stemmer: str = "none", strategy: str = "tiles", min_rho_band: float | None = None, min_chi2: float | None = None, min_rho: float | None = None) -> DataFrame:
    """posts (interval_id, post_id, text) -> scored pairs (interval_id, u, v, co, du, dv, n, chi2, rho)."""
    words = tokenize(posts, "text", pattern, min_len)
    words = remove_stopwords(words, stop_langs) if stop_langs else words
    p = stem(cooccur.presence(words), stemmer)
    return from_presence(p, cooccur.totals(posts), min_df, strategy, min_rho_band, min_chi2, min_rho)


def from_presence(p: DataFrame, n: DataFrame, min_df: int = 1, strategy: str = "tiles", min_rho_band: float | None = None, min_chi2: float | None = None, min_rho: float | None = None) -> DataFrame:
    """Scored pairs. ``tiles`` exchanges keyword lists and no pairs, and drops pairs that are not above ``min_chi2`` and
    ``min_rho`` where it counts them; the other strategies return all pairs that they make."""
    if strategy == "tiles":
        found = tiles.marked_pairs(p, n, min_df, min_chi2, min_rho)
    else:
        found = cooccur.marked_pairs(p, strategy, min_df, min_rho=min_rho_band, n=n)
    return association.score(found.join(F.broadcast(n), "interval_id"))  # one row per interval


def clusters_by_interval(posts: DataFrame, min_rho: float = 0.2, min_chi2: float = 3.84, mode: str = "blocks_and_trees", **options) -> DataFrame:
    """Clusters with readable ids: 1, 2, ... per interval in order of their keywords."""
    kept = cut(association.prune(associations(posts, **options, min_chi2=min_chi2, min_rho=min_rho), min_chi2, min_rho))
    return numbered(bicomponents.clusters(kept, mode))


def numbered(clusters: DataFrame) -> DataFrame:
    from pyspark.sql import Window
    order = Window.partitionBy("interval_id").orderBy("keywords", "cluster_id")
    return cut(clusters.withColumn("cluster_id", F.row_number().over(order).cast("long")))


def stories(clusters: DataFrame, l: int, k: int = 5, gap: int = 0, theta: float = 0.1) -> DataFrame:
    """k heaviest chains of clusters of length ``l``; intervals are renumbered from 1."""
    shifted = clusters.withColumn("interval_id", F.col("interval_id") + 1)
    return paths.top_level(affinity.cluster_graph(shifted, gap, theta=theta), l, k)


def register_views(spark, **frames: DataFrame) -> None:
    """Temporary views of stages, and SQL functions for the measures."""
    for name, frame in frames.items():
        frame.createOrReplaceTempView(name)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION pair_rho(c DOUBLE, a DOUBLE, b DOUBLE, n DOUBLE) RETURNS DOUBLE RETURN CASE WHEN a * b * (n - a) * (n - b) > 0 THEN (n * c - a * b) / sqrt(a * b * (n - a) * (n - b)) END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION set_jaccard(x ARRAY<STRING>, y ARRAY<STRING>) RETURNS DOUBLE RETURN size(array_intersect(x, y)) / size(array_union(x, y))")
