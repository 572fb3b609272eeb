"""Affinity of keyword clusters of different intervals, and the layered cluster graph."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

UNIT = 1_000_000_000


def _sides(clusters: DataFrame) -> tuple[DataFrame, DataFrame]:
    pick = lambda p: clusters.select(F.col("interval_id").alias(f"{p}_itv"), F.col("cluster_id").alias(p), F.col("keywords").alias(f"{p}_kw"), F.col("edges").alias(f"{p}_edges"))
    return pick("src"), pick("dst")


def _shifted(df: DataFrame, itv: str, gap: int) -> DataFrame:
    """One copy for each later interval within reach: turns the distance test into an equi join."""
    return df.select("*", F.explode(F.sequence(F.lit(1), F.lit(gap + 1))).alias("len")).withColumn("dst_itv", F.col(itv) + F.col("len"))


def _overlaps(clusters: DataFrame, gap: int, engine: str, theta: float) -> DataFrame:
    """(src_itv, src, dst_itv, dst, common, size_a, size_b) of pairs that share a keyword."""
    src, dst = _sides(clusters)
    if engine == "nested":
        both = src.join(dst, (F.col("dst_itv") - F.col("src_itv")).between(1, gap + 1))
        out = both.select("src_itv", "src", "dst_itv", "dst", F.size(F.array_intersect("src_kw", "dst_kw")).alias("common"), F.size("src_kw").alias("size_a"), F.size("dst_kw").alias("size_b"))
        return out.where("common > 0")
    if engine == "index":
        a = _shifted(src.select("src_itv", "src", F.size("src_kw").alias("size_a"), F.explode("src_kw").alias("k")), "src_itv", gap)
        b = dst.select("dst_itv", "dst", F.size("dst_kw").alias("size_b"), F.explode("dst_kw").alias("k"))
        return a.join(b, ["dst_itv", "k"]).groupBy("src_itv", "src", "dst_itv", "dst").agg(F.count("*").cast("int").alias("common"), F.first("size_a").alias("size_a"), F.first("size_b").alias("size_b"))
    if engine == "prefix":
        # A pair with Jaccard > theta shares a keyword among the rarest size - ceil(theta * size) + 1 of either.
        words = clusters.select("interval_id", "cluster_id", "keywords", F.explode("keywords").alias("k"))
        seen = words.groupBy("k").agg(F.count("*").alias("freq"))
        ranked = words.join(seen, "k").groupBy("interval_id", "cluster_id").agg(F.first("keywords").alias("keywords"), F.sort_array(F.collect_list(F.struct("freq", "k"))).alias("o"))
        size = F.size("o")
        rare = F.slice("o", 1, size - F.ceil(F.lit(theta) * size).cast("int") + F.lit(1))
        cutoff = ranked.select("interval_id", "cluster_id", "keywords", F.explode(rare).alias("x")).select("interval_id", "cluster_id", "keywords", "x.k")
        a = _shifted(cutoff.select(F.col("interval_id").alias("src_itv"), F.col("cluster_id").alias("src"), F.col("keywords").alias("src_kw"), "k"), "src_itv", gap)
        b = cutoff.select(F.col("interval_id").alias("dst_itv"), F.col("cluster_id").alias("dst"), F.col("keywords").alias("dst_kw"), "k")
        long, short = F.greatest(F.size("src_kw"), F.size("dst_kw")), F.least(F.size("src_kw"), F.size("dst_kw"))
        met = a.join(b, ["dst_itv", "k"]).where(short > F.lit(theta) * long).dropDuplicates(["src_itv", "src", "dst_itv", "dst"])
        return met.select("src_itv", "src", "dst_itv", "dst", F.size(F.array_intersect("src_kw", "dst_kw")).alias("common"), F.size("src_kw").alias("size_a"), F.size("dst_kw").alias("size_b"))
    if engine == "lsh":
        from pyspark.ml.feature import HashingTF, MinHashLSH
        from pyspark.ml.functions import vector_to_array

        narrow = clusters.select("interval_id", "cluster_id", "keywords")
        hashed = HashingTF(inputCol="keywords", outputCol="features", numFeatures=1 << 18).transform(narrow.where(F.size("keywords") > 0))
        model = MinHashLSH(inputCol="features", outputCol="hashes", numHashTables=16, seed=1).fit(hashed)
        # Ids meet, and only those of intervals within reach; keywords are looked up once a pair.
        marks = model.transform(hashed).select("interval_id", "cluster_id", F.posexplode("hashes").alias("t", "h")).select("interval_id", "cluster_id", "t", vector_to_array("h")[0].alias("h"))
        a = _shifted(marks.select(F.col("interval_id").alias("src_itv"), F.col("cluster_id").alias("src"), "t", "h"), "src_itv", gap)
        b = marks.select(F.col("interval_id").alias("dst_itv"), F.col("cluster_id").alias("dst"), "t", "h")
        near = a.join(b, ["dst_itv", "t", "h"]).select("src_itv", "src", "dst_itv", "dst").distinct()
        near = near.join(src.select("src_itv", "src", "src_kw"), ["src_itv", "src"]).join(dst.select("dst_itv", "dst", "dst_kw"), ["dst_itv", "dst"])
        return near.select("src_itv", "src", "dst_itv", "dst", F.size(F.array_intersect("src_kw", "dst_kw")).alias("common"), F.size("src_kw").alias("size_a"), F.size("dst_kw").alias("size_b"))
    raise ValueError(engine)


def _rho_weighted(clusters: DataFrame, gap: int) -> DataFrame:
    """Sum of the smaller over sum of the larger correlation, over the keyword pairs of both clusters."""
    src, dst = _sides(clusters)
    a = _shifted(src.select("src_itv", "src", F.explode("src_edges").alias("e")), "src_itv", gap).select("src_itv", "src", "dst_itv", "e.u", "e.v", F.col("e.rho").alias("ra"))
    b = dst.select("dst_itv", "dst", F.explode("dst_edges").alias("e")).select("dst_itv", "dst", "e.u", "e.v", F.col("e.rho").alias("rb"))
    total = lambda s, p: s.select(f"{p}_itv", p, F.aggregate(f"{p}_edges", F.lit(0.0), lambda x, e: x + e["rho"]).alias(f"{p}_sum"))
    met = a.join(b, ["dst_itv", "u", "v"]).groupBy("src_itv", "src", "dst_itv", "dst").agg(F.sum(F.least("ra", "rb")).alias("low"))
    met = met.join(total(src, "src"), ["src_itv", "src"]).join(total(dst, "dst"), ["dst_itv", "dst"])
    return met.select("src_itv", "src", "dst_itv", "dst", (F.col("low") / (F.col("src_sum") + F.col("dst_sum") - F.col("low"))).alias("score"))


def affinities(clusters: DataFrame, gap: int = 0, kind: str = "jaccard", engine: str = "index", theta: float = 0.1, normalize: str = "none") -> DataFrame:
    """(src_itv, src, dst_itv, dst, score) with score strictly above ``theta``."""
    if kind == "rho_weighted":
        return _rho_weighted(clusters, gap).where(F.col("score") > theta)
    if engine in ("prefix", "lsh") and kind != "jaccard":
        raise ValueError(f"{engine} serves jaccard only")
    common = _overlaps(clusters, gap, engine, theta)
    if kind == "jaccard":
        value: Column = F.col("common") / (F.col("size_a") + F.col("size_b") - F.col("common"))
    elif kind == "intersect":
        value = F.col("common").cast("double")
    else:
        raise ValueError(kind)
    scored = common.select("src_itv", "src", "dst_itv", "dst", value.alias("score"))
    if normalize == "max":
        scored = scored.crossJoin(F.broadcast(scored.agg(F.max("score").alias("top")))).withColumn("score", F.col("score") / F.col("top")).drop("top")  # one row
    return scored.where(F.col("score") > theta)


def cluster_graph(clusters: DataFrame, gap: int = 0, kind: str = "jaccard", engine: str = "index", theta: float = 0.1, pair_filter: Column | None = None) -> DataFrame:
    """Layered graph (src_itv, src, dst_itv, dst, len, w); w in units of 1e-9, scaled into (0, 1]."""
    scored = affinities(clusters, gap, kind, engine, theta, "max" if kind == "intersect" else "none")
    scored = scored.where(pair_filter) if pair_filter is not None else scored
    return scored.select("src_itv", "src", "dst_itv", "dst", (F.col("dst_itv") - F.col("src_itv")).cast("int").alias("len"), F.greatest(F.round(F.col("score") * UNIT).cast("long"), F.lit(1)).alias("w"))


def children(graph: DataFrame) -> DataFrame:
    """Out-neighbours of each node, heaviest first."""
    return graph.groupBy("src_itv", "src").agg(F.sort_array(F.collect_list(F.struct((-F.col("w")).alias("neg_w"), "dst_itv", "dst"))).alias("c")).select("src_itv", "src", F.transform("c", lambda x: F.struct(x["dst_itv"].alias("itv"), x["dst"].alias("node"), (-x["neg_w"]).alias("w"))).alias("children"))


def parents(graph: DataFrame) -> DataFrame:
    """In-neighbours of each node, heaviest first."""
    return graph.groupBy("dst_itv", "dst").agg(F.sort_array(F.collect_list(F.struct((-F.col("w")).alias("neg_w"), "src_itv", "src"))).alias("c")).select("dst_itv", "dst", F.transform("c", lambda x: F.struct(x["src_itv"].alias("itv"), x["src"].alias("node"), (-x["neg_w"]).alias("w"))).alias("parents"))


def edge_lists(graph: DataFrame) -> DataFrame:
    """The sorted list of each interval pair: position 1 is the heaviest edge."""
    order = Window.partitionBy("src_itv", "dst_itv").orderBy(F.desc("w"), "src", "dst")
    return graph.withColumn("place", F.row_number().over(order))


def prefix_length(size: int, theta: float) -> int:
    return size - math.ceil(theta * size) + 1


def vector_affinity(embeddings: DataFrame, m: int, gap: int = 0, theta: float = 0.1) -> DataFrame:
    """Affinity of vector clusters: cosine of the mean vectors of (interval = vec_id mod m, label)."""
    long = embeddings.select((F.col("vec_id") % m + 1).cast("int").alias("itv"), F.col("label").cast("long").alias("node"), F.posexplode("embedding").alias("i", "x"))
    mean = long.groupBy("itv", "node", "i").agg(F.avg("x").alias("x"))
    norm = mean.groupBy("itv", "node").agg(F.sqrt(F.sum(F.col("x") * F.col("x"))).alias("norm"))
    unit = mean.join(norm, ["itv", "node"]).select("itv", "node", "i", (F.col("x") / F.col("norm")).alias("x"))
    a = _shifted(unit.select(F.col("itv").alias("src_itv"), F.col("node").alias("src"), "i", F.col("x").alias("xa")), "src_itv", gap)
    b = unit.select(F.col("itv").alias("dst_itv"), F.col("node").alias("dst"), "i", F.col("x").alias("xb"))
    cos = a.join(b, ["dst_itv", "i"]).groupBy("src_itv", "src", "dst_itv", "dst", "len").agg(F.sum(F.col("xa") * F.col("xb")).alias("score"))
    return cos.where(F.col("score") > theta).select("src_itv", "src", "dst_itv", "dst", "len", F.greatest(F.round(F.least("score", F.lit(1.0)) * UNIT).cast("long"), F.lit(1)).alias("w"))
