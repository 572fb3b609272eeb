"""Registered queries of methods, variants, baselines, measures and workloads, with their statements."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import oracles as sql
from . import pipeline
from .functions import text
from .operators import affinity, association, bicomponents, cooccur, paths, refine, tiles
from .plans.durable import cut, release, shared_folder
from .sources import posts as src
from .streaming import online

#: Smallest document frequency, correlation of pruned graphs as published, and that of the cluster queries with a statement
#: (blocks by their definition are too slow in SQL on the graphs of weaker correlations: see the ``q_week`` queries).
MIN_DF, MIN_RHO, RHO = 5, 0.2, 0.7


def _docs(spark, d):
    return src.posts_from_documents(spark, d, 7)


def _words(posts, min_len=4):
    return cooccur.presence(text.tokenize(posts, "text", r"\p{L}+", min_len))


def _scored(spark, d, min_df=MIN_DF, **o):
    posts = _docs(spark, d)
    return pipeline.from_presence(_words(posts), cooccur.totals(posts), min_df, **o)


def _rounded(df, *cols):
    return df.select(*[F.round(c, 6).alias(c) if c in ("chi2", "rho", "score") else F.col(c) for c in cols])


def _edges(spark, d, min_rho=RHO):
    """Pruned graphs of every interval of every language; the shuffles that counted them are deleted when they are stored."""

    def pruned():
        posts = src.posts_from_documents(spark, d, 7, "language")
        scored = pipeline.from_presence(_words(posts), cooccur.totals(posts), MIN_DF, min_chi2=3.84, min_rho=min_rho)
        return association.prune(scored, 3.84, min_rho)

    edges = cut(pruned())
    release(spark)
    return edges


def _clusters(spark, d, mode="blocks"):
    return pipeline.numbered(bicomponents.clusters(_edges(spark, d), mode))


def _named(clusters):
    return clusters.select("interval_id", "cluster_id", F.array_join("keywords", "|").alias("keywords"), F.size("edges").alias("n_edges"))


def _line(spark, d, n=40, m=7, g=1, deg=2):
    return cut(src.graph_from_lineitem(spark, d, n, m, g, deg))


def _folder(spark):
    return f"{shared_folder(spark)}/heaps-{uuid.uuid4().hex}"


PAIR = ("interval_id", "u", "v", "co")
SCORE = (*PAIR, "chi2", "rho")


def q_tokens_en(spark, d):
    return cooccur.doc_freq(_words(_docs(spark, d))).groupBy("interval_id").agg(F.count("*").alias("keywords"), F.sum("df").alias("occurrences"))


def q_stopwords(spark, d):
    words = text.remove_stopwords(text.tokenize(_docs(spark, d), "text", r"\p{L}+", 2), ("en",))
    return cooccur.presence(words).groupBy("interval_id").agg(F.count("*").alias("occurrences"))


def q_light_stem(spark, d):
    return cooccur.doc_freq(text.stem(_words(_docs(spark, d)), "light"), MIN_DF)


def q_porter_stem(spark, d):
    return cooccur.doc_freq(text.stem(_words(_docs(spark, d)), "porter"), MIN_DF)


def q_doc_freq(spark, d):
    return cooccur.doc_freq(_words(_docs(spark, d)))


def q_totals(spark, d):
    return cooccur.totals(_docs(spark, d))


def q_keyword_burst(spark, d):
    return cooccur.burst(_words(_docs(spark, d)))


def q_estimate_pairs(spark, d):
    return cooccur.estimate_pairs(_words(_docs(spark, d)))


def q_pairs_emit(spark, d):
    return cooccur.pairs(_words(_docs(spark, d)), "emit", MIN_DF)


def q_pairs_join(spark, d):
    return cooccur.pairs(_words(_docs(spark, d)), "join", MIN_DF)


def q_pairs_diagonal(spark, d):
    return cooccur.pairs(_words(_docs(spark, d)), "emit", MIN_DF, include_diagonal=True)


def q_pairs_band(spark, d):
    return _rounded(association.prune(_scored(spark, d, strategy="band", min_rho_band=MIN_RHO), None, MIN_RHO), *SCORE)


def q_chi2_cells(spark, d):
    return _rounded(_scored(spark, d).withColumn("chi2", association.chi_square("cells")), *PAIR, "chi2")


def q_chi2_closed(spark, d):
    return _rounded(_scored(spark, d), *PAIR, "chi2")


def q_chi2_levels(spark, d):
    posts = _docs(spark, d)
    n = cooccur.totals(posts)
    found, _ = tiles.tiled(_words(posts), n, MIN_DF, "profiles")
    return association.level_counts(found.join(F.broadcast(n), "interval_id"))


def q_rho(spark, d):
    return _rounded(_scored(spark, d), *PAIR, "rho")


def q_rho_moments(spark, d):
    posts = src.posts_from_benchmark(spark, d)
    p = _words(posts)
    return _rounded(association.rho_moments(p, posts, cooccur.pairs(p, "emit", 5)), "interval_id", "u", "v", "rho")


def q_prune_chi2(spark, d):
    return _rounded(association.prune(_scored(spark, d), 3.84, None), *SCORE)


def q_prune_rho(spark, d):
    return _rounded(association.prune(_scored(spark, d), None, MIN_RHO), *SCORE)


def q_prune_both(spark, d):
    return _rounded(association.prune(_scored(spark, d), 3.84, MIN_RHO), *SCORE)


def q_prune_fused(spark, d):
    return _rounded(association.fused_filter(_scored(spark, d), 3.84, MIN_RHO), *SCORE)


def q_rho_sweep(spark, d):
    return association.rho_sweep(_scored(spark, d))


def q_rho_sweep_vertices(spark, d):
    return association.vertex_sweep(_scored(spark, d))


def q_affinity_max(spark, d):
    return _rounded(affinity.affinities(_clusters(spark, d), 1, "intersect", theta=0.1, normalize="max"), "src_itv", "src", "dst_itv", "dst", "score")


def q_pair_filter(spark, d):
    """Cluster graph over pairs of neighbouring intervals only, from candidates of both distances."""
    return affinity.cluster_graph(_clusters(spark, d), 1, pair_filter=F.col("dst_itv") - F.col("src_itv") == 1)


def q_heap_sizes(spark, d):
    """Rows that level order keeps per interval for the five heaviest full paths (one heap a node)."""
    heaps = paths.level_heaps(_line(spark, d), 6, 5)
    return heaps.groupBy("itv").agg(F.count("*").alias("rows"), F.countDistinct("node").alias("nodes"))


def _sized(spark, d):
    posts = _docs(spark, d)
    degrees, _ = tiles.tiled(_words(posts), cooccur.totals(posts), MIN_DF, "degrees", 3.84, MIN_RHO)
    return association.degree_size(degrees.withColumnRenamed("place", "k"))


def q_graph_size(spark, d):
    return _sized(spark, d).where("interval_id is not null")


def q_graph_size_rollup(spark, d):
    return _sized(spark, d)


def q_components(spark, d):
    return bicomponents.graph_components(_edges(spark, d))


def q_blocks(spark, d):
    return bicomponents.blocks(_edges(spark, d), "grouped")


def q_blocks_distributed(spark, d):
    return bicomponents.blocks(_edges(spark, d), "distributed")


def q_cut_vertices(spark, d):
    return bicomponents.cut_vertices(bicomponents.blocks(_edges(spark, d)))


def _cluster_query(mode):
    return lambda spark, d: _named(_clusters(spark, d, mode))


def _week(min_rho):
    """The whole chain of one week: clusters of every day and language, and the five heaviest full-week stories."""

    def run(spark, d):
        clusters = pipeline.clusters_by_interval(src.posts_from_documents(spark, d, 7, "language"), min_rho, mode="blocks", min_len=4, min_df=MIN_DF)
        found = clusters.groupBy("interval_id").agg(F.count("*").alias("clusters"), F.max(F.size("keywords")).alias("largest"))
        return found

    return run


def _week_stories(min_rho, gap):
    def run(spark, d):
        clusters = pipeline.clusters_by_interval(src.posts_from_documents(spark, d, 7, "language"), min_rho, mode="blocks", min_len=4, min_df=MIN_DF)
        return paths.flat(pipeline.stories(clusters, 6, 5, gap=gap))

    return run


def q_event_intervals(spark, d):
    posts = text.assign_intervals(src.table(spark, d, "events"), "ts", 5 * 86400, "2024-01-01")
    return posts.groupBy("interval_id").agg(F.count("*").alias("n"))


def q_refine_rho(spark, d):
    edges = _edges(spark, d)
    top = edges.groupBy("u").agg(F.count("*").alias("c")).orderBy(F.desc("c"), "u").first()
    return refine.suggest(edges, top.u, k=5) if top else refine.suggest(edges, "", k=5)


def q_refine_cluster(spark, d):
    edges = _edges(spark, d)
    top = edges.groupBy("u").agg(F.count("*").alias("c")).orderBy(F.desc("c"), "u").first()
    return refine.suggest(edges, top.u if top else "", k=5, clusters=bicomponents.clusters(edges, "connected"))


def q_track(spark, d):
    edges = _edges(spark, d)
    top = edges.groupBy("u").agg(F.count("*").alias("c")).orderBy(F.desc("c"), "u").first()
    return refine.track(edges, top.u if top else "")


def _affinity(kind, engine="index", gap=1, theta=0.1):
    return lambda spark, d: _rounded(affinity.affinities(_clusters(spark, d), gap, kind, engine, theta), "src_itv", "src", "dst_itv", "dst", "score")


def _cgraph(gap, engine="index"):
    return lambda spark, d: affinity.cluster_graph(_clusters(spark, d), gap, engine=engine)


def q_graph_lineitem(spark, d):
    return src.graph_from_lineitem(spark, d, 40, 7, 1, 2)


def q_children(spark, d):
    return affinity.children(_line(spark, d)).select("src_itv", "src", F.array_join(F.transform("children", lambda x: F.concat_ws(":", x["itv"].cast("string"), x["node"].cast("string"))), "|").alias("children"))


def q_parents(spark, d):
    return affinity.parents(_line(spark, d)).select("dst_itv", "dst", F.array_join(F.transform("parents", lambda x: F.concat_ws(":", x["itv"].cast("string"), x["node"].cast("string"))), "|").alias("parents"))


def q_edge_lists(spark, d):
    return affinity.edge_lists(_line(spark, d)).select("src_itv", "src", "dst_itv", "dst", "w", "place")


def _path(f, *a, graph=(40, 7, 1, 2), **o):
    return lambda spark, d: paths.flat(f(_line(spark, d, *graph), *a, **o))


def _diverse(kind):
    return lambda spark, d: paths.flat(paths.diverse(paths.all_paths(_line(spark, d), 3), 5, kind))


def _replay(form, l=4, l_min=None):
    return lambda spark, d: paths.flat(online.replay(_line(spark, d), _folder(spark), 7, 1, 6 if l_min else l, 5, form, l_min))


def q_dfs_counters(spark, d):
    return paths.dfs_counters(_line(spark, d), 4, 5)


def q_norm_top1_reduced(spark, d):
    return paths.flat(paths.normalised_reduced(_line(spark, d), 3, 1))


def q_stories(spark, d):
    return paths.flat(pipeline.stories(_clusters(spark, d), 6, 5, gap=1))


def q_gap_stories(spark, d):
    return paths.flat(pipeline.stories(_clusters(spark, d), 4, 5, gap=2))


def q_story_count(spark, d):
    c = _clusters(spark, d).withColumn("interval_id", F.col("interval_id") + 1)
    return paths.all_paths(cut(affinity.cluster_graph(c, 1)), 6).agg(F.count("*").alias("full_stories"))


def q_story_drift(spark, d):
    c = _clusters(spark, d)
    found = paths.top_level(cut(affinity.cluster_graph(c.withColumn("interval_id", F.col("interval_id") + 1), 1)), 6, 5)
    return refine.drift(found, c.withColumn("interval_id", F.col("interval_id") + 1))


def _tags(adapter, min_df, min_expected=0.0):
    def run(spark, d):
        p = adapter(spark, d)
        scored = pipeline.from_presence(p, cooccur.totals(p), min_df)
        return _rounded(association.prune(scored, 3.84, None, min_expected=min_expected), *SCORE)

    return run


def _text_pairs(adapter, min_df):
    def run(spark, d):
        posts = adapter(spark, d)
        return _rounded(pipeline.from_presence(_words(posts), cooccur.totals(posts), min_df), *SCORE)

    return run


def q_pages_keywords(spark, d):
    return cooccur.doc_freq(_words(src.posts_from_pages(spark, d)), 3)


def q_calibration(spark, d):
    """Rate of chi-square above the 95 % value over all pairs of event types, co-occurring or not."""
    p = src.posts_from_events(spark, d)
    n, df = cooccur.totals(p), cooccur.doc_freq(p)
    u, v = df.select("interval_id", F.col("keyword").alias("u")), df.select("interval_id", F.col("keyword").alias("v"))
    every = u.join(v, "interval_id").where("u < v").join(cooccur.pairs(p), ["interval_id", "u", "v"], "left").withColumn("co", F.coalesce("co", F.lit(0)))
    scored = association.score(association.with_marginals(every, df, n)).where(F.least(F.col("du") * F.col("dv"), F.col("du") * (F.col("n") - F.col("dv")), (F.col("n") - F.col("du")) * F.col("dv"), (F.col("n") - F.col("du")) * (F.col("n") - F.col("dv"))) >= 5 * F.col("n"))
    return scored.agg(F.count("*").alias("tests"), F.count_if(F.col("chi2") > 3.841).alias("rejected"))


def q_stream_daily_pairs(spark, d):
    out = online.run_available(spark, d, lambda s: online.daily_pairs(s), "daily")
    return out.select(F.date_format("day", "yyyy-MM-dd").alias("day"), "event_type", "n", F.round("total", 4).alias("total"))


def q_stream_sessions(spark, d):
    out = online.run_available(spark, d, lambda s: online.sessions(s), "sessions")
    return out.groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("events"))


def q_vector_affinity(spark, d):
    g = affinity.vector_affinity(src.table(spark, d, "embeddings"), 5, 1, 0.1)
    return g.select("src_itv", "src", "dst_itv", "dst", "len", F.round(F.col("w") / 1e9, 5).alias("cosine"))


QUERIES = {f.__name__: f for f in (q_tokens_en, q_stopwords, q_light_stem, q_porter_stem, q_doc_freq, q_totals, q_keyword_burst, q_estimate_pairs, q_pairs_emit, q_pairs_join, q_pairs_diagonal, q_pairs_band, q_chi2_cells, q_chi2_closed, q_chi2_levels, q_rho, q_rho_moments, q_prune_chi2, q_prune_rho, q_prune_both, q_prune_fused, q_rho_sweep, q_rho_sweep_vertices, q_affinity_max, q_pair_filter, q_heap_sizes, q_graph_size, q_graph_size_rollup, q_components, q_blocks, q_blocks_distributed, q_cut_vertices, q_event_intervals, q_refine_rho, q_refine_cluster, q_track, q_graph_lineitem, q_children, q_parents, q_edge_lists, q_dfs_counters, q_norm_top1_reduced, q_stories, q_gap_stories, q_story_count, q_story_drift, q_pages_keywords, q_calibration, q_stream_daily_pairs, q_stream_sessions, q_vector_affinity)} | {
    "q_week_rho02": _week(0.2),
    "q_week_rho05": _week(0.5),
    "q_week_rho07": _week(0.7),
    "q_week_stories_rho02": _week_stories(0.2, 0),
    "q_week_stories_g0": _week_stories(RHO, 0),
    "q_week_stories_g2": _week_stories(RHO, 2),
    "q_clusters_blocks": _cluster_query("blocks"),
    "q_clusters_trees": _cluster_query("blocks_and_trees"),
    "q_clusters_bridges": _cluster_query("blocks_and_bridges"),
    "q_clusters_connected": _cluster_query("connected"),
    "q_affinity_intersect": _affinity("intersect", theta=0.0),
    "q_affinity_jaccard": _affinity("jaccard"),
    "q_affinity_nested": _affinity("jaccard", "nested"),
    "q_affinity_prefix": _affinity("jaccard", "prefix"),
    "q_affinity_rho": _affinity("rho_weighted"),
    "q_affinity_lsh": _affinity("jaccard", "lsh"),
    "q_cluster_graph_g0": _cgraph(0),
    "q_cluster_graph_g1": _cgraph(1),
    "q_cluster_graph_g2": _cgraph(2),
    "q_brute_full": _path(paths.top_brute, 6, 5),
    "q_brute_sub": _path(paths.top_brute, 3, 5),
    "q_level_full": _path(paths.top_level, 6, 5),
    "q_level_sub_l2": _path(paths.top_level, 2, 5),
    "q_level_sub_l3": _path(paths.top_level, 3, 5),
    "q_level_sub_l4": _path(paths.top_level, 4, 5),
    "q_level_blocks": _path(paths.top_level, 4, 5, blocks=3),
    "q_level_lists": _path(paths.top_level, 4, 5, prune_early=False),
    "q_level_late": _path(paths.top_level_late, 4, 5),
    "q_level_k25": _path(paths.top_level, 4, 25),
    "q_level_g2": _path(paths.top_level, 6, 5, graph=(100, 7, 2, 3)),
    "q_level_t3": _path(paths.top_level, 8, 5, graph=(400, 9, 0, 5)),
    "q_dfs_full": _path(paths.top_dfs, 6, 5),
    "q_dfs_sub": _path(paths.top_dfs, 3, 5),
    "q_dfs_noprune": _path(paths.top_dfs, 4, 5, prune=False),
    "q_dfs_unsorted": _path(paths.top_dfs, 4, 5, sort_children=False),
    "q_dfs_bounded": _path(paths.top_bounded, 4, 5),
    "q_dfs_bounded_unit": _path(paths.top_bounded, 4, 5, "unit"),
    "q_ta_full": _path(paths.top_threshold, 5, use_bounds=False, graph=(40, 5, 0, 2)),
    "q_ta_bounds": _path(paths.top_threshold, 5, graph=(40, 5, 0, 2)),
    "q_ta_gap": _path(paths.top_threshold, 5),
    "q_diverse_prefix": _diverse("prefix"),
    "q_diverse_suffix": _diverse("suffix"),
    "q_norm_brute": _path(paths.normalised_brute, 3, 5),
    "q_norm_exact": _path(paths.normalised_exact, 3, 5),
    "q_norm_reduced_k": _path(paths.normalised_reduced, 3, 5),
    "q_norm_dfs": _path(paths.normalised_reduced, 3, 1, backwards=True),
    "q_online_replay": _replay("level"),
    "q_online_dfs": _replay("dfs"),
    "q_online_norm": _replay("level", l_min=3),
    "q_orders_tags": _tags(src.posts_from_orders, 2),
    "q_orders_expected": _tags(src.posts_from_orders, 2, 5.0),
    "q_events_pairs": _tags(src.posts_from_events, 1),
    "q_conversation_pairs": _text_pairs(src.posts_from_conversations, 10),
    "q_benchmark_pairs": _text_pairs(src.posts_from_benchmark, 4),
}


def queries() -> dict:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    doc, line = f"{sql.posts()}, {sql.tokens()}", sql.layered(40, 7, 1, 2)
    sc = sql.doc_scores(MIN_DF)
    graph = f"WITH RECURSIVE {sql.edges(RHO, MIN_DF)}, {sql.BLOCKS}"
    clustered = f"{graph}, {sql.BLOCK_CLUSTERS}"
    score = "interval_id, u, v, co, round(chi2, 6) AS chi2, round(rho, 6) AS rho"
    stop = ", ".join(f"'{w}'" for w in text.STOP_WORDS["en"])
    out = {
        "q_tokens_en": f"WITH {doc} SELECT interval_id, count(DISTINCT keyword) AS keywords, count(*) AS occurrences FROM tok GROUP BY 1",
        "q_stopwords": f"WITH {sql.posts()}, {sql.tokens(2, stop)} SELECT interval_id, count(*) AS occurrences FROM tok GROUP BY 1",
        "q_light_stem": f"WITH {doc}, st AS (SELECT DISTINCT interval_id, post_id, CASE WHEN length(keyword) <= 3 THEN keyword WHEN regexp_matches(keyword, '[^aeiou]ies$') THEN regexp_replace(keyword, 'ies$', 'y') WHEN keyword LIKE '%sses' THEN regexp_replace(keyword, 'es$', '') WHEN regexp_matches(keyword, '[^su]s$') THEN regexp_replace(keyword, 's$', '') ELSE keyword END AS keyword FROM tok) SELECT interval_id, keyword, count(*) AS df FROM st GROUP BY 1, 2 HAVING count(*) >= {MIN_DF}",
        "q_doc_freq": f"WITH {doc} SELECT interval_id, keyword, count(*) AS df FROM tok GROUP BY 1, 2",
        "q_totals": f"WITH {sql.posts()} SELECT interval_id, count(DISTINCT post_id) AS n FROM posts GROUP BY 1",
        "q_keyword_burst": f"WITH {doc}, f AS (SELECT interval_id, keyword, count(*) AS df FROM tok GROUP BY 1, 2) SELECT interval_id, keyword, df, round(df / avg(df) OVER (PARTITION BY keyword ORDER BY interval_id ROWS BETWEEN 3 PRECEDING AND 1 PRECEDING), 6) AS burst FROM f",
        "q_estimate_pairs": f"WITH {doc} SELECT interval_id, CAST(sum(w * (w - 1) // 2) AS BIGINT) AS emitted FROM (SELECT interval_id, post_id, count(*) AS w FROM tok GROUP BY 1, 2) GROUP BY 1",
        "q_pairs_emit": f"WITH {sc} SELECT interval_id, u, v, co FROM pr",
        "q_pairs_join": f"WITH {sc} SELECT interval_id, u, v, co FROM pr",
        "q_pairs_diagonal": f"WITH {sc} SELECT interval_id, u, v, co FROM pr UNION ALL SELECT interval_id, keyword, keyword, df FROM df",
        "q_pairs_band": f"WITH {sc} SELECT {score} FROM sc WHERE rho > {MIN_RHO}",
        "q_chi2_cells": f"WITH {sc} SELECT interval_id, u, v, co, round(chi2, 6) AS chi2 FROM sc",
        "q_chi2_closed": f"WITH {sc} SELECT interval_id, u, v, co, round(chi2, 6) AS chi2 FROM sc",
        "q_chi2_levels": f"WITH {sc} SELECT interval_id, count(*) FILTER (chi2 > 2.706) AS at_90, count(*) FILTER (chi2 > 3.841) AS at_95, count(*) FILTER (chi2 > 6.635) AS at_99 FROM sc GROUP BY 1",
        "q_rho": f"WITH {sc} SELECT interval_id, u, v, co, round(rho, 6) AS rho FROM sc",
        "q_rho_moments": f"WITH {sql.posts('benchmark')}, {sql.tokens()}, {sql.scored(5)} SELECT interval_id, u, v, round(rho, 6) AS rho FROM sc",
        "q_prune_chi2": f"WITH {sc} SELECT {score} FROM sc WHERE chi2 > 3.84",
        "q_prune_rho": f"WITH {sc} SELECT {score} FROM sc WHERE rho > {MIN_RHO}",
        "q_prune_both": f"WITH {sc} SELECT {score} FROM sc WHERE chi2 > 3.84 AND rho > {MIN_RHO}",
        "q_prune_fused": f"WITH {sc} SELECT {score} FROM sc WHERE chi2 > 3.84 AND rho > {MIN_RHO}",
        "q_rho_sweep": f"WITH {sc} SELECT interval_id, " + ", ".join(f"count(*) FILTER (rho > {t / 100}) AS edges_{t}" for t in range(10, 90, 10)) + " FROM sc WHERE chi2 > 3.84 GROUP BY 1",
        "q_rho_sweep_vertices": f"WITH {sc}, s AS (SELECT interval_id, k, max(rho) AS rho FROM (SELECT interval_id, unnest([u, v]) AS k, rho FROM sc WHERE chi2 > 3.84) GROUP BY 1, 2) SELECT interval_id, "
        + ", ".join(f"count(*) FILTER (rho > {t / 100}) AS vertices_{t}" for t in range(10, 90, 10))
        + " FROM s GROUP BY 1",
        "q_components": f"WITH RECURSIVE {sql.edges(RHO, MIN_DF)}, {sql.REACH.format(edges='e')} SELECT interval_id, keyword, component FROM comp",
        "q_blocks": f"{graph} SELECT interval_id, u, v, block_id FROM bl",
        "q_blocks_distributed": f"{graph} SELECT interval_id, u, v, block_id FROM bl",
        "q_cut_vertices": f"{graph} SELECT interval_id, keyword FROM (SELECT interval_id, block_id, unnest([u, v]) AS keyword FROM bl) GROUP BY 1, 2 HAVING count(DISTINCT block_id) > 1",
        "q_event_intervals": "SELECT CAST(floor(epoch(ts - TIMESTAMP '2024-01-01') / 432000) AS INT) AS interval_id, count(*) AS n FROM events GROUP BY 1",
        "q_week_rho07": f"{clustered} SELECT interval_id, count(*) AS clusters, CAST(max(len(ks)) AS INT) AS largest FROM c GROUP BY 1",
        "q_graph_lineitem": f"WITH {line} SELECT src_itv, src, dst_itv, dst, len, w FROM g",
        "q_children": f"WITH {line} SELECT src_itv, src, string_agg(dst_itv || ':' || dst, '|' ORDER BY w DESC, dst_itv, dst) AS children FROM g GROUP BY 1, 2",
        "q_parents": f"WITH {line} SELECT dst_itv, dst, string_agg(src_itv || ':' || src, '|' ORDER BY w DESC, src_itv, src) AS parents FROM g GROUP BY 1, 2",
        "q_edge_lists": f"WITH {line} SELECT src_itv, src, dst_itv, dst, w, CAST(row_number() OVER (PARTITION BY src_itv, dst_itv ORDER BY w DESC, src, dst) AS INT) AS place FROM g",
        "q_norm_top1_reduced": sql.top_stable(line, 3, 6, 1),
        "q_norm_dfs": sql.top_stable(line, 3, 6, 1),
        "q_pages_keywords": f"WITH {sql.posts('pages', 4)}, {sql.tokens()} SELECT interval_id, keyword, count(*) AS df FROM tok GROUP BY 1, 2 HAVING count(*) >= 3",
        "q_orders_tags": f"WITH {sql.ORDER_TAGS}, {sql.scored(2)} SELECT {score} FROM sc WHERE chi2 > 3.84",
        "q_orders_expected": f"WITH {sql.ORDER_TAGS}, {sql.scored(2)} SELECT {score} FROM sc WHERE chi2 > 3.84 AND CAST(du AS DOUBLE) * dv >= 5 * n",
        "q_events_pairs": f"WITH {sql.EVENT_TAGS}, {sql.scored(1)} SELECT {score} FROM sc WHERE chi2 > 3.84",
        "q_conversation_pairs": f"WITH {sql.posts('conversations', 4)}, {sql.tokens()}, {sql.scored(10)} SELECT {score} FROM sc",
        "q_benchmark_pairs": f"WITH {sql.posts('benchmark')}, {sql.tokens()}, {sql.scored(4)} SELECT {score} FROM sc",
        "q_calibration": f"WITH {sql.EVENT_TAGS}, n AS (SELECT interval_id, count(DISTINCT post_id) AS n FROM posts GROUP BY 1), df AS (SELECT interval_id, keyword, count(*) AS df FROM tok GROUP BY 1, 2), c AS (SELECT x.interval_id, x.df AS du, y.df AS dv, n, (SELECT count(*) FROM tok a JOIN tok b USING (interval_id, post_id) WHERE a.interval_id = x.interval_id AND a.keyword = x.keyword AND b.keyword = y.keyword) AS co FROM df x JOIN df y ON x.interval_id = y.interval_id AND x.keyword < y.keyword JOIN n ON n.interval_id = x.interval_id) SELECT count(*) AS tests, count(*) FILTER (n * pow(CAST(n AS DOUBLE) * co - CAST(du AS DOUBLE) * dv, 2) / (CAST(du AS DOUBLE) * dv * (n - du) * (n - dv)) > 3.841) AS rejected FROM c WHERE least(du * dv, du * (n - dv), (n - du) * dv, (n - du) * (n - dv)) >= 5 * n AND du < n AND dv < n",
        "q_stream_daily_pairs": "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2",
        "q_stream_sessions": "WITH s AS (SELECT user_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events) SELECT user_id, CAST(sum(fresh) AS BIGINT) AS sessions, count(*) AS events FROM s GROUP BY 1",
        "q_vector_affinity": "WITH x AS (SELECT CAST(vec_id % 5 + 1 AS INT) AS itv, CAST(label AS BIGINT) AS node, unnest(embedding) AS v, generate_subscripts(embedding, 1) AS i FROM embeddings), c AS (SELECT itv, node, i, avg(v) AS v FROM x GROUP BY 1, 2, 3), n AS (SELECT itv, node, sqrt(sum(v * v)) AS size FROM c GROUP BY 1, 2), s AS (SELECT a.itv AS src_itv, a.node AS src, b.itv AS dst_itv, b.node AS dst, b.itv - a.itv AS len, sum(a.v * b.v) / (any_value(p.size) * any_value(q.size)) AS cosine FROM c a JOIN c b ON a.i = b.i AND b.itv - a.itv BETWEEN 1 AND 2 JOIN n p ON p.itv = a.itv AND p.node = a.node JOIN n q ON q.itv = b.itv AND q.node = b.node GROUP BY 1, 2, 3, 4, 5) SELECT src_itv, src, dst_itv, dst, len, round(cosine, 5) AS cosine FROM s WHERE cosine > 0.1",
        "q_clusters_blocks": f"{clustered} SELECT interval_id, cluster_id, array_to_string(ks, '|') AS keywords, CAST((SELECT count(*) FROM bl WHERE bl.interval_id = c.interval_id AND bl.block_id = c.name) AS INT) AS n_edges FROM c",
        "q_refine_rho": f"WITH {sql.edges(RHO, MIN_DF)}, top AS (SELECT u FROM e GROUP BY u ORDER BY count(*) DESC, u LIMIT 1), s AS (SELECT interval_id, v AS partner, rho FROM e WHERE u = (SELECT u FROM top) UNION ALL SELECT interval_id, u, rho FROM e WHERE v = (SELECT u FROM top)) SELECT interval_id, partner, round(rho, 6) AS rho, CAST(row_number() OVER (PARTITION BY interval_id ORDER BY rho DESC, partner) AS INT) AS rank FROM s QUALIFY row_number() OVER (PARTITION BY interval_id ORDER BY rho DESC, partner) <= 5",
        "q_track": f"WITH {sql.edges(RHO, MIN_DF)}, top AS (SELECT u FROM e GROUP BY u ORDER BY count(*) DESC, u LIMIT 1), s AS (SELECT interval_id, v AS partner, round(rho, 6) AS rho FROM e WHERE u = (SELECT u FROM top) UNION ALL SELECT interval_id, u, round(rho, 6) FROM e WHERE v = (SELECT u FROM top)) SELECT interval_id, partner, rho, round(rho - lag(rho) OVER (PARTITION BY partner ORDER BY interval_id), 6) AS change FROM s",
    }
    number = "c AS (SELECT interval_id, row_number() OVER (PARTITION BY interval_id ORDER BY ks) AS cluster_id, ks, n_edges FROM cl) SELECT interval_id, cluster_id, array_to_string(ks, '|') AS keywords, CAST(n_edges AS INT) AS n_edges FROM c"
    sets = "list_sort(list_distinct(flatten(list([u, v])))) AS ks, count(*) AS n_edges"
    out["q_clusters_bridges"] = f"{graph}, cl AS (SELECT interval_id, {sets} FROM bl GROUP BY interval_id, block_id), {number}"
    out["q_clusters_trees"] = f"{graph}, lone AS (SELECT interval_id, u, v FROM bl WHERE size = 1), {sql.REACH.format(edges='lone')}, cl AS (SELECT interval_id, {sets} FROM bl WHERE size > 1 GROUP BY interval_id, block_id UNION ALL SELECT lone.interval_id, {sets} FROM lone JOIN comp ON comp.interval_id = lone.interval_id AND comp.keyword = lone.u GROUP BY lone.interval_id, component), {number}"
    out["q_clusters_connected"] = f"WITH RECURSIVE {sql.edges(RHO, MIN_DF)}, {sql.REACH.format(edges='e')}, cl AS (SELECT e.interval_id, {sets} FROM e JOIN comp ON comp.interval_id = e.interval_id AND comp.keyword = e.u GROUP BY e.interval_id, component), {number}"
    size = f"s AS (SELECT interval_id, u, v FROM sc WHERE chi2 > 3.84 AND rho > {MIN_RHO}), z AS (SELECT interval_id, (SELECT count(DISTINCT k) FROM (SELECT u AS k FROM s x WHERE x.interval_id = s.interval_id UNION ALL SELECT v FROM s x WHERE x.interval_id = s.interval_id)) AS vertices, count(*) AS edges FROM s GROUP BY 1)"
    out["q_graph_size"] = f"WITH {sc}, {size} SELECT interval_id, CAST(vertices AS BIGINT) AS vertices, edges FROM z"
    out["q_graph_size_rollup"] = f"WITH {sc}, {size} SELECT interval_id, CAST(sum(vertices) AS BIGINT) AS vertices, CAST(sum(edges) AS BIGINT) AS edges FROM z GROUP BY ROLLUP (interval_id)"
    for name, theta, kind in (("q_affinity_intersect", 0.0, "intersect"), ("q_affinity_jaccard", 0.1, "jaccard"), ("q_affinity_nested", 0.1, "jaccard"), ("q_affinity_prefix", 0.1, "jaccard")):
        out[name] = f"{clustered}, {sql.cluster_edges(1, score=kind)} SELECT src_itv, src, dst_itv, dst, round(score, 6) AS score FROM cg WHERE score > {theta}"
    out["q_affinity_max"] = f"{clustered}, {sql.cluster_edges(1, score='intersect')}, mx AS (SELECT max(score) AS top FROM cg) SELECT src_itv, src, dst_itv, dst, round(score / top, 6) AS score FROM cg, mx WHERE score / top > 0.1"
    for g in (0, 1, 2):
        out[f"q_cluster_graph_g{g}"] = f"{clustered}, {sql.cluster_edges(g)} SELECT src_itv, src, dst_itv, dst, dst_itv - src_itv AS len, greatest(CAST(round(score * 1000000000) AS BIGINT), 1) AS w FROM cg WHERE score > 0.1"
    out["q_pair_filter"] = out["q_cluster_graph_g1"] + " AND dst_itv - src_itv = 1"
    story = lambda g: f"{clustered}, {sql.cluster_edges(g)}, g AS (SELECT src_itv + 1 AS src_itv, src, dst_itv + 1 AS dst_itv, dst, dst_itv - src_itv AS len, greatest(CAST(round(score * 1000000000) AS BIGINT), 1) AS w FROM cg WHERE score > 0.1)".removeprefix("WITH RECURSIVE ")
    out["q_stories"], out["q_gap_stories"] = sql.top_paths(story(1), 6, 5), sql.top_paths(story(2), 4, 5)
    out["q_week_stories_g0"], out["q_week_stories_g2"] = sql.top_paths(story(0), 6, 5), sql.top_paths(story(2), 6, 5)
    out["q_story_count"] = f"WITH RECURSIVE {story(1)}, {sql.all_paths(6)} SELECT count(*) AS full_stories FROM p WHERE length = 6"
    for name, l, k in (("q_brute_full", 6, 5), ("q_brute_sub", 3, 5), ("q_level_full", 6, 5), ("q_level_sub_l2", 2, 5), ("q_level_sub_l3", 3, 5), ("q_level_sub_l4", 4, 5), ("q_level_blocks", 4, 5), ("q_level_lists", 4, 5), ("q_level_late", 4, 5), ("q_level_k25", 4, 25), ("q_dfs_full", 6, 5), ("q_dfs_sub", 3, 5), ("q_dfs_noprune", 4, 5), ("q_dfs_unsorted", 4, 5), ("q_dfs_bounded", 4, 5), ("q_dfs_bounded_unit", 4, 5), ("q_ta_gap", 6, 5), ("q_online_replay", 4, 5), ("q_online_dfs", 4, 5)):
        out[name] = sql.top_paths(line, l, k)
    out["q_level_g2"] = sql.top_paths(sql.layered(100, 7, 2, 3), 6, 5)
    out["q_ta_full"] = out["q_ta_bounds"] = sql.top_paths(sql.layered(40, 5, 0, 2), 4, 5)
    out["q_heap_sizes"] = f"WITH RECURSIVE {line}, {sql.all_paths(6)}, h AS (SELECT b, node, least(count(*), 5) AS held FROM p WHERE length = b - 1 GROUP BY 1, 2) SELECT b AS itv, CAST(sum(held) AS BIGINT) AS rows, count(*) AS nodes FROM h GROUP BY 1"
    out["q_diverse_prefix"], out["q_diverse_suffix"] = sql.top_distinct(line, 3, 5, "path[1]"), sql.top_distinct(line, 3, 5, "path[-1]")
    for name in ("q_norm_brute", "q_norm_exact", "q_online_norm"):
        out[name] = sql.top_stable(line, 3, 6, 5)
    return out


__all__ = ["QUERIES", "DataFrame", "SparkSession", "oracle_sql", "queries"]
