"""Measures of the experiments, and one small point of every search form."""

from pyspark.sql import functions as F

from chronoclust import experiments
from chronoclust.operators import bicomponents, paths
from chronoclust.sources.posts import layered_graph


def test_edge_stack_and_blocks_of_two_triangles(spark):
    rows = [(0, "a", "b"), (0, "a", "c"), (0, "b", "c"), (0, "c", "d"), (0, "c", "e"), (0, "d", "e"), (1, "x", "y")]
    got = {r.interval_id: (r.component, r.edges, r.max_open) for r in experiments.edge_stack(spark.createDataFrame(rows, "interval_id int, u string, v string")).collect()}
    assert got[1] == ("x", 1, 1)
    assert got[0][:2] == ("a", 6) and 4 <= got[0][2] <= 6  # two triangles are open together, or one after the other above an edge
    found = bicomponents.block_edges([(u, v) for i, u, v in rows if i == 0])
    assert sorted(sorted(b) for b in found) == [[("a", "b"), ("a", "c"), ("b", "c")], [("c", "d"), ("c", "e"), ("d", "e")]]


def test_long_chain_of_blocks_is_cut_at_every_vertex():
    chain = [(i, i + 1) for i in range(3000)]
    seen = {}
    assert len(bicomponents.block_edges(chain, seen)) == 3000
    assert seen == {"max_open": 3000, "max_depth": 3001}


def test_passes_and_pages():
    assert [experiments.passes(x, 10) for x in (0, 10, 11, 95)] == [1, 1, 2, 10]
    assert experiments.block_pages(100, 512, 50, 512) == 103


def test_frontier_holds_gap_and_one_intervals(spark):
    heaps = spark.createDataFrame([(i, 1, 1, 1, 5, [(1, 1), (2, 1)]) for i in (2, 3, 3, 4)], "itv int, node long, length int, rank int, w long, back array<struct<itv:int,node:long>>")
    one = experiments.ROW_BYTES + 2 * experiments.NODE_BYTES
    assert [experiments.frontier_bytes(heaps, g) for g in (0, 1, 2)] == [2 * one, 3 * one, 4 * one]


def test_every_form_runs_and_reports_its_measures(spark):
    level = experiments.search_point(spark, "level", 6, 4, 1, 1, k=2, measure=True)
    heaps = experiments.search_point(spark, "heaps", 6, 4, 1, 1, k=2, measure=True)
    assert level["heap_rows"] < heaps["heap_rows"] and level["seconds"] > 0
    assert experiments.search_point(spark, "dfs", 6, 4, 1, 0, k=2, measure=True)["max_stack"] <= 4
    bounded, plain = (experiments.search_point(spark, f, 6, 4, 1, 0, k=2) for f in ("ta", "ta_plain"))
    assert bounded["probes"] <= plain["probes"] and bounded["joined"] <= plain["joined"]


def test_threshold_search_with_gaps_equals_level_order(spark):
    graph = layered_graph(spark, 6, 4, 2, 1)
    rows = lambda df: [(r.w, r.path) for r in paths.flat(df).orderBy("rank").collect()]
    want = rows(paths.top_level(graph, 3, 4))
    assert rows(paths.top_threshold(graph, 4, batch_depth=8)) == want == rows(paths.top_threshold(graph, 4, use_bounds=False))


def test_every_sweep_names_a_known_form():
    for small, published in experiments.SEARCHES.values():
        assert small and published
        assert {p["form"] for p in small + published} <= {"level", "heaps", "dfs", "dfs_unpruned", "dfs_unsorted", "bounded", "ta", "ta_plain", "normalised"}


def test_strongest_edge_decides_the_vertices_of_a_sweep(spark):
    from chronoclust.operators import association

    scored = spark.createDataFrame([(0, "a", "b", 9.0, 0.5), (0, "b", "c", 9.0, 0.25), (0, "c", "d", 1.0, 0.9)], "interval_id int, u string, v string, chi2 double, rho double")
    row = association.vertex_sweep(scored, (0.2, 0.4)).select(F.col("vertices_20"), F.col("vertices_40")).first()
    assert tuple(row) == (3, 2)
