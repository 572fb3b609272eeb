"""Ways that the cluster queries take by the size of an interval, and the tasks of the pair counts."""

import random

from pyspark.sql import functions as F

from chronoclust.operators import bicomponents, tiles
from chronoclust.operators.components import components


def _graph(spark, seed=11):
    rng = random.Random(seed)
    rows = [(itv, *e) for itv, n in ((0, 14), (1, 60), (2, 30)) for e in sorted({tuple(sorted(rng.sample("abcdefghijklmnopqrstuvwxyz", 2))) for _ in range(n)})]
    return bicomponents.from_edges(rows, spark)


def _rows(df):
    return sorted(tuple(r) for r in df.collect())


def test_small_intervals_are_solved_without_rounds_and_alike(spark, monkeypatch):
    graph = _graph(spark)
    key = lambda c: F.struct("interval_id", F.col(c).alias("k"))
    want = _rows(components(graph.select(key("u").alias("a"), key("v").alias("b")), "a", "b").select("vertex.interval_id", "vertex.k", "component.k"))
    assert _rows(bicomponents.graph_components(graph, 20)) == want  # intervals of both kinds
    assert _rows(bicomponents.graph_components(graph, 0)) == want
    cols = ("interval_id", "u", "v", "rho", "block_id", "size")
    plain = _rows(bicomponents.rated_blocks(graph, "grouped").select(*cols))
    assert _rows(bicomponents.rated_blocks(graph, "auto", 20).select(*cols)) == plain

    def no_rounds(*a, **o):
        raise AssertionError("rounds for small intervals")

    monkeypatch.setattr(bicomponents, "components", no_rounds)
    assert _rows(bicomponents.graph_components(graph)) == want
    assert _rows(bicomponents.rated_blocks(graph).select(*cols)) == plain
    for mode in ("blocks", "blocks_and_trees", "blocks_and_bridges", "connected"):
        names = bicomponents.clusters(graph, mode)
        edges = _rows(names.select("interval_id", F.explode("edges").alias("e")).select("interval_id", "e.u", "e.v"))
        whole = plain if mode != "blocks" else [r for r in plain if r[5] > 1]
        assert edges == sorted(r[:3] for r in whole), mode


def test_chains_of_unions_reach_the_smallest():
    rng = random.Random(2)
    order = list(range(3000))
    rng.shuffle(order)
    found = dict(zip(*bicomponents.least_reached(order[1:] + [9000, 9001], order[:-1] + [9001, 9000]), strict=True))
    assert set(found.values()) == {0, 9000} and found[9001] == 9000 and len(found) == 3002


def test_no_more_tasks_than_pairs_ask_for():
    layouts = {i: tiles.Layout([(5, 400), (40, 30)], 500, 0.7, i * tiles.TILES) for i in range(28)}
    assert sum(x.tiles() for x in layouts.values()) > 400
    assert tiles.tasks(layouts, 24) == 24
    large = {i: tiles.Layout([(d, 200) for d in range(50000, 80000, 100)], 10**6, 0.2, 0) for i in range(28)}
    assert tiles.tasks(large, 24) == min(2000, sum(x.tiles() for x in large.values()))
