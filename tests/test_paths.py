import random

import pytest

from chronoclust.operators import paths
from chronoclust.sources.posts import layered_graph
from chronoclust.streaming.online import replay

SCHEMA = "src_itv int, src long, dst_itv int, dst long, len int, w long"
#: The worked layered example, weights in tenths.
LAYER = [(1, 1, 2, 1, 5), (2, 1, 3, 1, 7), (2, 1, 3, 2, 4), (1, 1, 3, 2, 2), (1, 2, 2, 2, 1), (1, 3, 2, 2, 8), (2, 2, 3, 1, 7), (2, 2, 3, 3, 9), (1, 2, 2, 3, 4), (2, 3, 3, 3, 4)]


def frame(spark, rows):
    return spark.createDataFrame([(a, b, c, d, c - a, w) for a, b, c, d, w in rows], SCHEMA)


def plain(df):
    return [(r.w, r.path) for r in paths.flat(df).orderBy("rank").collect()]


def brute(rows, l, k):
    out = []

    def walk(path, w):
        length = path[-1][0] - path[0][0]
        if length == l:
            out.append((w, tuple(path)))
        if length < l:
            for a, b, c, d, x in rows:
                if (a, b) == path[-1]:
                    walk([*path, (c, d)], w + x)

    for v in {(a, b) for a, b, *_ in rows}:
        walk([v], 0)
    return sorted(out, key=lambda p: (-p[0], p[1][::-1]))[:k]


def test_worked_example(spark):
    g = frame(spark, LAYER)
    want = [(17, "1:3|2:2|3:3"), (15, "1:3|2:2|3:1")]
    assert plain(paths.top_level(g, 2, 2)) == plain(paths.top_dfs(g, 2, 2)) == plain(paths.top_level_late(g, 2, 2)) == plain(paths.top_bounded(g, 2, 2)) == plain(paths.top_threshold(g, 2)) == want
    heaps = {(r.itv, r.node, r.length, r.rank): r.w for r in paths.level_heaps(g, 2, 2, every_length=True).collect()}
    assert heaps[(2, 2, 1, 1)] == 8 and heaps[(3, 3, 2, 1)] == 17 and heaps[(3, 1, 1, 1)] == 7


def random_graph(seed, n=3, m=5, gap=1):
    rng = random.Random(seed)
    return sorted({(i, a, j, b): (i, a, j, b, rng.randint(1, 1000)) for i in range(1, m) for a in range(n) for j in range(i + 1, min(m, i + gap + 1) + 1) for b in range(n) if rng.random() < 0.6}.values())


@pytest.mark.parametrize("prune", [True, False])
def test_search_equals_brute_force(prune):
    for seed in range(120):
        rows = random_graph(seed)
        for l in (2, 3, 4):
            got, stats = paths.search(rows, 5, l, 2, prune=prune, sort_children=seed % 2 == 0)
            assert got == brute(rows, l, 2), (seed, l)
            assert stats["max_stack"] <= 5


def test_all_forms_agree(spark, tmp_path):
    rows = random_graph(7, n=4, m=5)
    g = frame(spark, rows)
    for l in (2, 4):
        want = [(w, "|".join(f"{i}:{v}" for i, v in p)) for w, p in brute(rows, l, 4)]
        for name, got in {"level": paths.top_level(g, l, 4), "blocks": paths.top_level(g, l, 4, blocks=3), "lists": paths.top_level(g, l, 4, prune_early=False), "late": paths.top_level_late(g, l, 4), "dfs": paths.top_dfs(g, l, 4), "bounded": paths.top_bounded(g, l, 4), "online": replay(g, str(tmp_path / f"a{l}"), 5, 1, l, 4), "online dfs": replay(g, str(tmp_path / f"b{l}"), 5, 1, l, 4, "dfs")}.items():
            assert plain(got) == want, name


def test_normalised_exact_and_reduced(spark):
    g = frame(spark, random_graph(11))
    want = plain(paths.normalised_brute(g, 2, 5))
    assert plain(paths.normalised_exact(g, 2, 5)) == want
    assert plain(paths.normalised_reduced(g, 2, 1)) == want[:1] == plain(paths.normalised_reduced(g, 2, 1, backwards=True))


def test_threshold_serves_full_paths_only(spark):
    with pytest.raises(ValueError):
        paths.top_threshold(frame(spark, LAYER), 2, l=1)


def test_layered_graph_does_not_depend_on_partitions(spark):
    graphs = [sorted(map(tuple, layered_graph(spark, 20, 4, 2, 1, partitions=p).collect())) for p in (1, 7)]
    assert graphs[0] == graphs[1]
    degree = {}
    for a, b, c, *_ in graphs[0]:
        degree[(a, b, c)] = degree.get((a, b, c), 0) + 1
    assert max(degree.values()) <= 4


def test_empty_graph(spark):
    assert plain(paths.top_level(frame(spark, []), 2, 3)) == []
