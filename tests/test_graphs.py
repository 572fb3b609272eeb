import random

import pytest
from pyspark.sql import functions as F

from chronoclust.functions.text import porter, strip_html
from chronoclust.operators import affinity, association, bicomponents, cooccur
from chronoclust.operators.components import components
from chronoclust.plans import advice


def test_worked_chi_square_and_rho(spark):
    rows = spark.createDataFrame([(10, 10, 1, 100), (10, 10, 5, 100), (50, 50, 25, 100), (10, 10, 10, 100), (100, 5, 5, 100)], "du long, dv long, co long, n long")
    got = association.score(rows).withColumn("cells", association.chi_square("cells")).collect()
    assert [r.rho if r.rho is None else round(r.rho, 6) for r in got] == [0.0, 0.444444, 0.0, 1.0, None]
    assert [r.chi2 if r.chi2 is None else round(r.chi2, 6) for r in got] == [0.0, 19.753086, 0.0, 100.0, None]
    assert all(abs(r.chi2 - r.cells) < 1e-9 and abs(r.chi2 - r.n * r.rho**2) < 1e-9 for r in got if r.chi2 is not None)


def test_worked_blocks(spark):
    graph = bicomponents.from_edges([(0, *e) for e in ("ab", "bc", "ca", "bd", "de", "ef", "fd")], spark)
    for engine in ("grouped", "distributed", "auto"):
        found = {(r.u + r.v, r.block_id) for r in bicomponents.blocks(graph, engine).collect()}
        assert found == {("ab", "a|b"), ("bc", "a|b"), ("ac", "a|b"), ("bd", "b|d"), ("de", "d|e"), ("ef", "d|e"), ("df", "d|e")}
    assert {r.keyword for r in bicomponents.cut_vertices(bicomponents.blocks(graph)).collect()} == {"b", "d"}
    sizes = {m: bicomponents.clusters(graph, m).count() for m in ("blocks", "blocks_and_trees", "blocks_and_bridges", "connected")}
    assert sizes == {"blocks": 2, "blocks_and_trees": 3, "blocks_and_bridges": 3, "connected": 1}


def test_blocks_of_random_graphs_agree():
    rng = random.Random(4)
    for _ in range(60):
        edges = sorted({tuple(sorted(rng.sample(range(9), 2))) for _ in range(rng.randint(3, 14))})
        got = bicomponents.block_edges(edges)
        assert sorted(e for b in got for e in b) == edges
        for a in edges:
            for b in edges:
                for x in set(a) & set(b):
                    s, t = sum(a) - x, sum(b) - x
                    seen, todo = {s}, [s]
                    while todo:
                        u = todo.pop()
                        for p, q in edges:
                            for v in ((q,) if p == u else (p,) if q == u else ()):
                                if v != x and v not in seen:
                                    seen.add(v)
                                    todo.append(v)
                    assert (t in seen) == any(a in c and b in c for c in got)


def test_components_chain_star_and_nulls(spark):
    rows = [(i, i + 1) for i in range(40)] + [(100, 100 + i) for i in range(1, 30)] + [(7000, 7000), (None, 5)]
    got = {r.vertex: r.component for r in components(spark.createDataFrame(rows, "u long, v long")).collect()}
    assert {got[i] for i in range(41)} == {0} and {got[100 + i] for i in range(30)} == {100} and got[7000] == 7000


def test_pair_strategies_agree(spark):
    rng = random.Random(1)
    rows = [(i % 2, i, f"w{rng.randint(0, 8)}") for i in range(40) for _ in range(4)]
    p = spark.createDataFrame(rows, "interval_id int, post_id long, keyword string").distinct()
    emit = {tuple(r) for r in cooccur.pairs(p, "emit").collect()}
    assert emit == {tuple(r) for r in cooccur.pairs(p, "join").collect()}
    diagonal = {tuple(r) for r in cooccur.pairs(p, "emit", include_diagonal=True).collect()}
    assert diagonal - emit == {(r.interval_id, r.keyword, r.keyword, r.df) for r in cooccur.doc_freq(p).collect()}
    n = cooccur.totals(p)
    score = lambda q: {(r.interval_id, r.u, r.v) for r in association.prune(association.score(association.with_marginals(q, cooccur.doc_freq(p), n)), None, 0.2).collect()}
    assert score(cooccur.pairs(p, "emit")) == score(cooccur.pairs(p, "band", min_rho=0.2, n=n))


def test_affinity_engines_agree(spark):
    rng = random.Random(2)
    rows = [(i, c, sorted({f"k{rng.randint(0, 15)}" for _ in range(5)})) for i in range(1, 5) for c in range(6)]
    clusters = spark.createDataFrame(rows, "interval_id int, cluster_id long, keywords array<string>").withColumn("edges", F.array().cast("array<struct<u:string,v:string,rho:double>>"))
    for gap in (0, 2):
        nested = {tuple(r) for r in affinity.cluster_graph(clusters, gap, engine="nested", theta=0.2).collect()}
        assert nested == {tuple(r) for r in affinity.cluster_graph(clusters, gap, engine="index", theta=0.2).collect()} == {tuple(r) for r in affinity.cluster_graph(clusters, gap, engine="prefix", theta=0.2).collect()}
    assert advice.has_nested_loop(affinity.affinities(clusters, 1, engine="nested")) and not advice.has_nested_loop(affinity.affinities(clusters, 1))


@pytest.mark.parametrize(("word", "stem"), [("caresses", "caress"), ("ponies", "poni"), ("hopping", "hop"), ("relational", "relat"), ("happy", "happi"), ("adjustable", "adjust"), ("rate", "rate"), ("controlling", "control")])
def test_porter(word, stem):
    assert porter(word) == stem


def test_strip_html(spark):
    row = spark.range(1).select(strip_html(F.lit("<p>a&amp;b</p><script>x</script><!-- c -->d")).alias("t")).first()
    assert row.t.split() == ["a&b", "d"]
