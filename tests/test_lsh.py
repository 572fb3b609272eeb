"""Cluster pairs that min-hashing brings together."""

import random

from chronoclust.operators import affinity


def _rows(df):
    return sorted(tuple(r) for r in df.collect())


def test_only_clusters_within_reach_meet(spark):
    words = [f"w{i}" for i in range(40)]
    rng = random.Random(3)
    rows = [(itv, c, sorted(rng.sample(words, 9)), [("a", "b", 1.0)]) for itv in range(5) for c in range(6)] + [(itv, 99, words[:5], [("a", "b", 1.0)]) for itv in range(5)]
    clusters = spark.createDataFrame(rows, "interval_id int, cluster_id long, keywords array<string>, edges array<struct<u:string,v:string,rho:double>>")
    want = _rows(affinity.affinities(clusters, 1))
    lsh = affinity.affinities(clusters, 1, engine="lsh")
    assert set(_rows(lsh)) <= set(want)
    assert {(i, 99, i + d, 99, 1.0) for i in range(5) for d in (1, 2) if i + d < 5} <= set(_rows(lsh))
    plan = affinity.affinities(clusters, 1, engine="lsh")._jdf.queryExecution().optimizedPlan().toString()
    joins = [line for line in plan.splitlines() if "Join Inner" in line]
    assert joins and all("itv" in line for line in joins)  # an interval only meets those within reach
