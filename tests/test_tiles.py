import random
import time

from pyspark.sql import functions as F

from chronoclust import pipeline
from chronoclust.operators import association, cooccur, tiles
from chronoclust.plans.durable import cut, release


def _posts(spark, seed=5):
    rng = random.Random(seed)
    words = [f"w{i:03d}" for i in range(120)]
    rows = []
    for itv in (0, 3):
        for post in range(90):
            some = {w for w in words if rng.random() < 4 / (1 + words.index(w))} | {"everywhere"}
            rows += [(itv, itv * 1000 + post, w) for w in some]
    rows += [(0, 80, None), (3, 3001, "everywhere")]  # a null word, a repeated one
    p = spark.createDataFrame(rows, "interval_id int, post_id long, keyword string").distinct()
    return p, cooccur.totals(p)


def _rows(df, *cols):
    return sorted(tuple(r) for r in df.select(*cols).collect())


def test_tiles_count_what_emitted_pairs_count(spark, monkeypatch):
    p, n = _posts(spark)
    cols = ("interval_id", "u", "v", "co", "du", "dv")
    want = _rows(cooccur.marked_pairs(p, "emit", 2), *cols)
    assert _rows(tiles.marked_pairs(p, n, 2), *cols) == want
    for rho in (0.2, 0.7):
        kept = association.prune(pipeline.from_presence(p, n, 2, "emit"), 3.84, rho)
        told = pipeline.from_presence(p, n, 2, min_chi2=3.84, min_rho=rho)
        assert _rows(told, *cols, "chi2", "rho") == _rows(kept, *cols, "chi2", "rho")
        degrees, _ = tiles.tiled(p, n, 2, "degrees", 3.84, rho)
        assert _rows(association.degree_size(degrees.withColumnRenamed("place", "k")).where("interval_id is not null"), "interval_id", "vertices", "edges") == _rows(association.graph_size(kept).where("interval_id is not null"), "interval_id", "vertices", "edges")
    profiles, _ = tiles.tiled(p, n, 2, "profiles")
    scored = pipeline.from_presence(p, n, 2, "emit")
    plain = scored.groupBy("interval_id").agg(*[F.count_if(F.col("chi2") > v).alias(f"at_{int(c * 100)}") for c, v in association.CRITICAL.items()])
    assert _rows(association.level_counts(profiles.join(n, "interval_id")), *plain.columns) == _rows(plain, *plain.columns)


def test_strips_of_every_size_count_the_same():
    import numpy as np

    rng = np.random.default_rng(3)
    posts = [np.unique(rng.integers(0, 40, rng.integers(1, 25))) for _ in range(60)]
    df = np.bincount(np.concatenate(posts), minlength=40)
    rank = np.empty(40, int)
    rank[np.argsort(df, kind="stable")] = np.arange(40)
    posts = [np.sort(rank[x]) for x in posts]
    layout = tiles.Layout([(int(d), int((df == d).sum())) for d in set(df.tolist())], len(posts), None, 0)
    want = {}
    for x in posts:
        for i, a in enumerate(x.tolist()):
            for b in x[i + 1 :].tolist():
                want[a, b] = want.get((a, b), 0) + 1
    ids, lengths = np.concatenate(posts).astype("<i4"), np.array([len(x) for x in posts])
    kept = tiles.CELLS, tiles.CHUNK, tiles.SORTED
    try:
        for tiles.CELLS, tiles.CHUNK, tiles.SORTED in (kept, (1, 1, 1), (50, 7, 3), (200, 30, 1 << 20)):
            got = {}
            for u, v, co in tiles.strips(ids, lengths, layout, 0, 40):
                for key in zip(u.tolist(), v.tolist(), strict=True):
                    assert key not in got
                got |= dict(zip(zip(u.tolist(), v.tolist(), strict=True), co.tolist(), strict=True))
            assert got == want
    finally:
        tiles.CELLS, tiles.CHUNK, tiles.SORTED = kept


def test_the_pair_table_is_not_exchanged(spark):
    p, n = _posts(spark)
    plan = pipeline.from_presence(p, n, 2)._jdf.queryExecution().executedPlan().toString()
    above = plan[: plan.index("MapInArrow")]
    assert "hashpartitioning" not in above and "HashAggregate" not in above


def test_a_large_vocabulary_leaves_no_exchange_of_postings_beside_the_tiles(spark, monkeypatch):
    p, n = _posts(spark)
    cols = ("interval_id", "u", "v", "co", "du", "dv")
    want = _rows(cooccur.marked_pairs(p, "emit", 2), *cols)
    monkeypatch.setattr(tiles, "VOCABULARY", 10)
    told, _ = tiles.tiled(p, n, 2)
    plan = told._jdf.queryExecution().executedPlan().toString()
    below = plan[plan.rindex("MapInArrow") :]
    assert "Join" not in below and "Exchange" not in below
    assert _rows(tiles.marked_pairs(p, n, 2), *cols) == want


def test_postings_travel_once_a_keyword(spark, monkeypatch):
    p, _ = _posts(spark)
    p = p.coalesce(1)
    for rows in (1 << 20, 50):
        monkeypatch.setattr(tiles, "GATHERED", rows)
        met = tiles._postings(p)
        assert _rows(met.select("interval_id", F.explode("posts").alias("post_id"), "keyword"), "interval_id", "post_id", "keyword") == _rows(p.where("keyword is not null"), "interval_id", "post_id", "keyword")
    monkeypatch.setattr(tiles, "GATHERED", 1 << 20)
    assert tiles._postings(p).count() == p.where("keyword is not null").select("interval_id", "keyword").distinct().count()


def test_release_deletes_the_shuffles_of_the_plan_dropped_last(spark):
    shuffles = lambda: set(spark.sparkContext._jsc.sc().env().mapOutputTracker().shuffleStatuses().keys().mkString(",").split(","))
    before = shuffles()
    kept = cut(spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count())
    made = shuffles() - before
    assert made
    release(spark, settle=True)
    end = time.monotonic() + 5
    while shuffles() & made and time.monotonic() < end:
        time.sleep(0.2)
    assert not shuffles() & made and kept.count() == 7


def test_no_pair_is_exchanged_for_its_names(spark, monkeypatch):
    p, n = _posts(spark)
    cols = ("interval_id", "u", "v", "co", "du", "dv")
    want = _rows(cooccur.marked_pairs(p, "emit", 2), *cols)
    monkeypatch.setattr(tiles, "VOCABULARY", 10)
    monkeypatch.setattr(tiles, "NAMED", 7, raising=False)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        told = pipeline.from_presence(p, n, 2)
        plan = told._jdf.queryExecution().executedPlan().toString()
        assert "hashpartitioning" not in plan[: plan.index("MapInArrow")]
        assert _rows(told, *cols) == want
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_lists_travel_in_few_bytes():
    import numpy as np
    import pyarrow as pa

    rng = np.random.default_rng(11)
    posts = [np.unique(4000 - rng.zipf(1.2, 300).clip(1, 4000)) for _ in range(200)] + [np.array([0, 3999])]
    df = np.bincount(np.concatenate(posts), minlength=4000).clip(1)
    layout = tiles.Layout([(int(d), int((df == d).sum())) for d in set(df.tolist())], len(posts), None, 0)
    batch = pa.RecordBatch.from_arrays([pa.array(np.zeros(len(posts), np.int32)), pa.array([x.tolist() for x in posts], pa.list_(pa.int32()))], names=["interval_id", "places"])
    (told,) = tiles._split({0: layout})(iter([batch]))
    doc, ids = np.repeat(np.arange(len(posts)), [len(x) for x in posts]), np.concatenate(posts)
    _, start, to = tiles._suffixes(ids, doc, layout)
    sent = int((to - start).sum())
    assert sent and sum(map(len, told.column(1).to_pylist())) < 2 * sent


def test_lists_arrive_as_they_were():
    import numpy as np

    for lists in ([[0]], [[5], [0, 127, 128, 16_383, 16_384, 2_097_152, 300_000_000, 2**31 - 1]], [[2**31 - 2, 2**31 - 1]] * 3 + [[0, 1]]):
        ids, lengths = tiles._heard(tiles._told(np.concatenate(lists).astype(np.int64), np.array([len(x) for x in lists])))
        assert ids.tolist() == sum(lists, []) and lengths.tolist() == [len(x) for x in lists]
