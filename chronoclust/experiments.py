"""``python -m chronoclust.experiments [--full] [NAME...]``: the search and cluster experiments.

Each point of a sweep prints one JSON line: its parameters, the wall time around a ``noop`` sink, and the measures of
its algorithm. The small grids show the direction of each parameter; ``--full`` runs the published ranges. Graphs come
from :func:`layered_graph` with seed 1, so a point is the same on every machine.
"""

from __future__ import annotations

import json
import math
import os
import sys
import time
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import pipeline
from .functions import text
from .operators import association, bicomponents, cooccur, paths
from .plans.durable import cut
from .sources.posts import layered_graph, posts_from_documents

#: Bytes of a heap row without its path, and of one node of a path, as level order stores them.
ROW_BYTES, NODE_BYTES = 36, 12


def _timed(build: Callable[[], DataFrame]) -> float:
    """Seconds to plan and run; searches by rounds do most of their work while the plan is made."""
    began = time.time()
    build().write.format("noop").mode("overwrite").save()
    return round(time.time() - began, 3)


# --- measures ------------------------------------------------------------------------------------------


def frontier_bytes(heaps: DataFrame, gap: int) -> int:
    """Most bytes of heaps that level order has to hold at once: those of gap + 1 neighbouring intervals."""
    rows = heaps.groupBy("itv").agg(F.sum(F.lit(ROW_BYTES) + F.lit(NODE_BYTES) * F.size("back")).alias("b")).collect()  # one row per interval
    held = {r.itv: r.b for r in rows}
    return max((sum(held.get(j, 0) for j in range(i - gap, i + 1)) for i in held), default=0)


def passes(required: int, memory: int) -> int:
    """Passes over the next interval when the frontier needs ``required`` bytes and ``memory`` are there."""
    return max(1, math.ceil(required / memory))


def block_pages(vertices: int, edges: int, memory_vertices: int, edges_a_page: int) -> float:
    """Pages that a depth-first block search transfers with room for ``memory_vertices`` vertices: a scan of the edges
    for every memory load of vertices and one more, and one access per vertex."""
    return (1 + vertices / memory_vertices) * math.ceil(edges / edges_a_page) + vertices


def edge_stack(assoc: DataFrame) -> DataFrame:
    """(interval_id, component, edges, max_open, max_depth) of the block search of every connected component."""
    import pandas as pd

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        seen: dict = {}
        bicomponents.block_edges(list(zip(pdf["u"], pdf["v"], strict=True)), seen)
        row = (pdf["interval_id"].iloc[0], pdf["component"].iloc[0], len(pdf), seen["max_open"], seen["max_depth"])
        return pd.DataFrame([row], columns=["interval_id", "component", "edges", "max_open", "max_depth"])

    side = bicomponents.graph_components(assoc).withColumnRenamed("keyword", "u")
    labelled = assoc.select("interval_id", "u", "v").join(side, ["interval_id", "u"])
    return labelled.groupBy("interval_id", "component").applyInPandas(solve, "interval_id int, component string, edges long, max_open long, max_depth long")


# --- one point -----------------------------------------------------------------------------------------


def search_point(spark: SparkSession, form: str, n: int, m: int, d: int, g: int, l: int | None = None, k: int = 5, l_min: int | None = None, measure: bool = False) -> dict:
    """Time one search on a random layered graph; ``measure`` adds the memory and access measures of its algorithm."""
    graph, l = cut(layered_graph(spark, n, m, d, g)), l or m - 1
    out = {"form": form, "n": n, "m": m, "d": d, "g": g, "l": l, "k": k}
    if form in ("level", "heaps"):  # heaps: one for every length, although only full paths are asked for
        out["seconds"] = _timed(lambda: paths.top_level(graph, l, k, every_length=form == "heaps"))
        if measure:
            heaps = cut(paths.level_heaps(graph, l, k, every_length=form == "heaps"))
            out |= {"heap_rows": heaps.count(), "frontier_bytes": (held := frontier_bytes(heaps, g)), "passes_at_a_quarter": passes(held, max(1, held // 4))}
    elif form in ("dfs", "dfs_unpruned", "dfs_unsorted"):
        options = {"prune": form != "dfs_unpruned", "sort_children": form != "dfs_unsorted"}
        out["seconds"] = _timed(lambda: paths.top_dfs(graph, l, k, **options))
        if measure:
            out |= paths.dfs_counters(graph, l, k, **options).first().asDict()
            out["stack_bytes"] = out["max_stack"] * (ROW_BYTES + NODE_BYTES * (l + 1)) * k * l
    elif form == "bounded":
        out["seconds"] = _timed(lambda: paths.top_bounded(graph, l, k))
    elif form in ("ta", "ta_plain"):
        seen: dict = {}
        out["seconds"] = _timed(lambda: paths.top_threshold(graph, k, use_bounds=form == "ta", counters=seen))
        out |= seen
    elif form == "normalised":
        out |= {"l_min": l_min, "seconds": _timed(lambda: paths.normalised_exact(graph, l_min or 2, k))}
        del out["l"]
    else:
        raise ValueError(form)
    return out


def threshold_point(scored: DataFrame, min_rho: float) -> dict:
    """Cluster generation from scored pairs at one correlation threshold: time, what survives, and the edge stack."""
    kept = cut(association.prune(scored, 3.84, min_rho))
    seconds = _timed(lambda: bicomponents.clusters(kept, "blocks"))
    size = association.graph_size(kept).where("interval_id is null").first()
    stack = edge_stack(kept).agg(F.max("max_open").alias("o"), F.max("max_depth").alias("d")).first()
    vertices, edges = int(size.vertices or 0), int(size.edges or 0)
    return {"min_rho": min_rho, "seconds": seconds, "vertices": vertices, "edges": edges, "max_open": stack.o, "max_depth": stack.d, "pages_at_a_quarter": block_pages(vertices, edges, max(1, vertices // 4), 512)}


# --- sweeps ----------------------------------------------------------------------------------------------


def _grid(**ranges) -> list[dict]:
    points = [{}]
    for name, values in ranges.items():
        values = values if isinstance(values, (list, tuple, range)) else [values]
        points = [p | {name: v} for p in points for v in values]
    return points


#: name -> (small grid, published grid) of :func:`search_point`.
SEARCHES: dict[str, tuple[list[dict], list[dict]]] = {
    "algorithms": (
        _grid(form=["level", "dfs", "ta"], n=100, d=5, g=0, m=[3, 6]),
        _grid(form=["level", "dfs"], n=400, d=5, g=0, m=[3, 6, 9, 12, 15]) + _grid(form=["ta", "ta_plain"], n=400, d=5, g=0, m=[3, 6]) + _grid(form="ta", n=400, d=5, g=0, m=[9]),
    ),
    "memory": (_grid(form=["level", "dfs"], n=50, m=7, d=3, g=0, l=6, k=3, measure=True), _grid(form=["level", "dfs"], n=2000, m=9, d=5, g=0, l=6, k=3, measure=True)),
    "gap": (_grid(form="level", n=200, d=5, g=[0, 1, 2], m=[5, 9], measure=True), _grid(form="level", n=1000, d=5, g=[0, 1, 2], m=[5, 10, 15, 20, 25])),
    "degree": (_grid(form="level", n=200, g=2, d=[3, 7], m=[5, 9]), _grid(form="level", n=1000, g=2, d=[3, 5, 7], m=[5, 10, 15, 20, 25])),
    "nodes": (_grid(form="level", d=5, g=1, m=9, n=[500, 2000, 8000]), _grid(form="level", d=5, g=1, m=[25, 50], n=[2000, 6000, 10000, 14000])),
    "subpaths": (_grid(form="level", m=8, d=5, g=2, l=[3, 5], n=[200, 400]), _grid(form="level", m=15, d=5, g=2, l=[3, 5, 7], n=[500, 1500, 2500])),
    "depth_first": (_grid(form="dfs", d=5, g=1, m=[3, 5], n=[50, 100]), _grid(form="dfs", d=5, g=1, m=[3, 6, 9], n=[100, 200, 400])),
    "depth_first_gap": (_grid(form="dfs", m=5, n=50, g=[0, 2], d=[2, 4], measure=True), _grid(form="dfs", m=6, n=400, g=[0, 1, 2], d=[2, 4, 6, 8], measure=True)),
    "depth_first_subpaths": (_grid(form="dfs", m=5, d=3, g=1, l=[2, 3], n=[50, 100]), _grid(form="dfs", m=6, d=5, g=1, l=[2, 3, 4, 5], n=[100, 200, 400])),
    "normalised": (_grid(form="normalised", n=200, d=3, g=0, l_min=[2, 4], m=[6, 9]), _grid(form="normalised", n=400, d=3, g=0, l_min=[2, 3, 4], m=[4, 6, 8, 10, 12])),
    "normalised_others": (_grid(form="normalised", m=6, l_min=2, n=[100, 400], d=[3], g=[0, 1]), _grid(form="normalised", m=8, l_min=3, n=[200, 400, 800], d=[2, 3, 5], g=[0, 1, 2])),
    "k": (_grid(form="level", n=200, m=6, d=5, g=1, k=[1, 5, 25, 100]), _grid(form=["level", "dfs"], n=400, m=6, d=5, g=0, k=[1, 5, 25, 100])),
    "heaps": (_grid(form=["level", "heaps"], n=200, m=7, d=5, g=1, measure=True), _grid(form=["level", "heaps"], n=1000, m=15, d=5, g=1, measure=True)),
    "pruning": (_grid(form=["dfs", "dfs_unpruned", "dfs_unsorted"], n=100, m=5, d=3, g=1, l=3, measure=True), _grid(form=["dfs", "dfs_unpruned", "dfs_unsorted"], n=400, m=6, d=5, g=1, l=4, measure=True)),
}
#: Correlation thresholds of cluster generation (:func:`threshold_point`): small, published.
THRESHOLDS = ((0.4, 0.6, 0.8), (0.1, 0.2, 0.3, 0.4, 0.5, 0.6, 0.7, 0.8))


def search_sweep(spark: SparkSession, name: str, full: bool = False) -> Iterator[dict]:
    for point in SEARCHES[name][int(full)]:
        yield {"sweep": name} | search_point(spark, **point)


def threshold_sweep(spark: SparkSession, sf_dir: str, full: bool = False) -> Iterator[dict]:
    """Reading, pairs and scores once (their time is a row of its own), then one row per threshold."""
    began = time.time()
    posts = posts_from_documents(spark, sf_dir, 7, "language")
    words = cooccur.presence(text.tokenize(posts, "text", r"\p{L}+", 4))
    scored = cut(pipeline.from_presence(words, cooccur.totals(posts), 5))
    yield {"sweep": "thresholds", "step": "read, pairs and scores", "seconds": round(time.time() - began, 3), "pairs": scored.count()}
    for min_rho in THRESHOLDS[int(full)]:
        yield {"sweep": "thresholds"} | threshold_point(scored, min_rho)


def main(args: list[str]) -> None:
    sf_dir, cpus, full = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.01"), os.environ.get("BENCH_CPUS", "8"), "--full" in args
    names = [a for a in args if a != "--full"] or [*SEARCHES, "thresholds"]
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "10g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for name in names:
        for row in threshold_sweep(spark, sf_dir, full) if name == "thresholds" else search_sweep(spark, name, full):
            print(json.dumps(row), flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
