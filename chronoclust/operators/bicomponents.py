"""Blocks (biconnected components) of the pruned graphs, cut vertices and clusters."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.durable import cut
from .components import components


#: Edges of an interval up to which one task finds its blocks (some 500 bytes an edge in the worker).
INTERVAL_EDGES = 400_000


def _by_size(assoc: DataFrame, most: int) -> tuple[DataFrame | None, DataFrame | None]:
    """The intervals of up to ``most`` edges, and the larger ones; None where there is none."""
    sizes = assoc.groupBy("interval_id").agg(F.count("*").alias("edges")).collect()  # one row per interval
    large = [r.interval_id for r in sizes if r.edges > most]
    if len(large) in (0, len(sizes)):
        return (None, assoc) if large else (assoc, None)
    inside = F.coalesce(F.col("interval_id").isin([i for i in large if i is not None]), F.lit(None in large))
    return assoc.where(~inside), assoc.where(inside)


def least_reached(u: list, v: list) -> tuple[list, list]:
    """(vertices, smallest vertex that each reaches) of one graph, by union-find with halved paths."""
    up: dict = {}
    for a, b in zip(u, v, strict=True):
        up.setdefault(a, a)
        up.setdefault(b, b)
        while up[a] != a:
            up[a] = a = up[up[a]]
        while up[b] != b:
            up[b] = b = up[up[b]]
        if a != b:
            up[max(a, b)] = min(a, b)
    for a in up:
        top = a
        while up[top] != top:
            top = up[top]
        while up[a] != top:
            up[a], a = top, up[a]
    return list(up), list(up.values())


def _components_by_interval(edges: DataFrame) -> DataFrame:
    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        vertices, least = least_reached(pdf["u"].tolist(), pdf["v"].tolist())
        return pd.DataFrame({"interval_id": pdf["interval_id"].iloc[0], "keyword": vertices, "component": least})

    return edges.groupBy("interval_id").applyInPandas(solve, "interval_id int, keyword string, component string")


def graph_components(assoc: DataFrame, max_interval_edges: int = INTERVAL_EDGES) -> DataFrame:
    """(interval_id, keyword, component): component is the smallest keyword that is reached.

    An interval of up to ``max_interval_edges`` edges is solved in one task, larger ones set at a time."""
    key = lambda c: F.struct("interval_id", F.col(c).alias("k"))
    small, large = _by_size(assoc.select("interval_id", "u", "v").where("u is not null and v is not null"), max_interval_edges)
    if large is None:
        return _components_by_interval(small)
    found = components(large.select(key("u").alias("a"), key("v").alias("b")), "a", "b")
    found = found.select("vertex.interval_id", F.col("vertex.k").alias("keyword"), F.col("component.k").alias("component"))
    return found if small is None else found.unionByName(_components_by_interval(small))


def block_edges(edges: list[tuple], counters: dict | None = None) -> list[list[tuple]]:
    """Blocks of one connected graph, as lists of edges; depth first without recursion. ``counters`` receives the
    greatest length of the edge stack (``max_open``) and the greatest depth of the walk (``max_depth``)."""
    adjacent: dict = {}
    for e in edges:
        adjacent.setdefault(e[0], []).append((e[1], e))
        adjacent.setdefault(e[1], []).append((e[0], e))
    number: dict = {}
    low: dict = {}
    blocks, open_edges, clock = [], [], 0
    pushed_at: dict = {}  # where the tree edge into a vertex stands in open_edges
    most_open = deepest = 0
    for root in sorted(adjacent):
        if root in number:
            continue
        number[root] = low[root] = clock
        clock += 1
        walk = [(root, None, iter(adjacent[root]))]
        while walk:
            at, via, rest = walk[-1]
            step = next(rest, None)
            if step is not None:
                to, edge = step
                if edge is via:
                    continue
                if to not in number:
                    number[to] = low[to] = clock
                    clock += 1
                    pushed_at[to] = len(open_edges)
                    open_edges.append(edge)
                    walk.append((to, edge, iter(adjacent[to])))
                    deepest = max(deepest, len(walk))
                elif number[to] < number[at]:
                    open_edges.append(edge)
                    low[at] = min(low[at], number[to])
                most_open = max(most_open, len(open_edges))
                continue
            walk.pop()
            if walk:
                up = walk[-1][0]
                low[up] = min(low[up], low[at])
                if low[at] >= number[up]:  # nothing below reaches above: a block ends here
                    cut_at = pushed_at[at]
                    blocks.append(open_edges[cut_at:])
                    del open_edges[cut_at:]
    if counters is not None:
        counters |= {"max_open": most_open, "max_depth": deepest}
    return blocks


def _grouped(edges: DataFrame) -> DataFrame:
    """One task per connected component."""

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        rows = []
        for block in block_edges(list(zip(pdf["u"], pdf["v"], strict=True))):
            name = min(block)
            rows += [(pdf["interval_id"].iloc[0], u, v, f"{name[0]}|{name[1]}") for u, v in block]
        return pd.DataFrame(rows, columns=["interval_id", "u", "v", "block_id"])

    return edges.groupBy("interval_id", "component").applyInPandas(solve, "interval_id int, u string, v string, block_id string")


def _by_interval(rated: DataFrame) -> DataFrame:
    """(interval_id, u, v, rho, block_id, size): one task per interval, which needs no components first."""

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        names, sizes, ends = [], [], []
        for block in block_edges(list(zip(pdf["u"], pdf["v"], pdf["rho"], strict=True))):
            name = min(block)
            names += [f"{name[0]}|{name[1]}"] * len(block)
            sizes += [len(block)] * len(block)
            ends += block
        u, v, rho = zip(*ends, strict=True) if ends else ((), (), ())
        return pd.DataFrame({"interval_id": pdf["interval_id"].iloc[0], "u": u, "v": v, "rho": rho, "block_id": names, "size": sizes})

    return rated.groupBy("interval_id").applyInPandas(solve, "interval_id int, u string, v string, rho double, block_id string, size long")


def rated_blocks(assoc: DataFrame, engine: str = "auto", max_interval_edges: int = INTERVAL_EDGES) -> DataFrame:
    """(interval_id, u, v, rho, block_id, size): the blocks with the correlations and the number of edges of each.

    ``auto`` solves an interval of up to ``max_interval_edges`` edges in one task and sends larger ones to :func:`blocks`."""
    rated = assoc.select("interval_id", "u", "v", "rho").where("interval_id is not null")
    small, rated = _by_size(rated, max_interval_edges) if engine == "auto" else (None, rated)
    if rated is None:
        return _by_interval(small)
    size = F.count("*").over(Window.partitionBy("interval_id", "block_id"))
    large = rated.join(cut(blocks(rated, engine)), ["interval_id", "u", "v"]).withColumn("size", size)
    large = large.select("interval_id", "u", "v", "rho", "block_id", "size")
    return large if small is None else large.unionByName(_by_interval(small))


def _distributed(edges: DataFrame) -> DataFrame:
    """Set at a time, for components too large for one task: a breadth-first spanning tree, subtree sizes,
    preorder numbers and low/high marks by joins, then components of an auxiliary graph on tree edges."""
    e = cut(edges.select(F.struct("interval_id", F.col("u").alias("k")).alias("a"), F.struct("interval_id", F.col("v").alias("k")).alias("b"), F.struct("interval_id", F.col("component").alias("k")).alias("root")).distinct())
    both = cut(e.select("a", "b").union(e.select("b", "a")))
    tree = cut(e.select(F.col("root").alias("v")).distinct().select("v", F.col("v").alias("parent"), F.lit(0).alias("depth")))
    front, depth = tree, 0
    while True:  # rounds = depth of the tree
        depth += 1
        front = cut(both.join(front.select(F.col("v").alias("a")), "a").groupBy(F.col("b").alias("v")).agg(F.min("a").alias("parent")).join(tree.select("v"), "v", "left_anti").withColumn("depth", F.lit(depth)))
        if front.isEmpty():
            break
        tree = cut(tree.unionByName(front))
    size = tree.select("v", F.lit(1).cast("long").alias("size")).where("false")
    for level in range(depth - 1, -1, -1):
        here = tree.where(F.col("depth") == level)
        below = size.join(tree.where(F.col("depth") == level + 1).select("v", "parent"), "v").groupBy("parent").agg(F.sum("size").alias("s"))
        own = here.join(below.withColumnRenamed("parent", "v"), "v", "left").select("v", (F.lit(1) + F.coalesce("s", F.lit(0))).cast("long").alias("size"))
        size = cut(size.unionByName(own))
    sized = cut(tree.join(size, "v"))
    pre = sized.where("depth = 0").select("v", F.lit(0).cast("long").alias("pre"))
    siblings = Window.partitionBy("parent").orderBy("v").rowsBetween(Window.unboundedPreceding, -1)
    offset = cut(sized.where("depth > 0").withColumn("before", F.coalesce(F.sum("size").over(siblings), F.lit(0))))
    for level in range(1, depth):
        pre = cut(pre.unionByName(offset.where(F.col("depth") == level).join(pre.select(F.col("v").alias("parent"), F.col("pre").alias("up")), "parent").select("v", (F.col("up") + 1 + F.col("before")).alias("pre"))))
    node = cut(sized.join(pre, "v").select("v", "parent", "depth", "size", "pre"))
    side = lambda p: node.select(F.col("v").alias(p), F.col("parent").alias(f"{p}_parent"), F.col("pre").alias(f"{p}_pre"), F.col("size").alias(f"{p}_size"), F.col("depth").alias(f"{p}_depth"))
    full = cut(e.join(side("a"), "a").join(side("b"), "b").withColumn("is_tree", (F.col("a_parent") == F.col("b")) & (F.col("a_depth") > 0) | (F.col("b_parent") == F.col("a")) & (F.col("b_depth") > 0)))
    other = full.where("not is_tree")
    touch = other.select(F.col("a").alias("v"), F.col("b_pre").alias("t")).union(other.select(F.col("b").alias("v"), F.col("a_pre").alias("t"))).groupBy("v").agg(F.min("t").alias("lo"), F.max("t").alias("hi"))
    own = cut(node.join(touch, "v", "left").select("v", "parent", "depth", F.least("pre", "lo").alias("lo"), F.greatest("pre", "hi").alias("hi")))
    marks = own.where("false").select("v", "lo", "hi")
    for level in range(depth - 1, -1, -1):
        below = marks.join(own.where(F.col("depth") == level + 1).select("v", "parent"), "v").groupBy(F.col("parent").alias("v")).agg(F.min("lo").alias("l2"), F.max("hi").alias("h2"))
        marks = cut(marks.unionByName(own.where(F.col("depth") == level).join(below, "v", "left").select("v", F.least("lo", "l2").alias("lo"), F.greatest("hi", "h2").alias("hi"))))
    apart = other.where("a_pre + a_size <= b_pre or b_pre + b_size <= a_pre").select("a", "b")
    up = node.where("depth > 1").join(marks, "v").join(node.select(F.col("v").alias("parent"), F.col("pre").alias("p_pre"), F.col("size").alias("p_size")), "parent")
    climbs = up.where("lo < p_pre or hi >= p_pre + p_size").select(F.col("v").alias("a"), F.col("parent").alias("b"))
    alone = node.where("depth > 0").select(F.col("v").alias("a"), F.col("v").alias("b"))
    label = components(apart.union(climbs).union(alone), "a", "b")
    owner = F.when(F.col("a_pre") > F.col("b_pre"), F.col("a")).otherwise(F.col("b"))
    named = full.select("a", "b", owner.alias("vertex")).join(label, "vertex").select(F.col("a.interval_id"), F.col("a.k").alias("u"), F.col("b.k").alias("v"), "component")
    first = Window.partitionBy("interval_id", "component")
    return named.withColumn("m", F.min(F.struct("u", "v")).over(first)).select("interval_id", "u", "v", F.concat_ws("|", "m.u", "m.v").alias("block_id"))


def blocks(assoc: DataFrame, engine: str = "auto", max_local_edges: int = 2_000_000) -> DataFrame:
    """(interval_id, u, v, block_id); block_id is the smallest edge of the block.

    ``grouped`` solves a connected component in one task, ``distributed`` set at a time, ``auto`` routes
    each component by its number of edges."""
    part = cut(graph_components(assoc))
    edges = cut(assoc.select("interval_id", "u", "v").join(part.withColumnRenamed("keyword", "u"), ["interval_id", "u"]))
    if engine == "grouped":
        return _grouped(edges)
    if engine == "distributed":
        return _distributed(edges)
    sizes = edges.groupBy("interval_id", "component").agg(F.count("*").alias("edges"))
    giants = cut(sizes.where(F.col("edges") > max_local_edges).select("interval_id", "component"))
    if giants.isEmpty():
        return _grouped(edges)
    small = _grouped(edges.join(giants, ["interval_id", "component"], "left_anti"))
    return small.unionByName(_distributed(edges.join(giants, ["interval_id", "component"], "left_semi")))


def cut_vertices(block_rows: DataFrame) -> DataFrame:
    """Keywords that lie in two blocks or more."""
    ends = block_rows.select("interval_id", "block_id", F.explode(F.array("u", "v")).alias("keyword"))
    return ends.groupBy("interval_id", "keyword").agg(F.count_distinct("block_id").alias("blocks")).where("blocks > 1").select("interval_id", "keyword")


def clusters(assoc: DataFrame, mode: str = "blocks_and_trees", engine: str = "auto") -> DataFrame:
    """(interval_id, cluster_id, keywords, edges).

    ``blocks``: blocks of two edges or more; ``blocks_and_trees``: and the connected pieces of the forest of
    single-edge blocks; ``blocks_and_bridges``: and each single-edge block for itself;
    ``connected``: connected components."""
    rated = assoc.select("interval_id", "u", "v", "rho")
    if mode == "connected":
        part = graph_components(assoc).select("interval_id", F.col("keyword").alias("u"), F.col("component").alias("name"))
        tagged = rated.join(part, ["interval_id", "u"])
    else:
        found = rated_blocks(assoc, engine)
        block = F.concat(F.lit("b:"), "block_id").alias("name")
        if mode == "blocks":
            tagged = found.where("size > 1").select("interval_id", "u", "v", "rho", block)
        elif mode == "blocks_and_bridges":
            tagged = found.select("interval_id", "u", "v", "rho", F.concat(F.when(F.col("size") > 1, F.lit("b:")).otherwise(F.lit("s:")), "block_id").alias("name"))
        elif mode == "blocks_and_trees":
            found = cut(found)
            single = found.where("size = 1").select("interval_id", "u", "v", "rho")
            part = graph_components(single).select("interval_id", F.col("keyword").alias("u"), F.concat(F.lit("t:"), "component").alias("name"))
            tagged = found.where("size > 1").select("interval_id", "u", "v", "rho", block).unionByName(single.join(part, ["interval_id", "u"]).select("interval_id", "u", "v", "rho", "name"))
        else:
            raise ValueError(mode)
    grouped = tagged.groupBy("interval_id", "name").agg(F.array_sort(F.flatten(F.collect_list(F.array("u", "v")))).alias("all"), F.sort_array(F.collect_list(F.struct("u", "v", "rho"))).alias("edges"))
    return grouped.select("interval_id", F.xxhash64("interval_id", "name").alias("cluster_id"), F.array_sort(F.array_distinct("all")).alias("keywords"), "edges")


def from_edges(rows, spark) -> DataFrame:
    """A small association graph from (interval, u, v) tuples, for examples and tests."""
    return spark.createDataFrame([(i, min(u, v), max(u, v), 1.0) for i, u, v in rows], "interval_id int, u string, v string, rho double")
