"""Heaviest paths of an exact temporal length in a layered graph.

A graph is (src_itv, src, dst_itv, dst, len, w) with 1 <= len = dst_itv - src_itv. A path's length is the
sum of its edge lengths and its weight the sum (or another monotone aggregate) of edge weights. Ties go
to the smaller node list read from the last node backwards: that order survives adding an edge at
either end. Results are (rank, w, length, path array<struct<itv, node>>)."""

from __future__ import annotations

import functools
from collections.abc import Iterable

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.durable import cut
from .affinity import edge_lists

PATH = "w long, length int, path array<struct<itv:int,node:long>>"


def _node(itv: str, node: str) -> Column:
    return F.struct(F.col(itv).cast("int").alias("itv"), F.col(node).cast("long").alias("node"))


def _joined(agg: str, w: Column, edge: Column) -> Column:
    if agg == "sum":
        return w + edge
    if agg == "min":
        return F.least(w, edge)
    if agg == "product":  # weights in units of 1e-9
        return F.floor(w.cast("double") * edge / F.lit(1e9)).cast("long")
    raise ValueError(agg)


def ranked(paths: DataFrame, k: int, by: tuple[Column, ...] | None = None) -> DataFrame:
    """The k first paths with their rank; sorts k rows a partition, not everything."""
    best = paths.orderBy(*(by or (F.desc("w"),)), F.reverse("path")).limit(k)
    order = Window.orderBy(*(by or (F.desc("w"),)), F.reverse("path"))  # k rows
    return best.withColumn("rank", F.row_number().over(order))


def all_paths(graph: DataFrame, l: int, agg: str = "sum") -> DataFrame:
    """Every path of length exactly ``l``: brute force by joins."""
    edge = graph.select("src_itv", "src", "dst_itv", "dst", "len", F.col("w").alias("ew"))
    state = graph.where(F.col("len") <= l).select("dst_itv", "dst", F.col("len").alias("length"), "w", F.array(_node("src_itv", "src"), _node("dst_itv", "dst")).alias("path"))
    done = state.where(F.col("length") == l)
    for _ in range(l - 1):
        state = state.where(F.col("length") < l).select(F.col("dst_itv").alias("src_itv"), F.col("dst").alias("src"), "length", "w", "path").join(edge, ["src_itv", "src"])
        state = state.select("dst_itv", "dst", (F.col("length") + F.col("len")).alias("length"), _joined(agg, F.col("w"), F.col("ew")).alias("w"), F.concat("path", F.array(_node("dst_itv", "dst"))).alias("path")).where(F.col("length") <= l)
        done = done.unionByName(state.where(F.col("length") == l))
    return done.select("w", F.col("length").cast("int").alias("length"), "path")


def top_brute(graph: DataFrame, l: int, k: int) -> DataFrame:
    return ranked(all_paths(graph, l), k)


# --- level order -------------------------------------------------------------------------------------


def last_interval(graph: DataFrame) -> int:
    return graph.agg(F.max("dst_itv").alias("m")).first().m or 1


def intervals(graph: DataFrame) -> list[int]:
    """Intervals in which an edge ends, ascending: as many as there are intervals, whatever the size of the graph."""
    return sorted(r.dst_itv for r in graph.select("dst_itv").distinct().collect())


def level_step(frontier: DataFrame, graph: DataFrame, i: int, k: int, shortest: int, longest: int, agg: str = "sum", prune_early: bool = True, blocks: int = 1) -> DataFrame:
    """Heaps of interval ``i`` from the heaps of the intervals before it: the k best per (node, length)."""
    into = graph.where(F.col("dst_itv") == i)
    seeds = into.select("src_itv", "src").distinct().select(F.col("src_itv").alias("itv"), F.col("src").alias("node"), F.lit(0).alias("length"), F.lit(1).alias("rank"), F.lit(None).cast("long").alias("w"), F.array(_node("src_itv", "src")).alias("back"))
    both = frontier.unionByName(seeds).withColumnsRenamed({"itv": "src_itv", "node": "src", "w": "pw", "rank": "prev_rank", "length": "prev_length"})
    met = both.join(into, ["src_itv", "src"]).withColumn("length", (F.col("prev_length") + F.col("len")).cast("int"))
    met = met.where(F.col("length").between(shortest, longest))
    weight = F.when(F.col("pw").isNull(), F.col("w")).otherwise(_joined(agg, F.col("pw"), F.col("w")))
    found = met.select(F.col("dst_itv").alias("itv"), F.col("dst").alias("node"), "length", weight.alias("w"), F.concat(F.array(_node("dst_itv", "dst")), "back").alias("back"), F.pmod(F.hash("src_itv", "src"), F.lit(blocks)).alias("block"))
    order = lambda *keys: Window.partitionBy(*keys).orderBy(F.desc("w"), "back")
    if not prune_early:  # all candidates first, then the best of them
        row = F.struct((-F.col("w")).alias("neg"), "back")
        lists = found.groupBy("itv", "node", "length").agg(F.slice(F.sort_array(F.collect_list(row)), 1, k).alias("best"))
        return lists.select("itv", "node", "length", F.posexplode("best").alias("p", "x")).select("itv", "node", "length", (F.col("p") + 1).alias("rank"), (-F.col("x.neg")).alias("w"), "x.back")
    if blocks > 1:  # one pass per block of the frontier, then the best of the blocks' best
        found = found.withColumn("r", F.row_number().over(order("block", "itv", "node", "length"))).where(F.col("r") <= k)
    best = found.withColumn("rank", F.row_number().over(order("itv", "node", "length"))).where(F.col("rank") <= k)
    return best.select("itv", "node", "length", "rank", "w", "back")


def level_heaps(graph: DataFrame, l: int, k: int, m: int | None = None, gap: int | None = None, every_length: bool = False, **options) -> DataFrame:
    """Heaps (itv, node, length, rank, w, back) of all intervals; ``back`` is the path read backwards.

    Only lengths that can still grow to ``l`` are kept, and only the last gap + 1 intervals are joined.
    With l = m - 1 this leaves one heap a node."""
    graph = cut(graph)
    m = m or last_interval(graph)
    gap = gap if gap is not None else (graph.agg(F.max("len").alias("x")).first().x or 1) - 1
    kept: dict[int, DataFrame] = {}
    for i in intervals(graph):
        shortest = 1 if every_length else max(1, l - (m - i))
        window = [kept[j] for j in range(i - gap - 1, i) if j in kept]
        frontier = functools.reduce(DataFrame.unionByName, window) if window else _no_heaps(graph)
        kept[i] = cut(level_step(frontier, graph, i, k, shortest, min(l, i - 1), **options))
    return functools.reduce(DataFrame.unionByName, kept.values()) if kept else _no_heaps(graph)


def _no_heaps(graph: DataFrame) -> DataFrame:
    return graph.sparkSession.createDataFrame([], "itv int, node long, length int, rank int, w long, back array<struct<itv:int,node:long>>")


def _no_paths(graph: DataFrame) -> DataFrame:
    return graph.sparkSession.createDataFrame([], PATH)


def answer(heaps: DataFrame, l: int, k: int) -> DataFrame:
    return ranked(heaps.where(F.col("length") == l).select("w", "length", F.reverse("back").alias("path")), k)


def top_level(graph: DataFrame, l: int, k: int, **options) -> DataFrame:
    """k heaviest paths of length l by level order."""
    return answer(level_heaps(graph, l, k, **options), l, k)


def top_level_late(graph: DataFrame, l: int, k: int) -> DataFrame:
    """Level order with back-pointers: heaps keep (previous node, length, rank) and only the k winners are
    followed back, by joins of k rows."""
    graph = cut(graph)
    m = last_interval(graph)
    gap = (graph.agg(F.max("len").alias("x")).first().x or 1) - 1
    kept = []
    empty = graph.sparkSession.createDataFrame([], "itv int, node long, length int, rank int, w long, prev_itv int, prev_node long, prev_length int, prev_rank int")
    for i in range(2, m + 1):
        into = graph.where(F.col("dst_itv") == i)
        front = functools.reduce(DataFrame.unionByName, kept[-(gap + 1) :]) if kept else empty
        front = front.select("itv", "node", "length", "rank", "w")
        seeds = into.select(F.col("src_itv").alias("itv"), F.col("src").alias("node"), F.lit(0).alias("length"), F.lit(1).alias("rank"), F.lit(0).cast("long").alias("w")).distinct()
        met = front.unionByName(seeds).withColumnsRenamed({"itv": "src_itv", "node": "src", "length": "prev_length", "rank": "prev_rank", "w": "pw"}).join(into, ["src_itv", "src"])
        met = met.withColumn("length", (F.col("prev_length") + F.col("len")).cast("int")).where(F.col("length").between(max(1, l - (m - i)), min(l, i - 1)))
        order = Window.partitionBy("dst_itv", "dst", "length").orderBy(F.desc("total"), "src_itv", "src", "prev_rank")
        best = met.withColumn("total", F.col("pw") + F.col("w")).withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
        kept.append(cut(best.select(F.col("dst_itv").alias("itv"), F.col("dst").alias("node"), "length", "rank", F.col("total").alias("w"), F.col("src_itv").alias("prev_itv"), F.col("src").alias("prev_node"), "prev_length", "prev_rank")))
    heaps = functools.reduce(DataFrame.unionByName, kept) if kept else empty
    # Of equal weights at different last nodes the tie rule needs the nodes: keep k per last node, rank at the end.
    won = heaps.where(F.col("length") == l)
    won = won.withColumn("place", F.rank().over(Window.orderBy(F.desc("w")))).where(F.col("place") <= k)
    state = won.select("w", "length", F.array(_node("itv", "node")).alias("path"), "prev_itv", "prev_node", "prev_length", "prev_rank")
    done = None
    for _ in range(l):
        state = state.withColumn("path", F.concat(F.array(_node("prev_itv", "prev_node")), "path"))
        ended = state.where("prev_length = 0").select("w", "length", "path")
        done = ended if done is None else done.unionByName(ended)
        up = heaps.select(F.col("itv").alias("prev_itv"), F.col("node").alias("prev_node"), F.col("length").alias("prev_length"), F.col("rank").alias("prev_rank"), F.col("prev_itv").alias("i2"), F.col("prev_node").alias("n2"), F.col("prev_length").alias("l2"), F.col("prev_rank").alias("r2"))
        state = state.where("prev_length > 0").join(up, ["prev_itv", "prev_node", "prev_length", "prev_rank"]).select("w", "length", "path", F.col("i2").alias("prev_itv"), F.col("n2").alias("prev_node"), F.col("l2").alias("prev_length"), F.col("r2").alias("prev_rank"))
    return ranked(_no_paths(graph) if done is None else done, k)


# --- depth first -------------------------------------------------------------------------------------


def _weakly_connected(graph: DataFrame) -> DataFrame:
    from .components import components

    label = components(graph.select(F.struct(F.col("src_itv").alias("i"), F.col("src").alias("n")).alias("a"), F.struct(F.col("dst_itv").alias("i"), F.col("dst").alias("n")).alias("b")), "a", "b")
    side = label.select(F.col("vertex.i").alias("src_itv"), F.col("vertex.n").alias("src"), F.concat_ws(":", "component.i", "component.n").alias("component"))
    return graph.join(side, ["src_itv", "src"])


def search(edges: Iterable[tuple], m: int, l: int, k: int, prune: bool = True, sort_children: bool = True, most: int = 0) -> tuple[list, dict]:
    """Depth-first search of one component with pruning; edges are (src_itv, src, dst_itv, dst, w).

    Per node: the best weight of a path of each length that ends there, and the k best paths of each
    length that start there. A node is left (and the stack's visited marks are taken back) when no
    length that it can have so far reaches the k-th weight, each missing unit counted with the
    largest edge weight. Returns the best paths (w, nodes) and counters."""
    kids: dict = {}
    nodes: set = set()
    for si, s, di, d, w in edges:
        kids.setdefault((si, s), []).append(((di, d), w))
        nodes |= {(si, s), (di, d)}
        most = max(most, w)
    if sort_children:
        for v in kids.values():
            v.sort(key=lambda c: (-c[1], c[0]))
    best_in: dict = {v: ({0: 0} if v[0] <= m - l else {}) for v in nodes}
    out: dict = {v: {0: [(0, (v,))]} for v in nodes}
    visited: set = set()
    held: list = []
    members: set = set()
    stats = {"reads": 0, "writes": 0, "prunes": 0, "max_stack": 0, "skipped_io": 0}
    key = lambda p: (-p[0], p[1][::-1])

    def offer(path):
        if path in members:
            return
        members.add(path)
        held.append(path)
        held.sort(key=key)
        if len(held) > k:
            members.discard(held.pop())

    def hopeless(v):
        if not prune or v[0] == m or len(held) < k:
            return False
        floor = held[-1][0]
        return all(best_in[v][x] + (l - x) * most < floor for x in range(max(0, l + v[0] - m), min(l, v[0] - 1) + 1) if x in best_in[v])

    def fold(child, v, w):
        span = child[0] - v[0]
        for x, paths in out[child].items():
            y = x + span
            if y > l:
                continue
            own = out[v].setdefault(y, [])
            for pw, nodes_ in paths:
                path = (pw + w, (v, *nodes_))
                if path not in own:
                    own.append(path)
                    if y == l:
                        offer(path)
            own.sort(key=key)
            del own[k:]

    roots = sorted(v for v in nodes if v[0] <= m - l)
    for root in roots:
        if root in visited:
            continue
        visited.add(root)
        stack = [(root, iter(kids.get(root, ())), None)]
        stats["reads"] += 1
        while stack:
            stats["max_stack"] = max(stats["max_stack"], len(stack))
            v, rest, _ = stack[-1]
            step = next(rest, None)
            if step is None:
                stack.pop()
                stats["writes"] += 1
                if stack:
                    fold(v, stack[-1][0], stack[-1][2])
                continue
            child, w = step
            for x, value in list(best_in[v].items()):  # raised on every arrival
                y = x + child[0] - v[0]
                if y <= l and value + w > best_in[child].get(y, -1):
                    best_in[child][y] = value + w
            if child in visited:
                fold(child, v, w)
                continue
            visited.add(child)
            stats["reads"] += 1
            if hopeless(child):
                stats["prunes"] += 1
                stats["skipped_io"] += len(stack)
                visited.discard(child)
                for u, _, _ in stack:
                    visited.discard(u)
                continue
            stack[-1] = (v, rest, w)
            stack.append((child, iter(kids.get(child, ())), None))
    return held, stats


def dfs_rows(graph: DataFrame, l: int, k: int, prune: bool = True, sort_children: bool = True) -> DataFrame:
    """Best paths of every weakly connected piece and one row of counters each (w null)."""
    graph = cut(graph)
    m = last_interval(graph)

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        found, stats = search(pdf[["src_itv", "src", "dst_itv", "dst", "w"]].itertuples(index=False, name=None), m, l, k, prune, sort_children)
        rows = [(int(w), l, [{"itv": int(i), "node": int(n)} for i, n in nodes], None) for w, nodes in found]
        rows.append((None, l, None, [int(stats[c]) for c in ("reads", "writes", "prunes", "max_stack", "skipped_io")]))
        out = pd.DataFrame(rows, columns=["w", "length", "path", "counters"])
        out["w"] = out["w"].astype("Int64")
        return out

    return _weakly_connected(graph).groupBy("component").applyInPandas(solve, f"{PATH}, counters array<long>")


def top_dfs(graph: DataFrame, l: int, k: int, prune: bool = True, sort_children: bool = True) -> DataFrame:
    return ranked(dfs_rows(graph, l, k, prune, sort_children).where("w is not null").select("w", "length", "path"), k)


def dfs_counters(graph: DataFrame, l: int, k: int, prune: bool = True, sort_children: bool = True) -> DataFrame:
    c = dfs_rows(graph, l, k, prune, sort_children).where("w is null").select("counters")
    return c.agg(*[F.sum(F.get("counters", F.lit(i))).alias(n) for i, n in enumerate(("reads", "writes", "prunes"))], F.max(F.get("counters", F.lit(3))).alias("max_stack"), F.sum(F.get("counters", F.lit(4))).alias("skipped_io"))


def top_bounded(graph: DataFrame, l: int, k: int, bound: str = "maxedge") -> DataFrame:
    """The pruning idea set at a time, for pieces that no task can hold: forward, the best weight of each
    (node, length); backward, partial suffixes whose best possible total stays below the current k-th
    weight are dropped."""
    graph = cut(graph)
    m = last_interval(graph)
    top = graph.agg(F.max("w").alias("x")).first().x or 0
    unit = top if bound == "maxedge" else 1_000_000_000
    best = cut(graph.select(F.col("src_itv").alias("itv"), F.col("src").alias("node")).distinct().where(F.col("itv") <= m - l).select("itv", "node", F.lit(0).alias("length"), F.lit(0).cast("long").alias("bw")))
    steps = best
    for i in range(2, m + 1):
        met = best.withColumnsRenamed({"itv": "src_itv", "node": "src"}).join(graph.where(F.col("dst_itv") == i), ["src_itv", "src"])
        new = met.select(F.col("dst_itv").alias("itv"), F.col("dst").alias("node"), (F.col("length") + F.col("len")).cast("int").alias("length"), (F.col("bw") + F.col("w")).alias("bw")).where(F.col("length") <= l)
        steps = cut(best.unionByName(new).groupBy("itv", "node", "length").agg(F.max("bw").alias("bw")))
        best = steps
    # The k best end points give a first lower bound: each of these weights belongs to a real path.
    ends = best.where(F.col("length") == l)
    floor = [r.bw for r in ends.orderBy(F.desc("bw")).limit(k).collect()]
    least = floor[-1] if len(floor) == k else 0
    state = ends.select("itv", "node", F.lit(0).alias("got"), F.lit(0).cast("long").alias("sw"), F.array(_node("itv", "node")).alias("path"))
    done = None
    for _ in range(l):
        met = state.withColumnsRenamed({"itv": "dst_itv", "node": "dst"}).join(graph, ["dst_itv", "dst"])
        new = met.select(F.col("src_itv").alias("itv"), F.col("src").alias("node"), (F.col("got") + F.col("len")).cast("int").alias("got"), (F.col("sw") + F.col("w")).alias("sw"), F.concat(F.array(_node("src_itv", "src")), "path").alias("path")).where(F.col("got") <= l)
        # what is missing has length l - got and ends here: its exact best weight, or the unit bound
        known = best.select("itv", "node", (F.lit(l) - F.col("length")).cast("int").alias("got"), "bw")
        new = new.join(known, ["itv", "node", "got"]).where(F.col("sw") + F.least("bw", (F.lit(l) - F.col("got")).cast("long") * F.lit(unit)) >= F.lit(least)).drop("bw")
        state = cut(new)
        full = state.where(F.col("got") == l).select(F.col("sw").alias("w"), F.col("got").alias("length"), "path")
        done = full if done is None else done.unionByName(full)
        state = state.where(F.col("got") < l)
    return ranked(done, k)


# --- threshold algorithm ---------------------------------------------------------------------------------


def _virtual_bound(next_w: dict[tuple[int, int], int], m: int) -> int | None:
    """Heaviest chain 1 -> m over interval pairs, each at its heaviest unseen weight."""
    best: dict[int, int] = {1: 0}
    for j in range(2, m + 1):
        ways = [best[i] + w for (i, t), w in next_w.items() if t == j and i in best]
        if ways:
            best[j] = max(ways)
    return best.get(m)


def top_threshold(graph: DataFrame, k: int, l: int | None = None, use_bounds: bool = True, batch_depth: int = 64, counters: dict | None = None) -> DataFrame:
    """Full paths (l = m - 1) by sorted access to the edge lists of all interval pairs.

    Each round takes the next ``batch_depth`` edges of every list, completes all full paths through them
    and keeps the k best; it stops when the k-th weight exceeds what an undiscovered path, made of
    unseen edges only, could have. With ``use_bounds`` the best prefix and suffix of every node are known: the best weights
    of k end points give a first k-th weight, and an edge, or a partial path at any step, that cannot reach the k-th
    weight is dropped, so what is held grows with the paths that can. ``counters`` receives ``probes`` (edges taken), ``joined``
    (partial paths made) and ``depth``."""
    graph = cut(graph)
    m = last_interval(graph)
    if l is not None and l != m - 1:
        raise ValueError("the threshold algorithm serves full paths only")
    lists = cut(edge_lists(graph).select("src_itv", "src", "dst_itv", "dst", "len", "w", "place"))
    heads = {(r.src_itv, r.dst_itv): r.n for r in lists.groupBy("src_itv", "dst_itv").agg(F.max("place").alias("n")).collect()}  # one row per interval pair
    before = after = None
    if use_bounds:
        node = lambda i, n, w: graph.select(F.col(i).alias("itv"), F.col(n).alias("node")).distinct().withColumn(w, F.lit(0).cast("long"))
        before, after = node("src_itv", "src", "pw").where("itv = 1"), node("dst_itv", "dst", "sw").where(F.col("itv") == m)
        for i in range(2, m + 1):
            new = before.withColumnsRenamed({"itv": "src_itv", "node": "src"}).join(graph.where(F.col("dst_itv") == i), ["src_itv", "src"]).groupBy(F.col("dst_itv").alias("itv"), F.col("dst").alias("node")).agg(F.max(F.col("pw") + F.col("w")).alias("pw"))
            before = cut(before.unionByName(new))
        for i in range(m - 1, 0, -1):
            new = after.withColumnsRenamed({"itv": "dst_itv", "node": "dst"}).join(graph.where(F.col("src_itv") == i), ["dst_itv", "dst"]).groupBy(F.col("src_itv").alias("itv"), F.col("src").alias("node")).agg(F.max(F.col("sw") + F.col("w")).alias("sw"))
            after = cut(after.unionByName(new))
    held, depth, probes, joined = None, 0, 0, 0
    kth: int | None = None
    floor = -1  # a weight that k real paths have
    if use_bounds:
        ends = [r.pw for r in before.where(F.col("itv") == m).orderBy(F.desc("pw")).limit(k).collect()]
        floor = ends[-1] if len(ends) == k else -1
    edge = graph.select("src_itv", "src", "dst_itv", "dst", F.col("w").alias("ew"))
    left, right = edge, edge
    if use_bounds:
        left = cut(edge.join(before.withColumnsRenamed({"itv": "src_itv", "node": "src"}), ["src_itv", "src"]))
        right = cut(edge.join(after.withColumnsRenamed({"itv": "dst_itv", "node": "dst"}), ["dst_itv", "dst"]))
    while True:
        taken = lists.where((F.col("place") > depth) & (F.col("place") <= depth + batch_depth)).drop("place")
        if use_bounds:
            taken = taken.join(before.withColumnsRenamed({"itv": "src_itv", "node": "src"}), ["src_itv", "src"]).join(after.withColumnsRenamed({"itv": "dst_itv", "node": "dst"}), ["dst_itv", "dst"])
            taken = taken.where(F.col("pw") + F.col("w") + F.col("sw") >= F.lit(floor)).drop("pw")
        else:
            taken = taken.withColumn("sw", F.lit(0).cast("long"))
        state = cut(taken.select(F.col("src_itv").alias("a_itv"), F.col("src").alias("a"), F.col("dst_itv").alias("b_itv"), F.col("dst").alias("b"), "w", "sw", F.array(_node("src_itv", "src"), _node("dst_itv", "dst")).alias("path")))
        probes += state.count()
        lefts = []
        for _ in range(m - 1):  # to the left until interval 1; the best suffix is that of the right end
            lefts.append(state.where("a_itv = 1").drop("sw"))
            state = state.where("a_itv > 1")
            if state.isEmpty():
                break
            more = state.join(left.withColumnsRenamed({"dst_itv": "a_itv", "dst": "a"}), ["a_itv", "a"])
            if use_bounds:
                more = more.where(F.col("pw") + F.col("ew") + F.col("w") + F.col("sw") >= F.lit(floor))
            state = cut(more.select(F.col("src_itv").alias("a_itv"), F.col("src").alias("a"), "b_itv", "b", (F.col("w") + F.col("ew")).alias("w"), "sw", F.concat(F.array(_node("src_itv", "src")), "path").alias("path")))
            joined += state.count()
        state = functools.reduce(DataFrame.unionByName, lefts)
        fulls = []
        for _ in range(m - 1):  # to the right until interval m; the prefix is complete
            fulls.append(state.where(F.col("b_itv") == m))
            state = state.where(F.col("b_itv") < m)
            if state.isEmpty():
                break
            more = state.join(right.withColumnsRenamed({"src_itv": "b_itv", "src": "b"}), ["b_itv", "b"])
            if use_bounds:
                more = more.where(F.col("w") + F.col("ew") + F.col("sw") >= F.lit(floor))
            state = cut(more.select("a_itv", "a", F.col("dst_itv").alias("b_itv"), F.col("dst").alias("b"), (F.col("w") + F.col("ew")).alias("w"), F.concat("path", F.array(_node("dst_itv", "dst"))).alias("path")))
            joined += state.count()
        full = functools.reduce(DataFrame.unionByName, fulls).select("w", F.lit(m - 1).alias("length"), "path")
        held = full if held is None else held.select("w", "length", "path").unionByName(full)
        held = cut(held.dropDuplicates(["path"]).orderBy(F.desc("w"), F.reverse("path")).limit(k))
        depth += batch_depth
        weights = [r.w for r in held.select("w").orderBy(F.desc("w")).collect()]  # k rows
        kth = weights[-1] if len(weights) == k else None
        floor = max(floor, kth if kth is not None else -1)
        next_w = {(r.src_itv, r.dst_itv): r.w for r in lists.where(F.col("place") == depth + 1).collect()}  # one row per interval pair
        bound = _virtual_bound(next_w, m)
        if all(n <= depth for n in heads.values()) or bound is None or (kth is not None and kth > bound):
            break
    if counters is not None:
        counters |= {"probes": probes, "joined": joined, "depth": depth}
    return ranked(held, k)


# --- results that share no ends --------------------------------------------------------------------------


def diverse(paths: DataFrame, k: int, kind: str = "prefix") -> DataFrame:
    """The best path of each first (``prefix``) or last (``suffix``) node, or greedily such that no two share
    a node (``nodes``, over the ranked rows of ``paths``, which must be few)."""
    if kind in ("prefix", "suffix"):
        end = F.get("path", F.lit(0)) if kind == "prefix" else F.element_at("path", -1)
        first = Window.partitionBy(end).orderBy(F.desc("w"), F.reverse("path"))
        return ranked(paths.withColumn("r", F.row_number().over(first)).where("r = 1").select("w", "length", "path"), k)
    if kind == "none":
        return ranked(paths.select("w", "length", "path"), k)

    def greedy(pdf: pd.DataFrame) -> pd.DataFrame:
        used, rows = set(), []
        for r in pdf.sort_values("rank").itertuples():
            mine = {(int(x["itv"]), int(x["node"])) for x in r.path}
            if not mine & used and len(rows) < k:
                used |= mine
                rows.append((r.w, r.length, r.path))
        return pd.DataFrame(rows, columns=["w", "length", "path"])

    return ranked(paths.groupBy(F.lit(1)).applyInPandas(greedy, PATH), k)


# --- weight per unit of length ------------------------------------------------------------------------------


def stability() -> Column:
    return F.col("w").cast("double") / F.col("length")


def by_stability(paths: DataFrame, k: int) -> DataFrame:
    return ranked(paths.withColumn("stability", stability()), k, (F.desc("stability"), F.asc("length")))


def normalised_brute(graph: DataFrame, l_min: int, k: int) -> DataFrame:
    graph = cut(graph)
    m = last_interval(graph)
    if m - 1 < l_min:
        return by_stability(_no_paths(graph), k)
    every = functools.reduce(DataFrame.unionByName, [all_paths(graph, l) for l in range(l_min, m)])
    return by_stability(every, k)


def normalised_exact(graph: DataFrame, l_min: int, k: int) -> DataFrame:
    """Exact for every k: for equal node and length a heavier path stays heavier under every suffix, so
    level order with heaps for all lengths suffices."""
    graph = cut(graph)
    heaps = level_heaps(graph, last_interval(graph) - 1, k, every_length=True)
    return by_stability(heaps.where(F.col("length") >= l_min).select("w", "length", F.reverse("back").alias("path")), k)


def reduce_path(nodes: list, weights: list[int], l_min: int) -> tuple[list, list[int]]:
    """Cut prefixes that do not help: while a prefix has at most the stability of the rest, and the rest is
    long enough, keep the rest."""
    changed = True
    while changed:
        changed = False
        for c in range(1, len(nodes) - 1):
            pre, rest = nodes[c][0] - nodes[0][0], nodes[-1][0] - nodes[c][0]
            if rest < l_min:
                break
            if sum(weights[:c]) * rest <= sum(weights[c:]) * pre:
                nodes, weights, changed = nodes[c:], weights[c:], True
                break
    return nodes, weights


def normalised_reduced(graph: DataFrame, l_min: int, k: int, backwards: bool = False) -> DataFrame:
    """All paths shorter than ``l_min`` and reduced candidates per node, level by level: exact for the best
    path; for k > 1 a list without paths that merely prolong a better one.

    ``backwards`` runs the same reduction from the newest interval to the first (the depth-first form)."""
    graph = cut(graph)
    m = last_interval(graph)
    if backwards:
        graph = cut(graph.select((F.lit(m + 1) - F.col("dst_itv")).cast("int").alias("src_itv"), F.col("dst").alias("src"), (F.lit(m + 1) - F.col("src_itv")).cast("int").alias("dst_itv"), F.col("src").alias("dst"), "len", "w"))
    schema = "itv int, node long, length int, w long, nodes array<struct<itv:int,node:long>>, weights array<long>"

    def reduced(pdf: pd.DataFrame) -> pd.DataFrame:
        rows, long_ones = [], {}
        for r in pdf.itertuples():
            nodes, weights = [(int(x["itv"]), int(x["node"])) for x in r.nodes], [int(x) for x in r.weights]
            if nodes[-1][0] - nodes[0][0] >= l_min:
                nodes, weights = reduce_path(nodes, weights, l_min)
                long_ones[tuple(nodes)] = weights
            else:
                rows.append((nodes, weights))
        names = set(long_ones)
        for nodes, weights in long_ones.items():  # a candidate that is a suffix of another one is dropped
            if any(len(o) > len(nodes) and o[-len(nodes) :] == nodes for o in names):
                continue
            rows.append((list(nodes), weights))
        out = [(n[-1][0], n[-1][1], n[-1][0] - n[0][0], sum(w), [{"itv": i, "node": v} for i, v in n], w) for n, w in rows]
        return pd.DataFrame(out, columns=["itv", "node", "length", "w", "nodes", "weights"])

    reach = graph.agg(F.max("len").alias("x")).first().x or 1
    kept, offered = [], _no_paths(graph)
    for i in range(2, m + 1):
        into = graph.where(F.col("dst_itv") == i)
        start = into.select(F.col("dst_itv").alias("itv"), F.col("dst").alias("node"), F.array(_node("src_itv", "src"), _node("dst_itv", "dst")).alias("nodes"), F.array("w").alias("weights"))
        if kept:  # the last gap + 1 intervals; what ended before them is not read again
            met = functools.reduce(DataFrame.unionByName, kept[-reach:]).select(F.col("itv").alias("src_itv"), F.col("node").alias("src"), "nodes", "weights").join(into, ["src_itv", "src"])
            start = start.unionByName(met.select(F.col("dst_itv").alias("itv"), F.col("dst").alias("node"), F.concat("nodes", F.array(_node("dst_itv", "dst"))).alias("nodes"), F.concat("weights", F.array("w")).alias("weights")))
        new = cut(start.groupBy("itv", "node").applyInPandas(reduced, schema))
        kept.append(new)
        full = new.where(F.col("length") >= l_min).select("w", "length", F.col("nodes").alias("path"))
        offered = offered.unionByName(full)
    if backwards:
        offered = offered.withColumn("path", F.transform(F.reverse("path"), lambda x: F.struct((F.lit(m + 1) - x["itv"]).cast("int").alias("itv"), x["node"].alias("node"))))
    return by_stability(offered.dropDuplicates(["path"]), k)


def flat(paths: DataFrame) -> DataFrame:
    """(rank, w, length, path) with the path as text itv:node|itv:node."""
    text = F.array_join(F.transform("path", lambda x: F.concat_ws(":", x["itv"].cast("string"), x["node"].cast("string"))), "|")
    return paths.select(F.col("rank").cast("int").alias("rank"), "w", F.col("length").cast("int").alias("length"), text.alias("path"))
