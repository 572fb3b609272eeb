"""Maintenance as new intervals arrive, and the streaming front end."""

from __future__ import annotations

import functools

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.utils import AnalysisException

from ..operators.paths import PATH, answer, by_stability, level_step, ranked
from ..plans.durable import shared_folder

HEAPS = "itv int, node long, length int, rank int, w long, back array<struct<itv:int,node:long>>"


class HeapStore:
    """Heaps of finished intervals as one folder per interval; writing an interval again replaces it, so a
    replayed batch changes nothing."""

    def __init__(self, spark: SparkSession, folder: str, gap: int, l: int, k: int, every_length: bool = False):
        self.spark, self.folder, self.gap, self.l, self.k, self.every_length = spark, folder, gap, l, k, every_length

    def _path(self, kind: str, i: int) -> str:
        return f"{self.folder}/{kind}/interval={i}"

    def heaps(self, i: int) -> DataFrame:
        try:
            return self.spark.read.schema(HEAPS).parquet(self._path("heaps", i))
        except AnalysisException:
            return self.spark.createDataFrame([], HEAPS)

    def frontier(self, i: int) -> DataFrame:
        """The last gap + 1 intervals before ``i``."""
        return functools.reduce(DataFrame.unionByName, [self.heaps(j) for j in range(max(1, i - self.gap - 1), i)] or [self.spark.createDataFrame([], HEAPS)])

    def append_interval(self, i: int, edges: DataFrame) -> None:
        """One level-order step for the edges that end in interval ``i``."""
        longest = i - 1 if self.every_length else min(self.l, i - 1)
        new = level_step(self.frontier(i), edges.where(F.col("dst_itv") == i), i, self.k, 1, longest)
        new.select("itv", "node", "length", "rank", "w", "back").write.mode("overwrite").parquet(self._path("heaps", i))

    def append_interval_dfs(self, i: int, edges: DataFrame) -> None:
        """The depth-first form on the reversed graph: the newest interval is the source, and what a node's
        children (older nodes) have stored is folded into it."""
        k, longest = self.k, i - 1 if self.every_length else min(self.l, i - 1)
        into = edges.where(F.col("dst_itv") == i).withColumnRenamed("w", "ew")
        old = self.frontier(i).select(F.col("itv").alias("src_itv"), F.col("node").alias("src"), "length", "w", "back")
        met = into.join(old, ["src_itv", "src"], "left").select("dst_itv", "dst", "src_itv", "src", "len", "ew", "length", "w", "back")

        def fold(pdf: pd.DataFrame) -> pd.DataFrame:
            best: dict[int, set] = {}
            node = (int(pdf["dst_itv"].iloc[0]), int(pdf["dst"].iloc[0]))
            for r in pdf.itertuples():
                best.setdefault(int(r.len), set()).add((int(r.ew), (node, (int(r.src_itv), int(r.src)))))
                if r.back is not None:
                    back = tuple((int(x["itv"]), int(x["node"])) for x in r.back)
                    best.setdefault(int(r.len) + int(r.length), set()).add((int(r.ew) + int(r.w), (node, *back)))
            rows = []
            for x, paths in best.items():
                if x <= longest:
                    for rank, (w, back) in enumerate(sorted(paths, key=lambda p: (-p[0], p[1]))[:k], 1):
                        rows.append((*node, x, rank, w, [{"itv": a, "node": b} for a, b in back]))
            return pd.DataFrame(rows, columns=["itv", "node", "length", "rank", "w", "back"])

        met.groupBy("dst_itv", "dst").applyInPandas(fold, HEAPS).write.mode("overwrite").parquet(self._path("heaps", i))

    def top(self, i: int, held: DataFrame | None = None) -> DataFrame:
        """The k best of the running answer and interval ``i``; for a fixed length merging suffices."""
        new = self.heaps(i).where(F.col("length") == self.l).select("w", "length", F.reverse("back").alias("path"))
        return ranked(new if held is None else held.select("w", "length", "path").unionByName(new).distinct(), self.k)

    def rescan(self, m: int) -> DataFrame:
        """The answer from all stored heaps."""
        return answer(functools.reduce(DataFrame.unionByName, [self.heaps(i) for i in range(2, m + 1)]), self.l, self.k)

    def top_normalised(self, m: int, l_min: int) -> DataFrame:
        every = functools.reduce(DataFrame.unionByName, [self.heaps(i) for i in range(2, m + 1)])
        return by_stability(every.where(F.col("length") >= l_min).select("w", "length", F.reverse("back").alias("path")), self.k)


def replay(graph: DataFrame, folder: str, m: int, gap: int, l: int, k: int, form: str = "level", l_min: int | None = None) -> DataFrame:
    """Feed a graph interval by interval and return the last answer."""
    store = HeapStore(graph.sparkSession, folder, gap, l, k, every_length=l_min is not None)
    for i in range(2, m + 1):
        (store.append_interval if form == "level" else store.append_interval_dfs)(i, graph)
    return store.top_normalised(m, l_min) if l_min is not None else store.rescan(m)


def daily_pairs(events: DataFrame, width: str = "1 day", lateness: str = "1 day", slide: str | None = None) -> DataFrame:
    """Counts of event types per window: tumbling, or sliding with ``slide``; late rows beyond the watermark are dropped."""
    win = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", lateness).groupBy(win.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("day"), "event_type", "n", "total")


def sessions(events: DataFrame, gap: str = "6 hours", lateness: str = "1 day") -> DataFrame:
    """Posts from sessions of a user: events closer than ``gap``."""
    return events.withWatermark("ts", lateness).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("began"), "user_id", "n")


def run_available(spark: SparkSession, sf_dir: str, build, name: str, mode: str = "complete") -> DataFrame:
    """Run a streaming aggregate over the events table as a file stream until all files are read."""
    import uuid

    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    source = f"{path}*"  # a glob: a file source reads folders
    query = f"{name}_{uuid.uuid4().hex[:8]}"
    base = shared_folder(spark)
    rows = spark.readStream.schema(schema).parquet(source)
    stream = build(rows.withColumn("ts", F.col("ts").cast("timestamp"))).writeStream.format("memory").queryName(query).outputMode(mode).option("checkpointLocation", f"{base}/{query}").trigger(availableNow=True).start()
    stream.awaitTermination()
    return spark.table(query)


def each_interval(stream: DataFrame, store: HeapStore, to_edges) -> object:
    """A ``foreachBatch`` sink: each micro-batch closes intervals; ``to_edges(batch)`` gives the graph edges that end in them."""

    def close(batch: DataFrame, _batch_id: int) -> None:
        edges = to_edges(batch)
        for r in edges.select("dst_itv").distinct().orderBy("dst_itv").collect():  # a few intervals a batch
            store.append_interval(r.dst_itv, edges)

    return stream.writeStream.foreachBatch(close)


__all__ = ["HEAPS", "PATH", "HeapStore", "daily_pairs", "each_interval", "replay", "run_available", "sessions"]
