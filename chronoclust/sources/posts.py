"""Adapters from tables to ``posts``: (interval_id, post_id, text or tags).

Tables without a time column take their interval from an id (documented choice of each adapter)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import strip_html


#: Languages with a run of intervals of their own, others sharing the first; distance between runs, beyond any gap in use.
LANGUAGES, RUNS = ("en", "fr", "de", "es"), 100


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _by_range(df: DataFrame, id_col: str, m: int) -> DataFrame:
    """Equal ranges of the id: floor(id * m / (max id + 1)); the maximum comes from one aggregate of one column."""
    top = df.agg(F.max(id_col).alias("top")).first().top
    return df.withColumn("interval_id", F.floor(F.col(id_col) * F.lit(m) / F.lit((top or 0) + 1)).cast("int"))


def posts_from_documents(spark: SparkSession, sf_dir: str, m: int = 7, by: str = "range", lang: str | None = None) -> DataFrame:
    """``by`` = "language" makes a run of ``m`` range intervals for each language (numbered apart, see :data:`RUNS`), so that the
    graph of an interval is of one language; all rows are read."""
    docs = table(spark, sf_dir, "documents")
    if by == "language":
        number = F.coalesce(F.array_position(F.array(*[F.lit(x) for x in LANGUAGES]), F.col("lang")), F.lit(0)).cast("int")
        docs = _by_range(docs, "doc_id", m).withColumn("interval_id", F.col("interval_id") + number * RUNS)
    elif by == "range":
        docs = _by_range(docs, "doc_id", m)
    elif by == "source":
        docs = docs.withColumn("interval_id", F.regexp_extract("source", r"(\d+)", 1).cast("int"))
    elif by == "mod":
        docs = docs.withColumn("interval_id", (F.col("doc_id") % m).cast("int"))
    else:
        raise ValueError(by)
    docs = docs.where(F.col("lang") == lang) if lang else docs
    return docs.select("interval_id", F.col("doc_id").alias("post_id"), "text")


def posts_from_pages(spark: SparkSession, sf_dir: str, m: int = 4) -> DataFrame:
    return _by_range(table(spark, sf_dir, "pages"), "page_id", m).select("interval_id", F.col("page_id").alias("post_id"), strip_html(F.col("html")).alias("text"))


def posts_from_conversations(spark: SparkSession, sf_dir: str, m: int = 4, unit: str = "turn") -> DataFrame:
    rows = table(spark, sf_dir, "conversations").withColumn("interval_id", (F.col("conv_id") % m).cast("int"))
    if unit == "turn":
        return rows.select("interval_id", (F.col("conv_id") * 1000 + F.col("turn")).alias("post_id"), "text")
    return rows.groupBy("interval_id", F.col("conv_id").alias("post_id")).agg(F.array_join(F.collect_list("text"), " ").alias("text"))


def posts_from_orders(spark: SparkSession, sf_dir: str, width: str = "year", tags: str = "partkey") -> DataFrame:
    """Tags instead of words: the parts of an order, in the year (or month) of the order."""
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate")
    number = F.year("o_orderdate") if width == "year" else F.year("o_orderdate") * 12 + F.month("o_orderdate") - 1
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    if tags == "partkey":
        tagged = lines.select("l_orderkey", F.col("l_partkey").cast("string").alias("tag"))
    else:
        part = table(spark, sf_dir, "part").select("p_partkey", F.concat_ws(" ", "p_name", "p_type", "p_brand").alias("words"))
        tagged = lines.join(part, F.col("l_partkey") == F.col("p_partkey")).select("l_orderkey", F.explode(F.split(F.lower("words"), " ")).alias("tag"))
    return orders.join(tagged, F.col("o_orderkey") == F.col("l_orderkey")).select(number.cast("int").alias("interval_id"), F.col("o_orderkey").alias("post_id"), F.col("tag").alias("keyword")).distinct()


def posts_from_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(interval_id = day of the month series, post_id = user, keyword = event type)."""
    e = table(spark, sf_dir, "events")
    return e.select(F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date")).alias("interval_id"), F.col("user_id").alias("post_id"), F.col("event_type").alias("keyword")).distinct()


def posts_from_benchmark(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "benchmark").select(F.lit(0).alias("interval_id"), F.col("item_id").alias("post_id"), "text")


def graph_from_lineitem(spark: SparkSession, sf_dir: str, n: int, m: int, g: int, d: int) -> DataFrame:
    """A layered graph from integer hashes of line items: (src_itv, src, dst_itv, dst, len, w in 1e-6)."""
    rows = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")
    edges = rows.select(
        (F.lit(1) + F.col("l_orderkey") % (m - 1)).cast("int").alias("src_itv"),
        F.expr(f"(l_suppkey * 31 + l_orderkey div 7) % {n}").alias("src"),
        (F.col("l_linenumber") % (g + 1) + 1).cast("int").alias("len"),
        (F.col("l_partkey") % n).alias("dst"),
        ((F.col("l_orderkey") * 7919 + F.col("l_partkey") * 104729 + F.col("l_linenumber") * 15485863) % 1000000 + 1).alias("w"),
    ).where(F.col("src_itv") + F.col("len") <= m)
    edges = edges.groupBy("src_itv", "src", "len", "dst").agg(F.min("w").alias("w"))
    from pyspark.sql import Window

    turn = Window.partitionBy("src_itv", "src", "len").orderBy((F.col("dst") * 2654435761 + F.col("src") * 40503) % 1000003, "dst")
    kept = edges.withColumn("k", F.row_number().over(turn)).where(F.col("k") <= F.lit(1) + (F.col("src") * 7 + F.col("src_itv") * 13) % (2 * d))
    return kept.select("src_itv", "src", (F.col("src_itv") + F.col("len")).alias("dst_itv"), "dst", "len", "w")


def layered_graph(spark: SparkSession, n: int, m: int, d: int, g: int, seed: int = 1, partitions: int | None = None) -> DataFrame:
    """Random layered graph from ``spark.range`` and hashes of ids: the same for any partitioning.

    Each node of an interval has 1..2d out-edges to each interval at distance 1..g+1, with random
    targets and uniform weights in (0, 1] (units of 1e-9)."""
    nodes = spark.range(0, n * (m - 1), 1, partitions) if partitions else spark.range(n * (m - 1))
    nodes = nodes.select((F.floor(F.col("id") / n) + 1).cast("int").alias("src_itv"), (F.col("id") % n).alias("src"))
    h = lambda *c: F.abs(F.xxhash64(F.lit(seed), *c) % F.lit(2**53))
    hops = nodes.select("*", F.explode(F.sequence(F.lit(1), F.lit(g + 1))).alias("len")).where(F.col("src_itv") + F.col("len") <= m)
    degree = F.lit(1) + h(F.lit("degree"), "src_itv", "src", "len") % (2 * d)
    picks = hops.select("*", F.explode(F.sequence(F.lit(1).cast("long"), degree)).alias("e"))
    picks = picks.select("src_itv", "src", "len", (h(F.lit("target"), "src_itv", "src", "len", "e") % n).alias("dst"), (h(F.lit("weight"), "src_itv", "src", "len", "e") % 1_000_000_000 + 1).alias("w"))
    return picks.groupBy("src_itv", "src", "len", "dst").agg(F.min("w").alias("w")).select("src_itv", "src", (F.col("src_itv") + F.col("len")).alias("dst_itv"), "dst", "len", "w")
