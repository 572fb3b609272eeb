"""Keyword co-occurrence per interval: presence, frequencies, pair counts.

``interval_id`` leads every key, so the graphs of all intervals are built by one plan."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.durable import cut


def presence(posts: DataFrame, tokens_col: str = "tokens") -> DataFrame:
    """(interval_id, post_id, keyword), one row per keyword of a post; no shuffle."""
    return posts.select("interval_id", "post_id", F.explode(F.array_distinct(tokens_col)).alias("keyword"))


def totals(posts: DataFrame) -> DataFrame:
    """(interval_id, n): all posts, also those without a keyword."""
    return posts.groupBy("interval_id").agg(F.count_distinct("post_id").alias("n"))


def doc_freq(p: DataFrame, min_df: int = 1) -> DataFrame:
    counted = p.groupBy("interval_id", "keyword").agg(F.count("*").alias("df"))
    return counted.where(F.col("df") >= min_df) if min_df > 1 else counted


#: Keywords of all intervals up to which the dictionary is broadcast (some 50 bytes each).
VOCABULARY = 1_000_000
_LOW = (1 << 32) - 1


def dictionary(p: DataFrame, min_df: int = 1) -> DataFrame:
    """(interval_id, keyword, df, id): keywords that ``min_df`` posts of their interval have, numbered in their order.

    The numbers are fixed by the keywords, so a lost executor cannot change them. Up to ``VOCABULARY`` rows the table is
    marked for broadcast; a larger one is joined by exchange."""
    order = Window.partitionBy("interval_id").orderBy("keyword")
    told = cut(doc_freq(p, min_df).withColumn("id", F.row_number().over(order).cast("long")))
    return F.broadcast(told) if told.count() <= VOCABULARY else told


def marked_pairs(p: DataFrame, strategy: str = "emit", min_df: int = 1, include_diagonal: bool = False, min_rho: float | None = None, n: DataFrame | None = None) -> DataFrame:
    """(interval_id, u, v, co, du, dv) with u < v (u = v on the diagonal): pair counts with both document frequencies.

    Keywords are numbers until the end: a pair is one long, its two frequencies ride along as another, and the
    pair table is exchanged once, after equal pairs are added up on the map side. Filters on the counts run before the
    numbers are turned back into keywords.

    ``emit`` sorts the keywords of a post and emits its pairs, keyword by keyword, so that a long post is never one
    row of all its pairs. ``join`` is the equi self join on the post. ``band`` emits only pairs whose
    marginals can reach ``min_rho``: with A(u) <= A(v) the correlation is largest when A(uv) = A(u), so
    odds(v) / odds(u) must stay below 1 / min_rho^2."""
    words = dictionary(p, min_df)
    rows = p.join(words, ["interval_id", "keyword"]).select("interval_id", "post_id", F.shiftleft("id", 32).bitwiseOR(F.col("df")).alias("k"))
    low = lambda c: c.bitwiseAND(F.lit(_LOW))
    order = (F.col("a") <= F.col("b")) if include_diagonal else (F.col("a") < F.col("b"))
    if strategy == "join":
        made = rows.withColumnRenamed("k", "a").join(rows.withColumnRenamed("k", "b"), ["interval_id", "post_id"]).where(order)
    elif strategy in ("emit", "band"):
        first = F.lit(1 if include_diagonal else 2)
        lists = rows.groupBy("interval_id", "post_id").agg(F.array_sort(F.collect_list("k")).alias("ks"))
        each = lists.select("interval_id", "ks", F.posexplode("ks").alias("i", "a"))
        made = each.select("interval_id", "a", F.explode(F.slice("ks", F.col("i") + first, F.size("ks"))).alias("b"))
        if strategy == "band":
            if min_rho is None or n is None:
                raise ValueError("band needs min_rho and the totals n")
            odds = lambda c: low(F.col(c)) / F.greatest(F.col("n") - low(F.col(c)), F.lit(0.5))
            made = made.join(F.broadcast(n), "interval_id")  # one row per interval
            made = made.where(F.greatest(odds("a"), odds("b")) < F.lit(1 / min_rho**2) * F.least(odds("a"), odds("b")))
    else:
        raise ValueError(strategy)
    high = lambda c: F.shiftright(c, 32)
    pair = F.shiftleft(high("a"), 32).bitwiseOR(high("b"))
    both = F.shiftleft(low(F.col("a")), 32).bitwiseOR(low(F.col("b")))
    counted = made.select("interval_id", pair.alias("pair"), both.alias("dfs")).groupBy("interval_id", "pair").agg(F.count("*").alias("co"), F.first("dfs").alias("dfs"))
    told = counted.select("interval_id", high("pair").alias("iu"), low(F.col("pair")).alias("iv"), "co", high("dfs").alias("du"), low(F.col("dfs")).alias("dv"))
    name = lambda i, c: words.select("interval_id", F.col("id").alias(i), F.col("keyword").alias(c))
    return told.join(name("iu", "u"), ["interval_id", "iu"]).join(name("iv", "v"), ["interval_id", "iv"]).select("interval_id", "u", "v", "co", "du", "dv")


def pairs(p: DataFrame, strategy: str = "emit", min_df: int = 1, include_diagonal: bool = False, min_rho: float | None = None, n: DataFrame | None = None) -> DataFrame:
    """(interval_id, u, v, co) of :func:`marked_pairs`; on the diagonal co is the document frequency."""
    return marked_pairs(p, strategy, min_df, include_diagonal, min_rho, n).drop("du", "dv")


def estimate_pairs(p: DataFrame) -> DataFrame:
    """(interval_id, emitted): how many pairs ``emit`` would produce, from keyword counts only."""
    each = p.groupBy("interval_id", "post_id").agg(F.count("*").alias("w"))
    return each.groupBy("interval_id").agg(F.sum(F.expr("w * (w - 1) div 2")).alias("emitted"))


def burst(p: DataFrame, r: int = 3) -> DataFrame:
    """Document frequency over its mean in the previous ``r`` intervals in which the keyword occurs."""
    before = Window.partitionBy("keyword").orderBy("interval_id").rowsBetween(-r, -1)
    return doc_freq(p).withColumn("before", F.avg("df").over(before)).select("interval_id", "keyword", "df", F.round(F.col("df") / F.col("before"), 6).alias("burst"))
