"""Significance and strength of keyword pairs, and pruning."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Critical values of chi-square with one degree of freedom.
CRITICAL = {0.90: 2.706, 0.95: 3.841, 0.99: 6.635}


def _d(c: str) -> Column:
    return F.col(c).cast("double")


def with_marginals(pairs: DataFrame, df: DataFrame, n: DataFrame) -> DataFrame:
    """pairs + du, dv, n. Totals have one row per interval and are broadcast."""
    u = df.select("interval_id", F.col("keyword").alias("u"), F.col("df").alias("du"))
    v = df.select("interval_id", F.col("keyword").alias("v"), F.col("df").alias("dv"))
    return pairs.join(u, ["interval_id", "u"]).join(v, ["interval_id", "v"]).join(F.broadcast(n), "interval_id").select("interval_id", "u", "v", "co", "du", "dv", "n")


def chi_square(form: str = "closed") -> Column:
    """Chi-square of the 2x2 table; null when a marginal is 0 or n."""
    a, b, c, n = _d("du"), _d("dv"), _d("co"), _d("n")
    if form == "closed":
        q, z = n * c - a * b, a * b * (n - a) * (n - b)
        return F.when(z > 0, n * q * q / z)
    cells = ((c, a * b / n), (b - c, (n - a) * b / n), (a - c, a * (n - b) / n), (n - a - b + c, (n - a) * (n - b) / n))
    total = F.lit(0.0)
    for seen, expected in cells:
        total = total + F.try_divide((seen - expected) * (seen - expected), expected)
    return total


def rho() -> Column:
    """Correlation of the two presence indicators from counts; null when a marginal is 0 or n."""
    a, b, c, n = _d("du"), _d("dv"), _d("co"), _d("n")
    z = a * b * (n - a) * (n - b)
    return F.when(z > 0, (n * c - a * b) / F.sqrt(z))


def score(marked: DataFrame, form: str = "closed") -> DataFrame:
    return marked.withColumns({"chi2": chi_square(form), "rho": rho()})


def rho_moments(p: DataFrame, posts: DataFrame, pairs: DataFrame) -> DataFrame:
    """Correlation as a moment of 0/1 columns, for the given pairs: a check on :func:`rho`."""
    both = pairs.select("interval_id", "u", "v").join(posts.select("interval_id", "post_id").distinct(), "interval_id")
    mark = lambda c, out: p.select("interval_id", "post_id", F.col("keyword").alias(c), F.lit(1.0).alias(out))
    both = both.join(mark("u", "x"), ["interval_id", "post_id", "u"], "left").join(mark("v", "y"), ["interval_id", "post_id", "v"], "left")
    return both.groupBy("interval_id", "u", "v").agg(F.corr(F.coalesce("x", F.lit(0.0)), F.coalesce("y", F.lit(0.0))).alias("rho"))


def prune(scored: DataFrame, min_chi2: float | None = 3.84, min_rho: float | None = 0.2, confidence: float | None = None, min_expected: float = 0.0) -> DataFrame:
    """Strictly above both thresholds; ``confidence`` looks up the chi-square threshold."""
    limit = CRITICAL[confidence] if confidence is not None else min_chi2
    out = scored.where(F.col("chi2").isNotNull())
    out = out.where(F.col("chi2") > limit) if limit is not None else out
    out = out.where(F.col("rho") > min_rho) if min_rho is not None else out
    return out.where(_d("du") * _d("dv") >= F.lit(min_expected) * _d("n")) if min_expected else out


def fused_filter(scored: DataFrame, min_chi2: float = 3.84, min_rho: float = 0.2) -> DataFrame:
    """Both tests as one predicate, because chi2 = n * rho^2 (rho > 0)."""
    return scored.where(F.col("rho") > F.greatest(F.lit(min_rho), F.sqrt(F.lit(min_chi2) / _d("n"))))


def least_co(min_rho: float) -> Column:
    """The co-occurrence count that a pair must exceed to reach ``min_rho``."""
    a, b, n = _d("du"), _d("dv"), _d("n")
    return (a * b + F.lit(min_rho) * F.sqrt(a * (n - a) * b * (n - b))) / n


def rho_sweep(scored: DataFrame, grid: tuple[float, ...] = (0.1, 0.2, 0.3, 0.4, 0.5, 0.6, 0.7, 0.8), min_chi2: float = 3.84) -> DataFrame:
    """(interval_id, edges at each threshold) in one pass."""
    return scored.where(F.col("chi2") > min_chi2).groupBy("interval_id").agg(*[F.count_if(F.col("rho") > t).alias(f"edges_{int(t * 100)}") for t in grid])


def vertex_sweep(scored: DataFrame, grid: tuple[float, ...] = (0.1, 0.2, 0.3, 0.4, 0.5, 0.6, 0.7, 0.8), min_chi2: float = 3.84) -> DataFrame:
    """(interval_id, keywords with an edge at each threshold): a keyword stays as long as its strongest edge does."""
    ends = scored.where(F.col("chi2") > min_chi2).select("interval_id", F.explode(F.array("u", "v")).alias("k"), "rho")
    strongest = ends.groupBy("interval_id", "k").agg(F.max("rho").alias("rho"))
    return strongest.groupBy("interval_id").agg(*[F.count_if(F.col("rho") > t).alias(f"vertices_{int(t * 100)}") for t in grid])


def graph_size(assoc: DataFrame) -> DataFrame:
    """(interval_id, vertices, edges); a null interval holds the totals over all intervals."""
    return degree_size(assoc.select("interval_id", F.explode(F.array("u", "v")).alias("k"), F.lit(1).cast("long").alias("degree")))


def degree_size(parts: DataFrame) -> DataFrame:
    """:func:`graph_size` from (interval_id, k, degree), several rows per keyword k."""
    ends = parts.groupBy("interval_id", "k").agg(F.sum("degree").alias("degree"))
    both = ends.groupBy("interval_id").agg(F.count("*").alias("vertices"), F.expr("sum(degree) div 2").alias("edges"))
    return both.rollup("interval_id").agg(F.sum("vertices").alias("vertices"), F.sum("edges").alias("edges"))


def level_counts(profiles: DataFrame) -> DataFrame:
    """(interval_id, pairs above each critical value) from (interval_id, du, dv, co, n, pairs): pairs of equal counts score alike."""
    above = lambda v: F.sum(F.when(F.col("chi2") > v, F.col("pairs")).otherwise(F.lit(0)))
    return score(profiles).groupBy("interval_id").agg(*[above(v).alias(f"at_{int(c * 100)}") for c, v in CRITICAL.items()])
