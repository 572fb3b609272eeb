"""Quality rules with thresholds that adapt to language and source.

Every measure of a document is a smoothed rate, (count + 1) per (size + 1), in parts per million. Its distribution in each
(language, source) is kept in a mergeable quantile sketch: counts of logarithmic buckets of relative width
``GROWTH``. Merging is addition of counts, so a hot source is pre-aggregated on the map side, the
result does not depend on partitioning, and sketches of all sources of a language (or of all
languages) are sums of the same counts. Documents that fail the base rule are not in the sketches.

The upper fence of a measure lies, on the logarithmic scale, ``reach`` times the distance from the lower quartile to
the median above the median: the side of the distribution that junk does not touch sets the scale, so up to
half of a source may be junk. Median and distance of a group are drawn towards those of its language, and these
towards those of all documents, as if ``prior`` documents more had been seen there; there is no
least size of a group. The distance of a language, and of all documents, is the mean of its groups' (sources
that differ do not widen it); no distance is less than half of the one above it, so that a source of copies
does not reject everything else. A document is rejected when the rate that its counts prove (two standard
deviations of a count below it) is above the fence.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.durable import cut
from .docstats import with_counts

GROWTH = 1.02
#: measure: (count, size)
MEASURES = {
    "symbols": ("n_symbols", "word_chars"),
    "capitals": ("n_upper", "word_chars"),
    "same_lines": ("n_dup_lines", "n_lines"),
    "same_words": ("n_repeat_words", "n_words"),
}
REACH = 6
PRIOR = 50


def base_failed(n_words: str = "n_words", n_repeat: str = "n_repeat_words"):
    return (F.col(n_words) < 50) | (F.lit(100) * F.col(n_repeat) > F.lit(50) * F.col(n_words))


def _rate(name: str):
    """The smoothed rate, that the sketches hold."""
    top, below = MEASURES[name]
    return F.expr(f"({top} + 1) * 1000000 div ({below} + 1)")


def _proven(name: str):
    """The rate that the count proves, that is held against the fence."""
    top, below = MEASURES[name]
    return F.expr(f"cast(floor(greatest({top} + 1 - 2 * sqrt({top} + 1), 0) * 1000000 / ({below} + 1)) as long)")


def sketch(measured: DataFrame) -> DataFrame:
    """(lang, source, measure, bucket, n): one summand of every group's quantile sketch."""
    each = measured.where(~base_failed()).select("lang", "source", F.explode(F.array(*[F.struct(F.lit(m).alias("measure"), _rate(m).alias("ppm")) for m in MEASURES])).alias("x"))
    return each.select("lang", "source", "x.measure", bucket_of(F.col("x.ppm")).alias("bucket")).groupBy("lang", "source", "measure", "bucket").agg(F.count("*").alias("n"))


def bucket_of(ppm):
    return F.when(ppm == 0, F.lit(0)).otherwise(F.lit(1) + F.floor(F.log(ppm.cast("double")) / math.log(GROWTH))).cast("int")


def quantiles(sketches: DataFrame, keys: list[str], tag: str) -> DataFrame:
    """(keys, measure, size, mid, low) of summed sketches, in buckets."""
    group = [*keys, "measure"]
    part = sketches.groupBy(*group, "bucket").agg(F.sum("n").alias("n"))
    run = Window.partitionBy(*group).orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0)
    summed = part.withColumns({"upto": F.sum("n").over(run), "size": F.sum("n").over(Window.partitionBy(*group))})
    at = lambda q: F.min(F.when(F.col("upto") >= F.ceil(F.col("size") * F.lit(q)), F.col("bucket"))).cast("double")
    return summed.groupBy(*group).agg(F.max("size").alias(f"{tag}_size"), at(0.5).alias(f"{tag}_mid"), at(0.25).alias(f"{tag}_low"))


def fences(sketches: DataFrame, reach: float = REACH, prior: float = PRIOR) -> DataFrame:
    """(lang, source, one fence per measure, in parts per million) of every group."""
    sketches = cut(sketches)
    drawn = lambda size, own, above: (F.col(size) * own + F.lit(float(prior)) * F.col(above)) / (F.col(size) + F.lit(float(prior)))
    own = cut(quantiles(sketches, ["lang", "source"], "g").withColumn("g_far", F.col("g_mid") - F.col("g_low")))
    usual = lambda *keys: own.groupBy(*keys, "measure").agg((F.sum(F.col("g_size") * F.col("g_far")) / F.sum("g_size")).alias("far"))
    overall = quantiles(sketches, [], "a").join(usual(), "measure").select("measure", "a_mid", F.greatest("far", F.lit(1.0)).alias("a_far"))
    spread = usual("lang").select(F.col("lang").alias("s_lang"), F.col("measure").alias("s_measure"), "far")
    by_lang = quantiles(sketches, ["lang"], "l").join(spread, F.col("lang").eqNullSafe(F.col("s_lang")) & (F.col("measure") == F.col("s_measure"))).join(overall, "measure")
    by_lang = by_lang.select(F.col("lang").alias("of_lang"), F.col("measure").alias("m"), drawn("l_size", F.col("l_mid"), "a_mid").alias("l_mid"), F.greatest(drawn("l_size", F.col("far"), "a_far"), F.col("a_far") / 2).alias("l_far"))
    groups = own.join(by_lang, F.col("lang").eqNullSafe(F.col("of_lang")) & (F.col("measure") == F.col("m")))
    mid, far = drawn("g_size", F.col("g_mid"), "l_mid"), F.greatest(drawn("g_size", F.col("g_far"), "l_far"), F.col("l_far") / 2)
    fenced = groups.select("lang", "source", "measure", F.pow(F.lit(GROWTH), mid - 0.5 + F.lit(float(reach)) * far).alias("fence"))
    return fenced.groupBy("lang", "source").agg(*[F.max(F.when(F.col("measure") == m, F.col("fence"))).alias(f"{m}_fence") for m in MEASURES])


def judged(docs: DataFrame, keep: dict[str, str], text_col: str = "text", lang_col: str = "lang", source_col: str = "source", reach: float = REACH, prior: float = PRIOR) -> DataFrame:
    """Columns ``keep`` (name: SQL type) of ``docs``, the counts, base_failed, kept, the proven rates and the fences."""
    counted = docs.withColumns({"__lang": F.col(lang_col).cast("string"), "__source": F.col(source_col).cast("string")})
    measured = cut(with_counts(counted, keep | {"__lang": "string", "__source": "string"}, text_col).withColumnsRenamed({"__lang": "lang", "__source": "source"}))
    limits = cut(fences(sketch(measured), reach, prior)).withColumnsRenamed({"lang": "g_lang", "source": "g_source"})
    met = measured.join(limits, F.col("lang").eqNullSafe(F.col("g_lang")) & F.col("source").eqNullSafe(F.col("g_source")), "left")
    within = F.lit(True)
    for m in MEASURES:
        within = within & (_proven(m) <= F.coalesce(F.col(f"{m}_fence"), F.lit(math.inf)))
    failed = base_failed()
    return met.select(*keep, "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), (~failed & within).alias("kept"), *[_proven(m).alias(f"{m}_ppm") for m in MEASURES], *[f"{m}_fence" for m in MEASURES])


def quality_verdicts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source", reach: float = REACH, prior: float = PRIOR) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_words, word_chars, n_symbols, n_dup_lines,
    n_repeat_words, base_failed, kept, then the proven rates in parts per million and their fences.

    A null or empty text has zero counts and fails the base rule (fewer than 50 words). Null
    languages and sources form groups of their own. Repeated rows are judged alike; equal buckets of a quantile fall to the
    lower one. Where no document passes the base rule there are no fences (null), and nothing to judge. Other columns
    are ignored; an empty table gives an empty result.
    """
    renamed = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(lang_col).alias("lang"), F.col(source_col).alias("source"), F.col(text_col).cast("string").alias("text"))
    return judged(renamed, {"doc_id": "long"}, reach=reach, prior=prior)
