"""Benchmark decontamination by spaced-seed hashing, with DataFrame functions only.

A mask is a fixed 0/1 pattern over consecutive words; a seed is the hash of the words at its ones.
Words at the zeros may differ, so a seed survives substitutions that break every contiguous n-gram.
Seeds of the benchmark are hashed once; each document keeps the positions where one of its own seeds
is among them. Around each hit the document is laid beside the item without gaps, and the best run
(match +1, substitution -penalty) decides: an exact passage and one with some words replaced both
score high.

Documents are not shuffled: positions are generated and tested within one compiled stage, against a
set whose size is checked first (``inline_seeds``). A larger benchmark takes the join path, which joins the seeds of
all positions.
"""

from __future__ import annotations

import functools

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .columns import once

MASKS = ("111011001", "110100111", "1010111011")
PENALTY = 2
LEAST = 9
SHARE = 60
INLINE_SEEDS = 200_000
#: Words of all items together (8 bytes each) up to which they are broadcast to the hits.
ITEM_WORDS = 2_000_000
#: Least words of an item that is searched.
SHORT = 5


def _hashes(text: Column) -> Column:
    words = F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), "[\\x20\\x09-\\x0D]+"), "")
    return F.transform(words, lambda w: F.xxhash64(w))


def _seed(hashes: str, at: Column, mask: str, number: int) -> Column:
    return F.xxhash64(F.lit(number), *[F.get(F.col(hashes), at + F.lit(i)) for i, bit in enumerate(mask) if bit == "1"])


def benchmark_items(benchmark: DataFrame, item_id: str = "item_id", text_col: str = "text") -> DataFrame:
    """(item_id, item): the word hashes of each item that has a word."""
    items = benchmark.select(F.col(item_id).cast("long").alias("item_id"), _hashes(F.col(text_col)).alias("item"))
    return items.where(F.size("item") > 0).distinct()


def patterns(masks: tuple[str, ...], lengths: list[int]) -> list[str]:
    """The masks, and for each length of an item that is too short for them one of ones only."""
    return [*masks, *("1" * n for n in sorted(lengths))]


def benchmark_seeds(items: DataFrame, masks: tuple[str, ...] = MASKS, lengths: list[int] | None = None) -> DataFrame:
    """(item_id, size, at, seed): one row per mask and position; a short item has one seed, of all its words."""
    parts = []
    for k, mask in enumerate(patterns(masks, lengths or [])):
        mine = items.where(F.size("item") >= len(mask) if k < len(masks) else F.size("item") == len(mask))
        placed = mine.select("item_id", F.size("item").alias("size"), "item", F.explode(F.sequence(F.lit(0), F.size("item") - F.lit(len(mask)))).alias("at"))
        parts.append(placed.select("item_id", "size", "at", _seed("item", F.col("at"), mask, k).alias("seed")))
    return functools.reduce(DataFrame.unionByName, parts)


def _best_run(same: Column, penalty: int) -> Column:
    """(score, matches) of the best-scoring run of an array of matches."""
    zero = F.struct(*[F.lit(0).alias(n) for n in ("run", "hits", "score", "matches")])

    def step(a: Column, equal: Column) -> Column:
        run = F.greatest(a["run"] + F.when(equal, F.lit(1)).otherwise(F.lit(-penalty)), F.lit(0))
        hits = F.when(run == 0, F.lit(0)).otherwise(a["hits"] + equal.cast("int"))
        return F.struct(run.alias("run"), hits.alias("hits"), F.greatest(a["score"], run).alias("score"), F.when(run > a["score"], hits).otherwise(a["matches"]).alias("matches"))

    return F.aggregate(same, zero, step)


def contaminated(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_id: str = "item_id", masks: tuple[str, ...] = MASKS, penalty: int = PENALTY, least: int = LEAST, share: int = SHARE, inline_seeds: int = INLINE_SEEDS) -> DataFrame:
    """(doc_id, item_id, score, matches, at_word): documents that hold a passage of a benchmark item.

    A pair is reported when its best run scores at least ``min(least, share % of the item's words)``;
    at_word is where the laid item begins in the document (negative if the document starts inside it).
    Items with fewer words than the shortest mask are searched whole, from ``SHORT`` words on; shorter ones are
    ordinary phrases and are not searched. Null, empty and short texts give no seeds and are clean. Rows that
    share an id (null included) are reported together; items that share an id likewise. Of equally good places the
    first counts. Other columns are ignored; empty tables give an empty result.

    What is sent to every task is the seeds (item, size, position, hash: 28 bytes each), at most ``inline_seeds`` of
    them; the items themselves are joined to the hits, and broadcast only up to ``ITEM_WORDS`` words in all.
    """
    span = min(map(len, masks))
    items = benchmark_items(benchmark, item_id, "text" if text_col not in benchmark.columns else text_col)
    sized = items.agg(F.coalesce(F.sum(F.size("item")), F.lit(0)).alias("words"), F.coalesce(F.max(F.size("item")), F.lit(0)).alias("longest"), F.collect_set(F.when(F.size("item").between(SHORT, span - 1), F.size("item"))).alias("lengths")).first()
    longest, tests_of = sized.longest, patterns(masks, sized.lengths)
    seeds = benchmark_seeds(items, masks, sized.lengths)
    n = seeds.select("seed").distinct().count()
    hashed = once(docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")), "words", _hashes(F.col("text"))).select("doc_id", "words")
    if n == 0:
        return hashed.where("false").select("doc_id", F.lit(0).cast("long").alias("item_id"), F.lit(0).alias("score"), F.lit(0).alias("matches"), F.lit(0).alias("at_word"))
    least_words = min(map(len, tests_of))
    places = F.when(F.size("words") >= least_words, F.sequence(F.lit(0), F.size("words") - F.lit(least_words))).otherwise(F.array().cast("array<int>"))
    placed = hashed.select("doc_id", "words", F.explode(places).alias("p"))
    if n <= inline_seeds:
        wanted = ",".join(f"CAST('{r.seed}' AS BIGINT)" if r.seed == -(2**63) else f"{r.seed}L" for r in seeds.select("seed").distinct().collect())
        tests = [f"xxhash64({k}, " + ", ".join(f"get(words, p + {i})" for i, bit in enumerate(m) if bit == "1") + f") IN ({wanted})" for k, m in enumerate(tests_of)]
        placed = placed.where(F.expr(" OR ".join(tests)))
    near = placed.select("doc_id", F.col("p").alias("at"), F.greatest(F.col("p") - F.lit(longest), F.lit(0)).alias("first"), "words")
    near = near.select("doc_id", "at", "first", F.slice("words", F.col("first") + F.lit(1), F.lit(2 * longest)).alias("around"))
    keyed = near.select("doc_id", "at", "first", "around", F.explode(F.array(*[_seed("around", F.col("at") - F.col("first"), m, k) for k, m in enumerate(tests_of)])).alias("seed"))
    side = seeds.withColumnRenamed("at", "item_at")
    met = keyed.join(F.broadcast(side) if n <= inline_seeds else side, "seed")
    met = met.select("doc_id", "item_id", "size", "around", (F.col("at") - F.col("item_at")).alias("at_word"), (F.col("at") - F.col("item_at") - F.col("first")).alias("shift"))
    texts = items.withColumn("size", F.size("item"))
    met = met.join(F.broadcast(texts) if sized.words <= ITEM_WORDS else texts, ["item_id", "size"]).drop("size")
    met = once(met, "same", F.transform(F.sequence(F.lit(0), F.size("item") - F.lit(1)), lambda j: F.coalesce((j + F.col("shift") >= 0) & (F.get(F.col("around"), F.greatest(j + F.col("shift"), F.lit(0))) == F.get(F.col("item"), j)), F.lit(False))))
    runs = once(met, "best", _best_run(F.col("same"), penalty))
    asked = F.when(F.size("item") < span, F.size("item")).otherwise(F.least(F.lit(least), F.ceil(F.size("item") * F.lit(share) / 100)))
    hit = runs.where(F.col("best.score") >= asked)
    top = hit.groupBy("doc_id", "item_id").agg(F.max(F.struct("best.score", "best.matches", (-F.col("at_word")).alias("back"))).alias("b"))
    return top.select("doc_id", "item_id", "b.score", "b.matches", (-F.col("b.back")).alias("at_word"))
