"""Intervals, tokens, stop words and stems."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Short stop lists for languages without a built-in one in use here.
STOP_WORDS = {
    "en": "a an and are as at be by for from has he in is it its of on or that the this to was were will with".split(),
    "fr": "au aux avec ce de des du elle en est et il la le les ne pas par pour qui que sur un une".split(),
    "de": "als am auf aus das dem den der des die ein eine für ich im in ist mit nicht sich und von zu".split(),
    "es": "al como con de del el en es la las lo los más no para por que se su un una y".split(),
}


def assign_intervals(df: DataFrame, ts_col: str, width_seconds: int, origin: str = "1970-01-01") -> DataFrame:
    """Add ``interval_id``: whole steps of ``width_seconds`` since ``origin`` (UTC). A null time gives null."""
    micros = F.unix_micros(F.col(ts_col).cast("timestamp")) - F.unix_micros(F.to_timestamp(F.lit(origin)))
    return df.withColumn("interval_id", F.floor(micros / F.lit(width_seconds * 1_000_000)).cast("int"))


def empty_intervals(posts: DataFrame) -> DataFrame:
    """Interval ids between the first and the last that have no post."""
    ends = posts.agg(F.min("interval_id").alias("a"), F.max("interval_id").alias("b")).where("a is not null")
    return ends.select(F.explode(F.sequence("a", "b")).alias("interval_id")).join(posts.select("interval_id").distinct(), "interval_id", "left_anti")


def tokenize(df: DataFrame, text_col: str = "text", pattern: str = r"\p{L}+", min_len: int = 1) -> DataFrame:
    """Add ``tokens``: matches of ``pattern`` in the lower-cased text with at least ``min_len`` letters."""
    found = F.regexp_extract_all(F.lower(F.coalesce(F.col(text_col), F.lit(""))), F.lit(pattern), 0)
    return df.withColumn("tokens", F.filter(found, lambda t: F.length(t) >= min_len))


def remove_stopwords(df: DataFrame, langs: tuple[str, ...] = ("en",), extra: tuple[str, ...] = ()) -> DataFrame:
    """Distinct tokens that are on none of the lists."""
    words = sorted({w for lang in langs for w in STOP_WORDS[lang]} | set(extra))
    return df.withColumn("tokens", F.array_except("tokens", F.array(*[F.lit(w) for w in words])))


def light_stem(word: Column) -> Column:
    """Plural rule in built-in functions: -ies to -y, -sses to -ss, a single final -s is dropped."""
    return (
        F.when(F.length(word) <= 3, word)
        .when(word.rlike("[^aeiou]ies$"), F.regexp_replace(word, "ies$", "y"))
        .when(word.endswith("sses"), F.regexp_replace(word, "es$", ""))
        .when(word.rlike("[^su]s$"), F.regexp_replace(word, "s$", ""))
        .otherwise(word)
    )


_VOWELS = set("aeiou")


def _consonant(w: str, i: int) -> bool:
    return w[i] not in _VOWELS and not (w[i] == "y" and i > 0 and _consonant(w, i - 1))


def _measure(stem: str) -> int:
    kinds = "".join("c" if _consonant(stem, i) else "v" for i in range(len(stem)))
    return sum(1 for i in range(1, len(kinds)) if kinds[i - 1 : i + 1] == "vc")


def _has_vowel(stem: str) -> bool:
    return any(not _consonant(stem, i) for i in range(len(stem)))


def _cvc(w: str) -> bool:
    return len(w) > 2 and _consonant(w, len(w) - 1) and not _consonant(w, len(w) - 2) and _consonant(w, len(w) - 3) and w[-1] not in "wxy"


#: Suffix tables of the published stemming rules (steps 2 to 4).
_STEP2 = "ational:ate tional:tion enci:ence anci:ance izer:ize abli:able alli:al entli:ent eli:e ousli:ous ization:ize ation:ate ator:ate alism:al iveness:ive fulness:ful ousness:ous aliti:al iviti:ive biliti:ble"
_STEP3 = "icate:ic ative: alize:al iciti:ic ical:ic ful: ness:"
_STEP4 = "al ance ence er ic able ible ant ement ment ent ion ou ism ate iti ous ive ize"


def porter(w: str) -> str:
    """Suffix stripping by the published five-step rules."""
    if len(w) <= 2 or not w.isascii():
        return w
    for end, put in (("sses", "ss"), ("ies", "i"), ("ss", "ss"), ("s", "")):
        if w.endswith(end):
            w = w[: len(w) - len(end)] + put
            break
    if w.endswith("eed"):
        w = w[:-1] if _measure(w[:-3]) > 0 else w
    else:
        for end in ("ed", "ing"):
            if w.endswith(end) and _has_vowel(w[: -len(end)]):
                w = w[: -len(end)]
                if w.endswith(("at", "bl", "iz")):
                    w += "e"
                elif len(w) > 1 and w[-1] == w[-2] and _consonant(w, len(w) - 1) and w[-1] not in "lsz":
                    w = w[:-1]
                elif _measure(w) == 1 and _cvc(w):
                    w += "e"
                break
    if w.endswith("y") and _has_vowel(w[:-1]):
        w = w[:-1] + "i"
    for table in (_STEP2, _STEP3):
        for rule in sorted(table.split(), key=lambda r: -len(r.split(":")[0])):
            end, put = rule.split(":")
            if w.endswith(end):
                w = w[: len(w) - len(end)] + put if _measure(w[: len(w) - len(end)]) > 0 else w
                break
    for end in sorted(_STEP4.split(), key=lambda e: -len(e)):
        if w.endswith(end):
            stem = w[: len(w) - len(end)]
            if _measure(stem) > 1 and (end != "ion" or stem.endswith(("s", "t"))):
                w = stem
            break
    if w.endswith("e"):
        stem = w[:-1]
        if _measure(stem) > 1 or (_measure(stem) == 1 and not _cvc(stem)):
            w = stem
    if w.endswith("ll") and _measure(w) > 1:
        w = w[:-1]
    return w


def stem(presence: DataFrame, kind: str = "light", col: str = "keyword") -> DataFrame:
    """Stem a keyword column. ``porter`` runs on the distinct vocabulary only, in Arrow batches, and is joined back."""
    if kind == "none":
        return presence
    if kind == "light":
        return presence.withColumn(col, light_stem(F.col(col))).distinct()
    if kind != "porter":
        raise ValueError(kind)

    @F.pandas_udf("string")
    def stemmed(words: pd.Series) -> pd.Series:
        return words.map(porter)

    vocabulary = presence.select(col).distinct().withColumn("__stem", stemmed(F.col(col)))
    return presence.join(vocabulary, col).drop(col).withColumnRenamed("__stem", col).select(*presence.columns).distinct()


def strip_html(html: Column) -> Column:
    """Text of a page: scripts, styles, comments and tags removed, common entities decoded."""
    text = F.regexp_replace(F.coalesce(html, F.lit("")), r"(?is)<(script|style)\b.*?</\1\s*>|<!--.*?-->", " ")
    text = F.regexp_replace(text, r"<[^>]*>", " ")
    for entity, plain in (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&")):
        text = F.replace(text, F.lit(entity), F.lit(plain))
    return text
