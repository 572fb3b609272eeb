"""The registered queries of this subpackage: thin selections over the operators, whole tables in."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat_format, decontamination, fuzzy_passages, near_duplicates, packing, quality_classifier, quality_rules, repeated_bytes, secret_scans, token_counts


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _vocabulary(name: str) -> str:
    from chronoclust import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op1_decontamination(spark, sf_dir):
    return decontamination.contaminated(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op2_token_counts(spark, sf_dir):
    return token_counts.token_counts(_table(spark, sf_dir, "documents"), _vocabulary("byte_bpe_50k.json"), budget=1024)


def op3_chat_format(spark, sf_dir):
    rows = _table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    said = F.lit("\\### Assistant: </turn> ok")
    extra = spark.range(2).select(F.lit(-7).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), said.alias("text"))
    return chat_format.digests(rows.unionByName(extra))


def op4_near_duplicates(spark, sf_dir):
    return near_duplicates.near_duplicates(_table(spark, sf_dir, "documents"))


def op5_quality_rules(spark, sf_dir):
    found = quality_rules.quality_verdicts(_table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op6_packing(spark, sf_dir):
    return packing.packed(_table(spark, sf_dir, "documents"), _vocabulary("word_bpe_49k.json"), end_id=2, window=4096)


def op7_repeated_bytes(spark, sf_dir):
    return repeated_bytes.without_repeats(_table(spark, sf_dir, "documents"), width=100)


def op8_quality_classifier(spark, sf_dir):
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 4 == 2, F.lit(False))
    scored = quality_classifier.quality_scores(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"), ~held_out)
    return scored.select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))


def op9_fuzzy_passages(spark, sf_dir):
    return fuzzy_passages.repeated_passages(_table(spark, sf_dir, "documents"))


def op10_secret_scans(spark, sf_dir):
    found = secret_scans.secret_spans(_table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans")


def queries() -> dict:
    return {f.__name__: f for f in (op1_decontamination, op2_token_counts, op3_chat_format, op4_near_duplicates, op5_quality_rules, op6_packing, op7_repeated_bytes, op8_quality_classifier, op9_fuzzy_passages, op10_secret_scans)}


#: Pattern and word list of the contracts, in DuckDB's terms.
_WORDS = "list_filter(string_split_regex({}, '[\\x20\\x09-\\x0D]+'), lambda x: x <> '')"


def oracle_sql() -> dict[str, str]:
    return {
        "op1_decontamination": f"""
WITH d AS (SELECT doc_id, {_WORDS.format("lower(coalesce(text, ''))")} AS w FROM documents),
b AS (SELECT item_id, {_WORDS.format("lower(coalesce(text, ''))")} AS w FROM benchmark),
dp AS (SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) - 1 AS p FROM d),
bp AS (SELECT DISTINCT item_id, len(w) AS size, unnest(w) AS word, generate_subscripts(w, 1) - 1 AS q FROM b),
dg AS (SELECT doc_id, p, word, lead(word, 1) OVER o AS x1, lead(word, 2) OVER o AS x2, lead(word, 3) OVER o AS x3, lead(word, 4) OVER o AS x4, lead(word, 5) OVER o AS x5, lead(word, 6) OVER o AS x6, lead(word, 7) OVER o AS x7, lead(word, 8) OVER o AS x8, lead(word, 9) OVER o AS x9 FROM dp WINDOW o AS (PARTITION BY doc_id ORDER BY p)),
bg AS (SELECT item_id, q, size, word, lead(word, 1) OVER o AS x1, lead(word, 2) OVER o AS x2, lead(word, 3) OVER o AS x3, lead(word, 4) OVER o AS x4, lead(word, 5) OVER o AS x5, lead(word, 6) OVER o AS x6, lead(word, 7) OVER o AS x7, lead(word, 8) OVER o AS x8, lead(word, 9) OVER o AS x9 FROM bp WINDOW o AS (PARTITION BY item_id ORDER BY q)),
hit AS (SELECT DISTINCT doc_id, item_id, p - q AS shift FROM (
 SELECT doc_id, item_id, p, q FROM dg JOIN bg USING (word, x1, x2, x4, x5, x8)
 UNION ALL SELECT doc_id, item_id, p, q FROM dg JOIN bg USING (word, x1, x3, x6, x7, x8)
 UNION ALL SELECT doc_id, item_id, p, q FROM dg JOIN bg USING (word, x2, x4, x5, x6, x8, x9)
 UNION ALL SELECT doc_id, item_id, p, q FROM dg JOIN bg USING (word, x1, x2, x3, x4) WHERE q = 0 AND size BETWEEN 5 AND 8)),
laid AS (SELECT h.doc_id, h.item_id, h.shift, bp.size, bp.q, CASE WHEN dp.word = bp.word THEN 1 ELSE 0 END AS same FROM hit h JOIN bp USING (item_id) LEFT JOIN dp ON dp.doc_id = h.doc_id AND dp.p = bp.q + h.shift),
cum AS (SELECT *, sum(CASE WHEN same = 1 THEN 1 ELSE -2 END) OVER w AS s, sum(same) OVER w AS m FROM laid WINDOW w AS (PARTITION BY doc_id, item_id, shift ORDER BY q)),
low AS (SELECT *, least(0, coalesce(min(s) OVER (PARTITION BY doc_id, item_id, shift ORDER BY q ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) AS floor FROM cum),
best AS (SELECT l.doc_id, l.item_id, l.shift, l.size, l.q, l.s - l.floor AS score, l.m - coalesce((SELECT max(c.m) FROM cum c WHERE c.doc_id = l.doc_id AND c.item_id = l.item_id AND c.shift = l.shift AND c.q < l.q AND c.s = l.floor), 0) AS matches FROM low l),
top AS (SELECT doc_id, item_id, shift, size, score, matches, row_number() OVER (PARTITION BY doc_id, item_id, shift ORDER BY score DESC, q) AS k FROM best)
SELECT doc_id, item_id, CAST(score AS INT) AS score, CAST(matches AS INT) AS matches, CAST(shift AS INT) AS at_word FROM (
 SELECT *, row_number() OVER (PARTITION BY doc_id, item_id ORDER BY score DESC, matches DESC, shift) AS r FROM top WHERE k = 1 AND score >= CASE WHEN size < 9 THEN size ELSE least(9, ceil(size * 0.6)) END) WHERE r = 1""",
        "op3_chat_format": r"""
WITH t AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
 UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok' UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok'),
g AS (SELECT conv_id, count(*) AS n_turns, string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text) AS told,
 coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '') AS masked,
 string_agg(role, ',' ORDER BY turn, role, text) AS roles,
 sum(length('### ' || role || ':  </turn>' || chr(10)) + length(text) + length(text) - length(replace(replace(replace(text, '\', ''), '#', ''), '<', ''))) AS formatted_chars FROM t GROUP BY conv_id)
SELECT conv_id, n_turns, sha256(told) AS turns_sha256, length(masked) AS loss_chars, sha256(masked) AS loss_sha256, CAST(formatted_chars AS BIGINT) AS formatted_chars, state = 'answered' AS valid, state FROM (SELECT *,
 CASE WHEN regexp_full_match(roles, '(system,)?user(,assistant,user)*,assistant') THEN 'answered' WHEN regexp_full_match(roles, '(system,)?user(,assistant,user)*') THEN 'asked' WHEN roles = 'system' THEN 'told' ELSE 'error' END AS state FROM g)""",
        "op4_near_duplicates": f"""
WITH RECURSIVE d AS (SELECT doc_id, {_WORDS.format("translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')")} AS w FROM documents),
s AS (SELECT DISTINCT doc_id, g FROM (SELECT doc_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')] ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i+4], ' ')) END) AS g FROM d)),
n AS (SELECT doc_id, count(*) AS size FROM s GROUP BY doc_id),
common AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
link AS (SELECT x, y FROM common JOIN n nx ON nx.doc_id = x JOIN n ny ON ny.doc_id = y WHERE 100 * c >= 75 * (nx.size + ny.size - c)),
both_ways AS (SELECT x, y FROM link UNION SELECT y, x FROM link),
reach AS (SELECT doc_id AS v, doc_id AS r FROM documents UNION SELECT e.y, reach.r FROM reach JOIN both_ways e ON e.x = reach.v)
SELECT doc_id, coalesce(size, 0) AS n_shingles, component_id, doc_id = component_id AS kept FROM (SELECT v AS doc_id, min(r) AS component_id FROM reach GROUP BY v) LEFT JOIN n USING (doc_id)""",
        "op5_quality_rules": f"""
WITH d AS (SELECT doc_id, lang, source, coalesce(text, '') AS text, {_WORDS.format("coalesce(text, '')")} AS w FROM documents),
tri AS (SELECT doc_id, p, count(*) OVER (PARTITION BY doc_id, a, b, c) AS times FROM (SELECT doc_id, a, p, lead(a) OVER o AS b, lead(a, 2) OVER o AS c FROM (SELECT doc_id, unnest(w) AS a, generate_subscripts(w, 1) AS p FROM d) WINDOW o AS (PARTITION BY doc_id ORDER BY p)) WHERE c IS NOT NULL),
rep AS (SELECT doc_id, count(DISTINCT q) AS n_repeat_words FROM (SELECT doc_id, unnest([p, p + 1, p + 2]) AS q FROM tri WHERE times > 1) GROUP BY doc_id),
lines AS (SELECT doc_id, count(*) AS n_lines, count(*) - count(DISTINCT line) AS n_dup_lines FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM d) WHERE regexp_matches(line, '[^\\x20\\x09-\\x0D]') GROUP BY doc_id),
m AS (SELECT doc_id, lang, source, len(w) AS n_words, length(array_to_string(w, '')) AS word_chars, length(regexp_replace(array_to_string(w, ''), '[^#*$%&|<>]', '', 'g')) AS n_symbols, length(regexp_replace(array_to_string(w, ''), '[^A-ZÀÇÈÉÊÑÓÖÚÜ]', '', 'g')) AS n_upper, coalesce(n_lines, 0) AS n_lines, coalesce(n_dup_lines, 0) AS n_dup_lines, coalesce(n_repeat_words, 0) AS n_repeat_words FROM d LEFT JOIN rep USING (doc_id) LEFT JOIN lines USING (doc_id)),
r AS (SELECT doc_id, lang, source, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS out, unnest([{{'k': 'a', 'v': (n_symbols + 1) * 1000000 // (word_chars + 1), 'p': CAST(floor(greatest(n_symbols + 1 - 2 * sqrt(n_symbols + 1), 0) * 1000000 / (word_chars + 1)) AS BIGINT)}}, {{'k': 'b', 'v': (n_upper + 1) * 1000000 // (word_chars + 1), 'p': CAST(floor(greatest(n_upper + 1 - 2 * sqrt(n_upper + 1), 0) * 1000000 / (word_chars + 1)) AS BIGINT)}}, {{'k': 'c', 'v': (n_dup_lines + 1) * 1000000 // (n_lines + 1), 'p': CAST(floor(greatest(n_dup_lines + 1 - 2 * sqrt(n_dup_lines + 1), 0) * 1000000 / (n_lines + 1)) AS BIGINT)}}, {{'k': 'd', 'v': (n_repeat_words + 1) * 1000000 // (n_words + 1), 'p': CAST(floor(greatest(n_repeat_words + 1 - 2 * sqrt(n_repeat_words + 1), 0) * 1000000 / (n_words + 1)) AS BIGINT)}}], recursive := true) FROM m),
b AS (SELECT *, CASE WHEN v = 0 THEN 0 ELSE 1 + floor(ln(v) / ln(1.02)) END AS bucket FROM r WHERE NOT out),
lev AS (SELECT 3 AS level, lang AS gl, source AS gs, k, bucket FROM b UNION ALL SELECT 2, lang, NULL, k, bucket FROM b UNION ALL SELECT 1, NULL, NULL, k, bucket FROM b),
o AS (SELECT level, gl, gs, k, bucket, row_number() OVER (PARTITION BY level, gl, gs, k ORDER BY bucket) AS i, count(*) OVER (PARTITION BY level, gl, gs, k) AS size FROM lev),
q AS (SELECT level, gl, gs, k, any_value(size) AS size, min(CASE WHEN i >= ceil(size * 0.5) THEN bucket END) AS mid, min(CASE WHEN i >= ceil(size * 0.25) THEN bucket END) AS low FROM o GROUP BY level, gl, gs, k),
q1 AS (SELECT k, q.mid, greatest((SELECT sum(x.size * (x.mid - x.low)) / sum(x.size) FROM q x WHERE x.level = 3 AND x.k = q.k), 1) AS far FROM q WHERE level = 1),
sl AS (SELECT gl, k, sum(size * (mid - low)) / sum(size) AS far FROM q WHERE level = 3 GROUP BY gl, k),
q2 AS (SELECT q.gl, q.k, (size * q.mid + 50 * u.mid) / (size + 50) AS mid, greatest((size * sl.far + 50 * u.far) / (size + 50), u.far / 2) AS far FROM q JOIN q1 u USING (k) JOIN sl ON sl.k = q.k AND sl.gl IS NOT DISTINCT FROM q.gl WHERE level = 2),
f AS (SELECT q.gl, gs, q.k, pow(1.02, (size * q.mid + 50 * u.mid) / (size + 50) - 0.5 + 6 * greatest((size * (q.mid - low) + 50 * u.far) / (size + 50), u.far / 2)) AS fence FROM q JOIN q2 u ON u.k = q.k AND u.gl IS NOT DISTINCT FROM q.gl WHERE level = 3),
v AS (SELECT r.doc_id, bool_and(r.p <= coalesce(f.fence, 'inf')) AS within FROM r LEFT JOIN f ON f.k = r.k AND f.gl IS NOT DISTINCT FROM r.lang AND f.gs IS NOT DISTINCT FROM r.source GROUP BY r.doc_id)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AS base_failed, NOT (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AND within AS kept FROM m JOIN v USING (doc_id)""",
    }
