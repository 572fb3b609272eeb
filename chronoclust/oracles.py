"""DuckDB statements that compute the same results from the tables alone."""

from __future__ import annotations


def posts(carrier: str = "documents", m: int = 7) -> str:
    source = {
        "documents": f"SELECT CAST(floor(doc_id * {m} / ((SELECT max(doc_id) FROM documents) + 1)) AS INT) AS interval_id, doc_id AS post_id, text FROM documents",
        "languages": f"SELECT CAST(floor(doc_id * {m} / ((SELECT max(doc_id) FROM documents) + 1)) AS INT) + 100 * CASE lang WHEN 'en' THEN 1 WHEN 'fr' THEN 2 WHEN 'de' THEN 3 WHEN 'es' THEN 4 ELSE 0 END AS interval_id, doc_id AS post_id, text FROM documents",
        "conversations": f"SELECT CAST(conv_id % {m} AS INT) AS interval_id, conv_id * 1000 + turn AS post_id, text FROM conversations",
        "benchmark": "SELECT 0 AS interval_id, item_id AS post_id, text FROM benchmark",
        "pages": f"""SELECT CAST(floor(page_id * {m} / ((SELECT max(page_id) FROM pages) + 1)) AS INT) AS interval_id, page_id AS post_id,
 replace(replace(replace(replace(replace(replace(regexp_replace(regexp_replace(coalesce(html, ''), '(?is)<script\\b.*?</script\\s*>|<style\\b.*?</style\\s*>|<!--.*?-->', ' ', 'g'), '<[^>]*>', ' ', 'g'), '&nbsp;', ' '), '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&#39;', ''''), '&amp;', '&') AS text FROM pages""",
    }[carrier]
    return f"posts AS ({source})"


def tokens(min_len: int = 4, stop: str = "") -> str:
    no = f" AND keyword NOT IN ({stop})" if stop else ""
    return f"tok AS (SELECT DISTINCT interval_id, post_id, keyword FROM (SELECT interval_id, post_id, unnest(regexp_extract_all(lower(coalesce(text, '')), '\\p{{L}}+')) AS keyword FROM posts) WHERE length(keyword) >= {min_len}{no})"


ORDER_TAGS = "tok AS (SELECT DISTINCT CAST(year(o_orderdate) AS INT) AS interval_id, o_orderkey AS post_id, CAST(l_partkey AS VARCHAR) AS keyword FROM orders JOIN lineitem ON o_orderkey = l_orderkey), posts AS (SELECT DISTINCT interval_id, post_id FROM tok)"
EVENT_TAGS = "tok AS (SELECT DISTINCT CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS INT) AS interval_id, user_id AS post_id, event_type AS keyword FROM events), posts AS (SELECT DISTINCT interval_id, post_id FROM tok)"


def scored(min_df: int) -> str:
    return f"""n AS (SELECT interval_id, count(DISTINCT post_id) AS n FROM posts GROUP BY 1),
df AS (SELECT interval_id, keyword, count(*) AS df FROM tok GROUP BY 1, 2 HAVING count(*) >= {min_df}),
t5 AS (SELECT tok.* FROM tok JOIN df USING (interval_id, keyword)),
pr AS (SELECT a.interval_id, a.keyword AS u, b.keyword AS v, count(*) AS co FROM t5 a JOIN t5 b ON a.interval_id = b.interval_id AND a.post_id = b.post_id AND a.keyword < b.keyword GROUP BY 1, 2, 3),
mg AS (SELECT pr.*, x.df AS du, y.df AS dv, n.n, CAST(x.df AS DOUBLE) * y.df * (n.n - x.df) * (n.n - y.df) AS z, CAST(n.n AS DOUBLE) * co - CAST(x.df AS DOUBLE) * y.df AS q FROM pr JOIN df x ON x.interval_id = pr.interval_id AND x.keyword = pr.u JOIN df y ON y.interval_id = pr.interval_id AND y.keyword = pr.v JOIN n ON n.interval_id = pr.interval_id),
sc AS (SELECT interval_id, u, v, co, du, dv, n, CASE WHEN z > 0 THEN n * q * q / z END AS chi2, CASE WHEN z > 0 THEN q / sqrt(z) END AS rho FROM mg)"""


def doc_scores(min_df: int, carrier: str = "documents") -> str:
    return f"{posts(carrier)}, {tokens()}, {scored(min_df)}"


#: Blocks by their definition: two edges at x are together when their other ends reach each other without x.
BLOCKS = """adj AS (SELECT interval_id AS i, u AS a, v AS b FROM e UNION ALL SELECT interval_id, v, u FROM e),
apart(i, x, s, t) AS (SELECT i, a, b, b FROM adj UNION SELECT r.i, r.x, r.s, adj.b FROM apart r JOIN adj ON adj.i = r.i AND adj.a = r.t WHERE adj.b <> r.x),
meet AS (SELECT apart.i, least(x, s) AS u1, greatest(x, s) AS v1, least(x, t) AS u2, greatest(x, t) AS v2 FROM apart JOIN adj ON adj.i = apart.i AND adj.a = apart.x AND adj.b = apart.t),
together(i, u1, v1, u2, v2) AS (SELECT i, u1, v1, u2, v2 FROM meet UNION SELECT c.i, c.u1, c.v1, k.u2, k.v2 FROM together c JOIN meet k ON k.i = c.i AND k.u1 = c.u2 AND k.v1 = c.v2),
blk AS (SELECT i AS interval_id, u1 AS u, v1 AS v, min({'u': u2, 'v': v2}) AS f FROM together GROUP BY 1, 2, 3),
bl AS (SELECT interval_id, u, v, f.u || '|' || f.v AS block_id, count(*) OVER (PARTITION BY interval_id, f) AS size FROM blk)"""

REACH = """adjc AS (SELECT interval_id AS i, u AS a, v AS b FROM {edges} UNION SELECT interval_id, v, u FROM {edges}),
go(i, s, t) AS (SELECT i, a, a FROM adjc UNION SELECT go.i, go.s, adjc.b FROM go JOIN adjc ON adjc.i = go.i AND adjc.a = go.t),
comp AS (SELECT i AS interval_id, s AS keyword, min(t) AS component FROM go GROUP BY 1, 2)"""


def edges(min_rho: float = 0.7, min_df: int = 5) -> str:
    return f"{doc_scores(min_df, 'languages')}, e AS (SELECT interval_id, u, v, rho FROM sc WHERE chi2 > 3.84 AND rho > {min_rho})"


#: (interval_id, cluster_id, ks) with clusters numbered by their keywords.
BLOCK_CLUSTERS = """cl AS (SELECT interval_id, block_id AS name, list_sort(list_distinct(flatten(list([u, v])))) AS ks FROM bl WHERE size > 1 GROUP BY 1, 2),
c AS (SELECT interval_id, row_number() OVER (PARTITION BY interval_id ORDER BY ks) AS cluster_id, name, ks FROM cl)"""


def layered(n: int, m: int, g: int, d: int) -> str:
    return f"""g0 AS (SELECT 1 + l_orderkey % {m - 1} AS src_itv, (l_suppkey * 31 + l_orderkey // 7) % {n} AS src, l_linenumber % {g + 1} + 1 AS len, l_partkey % {n} AS dst, min((l_orderkey * 7919 + l_partkey * 104729 + l_linenumber * 15485863) % 1000000 + 1) AS w FROM lineitem WHERE 1 + l_orderkey % {m - 1} + l_linenumber % {g + 1} + 1 <= {m} GROUP BY 1, 2, 3, 4),
g AS (SELECT CAST(src_itv AS INT) AS src_itv, src, CAST(src_itv + len AS INT) AS dst_itv, dst, CAST(len AS INT) AS len, w FROM (SELECT *, row_number() OVER (PARTITION BY src_itv, src, len ORDER BY (dst * 2654435761 + src * 40503) % 1000003, dst) AS k FROM g0) WHERE k <= 1 + (src * 7 + src_itv * 13) % {2 * d})"""


def all_paths(longest: int) -> str:
    return f"""p AS (SELECT dst_itv AS b, dst AS node, len AS length, w, [{{'itv': src_itv, 'node': src}}, {{'itv': dst_itv, 'node': dst}}] AS path FROM g WHERE len <= {longest}
UNION ALL SELECT g.dst_itv, g.dst, p.length + g.len, p.w + g.w, list_append(p.path, {{'itv': g.dst_itv, 'node': g.dst}}) FROM p JOIN g ON g.src_itv = p.b AND g.src = p.node WHERE p.length + g.len <= {longest})"""


TEXT = "array_to_string(list_transform(path, lambda x: x.itv || ':' || x.node), '|')"


def top_paths(graph: str, l: int, k: int) -> str:
    return f"WITH RECURSIVE {graph}, {all_paths(l)} SELECT CAST(row_number() OVER (ORDER BY w DESC, list_reverse(path)) AS INT) AS rank, CAST(w AS BIGINT) AS w, CAST(length AS INT) AS length, {TEXT} AS path FROM p WHERE length = {l} QUALIFY row_number() OVER (ORDER BY w DESC, list_reverse(path)) <= {k}"


def top_distinct(graph: str, l: int, k: int, end: str) -> str:
    return f"WITH RECURSIVE {graph}, {all_paths(l)}, f AS (SELECT *, row_number() OVER (PARTITION BY {end} ORDER BY w DESC, list_reverse(path)) AS r FROM p WHERE length = {l}) SELECT CAST(row_number() OVER (ORDER BY w DESC, list_reverse(path)) AS INT) AS rank, CAST(w AS BIGINT) AS w, CAST(length AS INT) AS length, {TEXT} AS path FROM f WHERE r = 1 QUALIFY row_number() OVER (ORDER BY w DESC, list_reverse(path)) <= {k}"


def top_stable(graph: str, l_min: int, longest: int, k: int) -> str:
    key = "ORDER BY CAST(w AS DOUBLE) / length DESC, length, list_reverse(path)"
    return f"WITH RECURSIVE {graph}, {all_paths(longest)} SELECT CAST(row_number() OVER ({key}) AS INT) AS rank, CAST(w AS BIGINT) AS w, CAST(length AS INT) AS length, {TEXT} AS path FROM p WHERE length >= {l_min} QUALIFY row_number() OVER ({key}) <= {k}"


def cluster_edges(gap: int, theta: float = 0.1, score: str = "jaccard") -> str:
    common = "len(list_intersect(a.ks, b.ks))"
    value = {"jaccard": f"CAST({common} AS DOUBLE) / (len(a.ks) + len(b.ks) - {common})", "intersect": f"CAST({common} AS DOUBLE)"}[score]
    return f"cg AS (SELECT a.interval_id AS src_itv, a.cluster_id AS src, b.interval_id AS dst_itv, b.cluster_id AS dst, {value} AS score FROM c a JOIN c b ON b.interval_id - a.interval_id BETWEEN 1 AND {gap + 1} WHERE {common} > 0)"
