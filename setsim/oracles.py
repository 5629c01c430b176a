"""SQL for DuckDB that gives the rows of workloads.queries(), by inverted joins and plain arithmetic."""

from __future__ import annotations

WORDS = r"string_split_regex(lower(trim({})), '\s+')"


def _words(id_: str, text: str, source: str) -> str:
    return f"SELECT DISTINCT id, w AS elem FROM (SELECT {id_} AS id, unnest({WORDS.format(text)}) AS w FROM {source}) WHERE w <> ''"


LINE_ROWS = (
    "SELECT doc_id * 4294967296 + i - 1 AS id, str FROM (SELECT doc_id, unnest(l) AS str, generate_subscripts(l, 1) AS i "
    "FROM (SELECT doc_id, string_split(text, chr(10)) AS l FROM documents)) WHERE trim(str) <> ''"
)
DOCS = _words("doc_id", "text", "documents")
LINES = _words("id", "str", f"(SELECT min(id) AS id, str FROM ({LINE_ROWS}) GROUP BY str)")
LINES_ALL = _words("id", "str", f"({LINE_ROWS})")
CONV = _words("conv_id * 4294967296 + turn", "text", "conversations")
PART = _words("p_partkey", "concat_ws(' ', p_name, p_brand, p_type)", "part")
BENCH = _words("item_id", "text", "benchmark")
ORDERS = "SELECT DISTINCT l_orderkey AS id, l_partkey AS elem FROM lineitem"
CUSTOMERS = "SELECT DISTINCT o_custkey AS id, l_partkey AS elem FROM lineitem JOIN orders ON l_orderkey = o_orderkey"
USERS = "SELECT DISTINCT user_id AS id, props AS elem FROM events WHERE props IS NOT NULL"
SUPPLIERS = "SELECT DISTINCT l_suppkey AS id, l_partkey AS elem FROM lineitem"
SIGNS = "SELECT id, j AS elem FROM (SELECT vec_id AS id, unnest(embedding) AS v, generate_subscripts(embedding, 1) AS j FROM embeddings) WHERE v > 0"
SYNTH = (
    "SELECT k AS id, 200 * j + CAST('0x' || substr(md5((CASE WHEN k > 0 AND k % 97 = 0 AND j >= 1 + (k // 97) % 6 THEN k - 1 ELSE k END) || ':' || j), 1, 8) AS BIGINT) % 200 AS elem "
    "FROM (SELECT o_orderkey AS k, unnest(range(50)) AS j FROM orders)"
)
PAIRS = "id1, id2, isize, len1, len2"


def self_join(elements: str, where: str, columns: str = PAIRS) -> str:
    return f"""
WITH e AS ({elements}), n AS (SELECT id, count(*) AS len FROM e GROUP BY id),
o AS (SELECT a.id AS id1, b.id AS id2, count(*) AS isize FROM e a JOIN e b ON a.elem = b.elem AND a.id < b.id GROUP BY ALL),
p AS (SELECT id1, id2, isize, x.len AS len1, y.len AS len2 FROM o JOIN n x ON x.id = id1 JOIN n y ON y.id = id2)
SELECT {columns} FROM p WHERE {where}"""


def join(left: str, right: str, where: str, columns: str) -> str:
    return f"""
WITH l AS ({left}), r AS ({right}), nl AS (SELECT id, count(*) AS len FROM l GROUP BY id), nr AS (SELECT id, count(*) AS len FROM r GROUP BY id),
o AS (SELECT l.id AS id_r, r.id AS id_s, count(*) AS isize FROM l JOIN r ON l.elem = r.elem GROUP BY ALL),
p AS (SELECT id_r, id_s, isize, x.len AS len1, y.len AS len2 FROM o JOIN nl x ON x.id = id_r JOIN nr y ON y.id = id_s)
SELECT {columns} FROM p WHERE {where}"""


def hamming(elements: str, ids: str, k: int) -> str:
    """Distances by counting, so that disjoint sets count too."""
    return f"""
WITH e AS ({elements}), n AS (SELECT i.id, count(e.elem) AS len FROM ({ids}) i LEFT JOIN e ON e.id = i.id GROUP BY i.id),
o AS (SELECT a.id AS id1, b.id AS id2, count(*) AS isize FROM e a JOIN e b ON a.elem = b.elem AND a.id < b.id GROUP BY ALL),
p AS (SELECT x.id AS id1, y.id AS id2, x.len + y.len AS total FROM n x JOIN n y ON x.id < y.id AND abs(x.len - y.len) <= {k}),
q AS (SELECT p.id1, p.id2, CAST(total - 2 * coalesce(isize, 0) AS BIGINT) AS dist FROM p LEFT JOIN o ON o.id1 = p.id1 AND o.id2 = p.id2)
SELECT * FROM q WHERE dist <= {k}"""


def jaccard(p: int, q: int) -> str:
    return f"{p + q} * isize >= {p} * (len1 + len2)"


DISTINCT_LINES = f"SELECT DISTINCT str FROM ({LINE_ROWS})"


def weights(elements: str, sets: str, scale: int = 1000) -> str:
    """Pairs p of weighted sets (n: their sizes) that have a word in common. sets: one row a set."""
    return f"""
WITH e AS ({elements}), f AS (SELECT elem, count(*) AS freq FROM e GROUP BY elem),
w AS (SELECT elem, CAST(round({scale} * ln((SELECT count(*) FROM ({sets}))::DOUBLE / freq)) AS BIGINT) AS w FROM f),
x AS (SELECT id, e.elem, w FROM e JOIN w ON e.elem = w.elem WHERE w > 0),
n AS (SELECT id, CAST(sum(w) AS BIGINT) AS ws FROM x GROUP BY id),
o AS (SELECT a.id AS id1, b.id AS id2, CAST(sum(a.w) AS BIGINT) AS wisize FROM x a JOIN x b ON a.elem = b.elem AND a.id < b.id GROUP BY ALL),
p AS (SELECT id1, id2, wisize, s.ws AS w1, t.ws AS w2 FROM o JOIN n s ON s.id = id1 JOIN n t ON t.id = id2)"""


DOC_WEIGHTS = weights(DOCS, "SELECT doc_id FROM documents") + " SELECT id1, id2, wisize, w1, w2 FROM p WHERE "
LINE_WEIGHTS = weights(LINES, DISTINCT_LINES) + " SELECT id1, id2, wisize, w1, w2 FROM p WHERE "
WEIGHTED_HAMMING = weights(LINES, DISTINCT_LINES, 1) + """,
h AS (SELECT s.id AS id1, t.id AS id2, coalesce(wisize, 0) AS wisize, s.ws AS w1, t.ws AS w2
  FROM n s JOIN n t ON s.id < t.id AND abs(s.ws - t.ws) <= 8 LEFT JOIN o ON o.id1 = s.id AND o.id2 = t.id)
SELECT * FROM h WHERE w1 + w2 - 2 * wisize <= 8"""
COPIES = weights(DOCS, "SELECT doc_id FROM documents") + """,
c AS (SELECT id, elem, CAST(round(w / 1000) AS BIGINT) AS c FROM x WHERE round(w / 1000) >= 1),
m AS (SELECT id, CAST(sum(c) AS BIGINT) AS len FROM c GROUP BY id),
i AS (SELECT a.id AS id1, b.id AS id2, CAST(sum(a.c) AS BIGINT) AS isize FROM c a JOIN c b ON a.elem = b.elem AND a.id < b.id GROUP BY ALL)
SELECT id1, id2, isize, s.len AS len1, t.len AS len2 FROM i JOIN m s ON s.id = id1 JOIN m t ON t.id = id2 WHERE 9 * isize >= 4 * (s.len + t.len)"""


def edit(strings: str, k: int) -> str:
    return f"""
WITH s AS ({strings})
SELECT id1, id2, dist FROM (
  SELECT a.id AS id1, b.id AS id2, CAST(levenshtein(a.str, b.str) AS BIGINT) AS dist
  FROM s a JOIN s b ON a.id < b.id AND abs(length(a.str) - length(b.str)) <= {k}) WHERE dist <= {k}"""


URLS = "SELECT page_id AS id, url AS str FROM pages"
PART_NAMES = "SELECT min(p_partkey) AS id, p_name AS str FROM part GROUP BY p_name"
SUPPLIER_NAMES = "SELECT s_suppkey AS id, s_name AS str FROM supplier"


def _typo(source: str, i: int) -> str:
    h = f"md5(id || ':{i}')"
    at = f"(CAST('0x' || substr({h}, 1, 6) AS BIGINT) % length(orig) + 1)"
    letter = f"chr(CAST(97 + CAST('0x' || substr({h}, 7, 4) AS BIGINT) % 26 AS INTEGER))"
    return f"SELECT id, orig, substr(str, 1, {at} - 1) || {letter} || substr(str, {at} + 1) AS str FROM ({source})"


TYPOS = f"{URLS} UNION ALL SELECT -id - 1 AS id, str FROM ({_typo(_typo(f'SELECT id, str AS orig, str FROM ({URLS})', 0), 1)})"

EDIT_BOUNDS = f"""
WITH s AS ({URLS}), p AS (
  SELECT * FROM (SELECT a.id AS id1, b.id AS id2, CAST(levenshtein(a.str, b.str) AS BIGINT) AS dist FROM s a JOIN s b ON a.id < b.id) WHERE dist <= 3),
c AS (SELECT id, ch, count(*) AS m FROM (SELECT id, unnest(string_split(str, '')) AS ch FROM s) GROUP BY ALL),
n AS (SELECT id, sum(m) AS len FROM c GROUP BY id),
o AS (SELECT id1, id2, sum(least(a.m, b.m)) AS isize FROM p JOIN c a ON a.id = id1 JOIN c b ON b.id = id2 AND a.ch = b.ch GROUP BY ALL),
d AS (SELECT p.dist, x.len + y.len - 2 * coalesce(isize, 0) AS d FROM p JOIN n x ON x.id = id1 JOIN n y ON y.id = id2 LEFT JOIN o ON o.id1 = p.id1 AND o.id2 = p.id2)
SELECT CAST(3 AS BIGINT) AS k, CAST(1 AS BIGINT) AS n, count(*) AS total,
  count(*) FILTER (WHERE d <= dist) AS kept_narrow, count(*) FILTER (WHERE d <= 2 * dist) AS kept_safe FROM d"""

BANDS = """
WITH RECURSIVE b AS (
  SELECT CAST(1 AS BIGINT) AS band, CAST(1 AS BIGINT) AS l, CAST({q} // {p} AS BIGINT) AS r
  UNION ALL SELECT band + 1, r + 1, ({q} * (r + 1)) // {p} FROM b WHERE l <= {top})"""
BAND_TABLE = BANDS.format(p=9, q=10, top="(SELECT max(c) FROM (SELECT count(DISTINCT l_partkey) AS c FROM lineitem GROUP BY l_orderkey))") + " SELECT band, l, r, (r * 1) // 9 AS k FROM b"
BAND_MEMBERSHIP = (
    BANDS.format(p=4, q=5, top="(SELECT max(c) FROM (SELECT count(DISTINCT l_partkey) AS c FROM lineitem GROUP BY l_orderkey))")
    + ", n AS (SELECT l_orderkey AS id, count(DISTINCT l_partkey) AS len FROM lineitem GROUP BY 1)"
    " SELECT id, band + x AS band FROM n JOIN b ON len BETWEEN l AND r, (SELECT unnest([0, 1]) AS x)"
)
PREFIXES = f"""
WITH e AS ({PART}), f AS (SELECT elem, count(*) AS freq FROM e GROUP BY elem), n AS (SELECT id, count(*) AS len FROM e GROUP BY id),
r AS (SELECT e.id, e.elem, row_number() OVER (PARTITION BY e.id ORDER BY freq, e.elem) AS rank FROM e JOIN f ON f.elem = e.elem)
SELECT r.id, elem, rank FROM r JOIN n ON n.id = r.id WHERE rank <= len - CAST(ceil(4 * len / 5.0) AS BIGINT) + 1"""
F2 = "SELECT CAST(sum(c) AS BIGINT) AS signatures, CAST(sum(c * (c - 1) // 2) AS BIGINT) AS collisions, CAST(sum(c) + sum(c * (c - 1) // 2) AS BIGINT) AS f2 FROM c"
CLUSTERS = f"""
WITH RECURSIVE pairs AS ({self_join(DOCS, jaccard(4, 5), "id1, id2")}),
edges AS (SELECT id1 AS a, id2 AS b FROM pairs UNION SELECT id2, id1 FROM pairs),
reach AS (SELECT a AS id, b AS r FROM edges UNION SELECT reach.id, edges.b FROM reach JOIN edges ON edges.a = reach.r)"""

def _window(select: str) -> str:
    return f"""
WITH x AS ({select})
SELECT user_id, strftime(s, '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n, string_agg(DISTINCT event_type, ',' ORDER BY event_type) AS types
FROM x GROUP BY user_id, s"""


TUMBLING = _window("SELECT user_id, event_type, time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01') AS s FROM events")
SLIDING = _window(
    "SELECT user_id, event_type, time_bucket(INTERVAL 12 HOUR, ts, TIMESTAMP '1970-01-01') - INTERVAL 12 HOUR * k AS s FROM events, (SELECT unnest([0, 1]) AS k)"
)
SESSIONS = """
WITH g AS (SELECT *, CASE WHEN ts > lag(ts) OVER w + INTERVAL 6 HOUR OR lag(ts) OVER w IS NULL OR ts = lag(ts) OVER w + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS fresh
  FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
x AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM g)
SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n, string_agg(DISTINCT event_type, ',' ORDER BY event_type) AS types
FROM x GROUP BY user_id, s"""


def oracle_sql() -> dict[str, str]:
    out: dict[str, str] = {}
    for tag, p, q in (("080", 4, 5), ("085", 17, 20), ("090", 9, 10)):
        for suffix in ("", "_pf"):
            out[f"jaccard_docs_{tag}{suffix}"] = self_join(DOCS, jaccard(p, q))
            out[f"wjaccard_docs_{tag}{suffix}"] = f"{DOC_WEIGHTS} {p + q} * wisize >= {p} * (w1 + w2)"
            out[f"wjaccard_lines_{tag}{suffix}"] = f"{LINE_WEIGHTS} {p + q} * wisize >= {p} * (w1 + w2)"
        for suffix in ("", "_pf"):
            out[f"jaccard_lines_{tag}{suffix}"] = self_join(LINES, jaccard(p, q))
    for name in ("080_id", "080_plain_pf", "preset", "auto", "probe", "banded_id"):
        out[f"jaccard_docs_{name}"] = out["jaccard_docs_080"]
    out |= {
        "jaccard_docs_plain_partition": out["jaccard_docs_080"],
        "jaccard_docs_relational": out["jaccard_docs_080"],
        "jaccard_lines_inline": self_join(LINES, jaccard(4, 5)),
        "jaccard_lines_dup": self_join(LINES_ALL, jaccard(4, 5)),
        "jaccard_part": self_join(PART, jaccard(4, 5)),
        "jaccard_orders": self_join(ORDERS, jaccard(4, 5)),
        "hot_split": self_join(ORDERS, jaccard(4, 5)),
        "jaccard_users": self_join(USERS, jaccard(1, 2)),
        "jaccard_conv": self_join(CONV, jaccard(1, 5)),
        "jaccard_cust_parts": self_join(CUSTOMERS, jaccard(1, 10)),
        "jaccard_synth": self_join(SYNTH, jaccard(4, 5)),
        "overlap_join": self_join(DOCS, "isize >= 20", "id1, id2, isize"),
        "maxfraction_join": self_join(DOCS, "10 * isize >= 9 * greatest(len1, len2)", "id1, id2, isize"),
        "dice_join": self_join(DOCS, "20 * isize >= 9 * (len1 + len2)", "id1, id2, isize"),
        "cosine_join": self_join(DOCS, "100 * isize * isize >= 81 * len1 * len2", "id1, id2, isize"),
        "conj_join": self_join(DOCS, f"{jaccard(4, 5)} AND isize >= 100", "id1, id2, isize"),
        "containment_join": self_join(DOCS, "10 * isize >= 9 * least(len1, len2)", "id1, id2, isize"),
        "binary_jaccard": join(CONV, DOCS, "23 * isize >= 3 * (len1 + len2)", "id_r, id_s, isize"),
        "binary_contain": join(BENCH, DOCS, "10 * isize >= 9 * len1", "id_r, id_s, isize"),
        "woverlap_join": f"{DOC_WEIGHTS} wisize >= 400000",
        "wjaccard_lines_tuned": out["wjaccard_lines_080"],
        "overlap_unit_weights": self_join(ORDERS, "isize >= 4", "id1, id2, isize"),
        "wjaccard_copies": COPIES,
        "whamming_lines": WEIGHTED_HAMMING,
        "copies_bag": "SELECT id, elem, unnest(range(1, w + 1)) AS occ FROM (SELECT l_orderkey AS id, l_partkey AS elem, CAST(sum(l_quantity) AS BIGINT) AS w FROM lineitem GROUP BY 1, 2) WHERE w > 0",
        "idf_weights": f"WITH e AS ({DOCS}) SELECT elem, count(*) AS freq, CAST(round(1000 * ln((SELECT count(*) FROM documents)::DOUBLE / count(*))) AS BIGINT) AS w FROM e GROUP BY elem",
        "edit_join_url": edit(URLS, 3),
        "edit_join_url_pf": edit(URLS, 3),
        "edit_join_url_filtered": edit(URLS, 2),
        **{f"edit_join_url_k{k}{x}": edit(URLS, k) for k in (1, 2) for x in ("", "_pf")},
        "edit_join_part": edit(PART_NAMES, 2),
        "edit_join_supp": edit(SUPPLIER_NAMES, 2),
        "edit_join_typos": edit(TYPOS, 2),
        "edit_bound_recall": EDIT_BOUNDS,
        "ngram_sets": "SELECT DISTINCT page_id AS id, substr(url, CAST(i AS BIGINT), 3) AS gram FROM (SELECT page_id, url, unnest(range(1, length(url) - 1)) AS i FROM pages)",
        "ngram_bags": "SELECT id, gram, row_number() OVER (PARTITION BY id, gram) AS occ FROM (SELECT page_id AS id, substr(url, CAST(i AS BIGINT), 2) AS gram FROM (SELECT page_id, url, unnest(range(1, length(url))) AS i FROM pages))",
        "semantic_group_join": self_join(SUPPLIERS, jaccard(4, 25), "id1 AS key1, id2 AS key2, isize, len1, len2"),
        "band_table": BAND_TABLE,
        "band_membership": BAND_MEMBERSHIP,
        "signature_count_table": "SELECT n1, n2, k, sigs * (SELECT count(*) FROM part) AS sigs FROM (VALUES (9::BIGINT, 3::BIGINT, 10::BIGINT, (2 * 3 + 7 * 1)::BIGINT), (6, 3, 10, 5 * 3 + 1), (4, 4, 10, 3 * 6 + 4), (3, 5, 10, 2 * 10 + 10)) t(n1, n2, k, sigs)",
        "prefix_signatures": PREFIXES,
        "identity_candidates": f"WITH e AS ({DOCS}) SELECT count(*) AS candidates FROM (SELECT DISTINCT a.id AS x, b.id AS y FROM e a JOIN e b ON a.elem = b.elem AND a.id < b.id)",
        "f2_identity": f"WITH e AS ({DOCS}), c AS (SELECT count(*) AS c FROM e GROUP BY elem) {F2}",
        "lsh_subset_check": "SELECT CAST(0 AS BIGINT) AS violations",
        "two_level_complete_check": "SELECT CAST(0 AS BIGINT) AS violations",
        "filter_precision_identity": f"SELECT (SELECT count(*) FROM ({self_join(ORDERS, 'true')})) AS candidates, (SELECT count(*) FROM ({self_join(ORDERS, jaccard(4, 5))})) AS results",
        "topk_neighbours": f"""
WITH p AS ({self_join(DOCS, jaccard(1, 2))}),
b AS (SELECT id1 AS id, id2 AS nbr, isize, len1 + len2 AS t FROM p UNION ALL SELECT id2, id1, isize, len1 + len2 FROM p),
r AS (SELECT id, nbr, row_number() OVER (PARTITION BY id ORDER BY isize::DOUBLE / t DESC, nbr) AS rank, isize FROM b) SELECT * FROM r WHERE rank <= 3""",
        "dup_clusters": f"{CLUSTERS} SELECT id, least(id, min(r)) AS cluster FROM reach GROUP BY id",
        "dedup_survivors": f"{CLUSTERS} SELECT doc_id AS id FROM documents WHERE text IS NOT NULL AND doc_id NOT IN (SELECT id FROM reach WHERE r < id)",
        "result_cube": f"WITH p AS ({self_join(DOCS, jaccard(4, 5))}) SELECT lang, source, count(*) AS pairs FROM p JOIN documents ON doc_id = id1 GROUP BY CUBE (lang, source)",
        "exact_vs_pf_diff": "SELECT CAST(0 AS BIGINT) AS id1, CAST(0 AS BIGINT) AS id2 WHERE false",
        "union_bands": self_join(ORDERS, jaccard(4, 5), "id1, id2"),
        "tumbling_sets": TUMBLING,
        "sliding_sets": SLIDING,
        "session_sets": SESSIONS,
        "events_props_json": "SELECT k, count(*) AS n, count(DISTINCT v) AS values FROM (SELECT unnest(json_keys(props)) AS k, json_extract_string(props, '$.k') AS v FROM events) GROUP BY k",
        "page_text_tokens": r"""SELECT page_id, CAST(len(list_filter(string_split_regex(regexp_replace(regexp_replace(html, '(?is)<script[^>]*>.*?</script>|<style[^>]*>.*?</style>|<!--.*?-->', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g'), '\s+'), lambda w: w <> '')) AS BIGINT) AS n FROM pages""",
    }
    ids = "SELECT doc_id AS id FROM documents WHERE text IS NOT NULL"
    out |= {k: hamming(DOCS, ids, 6) for k in ("hamming_docs", "hamming_docs_pf", "hamming_docs_theory", "hamming_docs_banded", "hamming_docs_32_bits")}
    out["hamming_docs_enumeration"] = hamming(DOCS, ids, 3)
    out |= {k: hamming(SIGNS, "SELECT vec_id AS id FROM embeddings", 16) for k in ("hamming_emb", "hamming_emb_partition", "hamming_vectors")}
    return out
