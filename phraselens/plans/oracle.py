"""DuckDB SQL that says independently what the phrase-mining queries must return.

Each piece is a list of common table expressions; ``sql`` joins the pieces a query needs.
"""

from __future__ import annotations


def corpus(docs: str = "SELECT doc_id, text FROM documents", facets: str | None = "documents", min_df: int = 5, lens: tuple[int, ...] = (2, 3, 4, 5), count: str = "df", stop: tuple[str, ...] = (), lines: bool = False) -> str:
    """docs, toks, grams, counted, dict, fwd, wf."""
    seg = "SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS text FROM docs" if lines else "SELECT doc_id, text FROM docs"
    ends = "" if not stop else " WHERE " + " AND ".join(f"split_part(phrase, ' ', {p}) NOT IN ({', '.join(repr(s) for s in stop)})" for p in ("1", "-1"))
    facet_rows = "" if not facets else f" UNION ALL SELECT doc_id, feature FROM ({FACETS[facets]})"
    top = max(lens)
    leads = ", ".join(f"lead(w1, {k - 1}) OVER own AS w{k}" for k in range(2, top + 1))
    runs = " UNION ALL ".join(f"SELECT doc_id, {n} AS n, {_joined(n)} AS phrase FROM ld WHERE w{n} IS NOT NULL" for n in lens)
    return rf"""docs AS ({docs}),
toks AS (SELECT doc_id, row_number() OVER () AS seg, regexp_extract_all(lower(coalesce(text, '')), '\p{{L}}+') AS w FROM ({seg})),
ld AS (SELECT doc_id, w1{', ' + leads if leads else ''} FROM (SELECT doc_id, seg, unnest(w) AS w1, unnest(range(len(w))) AS i FROM toks) WINDOW own AS (PARTITION BY seg ORDER BY i)),
grams AS (SELECT * FROM ({runs}){ends}),
counted AS (SELECT doc_id, phrase, n AS n_words, count(*) AS tf FROM grams WHERE strlen(phrase) <= 50 GROUP BY ALL),
dict AS (SELECT row_number() OVER (ORDER BY phrase) AS phrase_id, * FROM (SELECT phrase, n_words, count(*) AS df, CAST(sum(tf) AS BIGINT) AS tf FROM counted GROUP BY ALL HAVING {'count(*)' if count == 'df' else 'sum(tf)'} >= {min_df})),
fwd AS (SELECT doc_id, phrase_id, c.tf FROM counted c JOIN dict USING (phrase)),
wf AS (SELECT DISTINCT doc_id, unnest(w) AS feature FROM (SELECT doc_id, regexp_extract_all(lower(coalesce(text, '')), '\p{{L}}+') AS w FROM docs){facet_rows})"""


def _joined(n: int) -> str:
    return " || ' ' || ".join(f"w{k}" for k in range(1, n + 1))


_D = "SELECT doc_id, 'lang:' || lang AS feature FROM documents WHERE lang IS NOT NULL UNION SELECT doc_id, 'source:' || source FROM documents WHERE source IS NOT NULL"
FACETS = {
    "documents": f"""{_D} UNION SELECT doc_id, 'chars:' || (CAST(n_chars >= 500 AS INT) + CAST(n_chars >= 1500 AS INT) + CAST(n_chars >= 4000 AS INT)) FROM documents WHERE n_chars IS NOT NULL
 UNION SELECT doc_id, 'quality:' || quality FROM labels WHERE quality IS NOT NULL UNION SELECT doc_id, 'toxic:' || toxic FROM labels WHERE toxic IS NOT NULL""",
    "orders": """SELECT o_orderkey AS doc_id, unnest(['segment:' || c_mktsegment, 'priority:' || o_orderpriority, 'nation:' || n_name, 'year:' || year(o_orderdate), 'status:' || o_orderstatus]) AS feature
 FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey""",
    "sessions": "SELECT doc_id, unnest(['hour:' || hour(start), 'users:' || (user_id % 4)]) AS feature FROM sess",
    "pages": "SELECT page_id AS doc_id, 'host:' || regexp_extract(url, '://([^/]+)', 1) AS feature FROM pages",
    "conversations": "SELECT conv_id * 1000 + turn AS doc_id, 'role:' || role AS feature FROM conversations",
}
ORDERS_DOCS = """SELECT l_orderkey AS doc_id, string_agg(p_name || chr(10) || p_brand || ' ' || p_type, chr(10) ORDER BY l_linenumber, p_name || chr(10) || p_brand || ' ' || p_type) AS text
 FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1"""
SESSIONS = """ev AS (SELECT *, CASE WHEN lag(ts) OVER w IS NULL OR epoch(ts) - epoch(lag(ts) OVER w) > 1800 THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
ses AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS session FROM ev),
sess AS (SELECT CAST(user_id * 100000 + session AS BIGINT) AS doc_id, user_id, min(ts) AS start, string_agg(event_type, ' ' ORDER BY ts, event_id) AS text FROM ses GROUP BY user_id, session)"""
PAGES_DOCS = r"""SELECT page_id AS doc_id, replace(replace(replace(replace(replace(regexp_replace(regexp_replace(html, '(?is)<script\b.*?</script\s*>|<style\b.*?</style\s*>|<!--.*?-->', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g'), '&amp;', '&'), '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&nbsp;', ' ') AS text FROM pages"""
CONVERSATIONS_DOCS = "SELECT conv_id * 1000 + turn AS doc_id, text FROM conversations"


def queries(rows: list[tuple[int, list[str], str]]) -> str:
    made = ", ".join(f"({i}, [{', '.join(repr(f) for f in fs)}], '{op}')" for i, fs, op in rows)
    return f"qs AS (SELECT CAST(query_id AS BIGINT) AS query_id, features, op FROM (VALUES {made}) t(query_id, features, op))"


def harvested(quotas: dict[int, int], dictionary: str = "dict", ops: tuple[str, ...] = ("AND", "OR")) -> str:
    limit = " OR ".join(f"(n_words = {n} AND nth <= {q})" for n, q in quotas.items())
    return f"""hv AS (SELECT string_split(phrase, ' ') AS features, n_words, row_number() OVER (PARTITION BY n_words ORDER BY df DESC, phrase) AS nth FROM {dictionary}
  WHERE len(list_distinct(string_split(phrase, ' '))) = n_words),
qs AS (SELECT row_number() OVER (PARTITION BY op ORDER BY n_words DESC, nth) + shift_by AS query_id, features, op
  FROM hv, (VALUES {', '.join(f"('{o}', {i * 1000})" for i, o in enumerate(ops))}) o(op, shift_by) WHERE {limit})"""


def extended(seeds: int = 10, per_seed: int = 30, wanted: int = 52, least_docs: int = 12) -> str:
    """Frequent two-word seeds, extended by frequent longer phrases that hold them."""
    distinct = "len(list_distinct(string_split(phrase, ' '))) = n_words"
    return f"""seeds AS (SELECT phrase AS seed FROM dict WHERE n_words = 2 AND {distinct} ORDER BY df DESC, phrase LIMIT {seeds}),
grown AS (SELECT phrase, df, row_number() OVER (PARTITION BY seed ORDER BY df DESC, phrase) AS nth FROM dict JOIN seeds ON contains(' ' || phrase || ' ', ' ' || seed || ' ') WHERE n_words > 2 AND {distinct}),
trial AS (SELECT phrase, any_value(df) AS df, string_split(phrase, ' ') AS features FROM grown WHERE nth <= {per_seed} GROUP BY phrase),
met AS (SELECT phrase FROM (SELECT phrase, doc_id FROM (SELECT phrase, len(features) AS r, unnest(features) AS feature FROM trial) JOIN wf USING (feature) GROUP BY phrase, r, doc_id HAVING count(*) = r) GROUP BY 1 HAVING count(*) >= {least_docs}),
qs AS (SELECT row_number() OVER (PARTITION BY op ORDER BY df DESC, phrase) + shift_by AS query_id, features, op
  FROM (SELECT t.* FROM trial t JOIN met USING (phrase) ORDER BY df DESC, phrase LIMIT {wanted}), (VALUES ('AND', 0), ('OR', 1000)) o(op, shift_by))"""


def unsaturated(min_lift: float) -> str:
    """Lists of middling words, and pairs of them that few phrases score one for."""
    met = "" if not min_lift else f""",
  lifted AS (SELECT c.* FROM cand c JOIN (SELECT a.feature, b.feature AS nxt, count(*) AS together FROM wf a JOIN wf b USING (doc_id) JOIN cand k ON k.feature = a.feature AND k.nxt = b.feature GROUP BY 1, 2) t USING (feature, nxt)
    WHERE together * (SELECT count(DISTINCT doc_id) FROM wf WHERE feature NOT LIKE '%:%') >= {min_lift} * n * nn)"""
    words = "SELECT feature, count(*) AS n FROM wf WHERE feature NOT LIKE '%:%' GROUP BY 1 HAVING count(*) BETWEEN 15 AND 120"
    return f"""{lists(f'SELECT feature FROM ({words})')},
placed AS (SELECT feature, n, lead(feature) OVER o AS nxt, lead(n) OVER o AS nn FROM ({words}) WINDOW o AS (PARTITION BY substr(md5(feature), 1, 1) ORDER BY md5(feature))),
cand AS (SELECT p.feature, nxt, n, nn FROM placed p JOIN lists a ON a.feature = p.feature JOIN lists b ON b.feature = nxt AND a.phrase_id = b.phrase_id
  GROUP BY 1, 2, 3, 4 HAVING count(*) >= 5 AND count(*) FILTER (a.prob = 1 AND b.prob = 1) < 5){met},
qs AS (SELECT row_number() OVER (PARTITION BY op ORDER BY md5(feature || ' ' || nxt)) + shift_by AS query_id, [feature, nxt] AS features, op
  FROM (SELECT * FROM {'lifted' if min_lift else 'cand'} ORDER BY md5(feature || ' ' || nxt) LIMIT 40), (VALUES ('AND', 0), ('OR', 1000)) o(op, shift_by))"""


EXPLODED = """qx AS (SELECT query_id, op, len(f) AS r, unnest(f) AS feature, unnest(range(len(f))) AS pos
  FROM (SELECT query_id, op, list_filter(features, lambda x, i: list_position(features, x) = i) AS f FROM qs))"""
SELECTED = "sel AS (SELECT query_id, doc_id FROM wf JOIN qx USING (feature) GROUP BY query_id, op, r, doc_id HAVING op = 'OR' OR count(*) = r)"
EXACT = """ex AS (SELECT query_id, phrase_id, inside, df AS total, inside / df AS score FROM (SELECT query_id, phrase_id, count(*) AS inside FROM sel JOIN fwd USING (doc_id) GROUP BY ALL) JOIN dict USING (phrase_id)),
best AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY round(score, 10) DESC, phrase_id) AS rank FROM ex) WHERE rank <= 5)"""


def lists(features: str = "SELECT DISTINCT feature FROM qx") -> str:
    return f"""lists AS (SELECT *, row_number() OVER (PARTITION BY feature ORDER BY prob DESC, phrase_id) AS rank, count(*) OVER (PARTITION BY feature) AS len
  FROM (SELECT feature, phrase_id, count(*) AS cooc, any_value(df) AS df, count(*) / any_value(df) AS prob
        FROM wf JOIN ({features}) USING (feature) JOIN fwd USING (doc_id) JOIN dict USING (phrase_id) GROUP BY feature, phrase_id))"""


def merged(fraction: float | str = 1.0, source: str = "lists", order: int | str = 1) -> str:
    """Scores from lists cut to a fraction, and the five best of each query (``top``)."""
    if order == 1:
        either = "sum(prob)"
    elif order == "full":
        either = "1 - product(1 - prob)"
    else:  # two terms: the square of the sum holds every pair twice and the squares once
        either = "sum(prob) - (sum(prob) * sum(prob) - sum(prob * prob)) / 2"
    cut = "" if fraction == 1.0 else f" WHERE rank <= greatest(ceil(round({fraction} * len, 9)), 1)"
    return f"""sc AS (SELECT query_id, op, phrase_id, CASE WHEN op = 'AND' THEN sum(ln(prob)) ELSE {either} END AS score, sum(ln(prob)) AS logs, 1 - product(1 - prob) AS every_term
  FROM {source} JOIN qx USING (feature){cut} GROUP BY query_id, op, r, phrase_id HAVING op = 'OR' OR count(*) = r),
top AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY round(score, 10) DESC, phrase_id) AS rank FROM sc) WHERE rank <= 5)"""


SHOWN = "SELECT query_id, CAST(rank AS INT) AS rank, phrase_id, round(score, 6) + 0.0 AS score FROM {0}"


def measured(by: str = "op", top: str = "top", extra: str = "") -> str:
    """Marks and measures of a result table against ex and best."""
    return f"""marks AS (SELECT t.*, (e.inside IS NOT NULL AND e.inside = e.total) OR b.phrase_id IS NOT NULL AS correct FROM {top} t
  LEFT JOIN ex e ON t.query_id = e.query_id AND t.phrase_id = e.phrase_id LEFT JOIN best b ON t.query_id = b.query_id AND t.phrase_id = b.phrase_id),
hits AS (SELECT *, sum(correct::INT) OVER (PARTITION BY query_id{extra} ORDER BY rank ROWS UNBOUNDED PRECEDING) AS h FROM marks),
per AS (SELECT query_id{extra}, count(*) FILTER (correct) AS n, min(rank) FILTER (correct) AS first, sum(h / rank) FILTER (correct) AS gain, sum(1 / log2(rank + 1)) FILTER (correct) AS dcg FROM hits GROUP BY ALL)"""


_IDEAL = "(1 / log2(2) + 1 / log2(3) + 1 / log2(4) + 1 / log2(5) + 1 / log2(6))"
MEASURES = f"""round(avg(coalesce(n, 0) / 5), 6) AS precision, round(avg(coalesce(1 / first, 0)), 6) AS rr, round(avg(coalesce(gain, 0) / 5), 6) AS ap,
 round(avg(CASE WHEN n > 0 THEN gain / n ELSE 0 END), 6) AS ap_found, round(avg(coalesce(dcg, 0) / {_IDEAL}), 6) AS ndcg,
 round(avg(CASE WHEN n > 0 THEN dcg / list_sum([1 / log2(i + 1) FOR i IN range(1, n + 1)]) ELSE 0 END), 6) AS ndcg_found"""


def sql(*parts: str) -> str:
    """WITH all parts but the last, then the last."""
    return "WITH " + ",\n".join(parts[:-1]) + "\n" + parts[-1]
