"""The methods' answers in plain SQL (DuckDB): every pair of height and row sets against every column's signature."""

from __future__ import annotations

STAR = """lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey
  JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey"""
_TOKEN = "unnest(regexp_extract_all(lower(text), '[a-z]+'))"
_MEASURES = {
    "1_lines": "count(*)", "2_quantity": "sum(cast(l_quantity AS BIGINT))", "3_price": "sum(cast(round(l_extendedprice * 100) AS BIGINT))", "4_discount": "sum(cast(round(l_discount * 100) AS BIGINT))", "5_tax": "sum(cast(round(l_tax * 100) AS BIGINT))",
    "6_max_quantity": "max(cast(l_quantity AS BIGINT))", "7_max_price": "max(cast(round(l_extendedprice * 100) AS BIGINT))", "8_max_discount": "max(cast(round(l_discount * 100) AS BIGINT))", "9_max_tax": "max(cast(round(l_tax * 100) AS BIGINT))",
}
#: Facts of the workloads: h, r, c as text, v as BIGINT.
FACTS = {
    "w2": f"SELECT r_name AS h, cast(year(o_orderdate) AS VARCHAR) AS r, p_brand AS c, cast(l_quantity AS BIGINT) AS v FROM {STAR}",
    "w3": f"SELECT r_name AS h, cast(year(o_orderdate) AS VARCHAR) AS r, p_brand || '/' || p_type AS c, cast(l_quantity AS BIGINT) AS v FROM {STAR}",
    "w4y": "SELECT h, r, c, v FROM (" + " UNION ALL ".join(f"SELECT cast(year(l_shipdate) AS VARCHAR) AS h, '{k}' AS r, cast(l_partkey AS VARCHAR) AS c, cast({e} AS BIGINT) AS v FROM lineitem GROUP BY ALL" for k, e in _MEASURES.items()) + ")",
    "w10": "SELECT lpad(cast(dayofyear(ts) AS VARCHAR), 3, '0') AS h, event_type AS r, cast(user_id AS VARCHAR) AS c, 1 AS v FROM events WHERE dayofyear(ts) <= 8",
    "w12": "SELECT event_type AS h, cast(hour(ts) // 4 AS VARCHAR) AS r, cast(user_id AS VARCHAR) AS c, 1 AS v FROM events",
    "w14": "SELECT o_orderpriority AS h, cast(year(o_orderdate) AS VARCHAR) AS r, n_name AS c, cast(round(o_totalprice * 100) AS BIGINT) AS v FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey",
    "w15": f"SELECT r_name AS h, c_mktsegment AS r, p_brand AS c, cast(l_quantity AS BIGINT) AS v FROM {STAR}",
    "w16": "SELECT cast(i // 8 AS VARCHAR) AS h, cast(i % 8 AS VARCHAR) AS r, cast(vec_id AS VARCHAR) AS c, cast(round(cast(embedding[i + 1] AS DOUBLE) * 1e6) AS BIGINT) AS v FROM embeddings, range(64) AS t(i)",
    "w18": f"SELECT quality || '/' || toxic AS h, lang AS r, {_TOKEN} AS c, 1 AS v FROM documents JOIN labels USING (doc_id)",
    "w19": f"SELECT cast(turn AS VARCHAR) AS h, role AS r, {_TOKEN} AS c, 1 AS v FROM conversations",
    "w20": "SELECT regexp_extract(regexp_extract(url, '://([^/?#]*)', 1), '([^.]*)$', 1) AS h, regexp_extract(url, '://[^/?#]*/([^/?#]*)', 1) AS r, unnest(regexp_extract_all(html, '<([a-z][a-z0-9]*)', 1)) AS c, 1 AS v FROM pages",
    "w22": "SELECT r_name AS h, l_returnflag || l_linestatus AS r, p_brand AS c, cast(l_quantity AS BIGINT) AS v FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey",
}
FACTS["w23"] = "SELECT cast((dayofyear(ts) - 1) // 4 AS VARCHAR) AS h, event_type || '/' || cast(hour(ts) // 6 AS VARCHAR) AS r, cast(user_id AS VARCHAR) AS c, 1 AS v FROM events"
#: The worked example as facts, ones only.
FACTS["w1"] = "SELECT h, 'r' || i AS r, 'c' || j AS c, 1 AS v FROM (VALUES " + ", ".join(f"('{h}', {i + 1}, '{line}')" for h, m in {"h1": ["11101", "11100", "11111", "00101"], "h2": ["11111", "01110", "11110", "11101"], "h3": ["11100", "11100", "11110", "11011"]}.items() for i, line in enumerate(m)) + ") AS t(h, i, bits), range(1, 6) AS u(j) WHERE substr(bits, j::INT, 1) = '1'"


def cells(facts: str, binarizer: str) -> str:
    """CTEs up to `cells` (h, r, c) with the ones and `axh`, `axr`, `axc` with numbered labels."""
    over = "SELECT h, r, c FROM grid WHERE v * (SELECT count(*) FROM axc) >= total" if binarizer == "row_mean" else "SELECT h, r, c FROM summed"
    grid = "grid AS (SELECT axh.h, axr.r, axc.c, coalesce(s.v, 0) AS v, t.total FROM axh CROSS JOIN axr CROSS JOIN axc LEFT JOIN summed s ON s.h = axh.h AND s.r = axr.r AND s.c = axc.c JOIN totals t ON t.h = axh.h AND t.r = axr.r),\n" if binarizer == "row_mean" else ""
    return f"""facts AS ({facts}),
summed AS (SELECT h, r, c, cast(sum(v) AS BIGINT) AS v FROM facts WHERE h IS NOT NULL AND r IS NOT NULL AND c IS NOT NULL GROUP BY h, r, c),
totals AS (SELECT h, r, cast(sum(v) AS BIGINT) AS total FROM summed GROUP BY h, r),
axh AS (SELECT h, row_number() OVER (ORDER BY h) - 1 AS hi FROM (SELECT DISTINCT h FROM summed)),
axr AS (SELECT r, row_number() OVER (ORDER BY r) - 1 AS ri FROM (SELECT DISTINCT r FROM summed)),
axc AS (SELECT DISTINCT c FROM summed),
{grid}cells AS ({over})"""


def signatures(facts: str, binarizer: str) -> str:
    """CTEs up to `sig` (c, s): every column with its bits, rows within heights."""
    return cells(facts, binarizer) + """,
size AS (SELECT (SELECT count(*) FROM axh) AS l, (SELECT count(*) FROM axr) AS n),
sig AS (SELECT axc.c, coalesce(bit_or(cast(1 AS HUGEINT) << cast(hi * (SELECT n FROM size) + ri AS HUGEINT)), cast(0 AS HUGEINT)) AS s
  FROM axc LEFT JOIN cells USING (c) LEFT JOIN axh USING (h) LEFT JOIN axr USING (r) GROUP BY axc.c)"""


def pairs(facts: str, binarizer: str, t: tuple[int, int, int]) -> str:
    """CTEs up to `open` : (hm, rm, n_c, shared) for all pairs of sets with columns enough; shared: the bits their columns share."""
    return signatures(facts, binarizer) + f""",
hms AS (SELECT hm FROM (SELECT unnest(range(1, cast(1 << (SELECT l FROM size) AS BIGINT))) AS hm) WHERE bit_count(hm) >= {t[0]}),
rms AS (SELECT rm FROM (SELECT unnest(range(1, cast(1 << (SELECT n FROM size) AS BIGINT))) AS rm) WHERE bit_count(rm) >= {t[1]}),
need AS (SELECT hm, rm, bit_or(cast(rm AS HUGEINT) << cast(hi * (SELECT n FROM size) AS HUGEINT)) AS k FROM hms CROSS JOIN rms JOIN axh ON (hm >> hi) & 1 = 1 GROUP BY hm, rm),
open AS (SELECT hm, rm, k, count(*) AS n_c, bit_and(s) AS shared FROM need JOIN (SELECT s FROM sig) ON s & k = k GROUP BY hm, rm, k HAVING count(*) >= {t[2]})"""


def closed(facts: str, binarizer: str, t: tuple[int, int, int]) -> str:
    """CTEs up to `boxes` (hm, rm, k, n_c)."""
    return pairs(facts, binarizer, t) + """,
grown AS (SELECT hm, rm, k, n_c,
  (SELECT count(*) FROM axh WHERE (hm >> hi) & 1 = 0 AND (shared >> cast(hi * (SELECT n FROM size) AS HUGEINT)) & rm = rm) AS more_h,
  (SELECT count(*) FROM axr WHERE (rm >> ri) & 1 = 0 AND (SELECT bool_and((shared >> cast(hi * (SELECT n FROM size) + ri AS HUGEINT)) & 1 = 1) FROM axh WHERE (hm >> hi) & 1 = 1)) AS more_r FROM open),
boxes AS (SELECT hm, rm, k, n_c FROM grown WHERE more_h = 0 AND more_r = 0)"""


LABELS = """(SELECT string_agg(h, ',' ORDER BY h) FROM axh WHERE (hm >> hi) & 1 = 1) AS h_set, (SELECT string_agg(r, ',' ORDER BY r) FROM axr WHERE (rm >> ri) & 1 = 1) AS r_set"""
DECODED = f"""SELECT {LABELS}, (SELECT string_agg(c, ',' ORDER BY c) FROM sig WHERE s & k = k) AS c_set, cast(bit_count(hm) AS BIGINT) AS n_h, cast(bit_count(rm) AS BIGINT) AS n_r, cast(n_c AS BIGINT) AS n_c FROM boxes"""


def boxes(workload: str, binarizer: str, t: tuple[int, int, int], tail: str = "SELECT * FROM decoded") -> str:
    return f"WITH {closed(FACTS[workload], binarizer, t)},\ndecoded AS ({DECODED})\n{tail}"
