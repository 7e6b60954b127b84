"""Queries of streams and Python functions, with batch twins in SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from boxmine.functions import udfs
from boxmine.operators import slices
from boxmine.plans import oracle
from boxmine.shipping import ship
from boxmine.sources import tables
from boxmine.streaming import windows

QUERIES: dict = {}
SQL: dict[str, str] = {}


def add(name: str, query, sql: str | None = None) -> None:
    def run(spark, sf_dir):
        ship(spark)
        return query(spark, sf_dir)

    QUERIES[name] = run
    if sql:
        SQL[name] = sql


_PASSED = "(SELECT max(ts) - INTERVAL 1 DAY FROM events)"
_F = "'%Y-%m-%d %H:%M:%S'"


def _windows(size: int, slide: int) -> str:
    """Windows start at multiples of the slide since 1970."""
    n = size // slide
    starts = f"SELECT *, time_bucket(INTERVAL {slide} DAY, ts, TIMESTAMP '1970-01-01') - INTERVAL (k * {slide}) DAY AS s FROM events, range({n}) AS t(k)"
    return f"SELECT strftime(s, {_F}) AS start, strftime(s + INTERVAL {size} DAY, {_F}) AS \"end\", event_type, count(*) AS n FROM ({starts}) WHERE s + INTERVAL {size} DAY <= {_PASSED} GROUP BY s, event_type"


add("stream_tumbling", windows.tumbling, _windows(2, 2))
add("stream_sliding", windows.sliding, _windows(4, 2))
add("stream_session", windows.sessions, f"""WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g)
SELECT user_id, strftime(min(ts), {_F}) AS start, strftime(max(ts) + INTERVAL 6 HOUR, {_F}) AS "end", count(*) AS n FROM s GROUP BY user_id, k HAVING max(ts) + INTERVAL 6 HOUR <= {_PASSED}""")
add("stream_dedupe", windows.deduplicated, f"SELECT DISTINCT user_id, event_type, strftime(date_trunc('hour', ts), {_F}) AS hour FROM events")
add("stream_memory", windows.type_counts, "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
add("stream_late", windows.late, _windows(2, 2).replace("FROM events, range", "FROM (SELECT * FROM events WHERE ts >= TIMESTAMP '2024-01-16') events, range"))
add("stream_state_signature", windows.user_signatures, "SELECT user_id, bit_or(1::BIGINT << (list_position(['click', 'error', 'purchase', 'signup', 'view'], event_type) - 1)) AS mask FROM events GROUP BY user_id")
add("stream_mine_window", windows.mined_windows)

_MASKS = oracle.signatures(oracle.FACTS["w2"], "row_mean")
add("udf_mask_label", lambda s, d: (c := tables.context(s, d, "w2")) and slices.base_subsets(s, c.l, 2).select("hmask", udfs.mask_label(c.h_labels)("hmask").alias("h_set")), f"WITH {_MASKS} SELECT hm AS hmask, (SELECT string_agg(h, ',' ORDER BY h) FROM axh WHERE (hm >> hi) & 1 = 1) AS h_set FROM range(1, 32) AS t(hm) WHERE bit_count(hm) >= 2")
add("fn_mask_label", lambda s, d: (c := tables.context(s, d, "w2")) and slices.base_subsets(s, c.l, 2).select("hmask", udfs.names_of(F.col("hmask"), c.h_labels).alias("h_set")), f"WITH {_MASKS} SELECT hm AS hmask, (SELECT string_agg(h, ',' ORDER BY h) FROM axh WHERE (hm >> hi) & 1 = 1) AS h_set FROM range(1, 32) AS t(hm) WHERE bit_count(hm) >= 2")
add("udaf_word_and", lambda s, d: tables.read(s, d, "lineitem").groupBy("l_returnflag").agg(udfs.and_of("l_partkey").alias("b_and")), "SELECT l_returnflag, bit_and(l_partkey) AS b_and FROM lineitem GROUP BY l_returnflag")

_TEXT = "11101 11100 11111 00101,11111 01110 11110 11101,11100 11100 11110 11011"
_FOUND = "SELECT * FROM (VALUES ('0,1', '0,3', 2::BIGINT), ('0,2', '0,1,2', 3), ('1,2', '0,2,3', 2), ('0,1,2', '0,2', 3), ('0,1,2', '0,1,2', 2)) AS t(h_ids, r_ids, n_c)"


def _subtree(spark, d):
    udfs.register(spark)
    return spark.sql(f"SELECT array_join(h_ids, ',') AS h_ids, array_join(r_ids, ',') AS r_ids, n_c FROM boxmine_boxes('{_TEXT}', 2, 2, 2)")


add("sql_function_boxes", _subtree, _FOUND)
add("udtf_subtree", lambda s, d: udfs.SplitContext(F.lit(_TEXT), F.lit(2), F.lit(2), F.lit(2)).select(F.array_join("h_ids", ",").alias("h_ids"), F.array_join("r_ids", ",").alias("r_ids"), "n_c"), _FOUND)
