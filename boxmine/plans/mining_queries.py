"""Queries of the miners, their parts, baselines and measures, and their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from boxmine.context import BoxContext, ContextSpec
from boxmine.functions import bits, support
from boxmine.operators import baselines, slices, splitting
from boxmine.plans import experiments, measures, oracle, planner
from boxmine.results import decode, with_columns
from boxmine.shipping import ship
from boxmine.sources import tables
from boxmine.storage import written

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
T = (2, 2, 2)


def add(name: str, query: Query, sql: str | None = None) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ship(spark)
        return query(spark, sf_dir)

    QUERIES[name] = run
    if sql:
        SQL[name] = sql


def on(workload: str, f: Callable[[BoxContext], DataFrame]) -> Query:
    if workload == "w1":
        return lambda spark, d: f(tables.worked_example(spark))
    return lambda spark, d: f(tables.context(spark, d, workload))


def kind(workload: str) -> str:
    return "presence" if workload == "w1" else tables.WORKLOADS[workload][1]


def with_(ctes: Callable[..., str], workload: str, *more) -> str:
    return "WITH " + ctes(oracle.FACTS[workload], kind(workload), *more) + "\n"


def boxes(workload: str, t=T, tail: str = "SELECT * FROM decoded") -> str:
    return oracle.boxes(workload, kind(workload), t, tail)


# --- contexts
for name, w in (("ctx_cells_region_year_brand", "w2"), ("ctx_cells_events", "w12"), ("ctx_cells_docs", "w18")):
    add(name, on(w, lambda c: c.cells.select("h", "r", "c")), with_(oracle.cells, w) + "SELECT h, r, c FROM cells")
add("ctx_signatures", on("w2", lambda c: c.signatures.select("c", "s0")), with_(oracle.signatures, "w2") + "SELECT c, cast(s AS BIGINT) AS s0 FROM sig")
add(
    "ctx_blockers", on("w2", lambda c: c.blockers().select(F.col("pos").cast("long").alias("pos"), "h", "r", "n_zeros", "zeros")),
    with_(oracle.signatures, "w2") + "SELECT cast(hi * (SELECT n FROM size) + ri AS BIGINT) AS pos, h, r, count(*) AS n_zeros, string_agg(c, ',' ORDER BY c) AS zeros FROM axh CROSS JOIN axr CROSS JOIN axc ANTI JOIN cells USING (h, r, c) GROUP BY hi, ri, h, r",
)
_ZEROS = with_(oracle.signatures, "w2") + "SELECT h, ones, zeros, row_number() OVER (ORDER BY zeros DESC, h) AS rank FROM (SELECT h, count(cells.c) AS ones, (SELECT count(*) FROM axr) * (SELECT count(*) FROM axc) - count(cells.c) AS zeros FROM axh LEFT JOIN cells USING (h) GROUP BY h)"
add("ctx_stats", on("w2", lambda c: c.stats()), _ZEROS)
add("ctx_zero_order", on("w2", lambda c: c.stats().select("h", "rank")), f"SELECT h, rank FROM ({_ZEROS})")
add(
    "ctx_transposed", on("w2", lambda c: (x := c.transpose("rhc")).signatures.select("c", *x.words)),
    with_(oracle.signatures, "w2") + "SELECT axc.c, cast(coalesce(bit_or(cast(1 AS BIGINT) << cast(ri * (SELECT l FROM size) + hi AS BIGINT)), 0) AS BIGINT) AS s0 FROM axc LEFT JOIN cells USING (c) LEFT JOIN axh USING (h) LEFT JOIN axr USING (r) GROUP BY axc.c",
)
_SUMMED = f"WITH facts AS ({oracle.FACTS['w2']}), s AS (SELECT h, r, c, cast(sum(v) AS BIGINT) AS v FROM facts GROUP BY ALL) "
for name, spec, where in (
    ("ctx_threshold", {"binarizer": "threshold", "least": 60}, "v >= 60"),
    ("ctx_global_mean", {"binarizer": "global_mean"}, "v * (SELECT count(*) FROM s) >= (SELECT sum(v) FROM s)"),
    ("ctx_quantile", {"binarizer": "quantile", "quantile": 0.75}, "v >= (SELECT quantile_disc(v, 0.75) FROM s)"),
    ("ctx_column_mean", {"binarizer": "column_mean"}, "v * (SELECT count(*) FROM s x WHERE x.c = s.c) >= (SELECT sum(v) FROM s x WHERE x.c = s.c)"),
):
    add(name, lambda spark, d, spec=spec: tables.context(spark, d, "w2", **spec).cells.select("h", "r", "c"), _SUMMED + f"SELECT h, r, c FROM s WHERE {where}")

# --- supports and closure
_H, _R, _C = ["ASIA", "EUROPE"], ["1996", "1998"], ["Brand#12", "Brand#23"]
_IN = lambda xs: "(" + ", ".join(f"'{x}'" for x in xs) + ")"
add("support_cols", on("w2", lambda c: support.support_columns(c, _H[:1], _R[:1])), with_(oracle.cells, "w2") + f"SELECT c FROM cells WHERE h = '{_H[0]}' AND r = '{_R[0]}'")


def _names(spark: SparkSession, xs: list[str], name: str) -> DataFrame:
    return spark.createDataFrame([(x,) for x in xs], f"{name} string")


_FULLEST = lambda where: f"(SELECT c FROM cells WHERE {where} GROUP BY c ORDER BY count(*) DESC, c LIMIT 1)"


def _fullest(c: BoxContext, where: str) -> list[str]:
    """The column with most ones there."""
    return [c.cells.where(where).groupBy("c").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "c").first()["c"]]


add("support_rows", on("w2", lambda c: _names(c.spark, support.support_rows(c, _H[:1], _names(c.spark, _fullest(c, f"h = '{_H[0]}'"), "c")), "r")), with_(oracle.cells, "w2") + f"SELECT r FROM cells WHERE h = '{_H[0]}' AND c = " + _FULLEST(f"h = '{_H[0]}'"))
add("support_heights", on("w2", lambda c: _names(c.spark, support.support_heights(c, _R[:1], _names(c.spark, _fullest(c, f"r = '{_R[0]}'"), "c")), "h")), with_(oracle.cells, "w2") + f"SELECT h FROM cells WHERE r = '{_R[0]}' AND c = " + _FULLEST(f"r = '{_R[0]}'"))
add("join_anti_zeros", on("w2", lambda c: _names(c.spark, c.h_labels, "h").join(_names(c.spark, c.r_labels, "r")).join(c.signatures.select("c")).join(c.cells, ["h", "r", "c"], "left_anti")), with_(oracle.cells, "w2") + "SELECT h, r, c FROM axh CROSS JOIN axr CROSS JOIN axc ANTI JOIN cells USING (h, r, c)")
add("box_is_frequent", on("w2", lambda c: decode(c, planner.mine(c, T)).select("h_set", "r_set", "c_set", support.frequent(F.col("n_h"), F.col("n_r"), F.col("n_c"), (3, 3, 4)).alias("frequent"))), boxes("w2", T, "SELECT h_set, r_set, c_set, n_h >= 3 AND n_r >= 3 AND n_c >= 4 AS frequent FROM decoded"))
add("support_counts", on("w1", lambda c: c.spark.createDataFrame([("h", len(support.support_heights(c, ["r1", "r2"], ["c1", "c2", "c3"]))), ("r", len(support.support_rows(c, ["h2"], ["c5"]))), ("c", support.support_columns(c, ["h1"], ["r4"]).count())], "axis string, n bigint")), "SELECT * FROM (VALUES ('h', 2::BIGINT), ('r', 2), ('c', 2)) AS t(axis, n)")
add(
    "box_is_closed",
    on("w2", lambda c: slices.shared_bits(c, baselines.frequent_boxes(c, (2, 3, 4))).select(_label(c, "h").alias("h_set"), _label(c, "r").alias("r_set"), "n_c", (~slices.open_heights(c)).alias("h_closed"), (~slices.open_rows(c)).alias("r_closed"))),
    with_(oracle.closed, "w2", (2, 3, 4)) + f"SELECT {oracle.LABELS}, n_c, more_h = 0 AS h_closed, more_r = 0 AS r_closed FROM grown",
)


def _label(c: BoxContext, axis: str):
    from boxmine.results import labels

    return labels(f"{axis}_ids", c.h_labels if axis == "h" else c.r_labels)


def _closure(c: BoxContext) -> DataFrame:
    """What the first cell by labels closes to, in two orders of the axes."""
    h, r, col = c.cells.orderBy("h", "r", "c").first()[:3]
    return c.spark.createDataFrame([(order, *map(",".join, support.close(c, [h], [r], [col], order))) for order in ("chr", "rhc")], "axes string, h_set string, r_set string, c_set string")


_ALL = {"h": ("heights", "axh"), "r": ("rows", "axr"), "c": ("columns", "axc")}


def _closing(order: str) -> str:
    """CTEs that close the first cell, an axis after the other; from a cell once round is enough."""
    now, out = {x: f"(SELECT {x} FROM seed)" for x in "hrc"}, []
    for x in order:
        y, z = (a for a in "hrc" if a != x)
        name, table = f"{_ALL[x][0]}_{order}", _ALL[x][1]
        out.append(f"{name} AS (SELECT {x} FROM {table} WHERE (SELECT count(*) FROM cells WHERE cells.{x} = {table}.{x} AND {y} IN {now[y]} AND {z} IN {now[z]}) = (SELECT count(*) FROM {now[y]}) * (SELECT count(*) FROM {now[z]}))")
        now[x] = f"(SELECT {x} FROM {name})"
    return ",\n".join(out)


_CLOSED = lambda order: f"SELECT '{order}' AS axes, " + ", ".join(f"(SELECT string_agg({x}, ',' ORDER BY {x}) FROM {_ALL[x][0]}_{order}) AS {x}_set" for x in "hrc")
add("box_closure", on("w2", _closure), with_(oracle.cells, "w2").rstrip() + ",\nseed AS (SELECT h, r, c FROM cells ORDER BY h, r, c LIMIT 1),\n" + ",\n".join(map(_closing, ("chr", "rhc"))) + "\n" + " UNION ALL ".join(map(_CLOSED, ("chr", "rhc"))))

# --- slice combination
_MERGED = ",\nhms AS (SELECT hm FROM (SELECT unnest(range(1, cast(1 << (SELECT l FROM size) AS BIGINT))) AS hm) WHERE bit_count(hm) >= 2),\nmasks AS (SELECT hm, c, bit_and(cast((s >> cast(hi * (SELECT n FROM size) AS HUGEINT)) & ((1 << (SELECT n FROM size)) - 1) AS BIGINT)) AS rowmask FROM hms JOIN axh ON (hm >> hi) & 1 = 1 CROSS JOIN sig GROUP BY hm, c)"
_RECT = _MERGED + ",\nrms AS (SELECT unnest(range(1, cast(1 << (SELECT n FROM size) AS BIGINT))) AS rm),\nrects AS (SELECT hm AS hmask, rm AS rmask, count(*) AS n_c FROM masks JOIN rms ON rowmask & rm = rm WHERE bit_count(rm) >= 2 GROUP BY hm, rm HAVING count(*) >= 2 AND bit_and(rowmask) = rm)"
add("base_subsets", on("w2", lambda c: slices.base_subsets(c.spark, c.l, 2)), with_(oracle.signatures, "w2") + "SELECT i AS hmask FROM (SELECT unnest(range(1, cast(1 << (SELECT l FROM size) AS BIGINT))) AS i) WHERE bit_count(i) >= 2")
_merged = lambda c: slices.merged_slices(c, slices.base_subsets(c.spark, c.l, 2))
add("merged_slice_masks", on("w2", _merged), with_(oracle.signatures, "w2") + _MERGED + "SELECT hm AS hmask, rowmask, count(*) AS weight FROM masks GROUP BY hm, rowmask")
add("merged_slice_rows", on("w2", lambda c: _merged(c).select("hmask", F.explode(bits.ids_of(F.col("rowmask"), c.n)).alias("ri"), "weight").groupBy("hmask", F.col("ri").cast("long").alias("ri")).agg(F.sum("weight").alias("ones"))), with_(oracle.signatures, "w2") + _MERGED + "SELECT hm AS hmask, cast(ri AS BIGINT) AS ri, count(*) AS ones FROM masks JOIN axr ON (rowmask >> ri) & 1 = 1 GROUP BY hm, ri")
for rect in ("split", "intersect", "column_growth", "sql"):
    add(f"rectangles_{rect}", on("w2", lambda c, rect=rect: slices.rectangles(c, _merged(c), T, rect)), with_(oracle.signatures, "w2") + _RECT + "SELECT hmask, rmask, cast(n_c AS BIGINT) AS n_c FROM rects")
_CAND = with_(oracle.pairs, "w2", T) + _MERGED.replace("hms AS (SELECT hm FROM (SELECT unnest(range(1, cast(1 << (SELECT l FROM size) AS BIGINT))) AS hm) WHERE bit_count(hm) >= 2),\n", "") + ",\ncand AS (SELECT hm, rm, count(*) AS n_c FROM masks JOIN rms ON rowmask & rm = rm GROUP BY hm, rm HAVING count(*) >= 2 AND bit_and(rowmask) = rm)"
_sets = lambda c, df: df.select(_label(c, "h").alias("h_set"), _label(c, "r").alias("r_set"), "n_c")
add("slice_candidates", on("w2", lambda c: _sets(c, slices.candidates(c, T))), f"{_CAND}\nSELECT {oracle.LABELS}, n_c FROM cand")
add("post_filter_dropped", on("w2", lambda c: _sets(c, (x := written(slices.candidates(c, T), "candidates")).join(slices.drop_height_open(c, x), ["h_ids", "r_ids"], "left_anti"))), f"{_CAND}, kept AS (SELECT hm, rm FROM ({with_(oracle.closed, 'w2', T)} SELECT hm, rm FROM boxes))\nSELECT {oracle.LABELS}, n_c FROM cand ANTI JOIN kept USING (hm, rm)")
_KEPT = boxes("w2", T, "SELECT h_set, r_set, n_c FROM decoded")
for strategy in ("bit_and", "anti_join", "early_stop"):
    add(f"post_filter_{strategy}", on("w2", lambda c, strategy=strategy: _sets(c, slices.drop_height_open(c, slices.candidates(c, T), strategy))), _KEPT)
add("slices_base_h", on("w2", lambda c: slices.slice_boxes(c, T, base="h")), boxes("w2"))
add("slices_base_r", on("w2", lambda c: slices.slice_boxes(c, T, base="r")), boxes("w2"))
add("slices_base_c", on("w1", lambda c: slices.slice_boxes(c, T, base="c")), boxes("w1"))
add("slices_auto", on("w15", lambda c: slices.slice_boxes(c, T)), boxes("w15"))
add("slices_distributed", on("w2", lambda c: slices.slice_boxes(c, T, exec="distributed")), boxes("w2"))
add("slices_parallel", on("w15", lambda c: slices.slice_boxes(c, T, parallel=8)), boxes("w15"))
add("slices_pruned_subsets", on("w2", lambda c: slices.slice_boxes(c, T, prune_subsets=True)), boxes("w2"))
add("slices_trace_w1", on("w1", lambda c: slices.slices_trace(c, T).select("h_set", "r_set", "c_set", "kept")), """SELECT * FROM (VALUES ('h1,h2', 'r1,r2,r3', 'c2,c3', false), ('h1,h2', 'r1,r3', 'c1,c2,c3', false), ('h1,h2', 'r1,r4', 'c3,c5', true), ('h1,h2,h3', 'r1,r2,r3', 'c2,c3', true),
('h1,h2,h3', 'r1,r3', 'c1,c2,c3', true), ('h1,h3', 'r1,r2,r3', 'c1,c2,c3', true), ('h2,h3', 'r1,r2,r3', 'c2,c3', false), ('h2,h3', 'r1,r3', 'c1,c2,c3', false), ('h2,h3', 'r1,r3,r4', 'c1,c2', true)) AS t(h_set, r_set, c_set, kept)""")

# --- splitting
for name, w, how in (
    ("split_default", "w2", {}), ("split_order_given", "w2", {"order": "given"}), ("split_order_asc", "w2", {"order": "zero_asc"}), ("split_not_transposed", "w12", {"transpose": False}), ("split_parallel", "w12", {"parallel": 4}),
    ("split_budget", "w2", {"parallel": 4, "budget": 200}), ("split_distributed", "w14", {"exec": "distributed"}),
    ("split_distributed_w2", "w2", {"exec": "distributed"}), ("split_distributed_w12", "w12", {"exec": "distributed"}), ("split_serial", "w2", {"exec": "local"}),
):
    add(name, on(w, lambda c, how=how: splitting.split_boxes(c, T, **how)), boxes(w))
add("split_trace_w1", on("w1", lambda c: splitting.split_trace(c, T).groupBy(F.col("level").cast("long").alias("level")).agg(F.sum(F.when(F.col("fate") == "kept", 1).otherwise(0)).alias("alive"))), "SELECT * FROM (VALUES (1::BIGINT, 3::BIGINT), (2, 4), (3, 5), (4, 7), (5, 10), (6, 12), (7, 8), (8, 7), (9, 6), (10, 5)) AS t(level, alive)")
add("split_fates_w1", on("w1", lambda c: splitting.split_trace(c, T).where("fate != 'kept'").groupBy("fate").agg(F.count("*").alias("n"))), "SELECT * FROM (VALUES ('support', 31::BIGINT), ('h_track', 5), ('r_track', 4), ('h_open', 4), ('r_open', 2)) AS t(fate, n)")

# --- baselines
add("brute_force", on("w15", lambda c: baselines.brute_boxes(c, T)), boxes("w15"))
add("naive_split", on("w1", lambda c: decode(c, baselines.mine_naive_split(c, T))), boxes("w1"))
add("frequent_box_count", on("w15", lambda c: baselines.count_frequent_boxes(c, T)), with_(oracle.pairs, "w15", T) + "SELECT count(*) AS n_pairs FROM open")
add("mine_2d_only", on("w2", lambda c: baselines.mine_rectangles_2d(c, 2, 2)), with_(oracle.signatures, "w2") + ", m AS (SELECT h, cast((s >> cast(hi * (SELECT n FROM size) AS HUGEINT)) & ((1 << (SELECT n FROM size)) - 1) AS BIGINT) AS rowmask FROM axh CROSS JOIN sig), rms AS (SELECT unnest(range(1, cast(1 << (SELECT n FROM size) AS BIGINT))) AS rm), x AS (SELECT h, rm, count(*) AS n_c FROM m JOIN rms ON rowmask & rm = rm WHERE bit_count(rm) >= 2 GROUP BY h, rm HAVING count(*) >= 2 AND bit_and(rowmask) = rm) SELECT h AS h_set, (SELECT string_agg(r, ',' ORDER BY r) FROM axr WHERE (rm >> ri) & 1 = 1) AS r_set, n_c FROM x")

# --- workloads
for w, t in (("w2", T), ("w3", (2, 2, 10)), ("w12", T), ("w14", T), ("w15", T), ("w10", (2, 2, 6)), ("w18", (2, 2, 30)), ("w19", (2, 2, 60)), ("w20", T), ("w22", T)):
    add(f"fcb_{w}", on(w, lambda c, t=t: decode(c, planner.mine(c, t))), boxes(w, t))
add("fcb_w4y", on("w4y", lambda c: splitting.split_boxes(c, (2, 2, max(1, c.m // 5)))), boxes("w4y", (2, 2, 1), "SELECT * FROM decoded").replace("HAVING count(*) >= 1", "HAVING count(*) >= greatest(1, (SELECT count(*) FROM axc) // 5)"))
add("fcb_w4", on("w4", lambda c: splitting.split_boxes(c, (2, 2, max(1, c.m // 5)), parallel=8)))
add("fcb_w5", on("w5", lambda c: slices.slice_boxes(c, (2, 2, max(1, c.m // 5)), base="r")))
# two heights, a row and well more columns than chance gives at this density (some 1 in 55 of all)
add("fcb_w11", on("w11", lambda c: splitting.split_boxes(c, (2, 1, max(2, int(c.m / 55 + 4.6 * (c.m / 55) ** 0.5))), parallel=8)))
add("fcb_w10_all", lambda s, d: splitting.split_boxes(BoxContext.from_facts(tables.days_events_users(s, d, 366), ContextSpec("h", "r", "c", "v", binarizer="presence")), (2, 2, 6), parallel=8))
add("fcb_w13", on("w13", lambda c: splitting.split_boxes(c, (2, 2, max(2, c.m // 25)), parallel=8)))
add("fcb_w16", on("w16", lambda c: splitting.split_boxes(c, (2, 2, max(1, c.m * 3 // 50)))), boxes("w16", (2, 2, 1), "SELECT * FROM decoded").replace("HAVING count(*) >= 1", "HAVING count(*) >= greatest(1, (SELECT count(*) FROM axc) * 3 // 50)"))
add("fcb_w17", on("w17", lambda c: _sets(c, slices.mine_by_slices(c, (2, 4, 20), base="h"))))
add("fcb_w21", on("w21", lambda c: _sets(c, slices.mine_by_slices(c, (2, 2, 10), base="h"))))
add("fcb_generated", on("w23", lambda c: splitting.split_boxes(c, (2, 2, max(2, c.m // 40)), parallel=8)))

# --- sweeps and measures
for name, i in (("sweep_minh", 0), ("sweep_minr", 1), ("sweep_minc", 2)):
    def _sweep(c: BoxContext, i: int = i) -> DataFrame:
        rows = []
        for x in (2, 3, 4):
            t = [2, 2, 2]
            t[i] = x
            rows.append((x, planner.mine(c, tuple(t)).count()))
        return c.spark.createDataFrame(rows, "threshold bigint, n_boxes bigint")

    add(name, on("w2", _sweep), boxes("w2", T, f"SELECT cast(x AS BIGINT) AS threshold, (SELECT count(*) FROM decoded WHERE {('n_h', 'n_r', 'n_c')[i]} >= x) AS n_boxes FROM (VALUES (2), (3), (4)) AS t(x)"))
add("measure_slice_counts", on("w2", lambda c: measures.slice_counts(c, T).where("metric in ('merged_slices', 'candidates', 'boxes', 'dropped')")), f"{_CAND}, kept AS ({_KEPT}), n AS (SELECT (SELECT count(*) FROM hms) AS s, (SELECT count(*) FROM cand) AS c, (SELECT count(*) FROM kept) AS b) SELECT 'merged_slices' AS metric, s AS value FROM n UNION ALL SELECT 'candidates', c FROM n UNION ALL SELECT 'boxes', b FROM n UNION ALL SELECT 'dropped', c - b FROM n")
add("measure_split_counts", on("w1", lambda c: measures.split_counts(c, T, "given")), "SELECT * FROM (VALUES ('blockers', 10::BIGINT), ('depth', 5), ('nodes', 30), ('boxes', 5), ('support', 31), ('h_track', 5), ('r_track', 4), ('h_open', 4), ('r_open', 2)) AS t(metric, value)")
add("measure_order_nodes", on("w2", lambda c: c.spark.createDataFrame([(o, r["value"]) for o in ("given", "zero_desc", "zero_asc") for r in measures.split_counts(c, T, o).where("metric = 'nodes'").collect()], "height_order string, nodes bigint")))
add("measure_post_filter_cells", on("w2", lambda c: measures.slice_counts(c, T).where("metric like 'cells%'")))
add("measure_exactness", on("w15", lambda c: measures.exactness(splitting.split_boxes(c, T), baselines.brute_boxes(c, T))), "SELECT 0::BIGINT AS missing, 0::BIGINT AS spurious, 0::BIGINT AS duplicates")
add("method_diff", on("w12", lambda c: (a := splitting.split_boxes(c, T)).exceptAll(b := slices.slice_boxes(c, T)).union(b.exceptAll(a)).agg(F.count("*").alias("n_different"))), "SELECT 0::BIGINT AS n_different")
add("parallel_same_answer", on("w2", lambda c: c.spark.createDataFrame([(p, splitting.mine_by_splitting(c, T, parallel=p).count()) for p in (1, 2, 8)], "p bigint, n_boxes bigint")), boxes("w2", T, "SELECT cast(p AS BIGINT) AS p, (SELECT count(*) FROM decoded) AS n_boxes FROM (VALUES (1), (2), (8)) AS t(p)"))

# --- what answers are used for
_w2 = on("w2", lambda c: splitting.split_boxes(c, T))
add("topk_volume", lambda s, d: _w2(s, d).withColumn("volume", F.col("n_h") * F.col("n_r") * F.col("n_c")).orderBy(F.desc("volume"), "h_set", "r_set", "c_set").limit(10), boxes("w2", T, "SELECT *, n_h * n_r * n_c AS volume FROM decoded ORDER BY volume DESC, h_set, r_set, c_set LIMIT 10"))
add("result_size_histogram", lambda s, d: _w2(s, d).groupBy("n_h", "n_r").agg(F.count("*").alias("boxes")), boxes("w2", T, "SELECT n_h, n_r, count(*) AS boxes FROM decoded GROUP BY n_h, n_r"))
add("result_containing", lambda s, d: _w2(s, d).where(F.array_contains(F.split("h_set", ","), "ASIA")), boxes("w2", T, "SELECT * FROM decoded WHERE list_contains(string_split(h_set, ','), 'ASIA')"))
add("result_coverage", lambda s, d: _w2(s, d).select(F.explode(F.split("c_set", ",")).alias("c")).groupBy("c").agg(F.count("*").alias("boxes")), boxes("w2", T, "SELECT c, count(*) AS boxes FROM (SELECT unnest(string_split(c_set, ',')) AS c FROM decoded) GROUP BY c"))
add("topk_per_group", lambda s, d: _w2(s, d).withColumn("k", F.expr("row_number() over (partition by n_h order by n_r * n_c desc, h_set, r_set, c_set)").cast("long")).where("k <= 3"), boxes("w2", T, "SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY n_h ORDER BY n_r * n_c DESC, h_set, r_set, c_set) AS k FROM decoded) WHERE k <= 3"))


def _overlap(s: SparkSession, d: str) -> DataFrame:
    """A top-k report: of the 20 boxes of the largest volumes those that share cells, with how many. result_overlap_all has all boxes."""
    top = _w2(s, d).orderBy(F.desc(F.col("n_h") * F.col("n_r") * F.col("n_c")), "h_set", "r_set", "c_set").limit(20)
    top = written(top.withColumn("id", F.expr("row_number() over (order by n_h * n_r * n_c desc, h_set, r_set, c_set)").cast("long")), "top")
    b = top.select(*[F.col(x).alias(f"{x}2") for x in ("id", "h_set", "r_set", "c_set")])
    met = lambda x: F.size(F.array_intersect(F.split(x, ","), F.split(f"{x}2", ","))).cast("long")
    return top.join(b, F.col("id") < F.col("id2")).select("id", "id2", (met("h_set") * met("r_set") * met("c_set")).alias("shared_cells")).where("shared_cells > 0")


add("result_overlap", _overlap, boxes("w2", T, "SELECT a.id, b.id AS id2, cast(len(list_intersect(string_split(a.h_set, ','), string_split(b.h_set, ','))) * len(list_intersect(string_split(a.r_set, ','), string_split(b.r_set, ','))) * len(list_intersect(string_split(a.c_set, ','), string_split(b.c_set, ','))) AS BIGINT) AS shared_cells FROM top a JOIN top b ON a.id < b.id WHERE shared_cells > 0").replace("\nSELECT a.id", ",\ntop AS (SELECT *, row_number() OVER (ORDER BY n_h * n_r * n_c DESC, h_set, r_set, c_set) AS id FROM decoded ORDER BY id LIMIT 20)\nSELECT a.id"))


def _overlap_all(s: SparkSession, d: str) -> DataFrame:
    """All pairs of boxes that share cells, with how many. Boxes meet by a height and a row that both have, the first of those they share."""
    numbered = _w2(s, d).withColumn("id", F.expr("row_number() over (order by n_h * n_r * n_c desc, h_set, r_set, c_set)").cast("long"))
    a = written(numbered.select("id", *[F.split(f"{x}_set", ",").alias(x) for x in "hrc"]), "boxes").withColumn("h1", F.explode("h")).withColumn("r1", F.explode("r"))
    b = a.select(F.col("id").alias("id2"), *[F.col(x).alias(f"{x}2") for x in "hrc"], "h1", "r1")
    met = {x: F.array_intersect(x, f"{x}2") for x in "hrc"}
    once = a.join(b, ["h1", "r1"]).where((F.col("id") < F.col("id2")) & (F.array_min(met["h"]) == F.col("h1")) & (F.array_min(met["r"]) == F.col("r1")))
    return once.select("id", "id2", (F.size(met["h"]) * F.size(met["r"]) * F.size(met["c"])).cast("long").alias("shared_cells")).where("shared_cells > 0")


add("result_overlap_all", _overlap_all)


def _rules(c: BoxContext) -> DataFrame:
    """For each box and column outside it: how much of the box's heights x rows the column has, at half or more."""
    raw = written(splitting.mine_by_splitting(c, (3, 3, 3)), "boxes")
    from boxmine.results import with_need

    k = len(c.words)
    held = sum((F.bit_count(F.col(f"s{w}").bitwiseAND(F.col(f"k{w}"))) for w in range(k)), F.lit(0)).cast("long")
    pairs = with_need(c, raw).join(F.broadcast(c.signatures) if c.m < 100_000 else c.signatures)
    out = pairs.select(_label(c, "h").alias("h_set"), _label(c, "r").alias("r_set"), "c", held.alias("held"), (F.size("h_ids") * F.size("r_ids")).cast("long").alias("cells"))
    return out.where("held < cells and 2 * held >= cells")


add("result_rules", on("w2", _rules), "WITH " + oracle.closed(oracle.FACTS["w2"], "row_mean", (3, 3, 3)) + f"\nSELECT {oracle.LABELS}, c, cast(bit_count(s & k) AS BIGINT) AS held, cast(bit_count(k) AS BIGINT) AS cells FROM boxes CROSS JOIN sig WHERE bit_count(s & k) < bit_count(k) AND 2 * bit_count(s & k) >= bit_count(k)")
add("set_union", lambda s, d: (c := tables.context(s, d, "w2")) and splitting.split_boxes(c, (3, 2, 2)).unionByName(splitting.split_boxes(c, (2, 3, 2))).distinct(), boxes("w2", T, "SELECT * FROM decoded WHERE n_h >= 3 OR n_r >= 3"))
add("set_intersect", lambda s, d: (c := tables.context(s, d, "w2")) and splitting.split_boxes(c, (3, 2, 2)).intersect(splitting.split_boxes(c, (2, 3, 2))), boxes("w2", (3, 3, 2)))
add("set_except", lambda s, d: (c := tables.context(s, d, "w2")) and splitting.split_boxes(c, T).exceptAll(splitting.split_boxes(c, (3, 2, 2))), boxes("w2", T, "SELECT * FROM decoded WHERE n_h < 3"))


# --- experiments as queries
def _ablation(c: BoxContext) -> DataFrame:
    """Boxes that a search without some of its checks reports, and how many of those are repeats or not closed."""
    whole = splitting.Splitter(c.local(), T, "given")
    truth = {(x.heights, x.rows, x.columns) for x, _ in whole.search([(n, 0) for n in whole.root()])}
    rows = []
    for name, off in (("none", set()), ("tracks", {"h_track", "r_track"}), ("h_open", {"h_open"}), ("r_open", {"r_open"}), ("all", set(splitting.CHECKS))):
        s = splitting.Splitter(c.local(), T, "given", splitting.CHECKS - off)
        got = [(x.heights, x.rows, x.columns) for x, _ in s.search([(n, 0) for n in s.root()])]
        rows.append((name, len(got), len(got) - len(set(got)), len(set(got) - truth), s.counters["nodes"]))
    return c.spark.createDataFrame(rows, "without string, reported bigint, repeats bigint, not_closed bigint, nodes bigint")


def _min_c(c: BoxContext) -> DataFrame:
    """Both methods while the columns' threshold rises, in shares of all columns."""
    rows = []
    for part in (7, 6, 5, 4):
        t = (2, 2, max(1, c.m // part))
        rows.append((part, splitting.mine_by_splitting(c, t).count(), slices.mine_by_slices(c, t, base="h").count()))
    return c.spark.createDataFrame(rows, "part bigint, by_splitting bigint, by_slices bigint")


add("experiment_ablation", on("w15", _ablation))
add(
    "experiment_min_c", on("w4y", _min_c),
    "WITH " + oracle.closed(oracle.FACTS["w4y"], "row_mean", (2, 2, 1)).replace("HAVING count(*) >= 1", "HAVING count(*) >= greatest(1, (SELECT count(*) FROM axc) // 7)")
    + "\nSELECT cast(p AS BIGINT) AS part, (SELECT count(*) FROM boxes WHERE n_c >= (SELECT count(*) FROM axc) // p) AS by_splitting, (SELECT count(*) FROM boxes WHERE n_c >= (SELECT count(*) FROM axc) // p) AS by_slices FROM (VALUES (7), (6), (5), (4)) AS t(p)",
)
add("experiment_base_axis", on("w15", lambda c: c.spark.createDataFrame([(b, slices.mine_by_slices(c, T, base=b).count()) for b in ("h", "r")], "base string, n_boxes bigint")), boxes("w15", T, "SELECT b AS base, (SELECT count(*) FROM decoded) AS n_boxes FROM (VALUES ('h'), ('r')) AS t(b)"))
add("long_form", on("w2", lambda c: with_columns(c, splitting.mine_by_splitting(c, T)).select(_label(c, "h").alias("h_set"), _label(c, "r").alias("r_set"), "n_c", "c")), boxes("w2", T, "SELECT h_set, r_set, n_c, unnest(string_split(c_set, ',')) AS c FROM decoded"))
for name in experiments.EXPERIMENTS:
    add(f"experiment_{name}", lambda s, d, name=name: experiments.result(s, d, name))
add("measure_wall_seconds", on("w2", lambda c: c.spark.createDataFrame([(name, measures.wall_seconds(f(c, T))) for name, f in (("splitting", splitting.split_boxes), ("slices", slices.slice_boxes))], "method string, seconds double")))
add("measure_traffic", on("w2", lambda c: measures.traffic(c, T)))
add("maximal_filter", on("w15", lambda c: support.keep_maximal(splitting.split_boxes(c, (1, 1, 1)).select("h_set", "r_set", "c_set"))), boxes("w15", (1, 1, 1), "SELECT h_set, r_set, c_set FROM decoded"))
add("planner_choice", on("w2", lambda c: c.spark.createDataFrame([(planner.pick_base(c), c.auto_axes(), planner.choose(c, T))], "base string, axes string, method string")))


def _speedup(s: SparkSession, d: str) -> DataFrame:
    """Speed-up and efficiency of splitting in tasks, measured."""
    c = experiments.loaded(tables.context(s, d, "w4"))
    run = lambda p: experiments.timed(lambda: splitting.mine_by_splitting(c, (2, 2, max(1, c.m // 6)), parallel=p))[0]
    run(8)
    return measures.speedup_table(s, {p: run(p) for p in (1, 2, 4, 8)}).select(F.col("p").cast("long").alias("p"), "seconds", "speedup", "efficiency")


add("speedup_table", _speedup)
add("generated_cells", on("w23", lambda c: c.cells.groupBy("h").agg(F.count("*").alias("ones"))), with_(oracle.cells, "w23") + "SELECT h, count(*) AS ones FROM cells GROUP BY h")
add("fcb_large_generated", on("w24", lambda c: splitting.split_boxes(c, (2, 1, max(2, c.m // 100)), parallel=8)))
