"""The given tables, and the three-axis data of the experiments made from them: facts (h, r, c, v) with labels as strings and integer measures."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from boxmine.context import BoxContext, ContextSpec


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def star(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items with their orders, customers' nations and regions, and parts. Only columns that are used later are read."""
    t = lambda x: read(spark, sf_dir, x)
    return (
        t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("customer"), F.col("o_custkey") == F.col("c_custkey"))
        .join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).join(t("part"), F.col("l_partkey") == F.col("p_partkey"))
    )


def facts(df: DataFrame, h, r, c, v=1) -> DataFrame:
    col = lambda x: x if isinstance(x, Column) else F.col(x)
    return df.select(*[col(x).cast("string").alias(a) for a, x in zip("hrc", (h, r, c), strict=True)], (F.lit(v) if isinstance(v, int) else col(v)).cast("long").alias("v"))


def cents(c: str) -> Column:
    """Rounded, halves away from zero as F.round does it, but without a decimal for each value."""
    x = F.col(c) * 100
    near = F.rint(x)  # halves to even
    return F.when((x > 0) & (x - near == 0.5), near + 1).when((x < 0) & (near - x == 0.5), near - 1).otherwise(near).cast("long")


def tokens(text: str) -> Column:
    return F.explode(F.regexp_extract_all(F.lower(text), F.lit("[a-z]+"), F.lit(0)))


def region_year_brand(spark, d):
    return facts(star(spark, d), "r_name", F.year("o_orderdate"), "p_brand", "l_quantity")


def region_year_item(spark, d):
    return facts(star(spark, d), "r_name", F.year("o_orderdate"), F.concat_ws("/", "p_brand", "p_type"), "l_quantity")


def region_segment_brand(spark, d):
    return facts(star(spark, d), "r_name", "c_mktsegment", "p_brand", "l_quantity")


#: The measures of a part in a period: name and the integer they sum or maximise.
MEASURES = {"1_lines": ("sum", None), "2_quantity": ("sum", "l_quantity"), "3_price": ("sum", "l_extendedprice"), "4_discount": ("sum", "l_discount"), "5_tax": ("sum", "l_tax"), "6_max_quantity": ("max", "l_quantity"), "7_max_price": ("max", "l_extendedprice"), "8_max_discount": ("max", "l_discount"), "9_max_tax": ("max", "l_tax")}


#: Partitions of parts for each of the scan of lineitem: aggregation holds a row for each part and period of a partition.
SPREAD = 8


def part_measures(spark, d, period: Column, label: Callable[[Column], Column], wide: bool = False) -> DataFrame:
    """Nine measures of each part in each period, one row each; wide: in one row (h, c, measures). Narrow rows are shuffled, once and by part: all periods of a part come in one partition.
    period: a number, which gets a label of its own when its lines are aggregated."""
    scaled = lambda c: F.col(c).cast("long") if c == "l_quantity" else cents(c)
    rows = read(spark, d, "lineitem").select(period.cast("int").alias("h"), F.col("l_partkey").alias("c"), *[scaled(x).alias(x) for x in ("l_quantity", "l_extendedprice", "l_discount", "l_tax")])
    dealt = rows.repartition(SPREAD * max(1, rows.rdd.getNumPartitions()), "c")
    found = dealt.groupBy("h", "c").agg(*[(F.sum if how == "sum" else F.max)(F.lit(1) if c is None else F.col(c)).cast("long").alias(name) for name, (how, c) in MEASURES.items()]).withColumn("h", label(F.col("h")))
    return found if wide else facts(found.unpivot(["h", "c"], list(MEASURES), "r", "v"), "h", "r", "c", "v")


def half_year_measures(spark, d, wide: bool = False):
    period = F.year("l_shipdate") * 2 + F.when(F.month("l_shipdate") > 6, 1).otherwise(0)
    return part_measures(spark, d, period, lambda h: F.concat(F.shiftright(h, 1), F.lit("-"), h.bitwiseAND(1) + 1), wide)


def year_measures(spark, d, wide: bool = False):
    return part_measures(spark, d, F.year("l_shipdate"), lambda h: h.cast("string"), wide)


def window_measures(spark, d, wide: bool = False):
    """19 windows of 135 days, which together hold all shipping dates."""
    period = F.floor(F.datediff("l_shipdate", F.lit("1992-01-01")) / 135)
    return part_measures(spark, d, period, lambda h: F.concat(F.when(h.between(0, 9), "0").otherwise(""), h.cast("string")), wide)


def event_hours_users(spark, d):
    return facts(read(spark, d, "events"), "event_type", F.floor(F.hour("ts") / 4), "user_id")


def days_events_users(spark, d, days: int = 8):
    return facts(read(spark, d, "events").where(F.dayofyear("ts") <= days), F.lpad(F.dayofyear("ts").cast("string"), 3, "0"), "event_type", "user_id")


def events_days_users(spark, d):
    return facts(read(spark, d, "events"), "event_type", F.lpad(F.dayofyear("ts").cast("string"), 3, "0"), "user_id")


def periods_quarters_users(spark, d):
    """Periods of four days against kinds of events by quarter of the day: 8 x 20, of a density of a third."""
    return facts(read(spark, d, "events"), F.floor((F.dayofyear("ts") - 1) / 4), F.concat_ws("/", "event_type", F.floor(F.hour("ts") / 6)), "user_id")


def days_hours_users(spark, d, days: int = 366):
    """Days against kinds of events by sixth of the day: 30 x 30, of a density of a twelfth."""
    rows = read(spark, d, "events").where(F.dayofyear("ts") <= days)
    return facts(rows, F.lpad(F.dayofyear("ts").cast("string"), 3, "0"), F.concat_ws("/", "event_type", F.floor(F.hour("ts") / 4)), "user_id")


def size_month_supplier(spark, d):
    rows = read(spark, d, "lineitem").join(read(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey"))
    return facts(rows, F.lpad(F.col("p_size").cast("string"), 2, "0"), F.date_format("l_shipdate", "yyyy-MM"), "l_suppkey")


def priority_year_nation(spark, d):
    t = lambda x: read(spark, d, x)
    rows = t("orders").join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    return facts(rows, "o_orderpriority", F.year("o_orderdate"), "n_name", cents("o_totalprice"))


def vector_grid(spark, d):
    """Vectors as 8 x 8 grids of scaled components."""
    rows = read(spark, d, "embeddings").select("vec_id", F.posexplode("embedding").alias("i", "x"))
    return facts(rows, F.floor(F.col("i") / 8), F.col("i") % 8, "vec_id", F.round(F.col("x").cast("double") * 1e6).cast("long"))


def lang_source_token(spark, d):
    return facts(read(spark, d, "documents").select("lang", "source", tokens("text").alias("token")), "lang", "source", "token")


def label_lang_token(spark, d):
    rows = read(spark, d, "documents").join(read(spark, d, "labels"), "doc_id")
    return facts(rows.select(F.concat_ws("/", "quality", "toxic").alias("label"), "lang", tokens("text").alias("token")), "label", "lang", "token")


def turn_role_token(spark, d):
    return facts(read(spark, d, "conversations").select("turn", "role", tokens("text").alias("token")), "turn", "role", "token")


def domain_path_tag(spark, d):
    """Top-level domain, first segment of the path and HTML tag of pages, with how often the tag begins."""
    host = F.regexp_extract("url", "://([^/?#]*)", 1)
    rows = read(spark, d, "pages").select(F.regexp_extract(host, r"([^.]*)$", 1).alias("tld"), F.regexp_extract("url", "://[^/?#]*/([^/?#]*)", 1).alias("segment"), F.explode(F.regexp_extract_all("html", F.lit("<([a-z][a-z0-9]*)"), F.lit(1))).alias("tag"))
    return facts(rows, "tld", "segment", "tag")


def lang_source_benchmark_token(spark, d):
    """As lang_source_token, for the tokens that occur in benchmark items only."""
    known = read(spark, d, "benchmark").select(tokens("text").alias("c")).distinct()
    return lang_source_token(spark, d).join(known, "c", "left_semi").select("h", "r", "c", "v")


def supplier_flag_brand(spark, d):
    t = lambda x: read(spark, d, x)
    rows = t("lineitem").join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(t("nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).join(t("part"), F.col("l_partkey") == F.col("p_partkey"))
    return facts(rows, "r_name", F.concat("l_returnflag", "l_linestatus"), "p_brand", "l_quantity")


#: name: (facts, binarizer). Thresholds are the experiments' business.
WORKLOADS: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str]] = {
    "w2": (region_year_brand, "row_mean"), "w3": (region_year_item, "row_mean"), "w4": (half_year_measures, "row_mean"), "w4y": (year_measures, "row_mean"), "w5": (window_measures, "row_mean"),
    "w10": (days_events_users, "presence"), "w11": (size_month_supplier, "presence"), "w12": (event_hours_users, "row_mean"), "w13": (events_days_users, "presence"), "w14": (priority_year_nation, "row_mean"),
    "w15": (region_segment_brand, "row_mean"), "w16": (vector_grid, "row_mean"), "w17": (lang_source_token, "presence"), "w18": (label_lang_token, "presence"), "w19": (turn_role_token, "presence"),
    "w20": (domain_path_tag, "row_mean"), "w21": (lang_source_benchmark_token, "presence"), "w22": (supplier_flag_brand, "row_mean"),
    "w23": (periods_quarters_users, "presence"), "w24": (days_hours_users, "presence"),
}


#: Workloads whose facts come with all measures of a height and a column in a row.
WIDE = {"w4", "w4y", "w5"}


def context(spark: SparkSession, sf_dir: str, name: str, **spec) -> BoxContext:
    make, binarizer = WORKLOADS[name]
    if name in WIDE and not spec:
        return BoxContext.from_wide(make(spark, sf_dir, wide=True), list(MEASURES))
    return BoxContext.from_facts(make(spark, sf_dir), ContextSpec("h", "r", "c", "v", **({"binarizer": binarizer} | spec)))


def worked_example(spark: SparkSession) -> BoxContext:
    """Three slices of four rows and five columns; a fixed value."""
    return BoxContext.from_matrices(spark, {"h1": ["11101", "11100", "11111", "00101"], "h2": ["11111", "01110", "11110", "11101"], "h3": ["11100", "11100", "11110", "11011"]})
