"""The relational operators around the miners, each as a query on the given tables with its SQL twin."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from boxmine.plans.oracle import STAR
from boxmine.sources import formats
from boxmine.sources.tables import read, star
from boxmine.storage import written

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return keep


def big(c: str, name: str):
    return F.col(c).cast("long").alias(name)


# --- sources and sinks
@query("SELECT o_orderkey, o_orderpriority FROM orders WHERE o_orderdate >= TIMESTAMP '2000-01-01' AND o_orderpriority = '1-URGENT'")
def scan_pruned(spark: SparkSession, d: str) -> DataFrame:
    return read(spark, d, "orders").where((F.col("o_orderdate") >= F.lit("2000-01-01").cast("timestamp_ntz")) & (F.col("o_orderpriority") == "1-URGENT")).select("o_orderkey", "o_orderpriority")


@query("SELECT o_orderstatus, count(*) AS n FROM orders WHERE o_orderstatus = 'F' GROUP BY o_orderstatus")
def scan_partitioned(spark, d):
    path = formats.write(read(spark, d, "orders").select("o_orderkey", "o_orderstatus"), "parquet", partition_by=["o_orderstatus"])
    return formats.load(spark, path, "parquet", "o_orderkey long, o_orderstatus string").where("o_orderstatus = 'F'").groupBy("o_orderstatus").agg(F.count("*").alias("n"))


for _fmt in ("csv", "json", "orc", "parquet"):

    def _trip(spark, d, fmt=_fmt):
        df = read(spark, d, "nation")
        return formats.load(spark, formats.write(df, fmt), fmt, df.schema)

    _trip.__name__ = f"roundtrip_{_fmt}"
    query("SELECT n_nationkey, n_name, n_regionkey FROM nation")(_trip)


@query("SELECT r_name AS line FROM region")
def roundtrip_text(spark, d):
    return formats.load(spark, formats.write(read(spark, d, "region").select(F.col("r_name").alias("value")), "text"), "text", "value string").select(F.col("value").alias("line"))


@query("SELECT i AS id, i * i AS square FROM range(1000) AS t(i)")
def source_range(spark, d):
    return spark.range(1000).select("id", (F.col("id") * F.col("id")).alias("square"))


# --- project and filter
@query("""SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size BETWEEN 10 AND 30 THEN 'middle' ELSE 'large' END AS size_class, p_brand IN ('Brand#12', 'Brand#23') AS chosen FROM part WHERE p_type IS NOT NULL AND p_name LIKE '%e%'""")
def project_case(spark, d):
    size = F.when(F.col("p_size") < 10, "small").when(F.col("p_size").between(10, 30), "middle").otherwise("large")
    return read(spark, d, "part").where(F.col("p_type").isNotNull() & F.col("p_name").like("%e%")).select("p_partkey", size.alias("size_class"), F.col("p_brand").isin("Brand#12", "Brand#23").alias("chosen"))


@query("SELECT count(*) AS n, cast(sum(l_quantity) AS BIGINT) AS qty FROM lineitem WHERE l_shipdate >= TIMESTAMP '1997-01-01' AND l_shipdate < TIMESTAMP '1998-01-01' AND l_discount BETWEEN 0.03 AND 0.07 AND l_quantity < 24")
def filter_predicates(spark, d):
    ts = lambda s: F.lit(s).cast("timestamp_ntz")
    rows = read(spark, d, "lineitem").where((F.col("l_shipdate") >= ts("1997-01-01")) & (F.col("l_shipdate") < ts("1998-01-01")) & F.col("l_discount").between(0.03, 0.07) & (F.col("l_quantity") < 24))
    return rows.agg(F.count("*").alias("n"), F.sum("l_quantity").cast("long").alias("qty"))


@query("SELECT p_partkey FROM part WHERE p_partkey & 5 = 5")
def mask_contains(spark, d):
    return read(spark, d, "part").where(F.col("p_partkey").bitwiseAND(F.lit(5)) == 5).select("p_partkey")


# --- joins
@query(f"SELECT r_name, count(*) AS n, cast(sum(l_quantity) AS BIGINT) AS qty FROM {STAR} GROUP BY r_name")
def join_broadcast_star(spark, d):
    return star(spark, d).groupBy("r_name").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("long").alias("qty"))


_ORDERED = "SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority"


def _ordered(spark, d, hint):
    return read(spark, d, "lineitem").join(read(spark, d, "orders").hint(hint), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n"))


@query(_ORDERED)
def join_merge(spark, d):
    return _ordered(spark, d, "merge")


@query(_ORDERED)
def join_shuffle_hash(spark, d):
    return _ordered(spark, d, "shuffle_hash")


@query(_ORDERED)
def join_salted(spark, d):
    """The same join with both sides salted, as for keys that hold much of the rows: the larger side by place, the other side by copies."""
    salts = 8
    big_ = read(spark, d, "lineitem").withColumn("salt", F.pmod(F.xxhash64("l_linenumber", "l_partkey"), F.lit(salts)))
    small = read(spark, d, "orders").withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return big_.join(small, (F.col("l_orderkey") == F.col("o_orderkey")) & (big_["salt"] == small["salt"])).groupBy("o_orderpriority").agg(F.count("*").alias("n"))


@query("SELECT m.id AS mask, count(*) AS n FROM range(1, 32) AS m(id) JOIN region ON (m.id >> r_regionkey) & 1 = 1 GROUP BY m.id")
def join_theta_mask(spark, d):
    masks = spark.range(1, 32).withColumnRenamed("id", "mask")
    return masks.join(F.broadcast(read(spark, d, "region")), F.getbit("mask", F.col("r_regionkey")) == 1).groupBy("mask").agg(F.count("*").alias("n"))  # five regions


@query("SELECT r_name, p_brand FROM region CROSS JOIN (SELECT DISTINCT p_brand FROM part)")
def join_cross_dict(spark, d):
    """The product of two dictionaries, small by their nature."""
    return read(spark, d, "region").select("r_name").join(read(spark, d, "part").select("p_brand").distinct())


@query("SELECT n_name, count(s_suppkey) AS suppliers FROM nation LEFT JOIN supplier ON s_nationkey = n_nationkey GROUP BY n_name")
def join_left_densify(spark, d):
    return read(spark, d, "nation").join(read(spark, d, "supplier"), F.col("s_nationkey") == F.col("n_nationkey"), "left").groupBy("n_name").agg(F.count("s_suppkey").alias("suppliers"))


@query("SELECT coalesce(c_nationkey, s_nationkey) AS nationkey, coalesce(customers, 0) AS customers, coalesce(suppliers, 0) AS suppliers FROM (SELECT c_nationkey, count(*) AS customers FROM customer GROUP BY 1) FULL JOIN (SELECT s_nationkey, count(*) AS suppliers FROM supplier GROUP BY 1) ON c_nationkey = s_nationkey")
def join_full_diff(spark, d):
    a = read(spark, d, "customer").groupBy(F.col("c_nationkey").alias("nationkey")).agg(F.count("*").alias("customers"))
    b = read(spark, d, "supplier").groupBy(F.col("s_nationkey").alias("nationkey")).agg(F.count("*").alias("suppliers"))
    return a.join(b, "nationkey", "full_outer").na.fill(0)


@query("SELECT c_custkey FROM customer SEMI JOIN orders ON c_custkey = o_custkey AND o_orderpriority = '1-URGENT'")
def join_semi(spark, d):
    urgent = read(spark, d, "orders").where("o_orderpriority = '1-URGENT'")
    return read(spark, d, "customer").join(urgent, F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@query("SELECT p_partkey, b.lo FROM part JOIN (SELECT i * 10 AS lo, i * 10 + 15 AS hi FROM range(6) AS t(i)) b ON p_size >= b.lo AND p_size < b.hi")
def join_range_bucket(spark, d):
    """Ranges cut into buckets of ten, so that the join is on equal buckets and the range is tested after."""
    ranges = spark.range(6).select((F.col("id") * 10).alias("lo"), (F.col("id") * 10 + 15).alias("hi"))
    cut = ranges.withColumn("bucket", F.explode(F.sequence(F.floor(F.col("lo") / 10), F.floor((F.col("hi") - 1) / 10))))
    rows = read(spark, d, "part").select("p_partkey", "p_size", F.floor(F.col("p_size") / 10).alias("bucket"))
    return rows.join(cut, "bucket").where("p_size >= lo and p_size < hi").select("p_partkey", "lo")


@query("SELECT a.event_id, coalesce((SELECT max(b.event_id) FROM events b WHERE b.user_id = a.user_id AND b.event_type = 'view' AND (b.ts < a.ts OR (b.ts = a.ts AND b.event_id < a.event_id)) AND b.ts = (SELECT max(c.ts) FROM events c WHERE c.user_id = a.user_id AND c.event_type = 'view' AND (c.ts < a.ts OR (c.ts = a.ts AND c.event_id < a.event_id)))), -1) AS view_id FROM events a WHERE a.event_type = 'purchase'")
def join_asof(spark, d):
    """The last view before each purchase of a user: one sort by user and time, no join."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w)
    return read(spark, d, "events").select("event_id", "event_type", last.alias("view_id")).where("event_type = 'purchase'").select("event_id", F.coalesce("view_id", F.lit(-1)).alias("view_id"))


@query("SELECT a.event_id AS id, b.event_id AS later FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def join_interval(spark, d):
    """Pairs of a user's events within an hour, met in hours: each event in its own and the next."""
    hour = F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / 3600)
    e = read(spark, d, "events").select("event_id", "user_id", "ts", hour.alias("hour"))
    a = e.select(F.col("event_id").alias("id"), "user_id", F.col("ts").alias("t0"), F.explode(F.array(F.col("hour"), F.col("hour") + 1)).alias("hour"))
    return a.join(e, ["user_id", "hour"]).where("ts > t0 and ts <= t0 + interval 1 hour").select("id", F.col("event_id").alias("later"))


# --- aggregation
@query("SELECT l_returnflag, l_linestatus, count(*) AS n, cast(sum(l_quantity) AS BIGINT) AS qty, max(l_linenumber) AS max_line FROM lineitem GROUP BY l_returnflag, l_linestatus")
def agg_partial_final(spark, d):
    return read(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("long").alias("qty"), F.max("l_linenumber").alias("max_line"))


@query("SELECT o_orderpriority, count(DISTINCT o_custkey) AS customers FROM orders GROUP BY o_orderpriority")
def agg_distinct(spark, d):
    return read(spark, d, "orders").groupBy("o_orderpriority").agg(F.count_distinct("o_custkey").alias("customers"))


@query()
def agg_approx_distinct(spark, d):
    return read(spark, d, "orders").groupBy("o_orderpriority").agg(F.approx_count_distinct("o_custkey").alias("customers"))


@query("SELECT l_returnflag, bit_and(l_partkey) AS b_and, bit_or(l_partkey) AS b_or, bit_xor(l_partkey) AS b_xor FROM lineitem GROUP BY l_returnflag")
def agg_bitwise(spark, d):
    return read(spark, d, "lineitem").groupBy("l_returnflag").agg(F.bit_and("l_partkey").alias("b_and"), F.bit_or("l_partkey").alias("b_or"), F.bit_xor("l_partkey").alias("b_xor"))


_SETS = "SELECT p_brand, p_type, grouping_id(p_brand, p_type) AS level, count(*) AS n FROM part GROUP BY {} "


@query(_SETS.format("ROLLUP (p_brand, p_type)"))
def agg_rollup(spark, d):
    return read(spark, d, "part").rollup("p_brand", "p_type").agg(F.grouping_id().alias("level"), F.count("*").alias("n"))


@query(_SETS.format("CUBE (p_brand, p_type)"))
def agg_cube(spark, d):
    return read(spark, d, "part").cube("p_brand", "p_type").agg(F.grouping_id().alias("level"), F.count("*").alias("n"))


@query(_SETS.format("GROUPING SETS ((p_brand), (p_type))"))
def agg_grouping_sets(spark, d):
    return read(spark, d, "part").groupingSets([["p_brand"], ["p_type"]], "p_brand", "p_type").agg(F.grouping_id().alias("level"), F.count("*").alias("n"))


@query("SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS F, count(*) FILTER (o_orderstatus = 'O') AS O, count(*) FILTER (o_orderstatus = 'P') AS P FROM orders GROUP BY o_orderpriority")
def agg_pivot(spark, d):
    return read(spark, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).na.fill(0)


@query("SELECT p_partkey, 'p_size' AS name, cast(p_size AS BIGINT) AS value FROM part UNION ALL SELECT p_partkey, 'name_length', length(p_name) FROM part")
def agg_unpivot(spark, d):
    rows = read(spark, d, "part").select("p_partkey", big("p_size", "p_size"), F.length("p_name").cast("long").alias("name_length"))
    return rows.unpivot(["p_partkey"], ["p_size", "name_length"], "name", "value")


@query()
def agg_percentile(spark, d):
    return read(spark, d, "lineitem").groupBy("l_returnflag").agg(F.percentile_approx("l_quantity", [0.25, 0.5, 0.75]).alias("quartiles"))


@query("SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) > 15")
def agg_having(spark, d):
    return read(spark, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n")).where("n > 15")


@query("SELECT o_custkey, arg_max(o_orderkey, (o_orderdate, o_orderkey)) AS latest FROM orders GROUP BY o_custkey")
def agg_max_by(spark, d):
    return read(spark, d, "orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_orderdate", "o_orderkey")).alias("latest"))


@query("SELECT n_regionkey, string_agg(DISTINCT n_name, ',' ORDER BY n_name) AS nations FROM nation GROUP BY n_regionkey")
def agg_collect_set(spark, d):
    return read(spark, d, "nation").groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_set("n_name")), ",").alias("nations"))


# --- windows
def _user():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


@query("SELECT c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_custkey) AS i FROM customer")
def win_row_number(spark, d):
    return read(spark, d, "customer").select("c_custkey", F.row_number().over(Window.partitionBy("c_nationkey").orderBy("c_custkey")).cast("long").alias("i"))


@query("SELECT p_partkey, rank() OVER w AS r, dense_rank() OVER w AS dr FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size)")
def win_rank_dense(spark, d):
    w = Window.partitionBy("p_brand").orderBy("p_size")
    return read(spark, d, "part").select("p_partkey", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("dr"))


@query("SELECT p_partkey, ntile(4) OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey) AS quarter FROM part")
def win_ntile(spark, d):
    return read(spark, d, "part").select("p_partkey", F.ntile(4).over(Window.partitionBy("p_brand").orderBy("p_size", "p_partkey")).cast("long").alias("quarter"))


@query("SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag_lead(spark, d):
    return read(spark, d, "events").select("event_id", F.lag("event_type").over(_user()).alias("before"), F.lead("event_type").over(_user()).alias("after"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS so_far FROM events")
def win_running(spark, d):
    return read(spark, d, "events").select("event_id", F.count("*").over(_user().rowsBetween(Window.unboundedPreceding, 0)).alias("so_far"))


@query("SELECT o_orderkey, 10 * o_cents >= sum(o_cents) OVER (PARTITION BY o_custkey) AS large FROM (SELECT o_orderkey, o_custkey, cast(round(o_totalprice * 100) AS BIGINT) AS o_cents FROM orders)")
def win_row_mean(spark, d):
    cents = F.round(F.col("o_totalprice") * 100).cast("long")
    return read(spark, d, "orders").select("o_orderkey", "o_custkey", cents.alias("cents")).select("o_orderkey", (10 * F.col("cents") >= F.sum("cents").over(Window.partitionBy("o_custkey"))).alias("large"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 7 DAY PRECEDING AND CURRENT ROW) AS week FROM events")
def win_range_frame(spark, d):
    seconds = F.unix_micros(F.col("ts").cast("timestamp"))
    return read(spark, d, "events").withColumn("s", seconds).select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("s").rangeBetween(-7 * 86400 * 1000000, 0)).alias("week"))


# --- order and limits
@query("SELECT o_orderkey, o_orderdate::VARCHAR[:10] AS day FROM orders ORDER BY o_orderdate, o_orderkey LIMIT 50".replace("o_orderdate::VARCHAR[:10]", "strftime(o_orderdate, '%Y-%m-%d')"))
def sort_total(spark, d):
    return read(spark, d, "orders").orderBy("o_orderdate", "o_orderkey").limit(50).select("o_orderkey", F.date_format("o_orderdate", "yyyy-MM-dd").alias("day"))


@query("SELECT o_orderkey, strftime(o_orderdate, '%Y-%m-%d') AS day, row_number() OVER (ORDER BY o_orderdate, o_orderkey) AS position FROM orders")
def sort_total_all(spark, d):
    """All orders in order, with their positions: places within sorted partitions, after the sizes of those before."""
    rows = read(spark, d, "orders").orderBy("o_orderdate", "o_orderkey").withColumn("at", F.monotonically_increasing_id())
    rows = written(rows.select("o_orderkey", F.date_format("o_orderdate", "yyyy-MM-dd").alias("day"), F.shiftright("at", 33).alias("part"), F.col("at").bitwiseAND(F.lit((1 << 33) - 1)).alias("nth")), "sorted")
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    starts = rows.groupBy("part").agg(F.count("*").alias("n")).select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("start"))
    return rows.join(starts, "part").select("o_orderkey", "day", (F.col("start") + F.col("nth") + 1).alias("position")).orderBy("position")


@query("SELECT c_custkey FROM customer ORDER BY c_custkey LIMIT 20 OFFSET 40")
def limit_offset(spark, d):
    return read(spark, d, "customer").select("c_custkey").orderBy("c_custkey").offset(40).limit(20)


@query("SELECT DISTINCT event_type, user_id FROM events")
def set_distinct(spark, d):
    return read(spark, d, "events").select("event_type", "user_id").distinct()


# --- functions
@query("SELECT p_partkey, bit_count(p_partkey)::BIGINT AS ones, (p_partkey << 3) AS up, (p_partkey >> 2) AS down, xor(p_partkey, 255) AS flipped, (p_partkey >> 1) & 1 = 1 AS second FROM part")
def fn_bits(spark, d):
    k = F.col("p_partkey")
    return read(spark, d, "part").select("p_partkey", F.bit_count(k).cast("long").alias("ones"), F.shiftleft(k, 3).alias("up"), F.shiftright(k, 2).alias("down"), k.bitwiseXOR(F.lit(255)).alias("flipped"), (F.getbit(k, F.lit(1)) == 1).alias("second"))


@query("SELECT p_partkey, lower(p_name) AS l, regexp_extract(p_brand, '#([0-9]+)', 1) AS digits, substring(p_type, 1, 3) AS head, length(trim(p_name)) AS len, md5(p_brand) AS h, p_brand || '/' || p_type AS both FROM part")
def fn_string(spark, d):
    return read(spark, d, "part").select("p_partkey", F.lower("p_name").alias("l"), F.regexp_extract("p_brand", "#([0-9]+)", 1).alias("digits"), F.substring("p_type", 1, 3).alias("head"), F.length(F.trim("p_name")).cast("long").alias("len"), F.md5("p_brand").alias("h"), F.concat_ws("/", "p_brand", "p_type").alias("both"))


@query("SELECT o_orderkey, year(o_orderdate) AS y, quarter(o_orderdate) AS q, month(o_orderdate) AS m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS first, datediff('day', DATE '1995-01-01', o_orderdate::DATE) AS days FROM orders")
def fn_date(spark, d):
    t = F.col("o_orderdate")
    return read(spark, d, "orders").select("o_orderkey", F.year(t).cast("long").alias("y"), F.quarter(t).cast("long").alias("q"), F.month(t).cast("long").alias("m"), F.date_format(F.date_trunc("month", t), "yyyy-MM-dd").alias("first"), F.datediff(t, F.lit("1995-01-01").cast("date")).cast("long").alias("days"))


@query("SELECT p_partkey, p_partkey % 7 AS rest, greatest(p_size, 25) AS hi, least(p_size, 25) AS lo, cast(floor(p_size / 3.0) AS BIGINT) AS third, cast(floor(log2(p_partkey + 1)) AS BIGINT) AS lg FROM part")
def fn_math(spark, d):
    return read(spark, d, "part").select("p_partkey", F.pmod("p_partkey", F.lit(7)).alias("rest"), F.greatest("p_size", F.lit(25)).alias("hi"), F.least("p_size", F.lit(25)).alias("lo"), F.floor(F.col("p_size") / 3.0).cast("long").alias("third"), F.floor(F.log2(F.col("p_partkey") + 1)).cast("long").alias("lg"))


@query("SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS positive, array_to_string(list_transform(embedding[1:3], lambda x: CASE WHEN x > 0 THEN '1' ELSE '0' END), '') AS signs FROM embeddings")
def fn_array(spark, d):
    e = F.col("embedding")
    return read(spark, d, "embeddings").select("vec_id", F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("positive"), F.array_join(F.transform(F.slice(e, 1, 3), lambda x: F.when(x > 0, "1").otherwise("0")), "").alias("signs"))


@query("SELECT n_regionkey, count(*) AS n FROM nation GROUP BY n_regionkey")
def fn_map(spark, d):
    """A map of counts, taken apart again."""
    one = read(spark, d, "nation").groupBy("n_regionkey").agg(F.count("*").alias("n")).agg(F.map_from_entries(F.collect_list(F.struct("n_regionkey", "n"))).alias("m"))
    return one.select(F.explode("m").alias("n_regionkey", "n"))


@query("SELECT event_id, cast(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def fn_json(spark, d):
    return read(spark, d, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))
