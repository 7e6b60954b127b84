"""Queries over whole tables or answers, beside those whose SQL twins take a part."""

from boxmine.plans import mining_queries, relational_queries


def test_w10_takes_every_day(spark, small):
    """Against brute force on all 30 days."""
    got = [tuple(r) for r in mining_queries.QUERIES["fcb_w10_all"](spark, small).select("h_set", "r_set", "c_set").collect()]
    days = sorted({f"{r.d:03d}" for r in spark.read.parquet(f"{small}/events.parquet").selectExpr("dayofyear(ts) as d").distinct().collect()})
    cells = {(f"{r.d:03d}", r.event_type, str(r.user_id)) for r in spark.read.parquet(f"{small}/events.parquet").selectExpr("dayofyear(ts) as d", "event_type", "user_id").distinct().collect()}
    types, users = sorted({x[1] for x in cells}), sorted({x[2] for x in cells})
    want = set()
    for rm in range(1, 1 << len(types)):
        rows = [t for i, t in enumerate(types) if rm >> i & 1]
        have = [frozenset(u for u in users if all((d, t, u) in cells for t in rows)) for d in days]
        closed, todo = set(), {frozenset(users)}
        for x in have:  # all intersections of days' columns
            todo |= {x & y for y in todo}
        for cs in todo:
            hs = [d for d, x in zip(days, have, strict=True) if cs <= x]
            if len(hs) < 2 or len(rows) < 2 or len(cs) < 6:
                continue
            full = frozenset.intersection(*[x for x in have if cs <= x])
            if full == cs and not any(all((d, t, u) in cells for d in hs for u in cs) for t in types if t not in rows):
                closed.add((",".join(hs), ",".join(rows), ",".join(sorted(cs))))
        want |= closed
    assert len(got) == len(set(got)) and set(got) == want


def test_all_overlaps(spark, small):
    boxes = sorted(mining_queries._w2(spark, small).collect(), key=lambda r: (-r.n_h * r.n_r * r.n_c, r.h_set, r.r_set, r.c_set))
    sets = [[set(x.split(",")) for x in r[:3]] for r in boxes]
    want = {(i + 1, j + 1, n) for j in range(len(sets)) for i in range(j) if (n := len(sets[i][0] & sets[j][0]) * len(sets[i][1] & sets[j][1]) * len(sets[i][2] & sets[j][2]))}
    got = [tuple(r) for r in mining_queries.QUERIES["result_overlap_all"](spark, small).collect()]
    assert len(got) == len(want) and set(got) == want and max(i for i, *_ in got) > 20


def test_total_order_is_whole(spark, small):
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")  # several sorted partitions
    try:
        got = [tuple(r) for r in relational_queries.QUERIES["sort_total_all"](spark, small).select("position", "o_orderkey").collect()]
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    orders = sorted((r.o_orderdate, r.o_orderkey) for r in spark.read.parquet(f"{small}/orders.parquet").select("o_orderdate", "o_orderkey").collect())
    assert got == [(i + 1, k) for i, (_, k) in enumerate(orders)] and len(got) > 50
