"""The search over different columns, with what is settled looked ahead, and what else works on a context at the workers."""

import random
import tracemalloc

import numpy as np
from pyspark.sql import functions as F

from boxmine import context, results, storage
from boxmine.context import BoxContext, ContextSpec, LocalContext
from boxmine.operators import compact, slices, splitting
from boxmine.operators.compact import Search, compacted
from boxmine.sources import tables
from test_methods import raw
from test_parity import brute, made


def test_search_on_random_contexts():
    rng = random.Random(11)
    for _ in range(400):
        ctx, t = made(rng), tuple(rng.randint(1, 3) for _ in range(3))
        ctx = LocalContext(ctx.l, ctx.n, 2 * ctx.m, [[x | x << ctx.m for x in row] for row in ctx.ones])  # columns that count twice
        truth = {(h, r, c.bit_count()) for h, r, c in brute(ctx, t)}
        order = rng.sample(range(ctx.l), ctx.l)
        for begin in (None, 3):
            s = Search(compacted(ctx), t, order)
            front, done = s.grow(begin) if begin else (s.root(), [])
            got = [(p.heights, p.rows, n) for p, n in [*done, *s.search(front)]]
            assert len(got) == len(set(got)) and set(got) == truth


def test_few_nodes_a_box(spark):
    """All days of events at sf0.01: the plain search makes 162637 nodes for 157 boxes."""
    c = tables.context(spark, "/root/testdata/sf0.01", "w13")
    s = Search(c.compact(), (2, 2, 6), list(range(c.l)))
    assert sum(1 for _ in s.search(s.root())) == 157
    assert s.counters["nodes"] < 5000


def test_more_rows_than_a_word_has_bits(spark):
    rng = random.Random(12)
    text = {f"h{h:02d}": ["".join("01"[rng.random() < 0.4] for _ in range(80)) for _ in range(66)] for h in range(3)}
    c = BoxContext.from_matrices(spark, text)
    t = (2, 2, 8)
    assert (want := raw(splitting.mine_by_splitting(c, t, exec="local"))) and raw(splitting.mine_by_splitting(c, t)) == want


def test_labels_joined_at_the_workers(spark, small, monkeypatch):
    monkeypatch.setattr(results, "BATCH", 100)
    for name in ("w2", "w11"):
        near, far = tables.context(spark, small, name), tables.context(spark, small, name)
        found = splitting.mine_by_splitting(near, (2, 1, 2))
        assert far._local is None
        got = sorted(map(tuple, results.decode(near, found).collect()))
        assert got and got == sorted(map(tuple, results.decode(far, found).collect()))


def test_wide_facts_make_the_same_context(spark, small):
    """Measures in one row: as from a row a cell, also with missing cells and sums that are not positive."""
    odd = spark.createDataFrame([("a", "1", 4, -1), ("a", "2", 1, None), ("b", "1", 0, -5), ("b", "3", 0, 9), (None, "9", 1, 1), ("c", "4", 2, 0)], "h string, c string, x bigint, y bigint")
    wide, facts, spec = [odd], [odd.unpivot(["h", "c"], ["x", "y"], "r", "v")], ContextSpec("h", "r", "c", "v")
    for make in (tables.half_year_measures, tables.window_measures):
        wide.append(make(spark, small, wide=True))
        facts.append(make(spark, small))
    for x, y in zip(wide, facts, strict=True):
        a, b = BoxContext.from_wide(x, [n for n in x.columns if n not in "hc"]), BoxContext.from_facts(y, spec)
        assert (a.h_labels, a.r_labels, a.m) == (b.h_labels, b.r_labels, b.m)
        assert sorted(map(tuple, a.signatures.select("c", *a.words).collect())) == sorted(map(tuple, b.signatures.select("c", *b.words).collect()))
        assert sorted(map(tuple, a.cells.select("h", "r", "c").collect())) == sorted(map(tuple, b.cells.select("h", "r", "c").collect()))


def test_slices_over_different_columns(spark, small):
    """The post-filter at the workers, and masks grouped either way."""
    c = tables.context(spark, small, "w2")
    for base in ("h", "r"):
        want = raw(slices.mine_by_slices(c, (2, 2, 2), base=base, prune="early_stop"))
        assert want and raw(slices.mine_by_slices(c, (2, 2, 2), base=base)) == want
    masks, weights = np.array([3, 1, 3, 0]), np.array([2, 5, 4, 1])
    for n in (2, 40):
        assert [x.tolist() for x in slices.grouped(masks, weights, n)] == [[0, 1, 3], [1, 5, 6]]


def test_rectangles_that_a_height_extends(spark):
    """Neither columns nor Python are needed once all rectangles are there."""
    found = spark.createDataFrame([(3, 5, 7), (7, 5, 7), (6, 5, 8), (5, 5, 7), (3, 1, 7), (8, 5, 7)], "hmask bigint, rmask bigint, n_c bigint")
    left = slices.unextended(found, 4)
    assert sorted(map(tuple, left.collect())) == [(3, 1, 7), (6, 5, 8), (7, 5, 7), (8, 5, 7)]
    assert "Python" not in left._jdf.queryExecution().executedPlan().toString()


def test_parts_are_shuffled_once(spark, small, monkeypatch):
    """All periods of a part come in one partition, and the words of signatures are of methods that the JVM compiles (8000 bytes at most)."""
    made_of = {}
    monkeypatch.setattr(context, "written", lambda df, name: made_of.setdefault(name, storage.written(df, name)) if name == "cells" else made_of.setdefault(name, df))
    monkeypatch.setattr(tables, "SPREAD", 4)
    c = tables.context(spark, small, "w5")
    files = made_of["cells"].withColumn("file", F.input_file_name())
    assert files.select("file").distinct().count() > 1
    assert files.groupBy("c").agg(F.count_distinct("file").alias("n")).where("n > 1").count() == 0
    adaptive = spark.conf.get("spark.sql.adaptive.enabled")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        plan = c.signatures.select("*")._jdf.queryExecution().executedPlan()
        codes = spark._jvm.org.apache.spark.sql.execution.debug.__getattr__("package$").__getattr__("MODULE$").codegenStringSeq(plan)
        sizes = [codes.apply(i)._3().maxMethodCodeSize() for i in range(codes.size())]
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", adaptive)
    assert sizes and 0 < max(sizes) <= 8000


def test_wide_facts_of_more_measures_than_a_word_has_bits(spark):
    rng = random.Random(13)
    names = [f"x{i:02d}" for i in range(70)]
    wide = spark.createDataFrame([(h, str(c), *[rng.randint(-3, 9) for _ in names]) for h in "abc" for c in range(6) if rng.random() < 0.8], ", ".join(["h string, c string", *[f"{x} bigint" for x in names]]))
    a, b = BoxContext.from_wide(wide, names), BoxContext.from_facts(wide.unpivot(["h", "c"], names, "r", "v"), ContextSpec("h", "r", "c", "v"))
    assert sorted(map(tuple, a.signatures.select("c", *a.words).collect())) == sorted(map(tuple, b.signatures.select("c", *b.words).collect()))


def test_rows_are_held_in_narrow_words():
    rng = random.Random(14)
    for n, size in ((3, 1), (8, 1), (9, 2), (16, 2), (17, 4), (32, 4), (33, 8), (62, 8)):
        ones = [[rng.getrandbits(40) for _ in range(n)] for _ in range(3)]
        data = compacted(LocalContext(3, n, 40, ones))
        assert data.rows.itemsize == size
        back = data.rows[:, data.place].tolist()
        assert back == [[sum((row[r] >> c & 1) << r for r in range(n)) for c in range(40)] for row in ones]


def test_a_run_starts_python_once(spark, small):
    """Nodes go to the tasks with the function: no second stage of Python before it."""
    c = tables.context(spark, small, "w2")
    plan = splitting.mine_by_splitting(c, (2, 2, 2), parallel=2)._jdf.queryExecution().executedPlan().toString()
    mined = plan[plan.index("MapInArrow") :]
    assert "Range" in mined and "Scan ExistingRDD" not in mined


def test_counts_are_products_of_doubles():
    """Columns that count 2^40 times, and more heights than a byte counts: sums stay exact, without a pass over the columns for each row."""
    rng = random.Random(15)
    ones = [[rng.getrandbits(6) | 1 for _ in range(3)] for _ in range(6)]
    data = compacted(LocalContext(6, 3, 6, ones))
    s = Search(data, (2, 2, 1), list(range(6)))
    assert s.weights.dtype == np.float64
    want = {(p, n * 2**40) for p, n in s.search(s.root())}
    big = Search(data._replace(weights=data.weights * 2**40), (2, 2, 2**40), list(range(6)))
    assert want and {(p, n) for p, n in big.search(big.root())} == want
    tall = Search(compacted(LocalContext(300, 2, 3, [[7, 7] for _ in range(299)] + [[0, 0]])), (257, 2, 2), list(range(300)))
    assert [(p.heights.bit_count(), p.rows, n) for p, n in tall.search(tall.root())] == [(299, 3, 3)]


def test_what_waits_holds_no_columns():
    """Growing until there are 256 nodes takes a few times the context, not once for each node."""
    rng = random.Random(16)
    ones = [[rng.getrandbits(300_000) | rng.getrandbits(300_000) for _ in range(9)] for _ in range(14)]
    data = compacted(LocalContext(14, 9, 300_000, ones), distinct=False)
    s = Search(data, (2, 2, 60_000), list(range(14)))
    tracemalloc.start()
    front, _ = s.grow(256)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert len(front) >= 256 and peak < 8 * data.rows.nbytes


def test_columns_in_blocks(monkeypatch):
    """Counts are added up over blocks of columns."""
    rng = random.Random(17)
    ctx = LocalContext(5, 6, 90, [[rng.getrandbits(90) for _ in range(6)] for _ in range(5)])
    search = lambda: Search(compacted(ctx), (2, 2, 6), list(range(5)))
    want = sorted(search().search(search().root()))
    monkeypatch.setattr(compact, "BLOCK", 7)
    for held in (0, 800, 1 << 24):
        monkeypatch.setattr(compact, "HELD", held)
        front, done = (s := search()).grow(10)
        assert want and sorted([*done, *s.search(front)]) == want


def test_a_context_is_sent_once(spark, small, monkeypatch):
    """However many runs and methods there are: once for each way that it is turned."""
    c, sent = tables.context(spark, small, "w4"), []
    c.local()
    send = spark.sparkContext.broadcast
    monkeypatch.setattr(spark.sparkContext, "broadcast", lambda x: sent.append(0) or send(x))
    t, found = (2, 2, c.m // 6), []
    for p in (2, 3):
        found += [raw(slices.mine_by_slices(c, t, base="r", parallel=p)), raw(slices.mine_by_slices(c, t, base="h", parallel=p)), raw(splitting.mine_by_splitting(c, t, parallel=p))]
    assert found[0] and all(x == found[0] for x in found) and len(sent) == 2
