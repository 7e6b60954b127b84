"""Both methods on workloads that are too large for the definition in SQL; forms, measures and experiments."""

import pytest

from boxmine import context, results
from boxmine.operators import frontier, slices, splitting
from boxmine.plans import experiments, measures, mining_queries
from boxmine.sources import generator, tables

#: Workload, thresholds (columns as a share of all), base axis of slice combination.
PARITY = [("w4", (2, 2, 0.2), "r"), ("w5", (2, 2, 0.2), "r"), ("w13", (2, 2, 0.04), "h"), ("w16", (2, 2, 0.06), "h"), ("w17", (1, 3, 0.01), "h"), ("w21", (2, 2, 0.002), "h"), ("w11", (2, 2, 0.05), None)]


def raw(df):
    out = [(tuple(x.h_ids), tuple(x.r_ids), x.n_c) for x in df.collect()]
    assert len(out) == len(set(out))
    return set(out)


@pytest.mark.parametrize("name, t, base", PARITY)
def test_methods_agree(spark, small, name, t, base):
    c = tables.context(spark, small, name)
    t = (*t[:2], max(2, int(c.m * t[2])))
    one = raw(splitting.mine_by_splitting(c, t))
    assert one
    if base:
        assert raw(slices.mine_by_slices(c, t, base=base)) == one
    else:
        assert raw(splitting.mine_by_splitting(c, t, exec="local", order="given")) == one


@pytest.mark.parametrize("name", ["w2", "w12"])
def test_distributed_search(spark, small, name, monkeypatch):
    """Nodes that are handed on and needs that take several passes change nothing; nor do contexts that fit no worker."""
    c = tables.context(spark, small, name)
    want = raw(splitting.mine_by_splitting(c, (2, 2, 2)))
    monkeypatch.setattr(frontier, "STEPS", 3)
    monkeypatch.setattr(frontier, "PROBE_BYTES", 2000)
    assert want and raw(splitting.mine_by_splitting(c, (2, 2, 2), exec="distributed", order="given")) == want
    monkeypatch.setattr(context, "LOCAL_BYTES", 10)
    monkeypatch.setattr(slices, "LOCAL_BYTES", 10)
    far = tables.context(spark, small, name)
    with pytest.raises(ValueError, match="LOCAL_BYTES"):
        far.local()
    assert raw(slices.mine_by_slices(far, (2, 2, 2), base="r")) == want


def test_driver_holds_no_nodes(spark, small, monkeypatch):
    """All that the distributed search brings to the driver is a row a height."""
    c = tables.context(spark, small, "w2")
    c.m  # noqa: B018
    seen = []
    frame = type(c.signatures)
    collect = frame.collect
    monkeypatch.setattr(frame, "collect", lambda self: seen.append(out := collect(self)) or out)
    out = frontier.mine_distributed(c, (2, 2, 2))
    assert sum(map(len, seen)) == c.l
    monkeypatch.undo()
    assert out.count() > c.l


def test_swapped_context(spark, small):
    """Heights and rows change places by moving bits: the same signatures as by encoding the cells anew."""
    c = tables.context(spark, small, "w4")
    fast, slow = c.transpose("rhc"), context.BoxContext.from_cells(c.cells.selectExpr("r as h", "h as r", "c"), spark.createDataFrame([(x,) for x in c.r_labels], "h string"), spark.createDataFrame([(x,) for x in c.h_labels], "r string"), c.signatures.select("c"))
    assert len(fast.words) > 1 and sorted(map(tuple, fast.signatures.select("c", *fast.words).collect())) == sorted(map(tuple, slow.signatures.select("c", *slow.words).collect()))
    assert fast.local().ones == slow.local().ones
    c.local()
    assert c.transpose("rhc").local().ones == slow.local().ones


def test_large_answers_take_the_long_form(spark, small, monkeypatch):
    c = tables.context(spark, small, "w2")
    found = splitting.mine_by_splitting(c, (2, 2, 2))
    assert results.with_columns(c, found).count() == sum(r.n_c for r in found.collect())
    monkeypatch.setattr(results, "LARGEST", 1)
    with pytest.raises(Exception, match="with_columns"):
        results.decode(c, found).collect()


def test_speedup_table(spark):
    got = [tuple(r) for r in measures.speedup_table(spark, {1: 8.0, 2: 4.0, 4: 2.5}).collect()]
    assert got == [(1, 8.0, 1.0, 1.0), (2, 4.0, 2.0, 1.0), (4, 2.5, 3.2, 0.8)]


def test_measures(spark, small):
    c = tables.context(spark, small, "w2")
    rows = {r.form: r for r in measures.traffic(c, (2, 2, 2)).collect()}
    assert len({r.boxes for r in rows.values()}) == 1 and rows["splitting, distributed"].passes > 1 and rows["splitting, distributed"].shuffled > 0 and rows["splitting, distributed"].broadcast == 0
    assert measures.wall_seconds(splitting.mine_by_splitting(c, (2, 2, 2))) > 0
    times = {r["metric"]: r["value"] for r in measures.split_counts(c, (2, 2, 2)).collect()}
    assert 0 < times["depth"] <= times["blockers"]


@pytest.mark.parametrize("name", ["slice_order", "vary_min_c", "processors"])
def test_experiments(spark, small, name):
    rows = mining_queries.QUERIES[f"experiment_{name}"](spark, small).collect()
    assert rows and rows[0].boxes > 0
    if name == "slice_order":
        by = {}
        for r in rows:
            by.setdefault((r.min_h, r.min_r, r.min_c), {})[r.height_order] = r
        assert all(len({x.boxes for x in v.values()}) == 1 for v in by.values())
    if name == "vary_min_c":
        assert all(r.same for r in rows)
        for w in ("w4", "w5"):
            n = [r.boxes for r in sorted(rows, key=lambda r: r.min_c) if r.data == w]
            assert n == sorted(n, reverse=True)
    if name == "processors":
        assert len({r.boxes for r in rows}) == 1 and {r.p for r in rows} == {1, 2, 4, 8, 16, 32}


def test_generated_heights(spark, small):
    rows = list(experiments.vary_heights(spark, small, run=8))
    assert [r[0] for r in rows] == [8, 10, 12, 14, 16, 18, 20] and all(r[-1] for r in rows) and rows[0][2] and rows[-1][3] > 10**6
    assert generator.generated(spark, 8, 20, 100).m == 100
