"""Queries that made their data up read given tables now."""

import weakref
from datetime import datetime, timedelta
from math import nextafter

import pytest
from pyspark.sql import functions as F

from boxmine.operators import slices, splitting
from boxmine.plans import experiments, mining_queries
from boxmine.sources import tables
from test_methods import raw

MOVED = ["base_subsets", "box_closure", "experiment_ablation", "experiment_large", "experiment_vary_heights", "fcb_generated", "fcb_large_generated", "generated_cells", "maximal_filter"]


@pytest.mark.parametrize("name", MOVED)
def test_reads_a_table(spark, name):
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        mining_queries.QUERIES[name](spark, "/root/testdata/none").collect()


def test_both_methods_on_periods_and_quarters(spark, small):
    c = tables.context(spark, small, "w23")
    assert (c.l, c.n) == (8, 20)
    want = raw(slices.mine_by_slices(c, (2, 2, 2), base="h"))
    assert want and raw(splitting.mine_by_splitting(c, (2, 2, 2))) == want


def test_periods_are_numbers_until_lines_are_aggregated(spark, small):
    """No label and no decimal is made for a line."""
    for make in (tables.half_year_measures, tables.window_measures):
        plan = make(spark, small, wide=True)._jdf.queryExecution().optimizedPlan().toString().lower()
        lines = plan[plan.index("repartition") :]
        assert "round(" not in plan and "concat" not in lines and "lpad" not in lines and "as string" not in lines


def test_cents_are_rounded_as_before(spark):
    xs = [1e13 + 0.5, 45.0, -0.0, None, 1.005, 2.675, -2.675, *[(k + 0.5) / 100 for k in range(-50, 50)], *[nextafter(k + 0.5, to) / 100 for k in range(-5, 6) for to in (-1e9, 1e9)]]
    rows = spark.createDataFrame([(x,) for x in xs], "x double")
    assert rows.where(~tables.cents("x").eqNullSafe(F.round(F.col("x") * 100).cast("long"))).count() == 0


def test_periods_far_off_have_labels_of_their_own(spark, tmp_path):
    """Windows before 1992 and beyond the hundredth; a line without a date is in none."""
    days = [0, 134, 135, 1350, 13500, -1, -1500, -2000]
    rows = [(i, 1, 1.0, 2.5, 0.05, 0.01, datetime(1992, 1, 1) + timedelta(x)) for i, x in enumerate(days)] + [(99, 1, 1.0, 2.5, 0.05, 0.01, None)]
    spark.createDataFrame(rows, "l_orderkey bigint, l_partkey bigint, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_shipdate timestamp").write.parquet(f"{tmp_path}/lineitem.parquet")
    at = lambda make: {r["h"]: r["1_lines"] for r in make(spark, str(tmp_path), wide=True).collect() if r["h"] is not None}
    assert at(tables.window_measures) == {"00": 2, "01": 1, "10": 1, "100": 1, "-1": 1, "-12": 1, "-15": 1}
    assert at(tables.half_year_measures) == {"1992-1": 3, "1995-2": 1, "2028-2": 1, "1991-2": 1, "1987-2": 1, "1986-2": 1}
    assert sorted(tables.context(spark, str(tmp_path), "w5").h_labels) == ["-1", "-12", "-15", "00", "01", "10", "100"]


def test_turning_a_context_takes_few_calls(spark, small, monkeypatch):
    """Made call by call, the expression for nine rows of 14 heights took some seconds."""
    c = tables.context(spark, small, "w4")
    client, calls = spark.sparkContext._gateway._gateway_client, []
    send = client.send_command
    monkeypatch.setattr(client, "send_command", lambda *a, **k: calls.append(0) or send(*a, **k))
    turned = c.transpose("rhc")
    monkeypatch.undo()
    assert 0 < len(calls) < 300
    turned._local = None
    assert turned.local().ones == c.local().transposed("rhc").ones


@pytest.mark.parametrize("run", [experiments.vary_min_c, experiments.vary_min_h_r])
def test_one_context_at_a_time(run, monkeypatch):
    """What is kept of a set is gone before the next is made."""

    class Context:
        m = 100

        def local(self):
            pass

    made = []

    def context(*_):
        assert all(x() is None for x in made)
        made.append(weakref.ref(c := Context()))
        return c

    monkeypatch.setattr(experiments.tables, "context", context)
    monkeypatch.setattr(experiments, "both", lambda *_: ())
    assert len(list(run(None, ""))) in (10, 12) and len(made) == 2


def test_slices_at_all_heights(spark, small, monkeypatch):
    """No set is left to splitting alone."""
    ran, slow = [], experiments.mine_by_slices
    monkeypatch.setattr(experiments, "mine_by_slices", lambda c, t, **how: ran.append(c.l) or (slow if c.l < 11 else lambda c, t, **_: splitting.mine_by_splitting(c, t))(c, t, **how))
    rows = list(experiments.vary_heights(spark, small))
    assert ran == [8, 10, 12, 14, 16, 18, 20] and all(r[2] is not None and r[-1] for r in rows)
