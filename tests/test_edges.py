"""Contexts from facts with nulls, ties and empty slice-rows."""

import pytest

from boxmine.context import BoxContext, ContextSpec
from boxmine.functions import binarize
from boxmine.operators.splitting import split_boxes
from boxmine.plans import planner
from boxmine.sources.tables import worked_example

FACTS = "h string, r string, c string, v bigint"


def cells(ctx):
    return {(x.h, x.r, x.c) for x in ctx.cells.collect()}


def test_row_mean_counts_missing_cells(spark):
    df = spark.createDataFrame([("a", "x", "1", 4), ("a", "x", "2", 1), ("a", "y", "3", 2), ("b", "x", "1", 1), (None, "x", "1", 9), ("b", "y", "2", None)], FACTS)
    spec = ContextSpec("h", "r", "c", "v")
    # mean of (a, x) is 5/3; of (b, y), all zero, is 0: its cells are at it
    assert cells(BoxContext.from_facts(df, spec)) == {("a", "x", "1"), ("a", "y", "3"), ("b", "x", "1"), ("b", "y", "1"), ("b", "y", "2"), ("b", "y", "3")}


@pytest.mark.parametrize("empty_row, n", [("zeros", 0), ("ones", 2)])
def test_empty_slice_rows(spark, empty_row, n):
    df = spark.createDataFrame([("a", "x", "1", 4), ("a", "x", "2", 4), ("b", "y", "1", 1), ("b", "y", "2", 1)], FACTS)
    got = cells(BoxContext.from_facts(df, ContextSpec("h", "r", "c", "v", empty_row=empty_row)))
    assert len([x for x in got if x[:2] == ("a", "y")]) == n


def test_other_binarizers(spark):
    df = binarize.summed(spark.createDataFrame([("a", "x", "1", 4), ("a", "x", "1", 1), ("a", "y", "1", 1), ("b", "x", "2", 3)], FACTS))
    got = lambda d: {(r.h, r.r, r.c) for r in d.collect()}
    assert got(binarize.binarize_threshold(df, 3)) == {("a", "x", "1"), ("b", "x", "2")}
    assert got(binarize.binarize_global_mean(df)) == {("a", "x", "1"), ("b", "x", "2")}
    assert got(binarize.binarize_column_mean(df)) == {("a", "x", "1"), ("b", "x", "2")}
    assert got(binarize.binarize_quantile(df, 1.0)) == {("a", "x", "1")}
    assert len(got(binarize.binarize_presence(df))) == 3


def test_no_facts(spark):
    ctx = BoxContext.from_facts(spark.createDataFrame([], FACTS), ContextSpec("h", "r", "c", "v"))
    assert split_boxes(ctx, (1, 1, 1)).count() == 0


def test_planner(spark):
    ctx = worked_example(spark)
    assert planner.pick_base(ctx) == "h" and ctx.auto_axes() == "hrc" and ctx.transpose("rhc").auto_axes() == "rhc"
    assert planner.mine(ctx, (2, 2, 2)).count() == 5
    assert planner.choose(ctx, (2, 2, 2)) in ("slices", "splitting")
