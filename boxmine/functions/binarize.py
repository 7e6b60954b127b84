"""From summed facts (h, r, c, v: a row a cell) to the cells that are one. Integer tests only, so that no order of summation matters."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def summed(facts: DataFrame) -> DataFrame:
    """One row a cell; rows with a null label go, null measures count as 0."""
    rows = facts.where("h is not null and r is not null and c is not null")
    return rows.groupBy("h", "r", "c").agg(F.sum(F.coalesce("v", F.lit(0))).cast("long").alias("v"))


def binarize_row_mean(cells: DataFrame, axes: tuple[DataFrame, DataFrame, DataFrame], empty_row: str = "zeros") -> DataFrame:
    """Cells at or over the mean of their slice-row over all columns; missing cells are 0. A slice-row without facts is all zeros, or all ones as its mean says."""
    axis_h, axis_r, axis_c = axes
    m = axis_c.count()
    totals = cells.groupBy("h", "r").agg(F.sum("v").alias("total"))
    over = cells.join(totals, ["h", "r"]).where(F.col("v") * m >= F.col("total")).select("h", "r", "c")
    # a missing cell is a 0, which counts where the sum is not positive
    low = axis_h.select("h").join(axis_r.select("r")).join(totals, ["h", "r"], "left")
    low = low.where("total <= 0 or total is null" if empty_row == "ones" else "total <= 0").select("h", "r")
    missing = low.join(axis_c.select("c")).join(cells, ["h", "r", "c"], "left_anti")
    return over.unionByName(missing)


def binarize_presence(cells: DataFrame) -> DataFrame:
    return cells.select("h", "r", "c")


def binarize_threshold(cells: DataFrame, least: int) -> DataFrame:
    return cells.where(F.col("v") >= least).select("h", "r", "c")


def binarize_global_mean(cells: DataFrame) -> DataFrame:
    """Cells at or over the mean of all given cells."""
    total = cells.agg(F.sum("v").alias("total"), F.count("*").alias("cells"))
    return cells.join(F.broadcast(total)).where("v * cells >= total").select("h", "r", "c")  # a single row


def binarize_column_mean(cells: DataFrame) -> DataFrame:
    """Cells at or over the mean of the given cells of their column."""
    w = Window.partitionBy("c")
    return cells.withColumns({"total": F.sum("v").over(w), "cells": F.count("*").over(w)}).where("v * cells >= total").select("h", "r", "c")


def binarize_quantile(cells: DataFrame, q: float, accuracy: int = 10_000) -> DataFrame:
    cut = cells.agg(F.percentile_approx("v", q, accuracy).alias("cut"))
    return cells.join(F.broadcast(cut)).where("v >= cut").select("h", "r", "c")  # a single row
