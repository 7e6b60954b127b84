"""The worked example of three slices, against hand-checked answers."""

from collections import Counter

import pytest

from boxmine.functions import support
from boxmine.operators import baselines, slices, splitting
from boxmine.plans import measures
from boxmine.results import decode
from boxmine.sources.tables import worked_example

T = (2, 2, 2)
BOXES = {("h1,h2", "r1,r4", "c3,c5"), ("h1,h3", "r1,r2,r3", "c1,c2,c3"), ("h2,h3", "r1,r3,r4", "c1,c2"), ("h1,h2,h3", "r1,r3", "c1,c2,c3"), ("h1,h2,h3", "r1,r2,r3", "c2,c3")}
COUNTS = {(1, 1, 1): 23, (1, 2, 3): 8, (2, 2, 3): 2, (3, 1, 1): 4, (3, 3, 3): 0, (1, 3, 2): 8, (2, 1, 1): 11}


@pytest.fixture(scope="module")
def ctx(spark):
    return worked_example(spark)


def found(df):
    rows = [(r.h_set, r.r_set, r.c_set) for r in df.collect()]
    assert len(rows) == len(set(rows))
    return set(rows)


def test_supports(ctx):
    cols = lambda h, r: {x.c for x in support.support_columns(ctx, h, r).collect()}
    assert cols(["h1"], ["r4"]) == {"c3", "c5"}
    assert support.support_rows(ctx, ["h2"], ["c5"]) == ["r1", "r4"]
    assert support.support_heights(ctx, ["r2"], ["c1"]) == ["h1", "h3"]
    assert support.support_heights(ctx, ["r1", "r2"], ["c1", "c2", "c3"]) == ["h1", "h3"]
    assert support.support_counts(ctx, ["h1"], ["r4"], ["c3", "c5"])["c"] == 2


def test_closedness(ctx):
    assert support.is_closed(ctx, ["h1", "h3"], ["r1", "r2", "r3"], ["c1", "c2", "c3"]) == (True, True, True)
    assert support.is_closed(ctx, ["h1", "h3"], ["r2", "r3"], ["c1", "c2", "c3"]) == (True, False, True)
    assert support.is_closed(ctx, ["h1"], ["r1"], ["c4"]) == (False, False, False)
    for order in ("chr", "rhc", "hcr"):
        h, r, c = support.close(ctx, ["h1"], ["r1"], ["c1"], order)
        assert support.is_closed(ctx, h, r, c) == (True, True, True)
    assert support.is_frequent(2, 3, 3, T) and not support.is_frequent(1, 3, 3, T)


@pytest.mark.parametrize("how", [{}, {"order": "given"}, {"order": "zero_asc", "transpose": False}, {"parallel": 2}, {"parallel": 2, "budget": 3}, {"exec": "distributed"}])
def test_splitting(ctx, how):
    assert found(splitting.split_boxes(ctx, T, **how)) == BOXES


@pytest.mark.parametrize("how", [{}, {"base": "r", "rect": "intersect", "prune": "anti_join"}, {"base": "c", "rect": "sql"}, {"rect": "column_growth", "prune": "early_stop"}, {"prune_subsets": True}, {"parallel": 3}])
def test_slices(ctx, how):
    assert found(slices.slice_boxes(ctx, T, **how)) == BOXES


def test_baselines(ctx):
    assert found(baselines.brute_boxes(ctx, T)) == BOXES
    assert found(decode(ctx, baselines.mine_naive_split(ctx, T))) == BOXES
    every = splitting.split_boxes(ctx, (1, 1, 1))
    assert found(support.keep_maximal(every.select("h_set", "r_set", "c_set"))) == found(every)


@pytest.mark.parametrize("t", COUNTS)
def test_counts_by_threshold(ctx, t):
    assert splitting.mine_by_splitting(ctx, t).count() == COUNTS[t]


def test_traces(ctx):
    rows = splitting.split_trace(ctx, T).collect()
    alive = Counter(r.level for r in rows if r.fate == "kept")
    assert [alive[i + 1] for i in range(10)] == [3, 4, 5, 7, 10, 12, 8, 7, 6, 5]
    assert Counter(r.fate for r in rows if r.fate != "kept") == {"support": 31, "h_track": 5, "r_track": 4, "h_open": 4, "r_open": 2}
    at = {(r.level, r.branch, r.h_set, r.r_set, r.c_set): r.fate for r in rows}
    assert at[2, "right", "h1,h2,h3", "r2,r3,r4", "c1,c2,c3"] == "r_open"
    assert at[4, "middle", "h1,h2,h3", "r1,r3", "c1,c2,c3"] == "r_track"
    assert at[7, "right", "h2,h3", "r1,r3", "c1,c2,c3"] == "h_open"
    assert at[3, "right", "h1,h2,h3", "r3,r4", "c3,c5"] == "kept"  # open only for now
    trace = slices.slices_trace(ctx, T).collect()
    assert len(trace) == 9 and sum(r.kept for r in trace) == 5


def test_blockers_and_stats(ctx):
    got = [(r.h, r.r, r.zeros) for r in ctx.blockers().orderBy("pos").collect()]
    assert got == [("h1", "r1", "c4"), ("h1", "r2", "c4,c5"), ("h1", "r4", "c1,c2,c4"), ("h2", "r2", "c1,c5"), ("h2", "r3", "c5"), ("h2", "r4", "c4"), ("h3", "r1", "c4,c5"), ("h3", "r2", "c4,c5"), ("h3", "r3", "c5"), ("h3", "r4", "c3")]
    assert {r.h: (r.ones, r.zeros) for r in ctx.stats().collect()} == {"h1": (14, 6), "h2": (16, 4), "h3": (14, 6)}


def test_measures(ctx):
    counts = {r.metric: r.value for r in measures.slice_counts(ctx, T).collect()}
    assert (counts["merged_slices"], counts["candidates"], counts["boxes"], counts["dropped"]) == (4, 9, 5, 4)
    assert counts["cells_with_stops"] <= counts["cells_without_stops"]
    x = measures.exactness(splitting.split_boxes(ctx, T), baselines.brute_boxes(ctx, T)).first()
    assert (x.missing, x.spurious, x.duplicates) == (0, 0, 0)


def test_thresholds_below_one(ctx):
    for mine in (splitting.mine_by_splitting, slices.mine_by_slices):
        with pytest.raises(ValueError):
            mine(ctx, (0, 1, 1)).collect()
