"""Queries against their SQL twins on the smallest tables."""

import duckdb
import pytest

from boxmine.plans import mining_queries, relational_queries, stream_queries

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
MINING = ["ctx_cells_region_year_brand", "ctx_blockers", "ctx_stats", "box_is_closed", "rectangles_sql", "post_filter_dropped", "slices_pruned_subsets", "split_default", "split_budget", "brute_force", "fcb_w4y", "fcb_w19", "sweep_minr", "result_rules", "method_diff", "maximal_filter", "generated_cells", "experiment_base_axis",
    "support_rows", "support_heights", "join_anti_zeros", "box_closure", "box_is_frequent", "split_distributed_w2", "split_distributed_w12", "split_serial", "ctx_quantile", "ctx_transposed", "long_form", "measure_split_counts", "fcb_w16", "slices_base_r"]


#: Queries that find nothing in tables this small.
EMPTY = {"fcb_w19"}


@pytest.fixture(scope="module")
def duck(small):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    return c


def same(spark, duck, small, module, name):
    ours = module.QUERIES[name](spark, small)
    cur = duck.execute(module.SQL[name])
    names = [x[0] for x in cur.description]
    cols = sorted(names)
    assert sorted(ours.columns) == cols
    theirs = sorted(str(tuple(r[names.index(c)] for c in cols)) for r in cur.fetchall())
    assert theirs or name in EMPTY
    assert sorted(str(tuple(r)) for r in ours.select(*cols).collect()) == theirs


@pytest.mark.parametrize("name", sorted(relational_queries.SQL))
def test_relational(spark, duck, small, name):
    same(spark, duck, small, relational_queries, name)


@pytest.mark.parametrize("name", sorted(stream_queries.SQL))
def test_streams_and_functions(spark, duck, small, name):
    same(spark, duck, small, stream_queries, name)


@pytest.mark.parametrize("name", MINING)
def test_mining(spark, duck, small, name):
    same(spark, duck, small, mining_queries, name)


def test_rows_only(spark, small):
    for name in ("agg_approx_distinct", "agg_percentile"):
        assert relational_queries.QUERIES[name](spark, small).count() > 0


def test_every_query_has_a_name_of_its_own():
    names = [*mining_queries.QUERIES, *relational_queries.QUERIES, *stream_queries.QUERIES]
    assert len(names) == len(set(names))


def test_scan_is_pruned(spark, small):
    """Only the columns and rows asked for leave the files."""
    plan = relational_queries.QUERIES["scan_pruned"](spark, small)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(o_orderdate)" in plan and "o_totalprice" not in plan
