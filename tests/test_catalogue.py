"""Every query with SQL gives the same rows in Spark and DuckDB."""

import pytest
from tests.conftest import same
from trajagg.operators import catalogue as operators
from trajagg.plans import metrics
from trajagg.queries import catalogue

CORE = {**catalogue.QUERIES, **operators.QUERIES}
SQL = {**catalogue.SQL, **operators.SQL}


@pytest.mark.parametrize("name", sorted(SQL))
def test_same_as_sql(spark, sf, duck, name):
    same(CORE[name](spark, sf), duck.sql(SQL[name]))


@pytest.mark.parametrize("name", sorted(set(CORE) - set(SQL)))
def test_rows_only(spark, sf, name):
    assert CORE[name](spark, sf).count() > 0


@pytest.mark.parametrize("name", ["budget_confidence", "budget_error_bound", "budget_required", "budget_scaling", "budget_tail_bound", "leaf_bound_capacity", "op_join_cross", "two_query_shares"])
def test_reads_a_given_table(spark, sf, name):
    """Spark's tasks read every row of the events for it: nothing is made up on the driver."""
    cost = metrics.physical_cost(CORE[name](spark, sf))
    assert cost["events.parquet"]["rows"] >= spark.read.parquet(f"{sf}/events.parquet").count() and cost["events.parquet"]["bytes"] > 0


def test_sketches_are_close(spark, sf):
    exact = {r["qid"]: r["n_traj"] for r in CORE["exact_clip_count"](spark, sf).collect()}
    for r in CORE["hll_distinct"](spark, sf).collect():
        assert abs(r["n_traj"] - exact[r["qid"]]) <= 0.05 * exact[r["qid"]] + 1


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())
