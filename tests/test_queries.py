"""Every registered query of the library runs; those with SQL agree with it."""

import pytest
from conftest import SMALL

from seqmap.plans import core_queries, experiments, relational
from seqmap.streaming import twins

QUERIES = core_queries.QUERIES | experiments.QUERIES | relational.QUERIES | twins.QUERIES
SQL = core_queries.SQL | experiments.SQL | relational.SQL | twins.SQL


@pytest.mark.parametrize("name", QUERIES)
def test_query(spark, same_as_sql, name):
    df = QUERIES[name](spark, SMALL)
    if name in SQL:
        same_as_sql(df, SQL[name], SMALL)
    else:
        assert df.count() > 0


def test_entry_imports():
    import __spark_entry__

    assert set(QUERIES) <= set(__spark_entry__.queries())
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_recommended_method_has_least_cost(spark):
    """No fixed or least-frequency choice of as many signatures costs a read less."""
    rows = experiments.QUERIES["cand_counts_by_method"](spark, SMALL).collect()
    n = {r["method"]: r["n_candidates"] for r in rows}
    assert n["variable_k2"] <= n["fixed_k2"] and n["variable_k2"] <= n["fixed_k1"]
