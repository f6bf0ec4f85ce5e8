"""Queries that once made their data up read a given table in Spark."""

import pytest

from roadstate.plans import catalog


@pytest.mark.parametrize("name", ["choose_k", "elbow", "expand_configs", "slot_prior", "synthetic_traversals"])
def test_query_scans_the_events(spark, sf, name):
    plan = catalog.QUERIES[name](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "events.parquet" in plan
