"""Queries that once made their rows up read a given table by Spark's tasks."""

import pytest

from grainmine.registry import core, workloads

QUERIES = {**core.QUERIES, **workloads.QUERIES}
READS = {
    "calendar_validate": "orders",
    "automaton_states": "events",
    "common_refinement": "orders",
    "cover_day_bday": "orders",
    "cover_week_month": "orders",
    "granularity_order": "orders",
    "mine_inconsistent": "events",
    "projected_skeleton": "events",
    "propagate_allowed": "events",
    "propagate_fig2": "events",
    "propagate_fig4": "events",
    "propagate_inconsistent": "events",
}


@pytest.mark.parametrize("name", READS)
def test_the_given_table_is_read(spark, sf, name):
    assert any(f.endswith(f"{READS[name]}.parquet") for f in QUERIES[name](spark, sf).inputFiles())
