import pytest
from conftest import same_rows

from grainmine.registry import core, workloads

QUERIES = {**core.QUERIES, **workloads.QUERIES}
ORACLE = {**core.ORACLE, **workloads.ORACLE}
#: Slow searches over the panel run in the bench and in the driver's own comparison.
SLOW = {"mine_brand_fig4", "top_patterns", "stage_report", "sweep_confidence", "sweep_types", "propagate_random", "sweep_candidates", "stage_report_small_drop", "sweep_confidence_stages", "ablation_panel"}


@pytest.mark.parametrize("name", [n for n in ORACLE if n not in SLOW])
def test_against_the_other_engine(spark, sf, name):
    same_rows(QUERIES[name](spark, sf), ORACLE[name], sf)


def test_entry_and_guard(spark, monkeypatch):
    import sys

    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())
    for name in ("corpus_pipeline", "grainmine.llm", "grainmine.llm.queries"):
        monkeypatch.setitem(sys.modules, name, None)
    assert not any(n.startswith("op") for n in entry.queries())
