"""Plans whose joins send no table through the driver, whatever a file's size tells Spark of its rows."""

import pytest

from treequery.operators import forest
from treequery.plans.scaling import SCALING
from treequery.plans.studies import STUDIES
from treequery.plans.workloads import WORKLOADS


@pytest.mark.parametrize(
    "name", ["b2_pairs_shared_part", "b3_core_path", "w10_rel_ge", "w10_rel_gt", "w10_rel_le", "w10_rel_lt", "w12_count_orders", "w16_position_last", "w26_title_equals_h1", "w39_attribute_midway", "w40_session_error_then_more"]
)
def test_no_table_is_broadcast(spark, sf_dir, name):
    plan = {**STUDIES, **WORKLOADS}[name][0](spark, sf_dir)._jdf.queryExecution().sparkPlan().toString()
    assert "SortMergeJoin" in plan and "Broadcast" not in plan


@pytest.mark.parametrize("name", ["b_kernel_shared_part", "c5_c6_c7_kernel_measures", "s05_ledger_growth", "s06_ledger_sum_sets", "w00_tiny_examples"])
def test_documents_are_dealt_to_all_tasks(spark, sf_dir, name):
    """Work by kernels is dealt by number, which Spark does not join into a few tasks."""
    plan = {**STUDIES, **WORKLOADS, **SCALING}[name][0](spark, sf_dir)._jdf.queryExecution().executedPlan().toString()
    assert "REPARTITION_BY_NUM" in plan


@pytest.mark.parametrize("name", ["w10_rel_gt", "w10_rel_le", "w02_eq_local_supplier", "w17_adjacent_brand", "w40_session_error_then_more"])
def test_trees_are_made_without_broadcasts(spark, sf_dir, name, monkeypatch):
    """The node table itself, which is written before the query's own plan is made."""
    plans = []
    held = forest.stage
    monkeypatch.setattr(forest, "stage", lambda df: plans.append(df._jdf.queryExecution().sparkPlan().toString()) or held(df))
    plans.append(WORKLOADS[name][0](spark, sf_dir)._jdf.queryExecution().sparkPlan().toString())
    assert all("BroadcastHashJoin" not in x for x in plans)
