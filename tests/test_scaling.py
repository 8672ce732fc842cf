"""Growth of costs, and the fixed examples."""

import pytest

from treequery.kernel.automaton import Relations, compile_path
from treequery.kernel.equality import Equality, Lca, Runs
from treequery.kernel.evaluate import Kernel
from treequery.lang import parse_path
from treequery.metrics.measures import document_measures, growth_exponent, measures
from treequery.operators.by_document import document_of
from treequery.plans.scaling import SCALING, wide
from treequery.plans.studies import STUDIES
from treequery.plans.workloads import ledger


def rows(spark, sf_dir, name):
    return {**SCALING, **STUDIES}[name][0](spark, sf_dir).collect()


def test_examples(same_as_sql):
    same_as_sql(*SCALING["w00_tiny_examples"])


def test_growth(spark):
    sf_dir = "/root/testdata/sf0.1"
    r = rows(spark, sf_dir, "s01_kernel_growth")
    assert 0.8 < growth_exponent([x.nodes / x.documents for x in r], [x.operations / x.documents for x in r]) < 1.2 and all(x.skeleton < 2 * x.nodes for x in r)
    r = sorted(rows(spark, sf_dir, "s02_query_growth"), key=lambda x: x.m)
    assert growth_exponent([x.states for x in r], [x.operations for x in r]) < 3.1
    steps = [x.recursive_steps for x in r]
    assert steps[2] / steps[1] > 4  # a power of the query's length
    r = [x for x in rows(spark, sf_dir, "s03_value_length") if x.depth >= 12]  # short chains have as many letters of their own
    assert growth_exponent([x.letters / x.documents for x in r], [x.value_length / x.documents for x in r]) > 1.8
    r = rows(spark, sf_dir, "s04_sum_sets")
    assert all(x.sets_met < x.all_sets for x in r)


def test_value_lengths(same_as_sql):
    same_as_sql(*SCALING["s03_value_length"])


@pytest.mark.parametrize("name", ["w00_tiny_examples", "s01_kernel_growth", "s02_query_growth", "s03_value_length", "s04_sum_sets"])
def test_given_tables_are_read(spark, sf_dir, name):
    assert "parquet" in SCALING[name][0](spark, sf_dir)._jdf.queryExecution().sparkPlan().toString()


def test_ordered_aggregate(same_as_sql):
    same_as_sql(*SCALING["o20_udaf_matrix"])


def test_growth_on_tables(spark, sf_dir):
    """Operations per node stay level as customers' documents grow; sets of states stay far from all."""
    r = [x for x in rows(spark, sf_dir, "s05_ledger_growth") if x.documents >= 5]
    assert len(r) > 1 and all(x.skeleton < 2 * x.nodes for x in r)
    assert growth_exponent([x.nodes / x.documents for x in r], [x.operations / x.documents for x in r]) < 1.3
    assert all(x.sets_met < x.all_sets for x in rows(spark, sf_dir, "s06_ledger_sum_sets"))


def test_plan_costs(spark, sf_dir):
    r = {(x.workload, x.operator): x.n for x in rows(spark, sf_dir, "c12_plan_costs")}
    assert all(n == 0 for (_, operator), n in r.items() if operator in ("CartesianProduct", "MapInArrow"))
    assert all(n > 0 for (_, operator), n in r.items() if operator == "Scan")


def test_measures_make_no_frame_for_a_document(spark, sf_dir):
    """Documents come one behind the other in Arrow batches; the figures are those of the documents taken one by one."""
    for name in ("c5_c6_c7_kernel_measures", "s05_ledger_growth"):
        plan = {**STUDIES, **SCALING}[name][0](spark, sf_dir)._jdf.queryExecution().sparkPlan().toString()
        assert "MapInArrow" in plan and "FlatMapGroups" not in plan
    forest = ledger(spark, sf_dir, line=["l_partkey"])
    alpha, beta = "order/line/@l_partkey", "order/line/next/next*[line]/@l_partkey"
    nodes = forest.nodes.toPandas()
    want = []
    for doc_id, rows in nodes.groupby("doc_id"):
        doc, prints, _ = document_of(rows)
        want += [(doc_id, *x) for x in document_measures(doc, parse_path(alpha), parse_path(beta), prints).items()]
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")  # documents reach over batches
    try:
        got = [tuple(r) for r in measures(forest, alpha, beta).collect()]
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert sorted(got) == sorted(want)


def test_level_tables_are_made_where_asked_for():
    """A document whose values are all different has no pairs that idle: no table of levels is made."""
    doc = wide(list(range(60)))
    rel = Relations(compile_path(parse_path("child/@k"), parse_path("child/next/next*/@k"))[0], doc, Kernel(doc).test)
    runs = Runs(rel, Lca(doc))
    Equality(rel, doc.values, runs)
    assert sum(x is not None for x in runs._first_up) < len(doc) / 2
