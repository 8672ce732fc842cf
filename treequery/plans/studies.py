"""Baselines, value classes and measures as queries on the given tables."""

from __future__ import annotations

import re

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treequery.baselines import engines
from treequery.functions.joins import merge_join
from treequery.functions.shipping import ship
from treequery.kernel import values as kernel_values
from treequery.lang import parse, parse_path
from treequery.metrics import measures
from treequery.operators.by_document import by_document, document_of
from treequery.operators.forest import PLACE, Forest
from treequery.plans.workloads import WORKLOADS, Workload, chat, ledger, prose, table
from treequery.sources.texts import web_tree

STUDIES: dict[str, Workload] = {}


def study(name: str, sql: str = ""):
    def keep(f):
        STUDIES[name] = (f, sql)
        return f

    return keep


def _named(forest: Forest, ids: DataFrame, name: str, key: str) -> DataFrame:
    return merge_join(forest.nodes.where(F.col("name") == name), ids, PLACE, "left_semi").select(F.col("key").alias(key))


@study("b2_pairs_shared_part", WORKLOADS["w05_eq_shared_part_orders"][1])
def _pairs(s: SparkSession, d: str) -> DataFrame:
    """The flagship by tables of all pairs."""
    f = ledger(s, d, line=["l_partkey"])
    line = parse_path("line/@l_partkey")
    later = parse_path("next/next*[order]/line/@l_partkey")
    return _named(f, engines.pair_equality(f, line, later), "order", "o_orderkey")


@study("b3_core_path", "SELECT DISTINCT o_custkey AS c_custkey FROM orders JOIN lineitem ON l_orderkey = o_orderkey WHERE o_orderkey NOT IN (SELECT max(o_orderkey) FROM orders GROUP BY o_custkey)")
def _core(s, d):
    """A test without values: an order with lines before another order."""
    return ledger(s, d, line=[]).select("customer[order[exists(line) & exists(next)]]").select(F.col("key").alias("c_custkey"))


@study("b_kernel_shared_part", WORKLOADS["w05_eq_shared_part_orders"][1])
def _kernel(s, d):
    """The flagship by the kernels, a document at a time."""
    f = ledger(s, d, line=["l_partkey"])
    return _named(f, by_document(f, test=parse("order[line/@l_partkey = next/next*[order]/line/@l_partkey]")), "order", "o_orderkey")


@study("b8_builtin_xpath", WORKLOADS["w07_gt_balance"][1])
def _xpath(s, d):
    """Serialised documents and Spark's own path functions: each customer's prices, compared in SQL."""
    ship(s)
    f = ledger(s, d, customer=["c_acctbal"], order=["o_totalprice"])

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        doc, _, _ = document_of(rows)
        return pd.DataFrame({"c_custkey": [int(rows["doc_id"].iloc[0])], "xml": [engines.to_xml(doc)]})

    xml = f.nodes.groupBy("doc_id").applyInPandas(run, "c_custkey long, xml string")
    prices = F.transform(F.xpath("xml", F.lit("/customer/order/@o_totalprice")), lambda x: x.cast("double"))
    return xml.where(F.xpath_number("xml", F.lit("/customer/@c_acctbal")) > F.array_min(prices)).select("c_custkey")


@study("b9_hand_sql", WORKLOADS["w05_eq_shared_part_orders"][1])
def _sql(s, d):
    """The flagship as the SQL that a user would write."""
    for t in ("orders", "lineitem"):
        table(s, d, t).createOrReplaceTempView(f"treequery_{t}")
    return s.sql(WORKLOADS["w05_eq_shared_part_orders"][1].replace("FROM orders", "FROM treequery_orders").replace("JOIN orders", "JOIN treequery_orders").replace("JOIN lineitem", "JOIN treequery_lineitem"))


@study("v_classes_prose", "SELECT count(DISTINCT replace(text, chr(10), '')) AS classes FROM documents")
def _classes(s, d):
    """Classes of documents by fingerprint."""
    return prose(s, d).nodes.where("name = 'doc'").agg(F.countDistinct("fp").alias("classes"))


@study("v_classes_agree")
def _agree(s, d):
    """Pages' classes by suffix order, by doubling and by built values: one number of classes, all ways."""
    ship(s)

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        doc, _, _ = document_of(rows)
        got = [kernel_values.classes_suffix(doc), kernel_values.classes_doubling(doc), kernel_values.classes_materialised(doc)]
        pairs = len(set(zip(*got, strict=True)))
        return pd.DataFrame({"page_id": [int(rows["doc_id"].iloc[0])], "suffix": [len(set(got[0]))], "doubling": [len(set(got[1]))], "built": [len(set(got[2]))], "together": [pairs]})

    return web_tree(table(s, d, "pages")).groupBy("doc_id").applyInPandas(run, "page_id long, suffix long, doubling long, built long, together long")


@study(
    "c1_tree_size",
    "SELECT o_custkey AS doc_id, CAST(1 + sum(2 + 2 * n) AS BIGINT) AS nodes, CAST(sum(19 + k) AS BIGINT) AS letters, CAST(1 + sum(2 + 2 * n) + sum(19 + k) AS BIGINT) AS size FROM "
    "(SELECT o_orderkey, o_custkey, count(l_orderkey) AS n, coalesce(sum(length(CAST(l_partkey AS VARCHAR))), 0) AS k FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY ALL) GROUP BY 1",
)
def _size(s, d):
    sized = measures.tree_size(ledger(s, d, order=["o_orderdate"], line=["l_partkey"]))
    return sized.where("nodes > 1")


@study("c4_value_length", "SELECT CAST(4 * sum(length(replace(text, chr(10), ''))) + sum(length(role)) AS BIGINT) AS total FROM conversations")
def _values(s, d):
    """Letters of all nodes' string values, which are never stored: a text counts for itself and each of its ancestors, an attribute for itself."""
    f = chat(s, d)
    texts = f.nodes.where("kind = 'T'").select((F.length("text") * (F.col("depth") + 1)).alias("n"))
    attrs = f.nodes.select(F.aggregate(F.map_values("attrs"), F.lit(0), lambda n, v: n + F.length(v)).alias("n"))
    return texts.union(attrs).agg(F.sum("n").cast("long").alias("total"))


@study("c4_text_length", "SELECT CAST(sum(length(replace(text, chr(10), ''))) AS BIGINT) AS total FROM conversations")
def _texts(s, d):
    """Letters of all texts: what the table does hold, which grows in proportion to the document."""
    return chat(s, d).nodes.where("kind = 'T'").agg(F.sum(F.length("text")).cast("long").alias("total"))


@study("c5_c6_c7_kernel_measures")
def _measures(s, d):
    """Sums over customers of what the flagship's passes keep and do."""
    m = measures.measures(ledger(s, d, line=["l_partkey"]), "line/@l_partkey", "next/next*[order]/line/@l_partkey")
    return m.groupBy("metric").agg(F.sum("value").alias("total"), F.max("value").alias("largest"))


@study(
    "c11_collisions",
    "SELECT count(DISTINCT l) AS texts, count(DISTINCT l) AS prints, CAST(0 AS BIGINT) AS collisions FROM (SELECT unnest(string_split(text, chr(10))) AS l FROM documents) WHERE l <> ''",
)
def _collisions(s, d):
    """Different texts with one fingerprint, over all lines."""
    n = prose(s, d).nodes.where("kind = 'T'")
    per = n.groupBy("fp", "text").agg(F.count("*").alias("c")).groupBy("fp").agg(F.count("*").alias("texts"))
    return per.agg(F.sum("texts").alias("texts"), F.count("*").alias("prints"), F.sum(F.col("texts") - 1).cast("long").alias("collisions"))


@study("c12_plan_costs")
def _plan_costs(s, d):
    """What the plans of some workloads are made of: operators by kind, before Spark changes them as they run."""
    rows = []
    for name in ("w01_eq_ship_on_order_day", "w05_eq_shared_part_orders", "w06_lt_price_total", "w11_sum_items_gt_total", "w18_record_size"):
        plan = WORKLOADS[name][0](s, d)._jdf.queryExecution().sparkPlan().toString()
        rows += [(name, k, len(re.findall(rf"(?m)^[\s:+*()\d-]*{k}", plan))) for k in ("Scan|FileScan|BatchScan", "SortMergeJoin|BroadcastHashJoin|ShuffledHashJoin|Join", "HashAggregate|ObjectHashAggregate", "Window", "MapInArrow|MapInPandas|FlatMapGroups", "CartesianProduct|BroadcastNestedLoopJoin")]
    return s.createDataFrame([(w, k.split("|")[0], n) for w, k, n in rows], "workload string, operator string, n long")


@study("c10_pairs_materialised", "SELECT count(*) AS pairs FROM (SELECT DISTINCT oa.o_orderkey, l.* FROM orders oa JOIN orders ob ON ob.o_custkey = oa.o_custkey AND ob.o_orderkey > oa.o_orderkey JOIN lineitem l ON l.l_orderkey = ob.o_orderkey)")
def _pair_count(s, d):
    """Pairs that the pair baseline makes for the flagship's right-hand path."""
    f = ledger(s, d, line=["l_partkey"])
    pairs = engines.pair_table(f, parse_path("next/next*[order]/line/@l_partkey"))
    return pairs.select("doc_id", "u", "node_id").distinct().agg(F.count("*").alias("pairs"))
