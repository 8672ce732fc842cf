"""Skeletons, links, class numbers, nested sources and explanations."""

import random

import pytest
from trees import node_table, random_document

from treequery.kernel.equality import Lca, skeletons as kernel_skeletons
from treequery.lang import parse
from treequery.operators.forest import Forest
from treequery.operators.skeleton import class_numbers, skeletons, with_links, with_paths
from treequery.plans.choose import explain
from treequery.sources.nested import load_nodes, save_nodes, shred, tree_from_struct, tree_from_xml
from treequery.sources.texts import markup_files
from treequery.streaming import events as streams


@pytest.fixture(scope="module")
def docs():
    out = {}
    for i in range(12):
        d = random_document(random.Random(i), 30)
        keep = [u for u in range(len(d)) if d.kind[u] != "A"]  # attributes are folded in node tables
        at = {u: j for j, u in enumerate(keep)}
        out[i] = type(d)([at.get(d.parent[u], -1) for u in keep], [d.kind[u] for u in keep], [d.name[u] for u in keep], [d.text[u] for u in keep])
    return out


@pytest.fixture(scope="module")
def nodes(spark, docs):
    return node_table(spark, docs).cache()


def test_skeletons(nodes, docs):
    placed = with_paths(nodes, 30).cache()
    paths = {(r.doc_id, tuple(r.path)): r.node_id for r in placed.collect()}
    got = {(r.doc_id, r.fp, paths[r.doc_id, tuple(r.path)], paths[r.doc_id, tuple(r.up)] if r.up is not None else -1, r.own) for r in skeletons(placed).collect()}
    want = set()
    for i, d in docs.items():
        for value, own in kernel_skeletons(d, d.values, Lca(d)).items():
            want |= {(i, "=" + value, u, own[p][0] if p >= 0 else -1, mine) for u, p, mine in own}
    assert got == want


def test_links_and_classes(nodes, docs):
    for r in with_links(nodes).collect():
        d = docs[r.doc_id]
        assert [x if x is not None else -1 for x in (r.first_child_id, r.next_id, r.prev_id)] == [d.first[r.node_id], d.next[r.node_id], d.prev[r.node_id]]
    for scope, keys in (("forest", ["fp"]), ("doc", ["doc_id", "fp"])):
        rows = class_numbers(nodes, scope).select("doc_id", "fp", "class").distinct().collect()
        names = {tuple(r[k] for k in keys): r["class"] for r in rows}
        classes = {(r["doc_id"] if scope == "doc" else 0, r["class"]) for r in rows}
        assert len(names) == len(classes) and min(r["class"] for r in rows) == 1


def test_nested_rows(spark):
    df = spark.sql("SELECT 5L AS id, named_struct('a', 1, 'b', array(named_struct('x', 'p'), named_struct('x', 'q')), 'c', CAST(NULL AS INT)) AS s, array(1, 2) AS n, map('k', 'v') AS m")
    f = Forest(tree_from_struct(df, "id"))
    assert f.select("row[@id = '5' & s/@a = n/@value & s/b/@x = 'q']").count() == 1
    assert f.select("b[@x = prev/@x]").count() == 0 and f.select("m[@k = 'v']").count() == 1
    assert shred({"a": None, "b": [[1], 2]}) == [(-1, "row", {}), (0, "b", {}), (1, "item", {"value": "1"}), (0, "b", {"value": "2"})]


def test_saved_nodes(spark, nodes):
    save_nodes(nodes, "treequery_saved_nodes", 2)
    plan = Forest(load_nodes(spark, "treequery_saved_nodes")).select("a[count(b) = 2]")
    assert {(r.doc_id, r.node_id) for r in plan.collect()} == {(r.doc_id, r.node_id) for r in Forest(nodes).select("a[count(b) = 2]").collect()}
    spark.sql("DROP TABLE treequery_saved_nodes")


def test_explanations():
    found = dict(explain("a[b/@k = next/next*[c]/@m & @k < b/@m & count(parent*/child*/b) > 2 & next/@k = prev/@m]"))
    text = " | ".join(found.values())
    for part in ("in the list of siblings", "extremes of both sides", "sets of states", "skeletons and brackets"):
        assert part in text
    assert explain(parse("a"))[-1][1] == "size 1"


def test_markup_files(spark, tmp_path):
    for name, body in (("a.xml", "<r><x k='1'>same</x><y>same</y></r>"), ("b.xml", "<r><x k='1'>one</x><y>two</y></r>")):
        (tmp_path / name).write_text(body)
    nodes = markup_files(spark, str(tmp_path))
    found = Forest(nodes.drop("file")).select("r[x = y]").join(nodes.select("doc_id", "file").distinct(), "doc_id").collect()
    assert [r.file.rsplit("/", 1)[1] for r in found] == ["a.xml"]


def test_tree_from_xml(spark):
    df = spark.createDataFrame([(1, "<r><a>5</a><b><c>x</c></b><b><c>y</c></b></r>")], "id long, x string")
    f = Forest(tree_from_xml(df, "id", "x", "a INT, b ARRAY<STRUCT<c: STRING>>"))
    assert f.select("row[@a = '5' & count(b) = 2]").count() == 1 and f.select("b[@c = 'y']").count() == 1


def test_late_events(spark, tmp_path):
    """What comes behind the watermark is dropped in append mode (from the batch after the next on); what comes late but within it counts."""
    schema = "event_id long, ts timestamp, event_type string"
    folder = tmp_path / "in"
    day = lambda *hours: [(i, f"2024-01-01 {h}", "view") for i, h in enumerate(hours)]
    parts = (day("10:00:00", "10:30:00"), day("12:30:00"), day("12:40:00"), day("11:40:00", "10:05:00"), [(9, "2024-01-01 20:00:00", "view")], [(10, "2024-01-01 20:00:01", "view")])
    for k, rows in enumerate(parts):
        out = spark.createDataFrame(rows, "event_id long, ts string, event_type string").selectExpr("event_id", "CAST(ts AS timestamp) AS ts", "event_type").coalesce(1)
        out.write.mode("append").parquet(str(folder / f"p{k}"))
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(folder))
    got = {str(r.start): r.n for r in streams.drained(streams.tumbling(stream, "1 hour", late="1 hour")).collect()}
    assert got == {"2024-01-01 10:00:00": 2, "2024-01-01 11:00:00": 1, "2024-01-01 12:00:00": 2}
