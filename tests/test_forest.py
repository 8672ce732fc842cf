"""DataFrame plans against the definitions and against SQL; plans and streams."""

import random

import pytest
from trees import node_table, random_document, random_test

from treequery.kernel.document import BruteForce, Document
from treequery.lang import parse
from treequery.operators.by_document import by_document
from treequery.operators.forest import Forest
from treequery.plans.studies import STUDIES
from treequery.plans.surface import SURFACE
from treequery.plans.workloads import WORKLOADS, ledger
from treequery.sources.texts import page_rows, parse_markup
from treequery.streaming import events as streams

DOCS = {i: random_document(random.Random(i), random.Random(i).choice([6, 14, 25])) for i in range(20)}
QUERIES = """a[@k = @m]
b[b/@k = c/@m]
a[@k = next/next*[b]/@k]
b[text() = next/next*/@k]
c[@k = parent*[a]/b/@m]
b[@m < b/@k]
a[@k != b/@k]
a[b/@k != c/@k]
a[sum(b/@k) >= @m]
b[not(@k <= prev/prev*/@m)]
a[child*/b = child*/c]
b[parent/@k = prev/@k]
c[count(parent*/child*/b) > 4]
a[position()=last() & position()>=2]
b[@k = count(b) + 1]
a[next/next*/@k = next/next*/@m]
b[exists(parent/c[@k='1']) or not(exists(b))]
a[b[@k = next/next*[c]/@m]]
a[sum(@k) - 1 = sum(b/@m) mod 2]
b[@k >= parent*/@m]
a[@k = (b | c)/@m]""".split("\n")


@pytest.fixture(scope="module")
def forest(spark):
    return Forest(node_table(spark, DOCS).cache())


@pytest.mark.parametrize("query", QUERIES)
def test_plans_and_definitions(forest, query):
    t = parse(query)
    want = {(i, u) for i, d in DOCS.items() for u in range(len(d)) if d.kind[u] != "A" and BruteForce(d).test(t, u)}
    assert {(r.doc_id, r.node_id) for r in forest.select(t).collect()} == want


MIXED = {i: random_document(random.Random(i), random.Random(i).choice([6, 14, 25]), long=i % 2 == 1, deeper=0.45 if i % 3 else 0.1) for i in range(30)}


@pytest.fixture(scope="module")
def mixed(spark):
    """Documents with values beyond 64 letters, and deep ones."""
    return Forest(node_table(spark, MIXED).coalesce(2)).staged()


@pytest.mark.parametrize("seed", range(70))
def test_random_queries(spark, mixed, seed):
    """All axes and stars, attributes midway, orders of numbers and of texts, sums and counts, on 30 documents each."""
    t = random_test(random.Random(seed))
    want = {(i, u) for i, d in MIXED.items() for brute in [BruteForce(d)] for u in range(len(d)) if d.kind[u] != "A" and brute.test(t, u)}
    assert {(r.doc_id, r.node_id) for r in mixed.select(t).collect()} == want


def test_any_depth(spark):
    n = 40
    deep = Document([-1, *range(n)], ["E"] * (n + 1), ["a"] * n + ["b"], [None] * (n + 1))
    f = Forest(node_table(spark, {1: deep}))
    assert f.ancestors().count() == (n + 1) * (n + 2) // 2
    assert f.select("a[exists(child*[b])]").count() == n and f.select("b[count(parent*[a]) = 40]").count() == 1


def test_chunks_of_one_list(spark, sf_dir, monkeypatch):
    """A list of siblings summed in many chunks has the numbers it has in one; the widest task sees a chunk."""
    from treequery.functions import running as module
    from treequery.plans.workloads import catalog, chat, prose

    whole = [f(spark, sf_dir).nodes.select("doc_id", "node_id", "ord", "rank", "key", "kind").collect() for f in (catalog, prose, chat)]
    monkeypatch.setattr(module, "GROUP", 15)
    for f, want in zip((catalog, prose, chat), whole, strict=True):
        nodes = f(spark, sf_dir).nodes
        assert sorted(map(tuple, nodes.select("doc_id", "node_id", "ord", "rank", "key", "kind").collect())) == sorted(map(tuple, want))
    assert "_chunk" in catalog(spark, sf_dir).nodes._jdf.queryExecution().executedPlan().toString()


def test_spans_leave_the_parser_as_fingerprints():
    """A comb of n elements around one text: bytes out grow with n, not with n times the text."""
    size = lambda n: sum(len(x) for x in page_rows(1, "<div>" * n + "z" * 1000 + "</div>" * n, False)[9])
    assert size(200) < 2.2 * size(100) and size(100) < 100 * 80 + 1000


def test_kernels_by_document(forest):
    t = parse("a[child*/b = child*/c or @k < b/@m]")
    assert {tuple(r) for r in by_document(forest, test=t).select("doc_id", "node_id").collect()} == {(r.doc_id, r.node_id) for r in forest.select(t).collect()}


@pytest.mark.parametrize("name", list(WORKLOADS))
def test_workloads(same_as_sql, name):
    same_as_sql(*WORKLOADS[name])


@pytest.mark.parametrize("name", list(SURFACE))
def test_surface(same_as_sql, name):
    same_as_sql(*SURFACE[name])


@pytest.mark.parametrize("name", [k for k, (_, sql) in STUDIES.items() if sql])
def test_studies(same_as_sql, name):
    same_as_sql(*STUDIES[name])


def test_classes_agree_on_pages(spark, sf_dir):
    for r in STUDIES["v_classes_agree"][0](spark, sf_dir).collect():
        assert r.suffix == r.doubling == r.built == r.together


def test_measures_keep_their_bounds(spark, sf_dir):
    found = {r.metric: r.total for r in STUDIES["c5_c6_c7_kernel_measures"][0](spark, sf_dir).collect()}
    assert found["skeleton"] < 2 * found["nodes"] and found["brackets_split"] <= 2 * found["brackets_initial"]


def test_plan_of_an_inequality(spark, sf_dir):
    """Scans read only the columns asked for; no pairs, no Python."""
    plan = ledger(spark, sf_dir, order=["o_totalprice"], line=["l_extendedprice"]).select("order[@o_totalprice < line/@l_extendedprice]")._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan and "Python" not in plan and "Arrow" not in plan
    assert "o_orderstatus" not in plan


def test_markup():
    parent, kind, name, attrs, own = parse_markup('<!DOCTYPE html><p class="x">a<b>c<p>d</p></i><br><script>"</p>"</script>&amp;')
    assert name == ["doc", "p", "text", "b", "text", "p", "text", "br", "script", "text", "text"]
    assert parent == [-1, 0, 1, 1, 3, 0, 5, 0, 0, 8, 0] and attrs[1] == {"class": "x"} and own[-1] == "&" and own[9] == '"</p>"'
    assert parse_markup("")[0] == [-1] and parse_markup("<<>")[2][0] == "doc"


def test_streams(spark, sf_dir):
    e = streams.stream_of(spark, sf_dir, "events")
    batch = spark.read.parquet(f"{sf_dir}/events.parquet")
    assert streams.drained(streams.without_repeats(e)).count() == batch.select("event_id").distinct().count()
    got = streams.drained(streams.sliding(e, late=None), "complete")
    assert got.count() == streams.sliding(batch).count()


def test_stream_of_documents(spark, sf_dir, tmp_path):
    pages = streams.stream_of(spark, sf_dir, "pages")
    streams.matching_pages(pages, "doc[exists(child*[html & child*/title = child*/h1])]", str(tmp_path / "out"), str(tmp_path / "ck"), unescape=False).awaitTermination()
    assert spark.read.parquet(str(tmp_path / "out")).count() == spark.read.parquet(f"{sf_dir}/pages.parquet").count()


@pytest.mark.parametrize("path", ["child/next*", "parent*/child*[b]", "prev/child | next"])
def test_pairs(forest, path):
    from treequery.lang import parse_path

    p = parse_path(path)
    keep = {i: [u for u in range(len(d)) if d.kind[u] != "A"] for i, d in DOCS.items()}
    # node tables fold attributes, so pairs of other nodes are compared
    want = {(i, u, v) for i, d in DOCS.items() for u in keep[i] for v in BruteForce(d).ends(p, u) if d.kind[v] != "A"}
    assert {tuple(r) for r in forest.pairs(p).collect()} == want


@pytest.mark.parametrize("path", ["child*/@k", "parent*/child*/b/@m"])
def test_sums_over_pairs(forest, path):
    from treequery.baselines.engines import pair_sum
    from treequery.lang import parse_path, parse_value

    got = {(r.doc_id, r.node_id): r.s for r in pair_sum(forest, parse_path(path)).collect() if r.s}
    value = parse_value(f"sum({path})")
    assert got == {(i, u): x for i, d in DOCS.items() for u in range(len(d)) if d.kind[u] != "A" and (x := BruteForce(d).value(value, u))}


def test_deep_pages(spark, tmp_path):
    deep = lambda inner, n=14: "<div>" * n + inner + "</div>" * n
    html = lambda title, body: f"<html><head><title>{title}</title></head><body>{body}</body></html>"
    rows = [(1, "u", html("same", deep("<h1>same</h1>"))), (2, "u", html("same", deep("<h1>other</h1>"))), (3, "u", html("t", deep("<p>twice said</p><p>twice said</p>")))]
    spark.createDataFrame(rows, "page_id long, url string, html string").write.parquet(f"{tmp_path}/pages.parquet")
    for name, want in (("w26_title_equals_h1", {1}), ("w28_dup_paragraph", {3})):
        assert {r.page_id for r in WORKLOADS[name][0](spark, str(tmp_path)).collect()} == want
