"""How costs grow: with the query, with the depth of a document, with the states of a sum; and small fixed examples."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from treequery.baselines.engines import Recursive, TooMuchWork, monoid_equality
from treequery.functions.shipping import ship
from treequery.kernel.automaton import compose
from treequery.kernel.document import Document
from treequery.kernel.evaluate import Kernel
from treequery.lang import parse, parse_path, parse_value
from treequery.metrics.measures import document_measures, measures
from treequery.operators.by_document import dealt, document_of
from treequery.plans.workloads import Workload, ledger, table

SCALING: dict[str, Workload] = {}


def study(name: str, sql: str = ""):
    def keep(f):
        SCALING[name] = (f, sql)
        return f

    return keep


def wide(values: list[int]) -> Document:
    """A root over children in order with one attribute each; the name tells odd values from even ones."""
    parent, kind, name, text = [-1], ["E"], ["db"], [None]
    for v in values:
        u = len(parent)
        parent += [0, u]
        kind += ["E", "A"]
        name += ["b" if v % 2 else "a", "k"]
        text += [None, str(v)]
    return Document(parent, kind, name, text)


def comb(texts: list[str]) -> Document:
    """A chain of elements, each with a text: the string values' lengths add up to a quadratic number."""
    parent, kind, name, text, at = [-1], ["E"], ["a"], [None], 0
    for t in texts:
        u = len(parent)
        parent += [at, at]
        kind += ["T", "E"]
        name += ["text", "a"]
        text += [t, None]
        at = u + 1
    return Document(parent, kind, name, text)


def in_groups(s: SparkSession, d: str, by: list[str], read: str, build, run, schema: str, name: str = "part", key: str = "p_partkey") -> DataFrame:
    """Rows that `run` gives for the document built from each group's values in order of the key."""
    ship(s)

    def one(rows: pd.DataFrame) -> pd.DataFrame:
        doc = build(rows.sort_values(key)[read].tolist())
        return pd.DataFrame(run(doc), columns=[c.split()[0] for c in schema.split(", ")])

    return dealt(table(s, d, name).select(*dict.fromkeys([*by, key, read])), *by).groupBy(*by).applyInPandas(one, schema)


BY_SIZE, BY_TYPE = ["p_brand", "p_size"], ["p_brand", "p_type"]
EXAMPLES = ("a", "b", "b[@k >= 25]", "@k < next/@k", "@k = next/next*/@k", "child/@k != child/@k", "count(child) = 1")
_PARTS = "(SELECT p_brand, p_type, p_size AS v, lead(p_size) OVER w AS n, row_number() OVER w AS i, max(p_partkey) OVER (PARTITION BY p_brand, p_type, p_size) AS last, p_partkey FROM part WINDOW w AS (PARTITION BY p_brand, p_type ORDER BY p_partkey))"


@study(
    "w00_tiny_examples",
    f"WITH t AS {_PARTS}, g AS (SELECT count(*) AS c, count(DISTINCT v) AS k FROM t GROUP BY p_brand, p_type) "
    "SELECT 'a' AS query, count(*) AS n FROM t WHERE v % 2 = 0 UNION ALL SELECT 'b', count(*) FROM t WHERE v % 2 = 1 UNION ALL SELECT 'b[@k >= 25]', count(*) FROM t WHERE v % 2 = 1 AND v >= 25 "
    "UNION ALL SELECT '@k < next/@k', count(*) FROM t WHERE v < n UNION ALL SELECT '@k = next/next*/@k', count(*) FROM t WHERE p_partkey < last "
    "UNION ALL SELECT 'child/@k != child/@k', count(*) FROM g WHERE k > 1 UNION ALL SELECT 'count(child) = 1', (SELECT count(*) FROM t) + (SELECT count(*) FROM g WHERE c = 1)",
)
def _tiny(s: SparkSession, d: str) -> DataFrame:
    """Nodes that satisfy small examples, over parts below their brand and type."""
    tests = [(q, parse(q)) for q in EXAMPLES]

    def run(doc: Document) -> list[tuple]:
        k = Kernel(doc)
        return [(q, sum(k.test(t))) for q, t in tests]

    return in_groups(s, d, BY_TYPE, "p_size", wide, run, "query string, n long").groupBy("query").agg(F.sum("n").alias("n"))


@study("s01_kernel_growth")
def _data(s, d):
    """Operations of alpha = beta as documents grow: nodes, operations, skeleton nodes, live brackets; parts by brand and size, and by brand and type."""
    a, b = parse_path("child/@k"), parse_path("child/next/next*[b]/@k")

    def run(doc: Document) -> list[tuple]:
        m = document_measures(doc, a, b)
        return [(m["nodes"], m["operations"], m["skeleton"], m["brackets_live"])]

    names = ["nodes", "operations", "skeleton", "live"]
    found = [in_groups(s, d, by, "p_size", wide, run, "nodes long, operations long, skeleton long, live long").agg(F.lit(", ".join(by)).alias("grouped_by"), F.count("*").alias("documents"), *(F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in names)) for by in (BY_SIZE, BY_TYPE)]
    return found[0].union(found[1])


@study("s02_query_growth")
def _query(s, d):
    """The same as queries grow, on nations below their region, with the steps of the repeated-context engine (null beyond half a million) and the relations of the older algorithm.

    That engine's steps are a power of a document's width, so the documents are small ones at any scale.
    """
    paths = [(m, parse_path("/".join(["child/parent"] * m) + "/child/@k")) for m in range(1, 7)]
    b = parse_path("child/@k")

    def run(doc: Document) -> list[tuple]:
        rows = []
        for m, a in paths:
            found = document_measures(doc, a, b)
            try:
                engine = Recursive(doc, limit=500_000)
                engine.ends(a, 0)
                steps = engine.steps
            except TooMuchWork:
                steps = None
            rows.append((m, found["query_size"], found["states"], found["operations"], steps, monoid_equality(doc, a, b, Kernel(doc).test)[1]))
        return rows

    schema = "m long, query_size long, states long, operations long, recursive_steps long, relations long"
    found = in_groups(s, d, ["n_regionkey"], "n_nationkey", wide, run, schema, "nation", "n_nationkey")
    steps = F.when(F.count("recursive_steps") == F.count("*"), F.max("recursive_steps"))
    return found.groupBy("m").agg(*(F.max(c).alias(c) for c in ("query_size", "states", "operations")), steps.alias("recursive_steps"), F.max("relations").alias("relations"))


@study(
    "s03_value_length",
    "WITH t AS (SELECT p_brand, p_size, length(p_name) AS l, row_number() OVER (PARTITION BY p_brand, p_size ORDER BY p_partkey) AS i FROM part), "
    "g AS (SELECT count(*) AS n, CAST(sum(l) AS BIGINT) AS letters, CAST(sum(l * (i + 1)) AS BIGINT) AS v FROM t GROUP BY p_brand, p_size) "
    "SELECT n AS depth, count(*) AS documents, CAST(sum(letters) AS BIGINT) AS letters, CAST(sum(v) AS BIGINT) AS value_length FROM g GROUP BY n",
)
def _depth(s, d):
    """Letters of all string values against the letters there are, on ever deeper chains: parts of one brand and size, each below the one before."""

    def run(doc: Document) -> list[tuple]:
        return [(len(doc) // 2, sum(len(t or "") for t in doc.text), sum(map(len, doc.values)))]

    found = in_groups(s, d, BY_SIZE, "p_name", comb, run, "depth long, letters long, value_length long")
    return found.groupBy("depth").agg(F.count("*").alias("documents"), F.sum("letters").alias("letters"), F.sum("value_length").alias("value_length"))


@study("s04_sum_sets")
def _sets(s, d):
    """State sets met by a sum as its path grows, against all sets of its states, on parts below their brand and size."""
    sums = [(m, parse_value("sum(" + "/".join(["child*"] * m) + "/@k)")) for m in range(1, 6)]

    def run(doc: Document) -> list[tuple]:
        rows = []
        for m, v in sums:
            k = Kernel(doc)
            k.value(v)
            rows.append((m, k.measures["states"], k.measures["sets"]))
        return rows

    found = in_groups(s, d, BY_SIZE, "p_size", wide, run, "m long, states long, sets_met long")
    return found.groupBy("m").agg(F.count("*").alias("documents"), F.max("states").alias("states"), F.max("sets_met").alias("sets_met"), F.pow(F.lit(2.0), F.max("states")).alias("all_sets"))


#: Relations between three states as row bitmasks: what each role does, and how two compose.
_ROLE = "CASE role WHEN 'system' THEN [2, 0, 0] WHEN 'user' THEN [4, 4, 0] WHEN 'assistant' THEN [0, 0, 2] ELSE [0, 0, 0] END"
_COMPOSED = "list_transform(x, lambda m: (CASE WHEN m & 1 > 0 THEN y[1] ELSE 0 END) | (CASE WHEN m & 2 > 0 THEN y[2] ELSE 0 END) | (CASE WHEN m & 4 > 0 THEN y[3] ELSE 0 END))"


@study("o20_udaf_matrix", f"SELECT conv_id, array_to_string(list_reduce(list({_ROLE} ORDER BY turn, role), lambda x, y: {_COMPOSED}), ',') AS relation FROM conversations GROUP BY conv_id")
def _matrix(s, d):
    """An ordered aggregate: the relation between dialogue states that a conversation's roles compose to, as row bitmasks."""
    ship(s)
    step = {"system": (0b010, 0, 0), "user": (0b100, 0b100, 0), "assistant": (0, 0, 0b010)}

    @F.pandas_udf(T.ArrayType(T.IntegerType()))
    def composed(turn: pd.Series, role: pd.Series) -> list:
        out = (1, 2, 4)
        for _, r in sorted(zip(turn, role, strict=True)):
            out = compose(out, step.get(r, (0, 0, 0)))
        return list(out)

    return table(s, d, "conversations").groupBy("conv_id").agg(F.concat_ws(",", composed("turn", "role").cast("array<string>")).alias("relation"))


@study("s05_ledger_growth")
def _ledger_growth(s, d):
    """Operations and skeleton nodes of the flagship's comparison on the given customers, by the size of their documents."""
    m = measures(ledger(s, d, line=["l_partkey"]), "order/line/@l_partkey", "order/line/next/next*[line]/@l_partkey")
    wide_ = m.groupBy("doc_id").pivot("metric", ["nodes", "operations", "skeleton", "brackets_live"]).agg(F.first("value"))
    by_size = wide_.groupBy(F.floor(F.log2(F.col("nodes").cast("double"))).alias("log2_nodes"))
    return by_size.agg(F.count("*").alias("documents"), *(F.sum(c).alias(c) for c in ("nodes", "operations", "skeleton", "brackets_live")))


@study("s06_ledger_sum_sets")
def _ledger_sets(s, d):
    """State sets met by ever more ambiguous sums on the given customers, against all sets of their states."""
    ship(s)
    paths = ["/".join(["child*"] * m) + "/@l_quantity" for m in range(1, 5)]

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        doc, prints, _ = document_of(rows)
        out = []
        for m, path in enumerate(paths, 1):
            k = Kernel(doc, prints=prints)
            k.value(parse_value(f"sum({path})"))
            out.append((m, len(doc), k.measures["states"], k.measures["sets"], k.measures["ops"]))
        return pd.DataFrame(out, columns=["m", "nodes", "states", "sets_met", "operations"])

    found = dealt(ledger(s, d, line=["l_quantity"]).nodes, "doc_id").groupBy("doc_id").applyInPandas(run, "m long, nodes long, states long, sets_met long, operations long")
    return found.groupBy("m").agg(F.sum("nodes").alias("nodes"), F.max("states").alias("states"), F.max("sets_met").alias("sets_met"), F.pow(F.lit(2.0), F.max("states")).alias("all_sets"), F.sum("operations").alias("operations"))
