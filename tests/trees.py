"""Random documents and queries, and documents as node tables."""

from pyspark.sql import functions as F

from treequery.kernel.document import Document
from treequery.lang import AXES, RELATIONS, Alt, And, Arith, Axis, Cmp, Const, Count, Exists, Kind, Name, Not, Or, Seq, Sum, Test
from treequery.sources.texts import numbered_fingerprint


#: Longer than a fingerprint holds: a text, one that sorts behind it, and a number.
LONG = ["p" * 70, "p" * 69 + "q", " " * 70 + "2"]


def random_document(r, n, long=False, deeper=0.45):
    """long: with values beyond 64 letters. deeper: how readily elements close."""
    parent, kind, name, text, stack = [-1], ["E"], ["a"], [None], [0]

    def attrs(u):
        for x in ("k", "m"):
            if r.random() < 0.5:
                parent.append(u), kind.append("A"), name.append(x), text.append(r.choice(["1", "2", "3", "x"] + LONG * long))

    attrs(0)
    while len(parent) < n:
        while len(stack) > 1 and r.random() < deeper:
            stack.pop()
        u = len(parent)
        parent.append(stack[-1])
        if r.random() < 0.75:
            kind.append("E"), name.append(r.choice("abc")), text.append(None)
            stack.append(u)
            attrs(u)
        else:
            kind.append("T"), name.append("text"), text.append(r.choice(["1", "2", "y"] + LONG * long))
    return Document(parent, kind, name, text)


def random_path(r, depth):
    x = r.random()
    if depth <= 0 or x < 0.45:
        return Axis(r.choice(AXES), r.random() < 0.4)
    if x < 0.6:
        return Test(r.choice([Name("a"), Name("b"), Kind("E"), Not(Name("c")), Kind("A")]))
    return (Seq if x < 0.9 else Alt)(random_path(r, depth - 1), random_path(r, depth - 1))


def random_value(r):
    return r.choice([Const("2"), Const("x"), Count(random_path(r, 1)), Sum(random_path(r, 1)), Arith(r.choice("+-*"), Count(random_path(r, 1)), Const("1"))])


def random_test(r, depth=1):
    """A test of any form of the language, but stars of paths and division."""
    x = r.random()
    if depth and x < 0.2:
        return r.choice([And, Or])(random_test(r, depth - 1), random_test(r, depth - 1))
    if x < 0.25:
        return Not(random_test(r, 0))
    path = random_path(r, 2)
    if depth and x < 0.4:
        path = Seq(path, Test(random_test(r, 0)))
    if x < 0.5:
        return Exists(path)
    op, lex = r.choice(RELATIONS), r.random() < 0.3
    other = random_path(r, 2) if x < 0.75 else Const(r.choice(["1", "x", *LONG])) if x < 0.85 else random_value(r)
    lex = lex and not isinstance(other, (Count, Sum, Arith))
    return Cmp(path, op, other, lex) if r.random() < 0.7 or isinstance(other, Const) else Cmp(other, op, path, lex)


#: The worked document: a over b(abc), xyz, b(@at1 01, @at2 0101).
TINY = Document([-1, 0, 1, 0, 0, 4, 4], list("EETTEAA"), ["a", "b", "text", "text", "b", "at1", "at2"], [None, None, "abc", "xyz", None, "01", "0101"])


def rows_of(doc_id, d):
    out = []
    for u in range(len(d)):
        if d.kind[u] == "A":
            continue
        attrs = [(d.name[v], d.text[v]) for v in range(len(d)) if d.parent[v] == u and d.kind[v] == "A"]
        place, v, depth, p = 0, d.prev[u], 0, d.parent[u]
        while v >= 0:
            place, v = place + 1, d.prev[v]
        while p >= 0:
            depth, p = depth + 1, d.parent[p]
        out.append((doc_id, u, None if d.parent[u] < 0 else d.parent[u], d.end[u], place, depth, d.kind[u], d.name[u], attrs, numbered_fingerprint(d.values[u]), u, 1, d.text[u] if d.kind[u] == "T" else None))
    return out


SCHEMA = "doc_id long, node_id long, parent_id long, end_id long, ord long, depth int, kind string, name string, attrs array<struct<key string, value string>>, fp string, key long, rank int, text string"


def node_table(spark, docs):
    """docs: doc_id -> document. Attributes keep their order, which a dict would lose on its way."""
    rows = spark.createDataFrame([r for i, d in docs.items() for r in rows_of(i, d)], SCHEMA)
    return rows.withColumn("attrs", F.map_from_entries("attrs"))
