"""Earlier and simpler algorithms, to compare with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treequery.functions.joins import merge_join
from treequery.kernel.automaton import Relations, compile_path, compose, inverse_image
from treequery.kernel.document import BruteForce, Document
from treequery.kernel.equality import Equality
from treequery.lang import Alt, Axis, Path, Seq, Test, UnsupportedQuery, normal
from treequery.operators.forest import PLACE, Forest


class TooMuchWork(RuntimeError):
    """A baseline went beyond the steps allowed."""


class Recursive(BruteForce):
    """As engines in browsers do: each context again and again, without joining equal ones. Counts steps, up to a limit."""

    def __init__(self, doc: Document, limit: int = 10_000_000):
        super().__init__(doc)
        self.steps, self.limit = 0, limit

    def walk(self, path: Path, u: int) -> list[int]:
        self.steps += 1
        if self.steps > self.limit:
            raise TooMuchWork(f"more than {self.limit} steps")
        match path:
            case Axis():
                return sorted(super().ends(path, u))
            case Test(t):
                return [u] if self.test(t, u) else []
            case Seq(a, b):
                return [w for v in self.walk(a, u) for w in self.walk(b, v)]
            case Alt(a, b):
                return self.walk(a, u) + self.walk(b, u)
        raise UnsupportedQuery(str(path))

    def ends(self, path: Path, u: int) -> set[int]:
        return set(self.walk(path, u))


def pair_table(forest: Forest, p: Path) -> DataFrame:
    """(doc_id, u, node_id, w) of all pairs that a path selects: dynamic programming over context tables, distinct after every step."""
    nodes, out = forest.nodes, None
    for steps in normal(p):
        c = forest._chain(steps)
        pairs = nodes.select(*nodes.columns, F.col("node_id").alias("u"))
        for s in c.steps:
            if isinstance(s, Test):
                pairs = forest._filtered(pairs, s.test)
                continue
            pairs = _hop(forest, pairs, s)
        pairs = pairs.where(F.col("attrs").getItem(c.attr).isNotNull()) if c.attr else pairs
        from treequery.sources.star import fingerprint

        w = fingerprint(F.col("attrs").getItem(c.attr)) if c.attr else F.col("fp")
        part = pairs.select("doc_id", "u", "node_id", w.alias("w"))
        out = part if out is None else out.union(part)
    return out.distinct()


def _hop(forest: Forest, pairs: DataFrame, s: Axis) -> DataFrame:
    nodes = forest.nodes
    if s.star and s.name in ("next", "prev"):
        family = nodes.select(*(F.col(c).alias(f"s_{c}") for c in nodes.columns))
        same = (F.col("doc_id") == F.col("s_doc_id")) & F.col("parent_id").eqNullSafe(F.col("s_parent_id"))
        beyond = F.col("s_ord") >= F.col("ord") if s.name == "next" else F.col("s_ord") <= F.col("ord")
        return merge_join(pairs, family, same & beyond).select(*(F.col(f"s_{c}").alias(c) for c in nodes.columns), "u").dropDuplicates([*PLACE, "u"])
    if s.star:
        here, there = ("node_id", "up") if s.name == "parent" else ("up", "node_id")
        moves = forest.ancestors().select("doc_id", F.col(here).alias("_here"), F.col(there).alias("_there"))
        moved = merge_join(pairs.select("doc_id", F.col("node_id").alias("_here"), "u"), moves, ["doc_id", "_here"]).select("doc_id", F.col("_there").alias("node_id"), "u").distinct()
        return merge_join(moved, nodes, PLACE).select(*nodes.columns, "u")
    if s.name == "parent":
        return merge_join(pairs.select("doc_id", F.col("parent_id").alias("node_id"), "u").where("node_id IS NOT NULL"), nodes, PLACE).select(*nodes.columns, "u").dropDuplicates([*PLACE, "u"])
    if s.name == "child":
        return merge_join(pairs.select("doc_id", F.col("node_id").alias("parent_id"), "u"), nodes, ["doc_id", "parent_id"]).select(*nodes.columns, "u")
    shift = 1 if s.name == "next" else -1
    return merge_join(pairs.where("parent_id IS NOT NULL").select("doc_id", "parent_id", (F.col("ord") + shift).alias("ord"), "u"), nodes, ["doc_id", "parent_id", "ord"]).select(*nodes.columns, "u")


def pair_equality(forest: Forest, a: Path, b: Path) -> DataFrame:
    """alpha = beta by both pair tables: quadratic where the paths are."""
    x, y = (pair_table(forest, p).select("doc_id", "u", "w").distinct() for p in (a, b))
    return merge_join(x, y, ["doc_id", "u", "w"], "left_semi").select("doc_id", F.col("u").alias("node_id")).distinct()


def subset_automaton(doc: Document, p: Path, holds) -> tuple[list[bool], int]:
    """Whether a path leads anywhere, by a deterministic automaton over sets of states built as they are met; and their number."""
    auto, (start,) = compile_path(p)
    rel = Relations(auto, doc, holds)
    met: dict[tuple, tuple] = {}

    def state(*parts) -> tuple:
        return met.setdefault(parts, parts)

    below = [0] * len(doc)
    for u in range(len(doc) - 1, -1, -1):
        reach = inverse_image(rel.loop[u], auto.accepting)
        for c in (doc.first[u], doc.next[u]):
            if c >= 0:
                reach |= inverse_image(rel.from_above[c], below[c])
        below[u] = state(rel.loop[u], reach)[1]
    full = list(below)
    for u in range(1, len(doc)):
        full[u] = state(rel.loop[u], below[u] | inverse_image(rel.up[u], full[doc.bparent(u)]))[1]
    return [bool(x >> start & 1) for x in full], len(met)


def monoid_equality(doc: Document, a: Path, b: Path, holds) -> tuple[list[bool], int]:
    """alpha = beta with runs as products of relations along whole paths; the number of different relations is the cost."""
    auto, (i, j) = compile_path(a, b)
    rel = Relations(auto, doc, holds)
    eq = Equality(rel, doc.values, prec=lambda u, v, targets: inverse_image(rel.trans(u, v), targets))
    return eq.holds(i, j), rel.distinct


def generated_monoid(doc: Document, p: Path, holds, limit: int = 100_000) -> int:
    """How many relations the steps along edges generate, whether or not a document's paths meet them: exponential in the path at worst."""
    auto, _ = compile_path(p)
    rel = Relations(auto, doc, holds)
    steps = list(dict.fromkeys([*rel.loop, *rel.up[1:], *rel.from_above[1:]]))
    seen, front = set(steps), steps
    while front:
        new = []
        for a in front:
            for b in steps:
                if (c := compose(a, b)) not in seen:
                    seen.add(c)
                    new.append(c)
                    if len(seen) > limit:
                        raise TooMuchWork(f"more than {limit} relations")
        front = new
    return len(seen)


def pair_sum(forest: Forest, p: Path) -> DataFrame:
    """(doc_id, node_id, s): sums over the ends of a path from the table of all its pairs."""
    from treequery.sources.star import NUMBER, fingerprint_number

    pairs = pair_table(forest, p).withColumn("x", fingerprint_number(F.col("w")))
    return pairs.groupBy("doc_id", F.col("u").alias("node_id")).agg(F.sum("x").cast(NUMBER).alias("s"))


def to_xml(doc: Document) -> str:
    """A document as markup, for the functions that Spark has."""
    from xml.sax.saxutils import escape, quoteattr

    out: list[str] = []
    stack: list[tuple[int, bool]] = [(0, True)]
    while stack:
        u, opening = stack.pop()
        if not opening:
            out.append(f"</{doc.name[u]}>")
            continue
        if doc.kind[u] == "T":
            out.append(escape(doc.text[u] or ""))
            continue
        kids, attrs, v = [], "", doc.first[u]
        while v >= 0:
            if doc.kind[v] == "A":
                attrs += f" {doc.name[v]}={quoteattr(doc.text[v] or '')}"
            else:
                kids.append(v)
            v = doc.next[v]
        out.append(f"<{doc.name[u]}{attrs}>")
        stack.append((u, False))
        stack.extend((v, True) for v in reversed(kids))
    return "".join(out)


__all__ = ["Recursive", "TooMuchWork", "generated_monoid", "monoid_equality", "pair_equality", "pair_sum", "pair_table", "subset_automaton", "to_xml"]
