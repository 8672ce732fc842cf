"""Sizes of trees, queries, automata and what the passes keep; growth of a cost with a size."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treequery.kernel.automaton import Relations, compile_path
from treequery.kernel.document import Document
from treequery.kernel.equality import Equality
from treequery.kernel.evaluate import Kernel
from treequery.lang import Cmp, Path, parse_path, size
from treequery.operators.by_document import each_document
from treequery.operators.forest import Forest


def tree_size(forest: Forest) -> DataFrame:
    """doc_id, nodes (attributes too), text length, and their sum."""
    texts = F.when(F.col("kind") == "T", F.length("text")).otherwise(0)
    below = F.aggregate(F.map_values("attrs"), F.lit(0), lambda a, v: a + F.length(v))
    out = forest.nodes.groupBy("doc_id").agg(F.sum(1 + F.size("attrs")).alias("nodes"), F.sum(texts + below).alias("letters"))
    return out.withColumn("size", F.col("nodes") + F.col("letters"))


def growth_exponent(sizes: list[float], costs: list[float]) -> float:
    """Slope of a straight line through the logarithms."""
    x, y = ([math.log(max(v, 1e-9)) for v in s] for s in (sizes, costs))
    mx, my = sum(x) / len(x), sum(y) / len(y)
    return sum((a - mx) * (b - my) for a, b in zip(x, y, strict=True)) / sum((a - mx) ** 2 for a in x)


def document_measures(doc: Document, a: Path, b: Path, values: list[str] | None = None) -> dict[str, int]:
    """What alpha = beta keeps and does on one document."""
    kernel = Kernel(doc, prints=values)
    auto, initial = compile_path(a, b)
    rel = Relations(auto, doc, kernel.test)
    loops = rel.ops
    eq = Equality(rel, kernel.prints)
    sets = rel.ops - loops
    eq.holds(*initial)
    return {
        "nodes": len(doc), "tree_size": doc.size(), "value_length": sum(map(len, kernel.values)), "query_size": size(Cmp(a, "=", b)), "states": auto.states,
        "transitions": auto.transitions, "relations": rel.distinct, "operations": rel.ops, "operations_loops": loops, "operations_sets": sets, "operations_nodes": rel.ops - loops - sets, "skeleton": eq.counts["skeleton"], "brackets_initial": eq.counts["initial"],
        "brackets_split": eq.counts["split"], "brackets_shortened": eq.counts["shortened"], "brackets_live": eq.counts["live"],
    }


MEASURES = "doc_id long, metric string, value long"


def measures(forest: Forest, alpha: str, beta: str) -> DataFrame:
    """(doc_id, metric, value) for alpha = beta on each document."""
    a, b = parse_path(alpha), parse_path(beta)

    def run(doc_id: int, doc: Document, values: list[str]) -> list[tuple]:
        return [(doc_id, metric, value) for metric, value in document_measures(doc, a, b, values).items()]

    return each_document(forest.nodes, run, MEASURES)
