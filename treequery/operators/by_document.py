"""Queries a document at a time, by the kernels: for what has no plan over whole tables, and to compare with it."""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterable, Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treequery.functions.shipping import ship
from treequery.kernel.document import Document
from treequery.kernel.evaluate import Kernel
from treequery.lang import NodeTest, Value
from treequery.sources.star import LONGEST_PLAIN


def fingerprint_of(text: str) -> str:
    """As sources.star.fingerprint, but for a long text's number."""
    return "=" + text if len(text) <= LONGEST_PLAIN else f"#{len(text)}#{hashlib.sha256(text.encode()).hexdigest()}"


COLUMNS = ["node_id", "parent_id", "kind", "name", "attrs", "fp", "text"]


def document_of(rows: pd.DataFrame) -> tuple[Document, list[str], list[int]]:
    """The rows of one document, with attributes as nodes: see document_from."""
    return document_from(rows.sort_values("node_id")[COLUMNS].itertuples(index=False, name=None))


def document_from(rows: Iterable[tuple]) -> tuple[Document, list[str], list[int]]:
    """Rows of COLUMNS in preorder, with attributes as nodes: the document, fingerprints of values, and each node's number (-1 at attributes added).

    A node's fingerprint is as in its row, without the number that a long text's may end in.
    """
    parent, kind, name, text, values, number, at = [], [], [], [], [], [], {}
    for u, p, k, n, attrs, fp, own in rows:
        at[u] = len(parent)
        parent.append(-1 if p is None or p != p else at[int(p)])
        kind.append(k), name.append(n), text.append(own if k != "E" else None), number.append(int(u))
        values.append("#".join(fp.split("#")[:3]) if fp.startswith("#") else fp)
        for a, v in attrs.items() if isinstance(attrs, dict) else attrs:
            parent.append(at[u])
            kind.append("A"), name.append(a), text.append(v), values.append(fingerprint_of(v)), number.append(-1)
    return Document(parent, kind, name, text), values, number


def dealt(rows: DataFrame, *by: str) -> DataFrame:
    """Groups dealt to as many tasks as the session shuffles into; by bytes Spark would join them into a few, but a kernel's work is far more than its bytes."""
    return rows.repartition(int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")), *by)


def each_document(nodes: DataFrame, run: Callable[[int, Document, list[str]], list[tuple]], schema: str) -> DataFrame:
    """Rows that `run` gives for each document. Documents come one behind the other in order, so that none needs a frame of its own."""
    ship(nodes.sparkSession)
    names = [c.split()[0] for c in schema.split(", ")]

    def solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []
        out: list[tuple] = []

        def done() -> None:
            if held:
                doc, prints, _ = document_from(held)
                out.extend(run(now, doc, prints))

        def table() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(x) for x in zip(*out, strict=True)], names=names)

        for batch in batches:
            for x, *row in zip(*(batch.column(c).to_pylist() for c in ("doc_id", *COLUMNS)), strict=True):
                if x != now:
                    done()
                    now, held = x, []
                held.append(row)
            if out:
                yield table()
                out = []
        done()
        if out:
            yield table()

    return dealt(nodes.select("doc_id", *COLUMNS), "doc_id").sortWithinPartitions("doc_id", "node_id").mapInArrow(solve, schema)


def by_document(forest, test: NodeTest | None = None, value: Value | None = None) -> DataFrame:
    """(doc_id, node_id) where a test holds; with a value instead, (doc_id, node_id, value as text) everywhere."""
    ship(forest.nodes.sparkSession)

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        doc, prints, numbers_ = document_of(rows)
        kernel = Kernel(doc, prints=prints)
        found = kernel.test(test) if test is not None else kernel.value(value)
        kept = [(n, str(x)) for n, x in zip(numbers_, found, strict=True) if n >= 0 and (x if test is not None else x is not None)]
        return pd.DataFrame({"doc_id": rows["doc_id"].iloc[0], "node_id": [n for n, _ in kept], "value": [x for _, x in kept]}).astype({"doc_id": "int64", "node_id": "int64", "value": "str"})

    small = forest.nodes.select("doc_id", "node_id", "parent_id", "kind", "name", F.col("attrs"), "fp", "text")
    return dealt(small, "doc_id").groupBy("doc_id").applyInPandas(run, "doc_id long, node_id long, value string")
