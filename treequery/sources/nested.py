"""Trees from nested rows: structs, arrays and maps as elements, scalars as attributes; and node tables on disk."""

from __future__ import annotations

import json
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treequery.functions.shipping import ship
from treequery.sources.star import NODE_COLUMNS, fingerprint


def shred(value, name: str = "row") -> list[tuple[int, str, dict[str, str]]]:
    """(parent's place in the list or -1, name, attributes) in document order.

    A struct's scalars are attributes, its structs and arrays elements; an array's items are elements of the array's
    name; nulls are absent; a list within a list is an element named item.
    """
    out: list[tuple[int, str, dict[str, str]]] = []
    stack: list[tuple[int, str, object]] = [(-1, name, value)]
    while stack:
        parent, tag, v = stack.pop()
        at = len(out)
        if isinstance(v, dict):
            scalars = {k: _text(x) for k, x in v.items() if x is not None and not isinstance(x, (dict, list))}
            out.append((parent, tag, scalars))
            kids = [(at, k, y) for k, x in v.items() for y in (x if isinstance(x, list) else [x]) if isinstance(x, (dict, list)) and y is not None]
        elif isinstance(v, list):
            out.append((parent, tag, {}))
            kids = [(at, "item", y) for y in v if y is not None]
        else:
            out.append((parent, tag, {"value": _text(v)}))
            kids = []
        stack.extend(reversed(kids))
    return out


def _text(x) -> str:
    return json.dumps(x) if isinstance(x, bool) else f"{x:.6f}".rstrip("0").rstrip(".") if isinstance(x, float) else str(x)


_ROWS = "doc_id long, node_id long, parent_id long, end_id long, ord long, depth int, name string, attrs map<string,string>, rank int"


def tree_from_struct(df: DataFrame, key: str, name: str = "row") -> DataFrame:
    """A document for each row, by the JSON form of the row."""
    ship(df.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                nodes = shred(json.loads(text), name)
                number, at, last = [], 0, list(range(len(nodes)))
                for _, _, attrs in nodes:
                    number.append(at)
                    at += 1 + len(attrs)
                for u in range(len(nodes) - 1, 0, -1):
                    last[nodes[u][0]] = max(last[nodes[u][0]], last[u])
                place: dict = {}
                depth = [0] * len(nodes)
                for u, (p, tag, attrs) in enumerate(nodes):
                    depth[u] = depth[p] + 1 if p >= 0 else 0
                    o = place[p] = place.get(p, len(nodes[p][2]) - 1 if p >= 0 else -1) + 1
                    r = place[p, tag] = place.get((p, tag), 0) + 1
                    rows.append((doc, number[u], number[p] if p >= 0 else None, number[last[u]] + len(nodes[last[u]][2]), o, depth[u], tag, list(attrs.items()), r))
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.string(), pa.map_(pa.string(), pa.string()), pa.int32())
            if rows:
                names = "doc_id node_id parent_id end_id ord depth name attrs rank".split()
                yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)

    text = df.select(F.col(key).cast("long").alias("doc_id"), F.to_json(F.struct("*")).alias("j"))
    nodes = text.mapInArrow(run, _ROWS)
    return nodes.withColumn("kind", F.lit("E")).withColumn("fp", fingerprint(F.lit(""))).withColumns({"key": F.col("doc_id"), "text": F.lit(None).cast("string")}).select(*NODE_COLUMNS)


def tree_from_xml(df: DataFrame, key: str, text: str, schema: str, name: str = "row") -> DataFrame:
    """A document for each row's XML text, read by Spark's own parser with a schema; what the schema does not name is left out."""
    return tree_from_struct(df.select(F.col(key), F.from_xml(text, schema).alias("x")).select(key, "x.*"), key, name)


def save_nodes(nodes: DataFrame, table: str, buckets: int) -> None:
    """A node table bucketed by document and sorted in document order: joins and groupings by document need no exchange later."""
    nodes.write.mode("overwrite").bucketBy(buckets, "doc_id").sortBy("doc_id", "node_id").saveAsTable(table)


def load_nodes(spark: SparkSession, table: str) -> DataFrame:
    return spark.table(table)
