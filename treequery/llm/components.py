"""Connected components of a graph given as edges."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treequery.llm.common import release, stage

FEW = 1 << 20  #: edges that one task joins
HELD = 1 << 18  #: edges that a task reads before it joins them


def stars(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(least node, node) for all other nodes of each component of the edges."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    u, v = at[: len(a)], at[len(a) :]
    part = np.arange(len(nodes))
    while len(u):
        p, q = part[u], part[v]
        np.minimum.at(part, np.maximum(p, q), np.minimum(p, q))
        while True:
            up = part[part]
            if np.array_equal(up, part):
                break
            part = up
        apart = part[u] != part[v]
        u, v = u[apart], v[apart]
    others = np.flatnonzero(part != np.arange(len(nodes)))
    return nodes[part[others]], nodes[others]


def _rows(edges: np.ndarray, names: tuple[str, str]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(x)) for x in edges], names=list(names))


def _joined(batches: Iterator[pa.RecordBatch], most: int) -> Iterator[np.ndarray]:
    """Edges of a task as stars; more than `most` of them come in several pieces, each joined in itself."""
    own = np.empty((2, 0), np.int64)
    held: list[np.ndarray] = []
    size = 0
    for batch in batches:
        edges = np.stack([batch.column(c).to_numpy() for c in ("a", "b")])
        held.append(edges)
        size += edges.shape[1]
        if size >= HELD:
            own, held, size = np.stack(stars(*np.concatenate([own, *held], 1))), [], 0
            if own.shape[1] > most:
                yield own
                own = own[:, :0]
    yield np.stack(stars(*np.concatenate([own, *held], 1)))
    release()


def components(edges: DataFrame, few: int = FEW) -> DataFrame:
    """(a, b) -> written table (node, component): the smallest node that can be reached. Nodes without an edge are absent.

    One task joins up to `few` edges. Of more, each task makes stars of its own; where these are still more, they go to
    all tasks in rounds.
    """

    def sent(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for own in _joined(batches, HELD):
            yield _rows(own, ("a", "b"))

    def named(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for own in _joined(batches, few):
            least = np.unique(own[0])
            yield _rows(np.concatenate([own[::-1], np.stack([least, least])], 1), ("node", "component"))

    # written before they are joined: one Python worker on another's rows in a task would double the workers of an executor
    made = stage(edges.where("a <> b").select("a", "b"))
    if made.count() > few:
        made = stage(made.mapInArrow(sent, "a long, b long"))
        if made.count() > few:
            return _by_rounds(made)
    return stage(made.coalesce(1).mapInArrow(named, "node long, component long"))


def _by_rounds(edges: DataFrame) -> DataFrame:
    """Each round takes the smallest label among neighbours, then the label of that label; a round's labels are
    written, so that nothing depends on earlier executors. Sums and minima combine before each shuffle.
    """
    both = stage(edges.select("a", "b").union(edges.select("b", "a")).distinct())
    labels = stage(both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("node"), F.least("a", "m").alias("component")))
    while True:
        near = both.join(labels.withColumnRenamed("node", "b"), "b").groupBy("a").agg(F.min("component").alias("m"))
        least = labels.join(near.withColumnRenamed("a", "node"), "node").select("node", "component", F.least("component", "m").alias("c"))
        jump = labels.select(F.col("node").alias("c"), F.col("component").alias("j"))
        new = stage(least.join(jump, "c", "left").select("node", F.least("c", F.coalesce("j", "c")).alias("component"), F.col("component").alias("old")))
        changed = new.where("component <> old").limit(1).count()
        labels = new.select("node", "component")
        if not changed:
            return labels
