"""Skeletons of values over whole forests, and the numbering of value classes.

A value's skeleton is the closure of its nodes under lowest common ancestors in the binary tree of first children and
next siblings. In document order the common ancestors of neighbours suffice, so that two sorted passes build all
skeletons at once. Ancestors are found on the ordinals of a node and its ancestors, without a table of pointers.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from treequery.operators.forest import PLACE


def with_paths(nodes: DataFrame, depth: int) -> DataFrame:
    """Adds `path`, the ordinals from below the root down to the node; a round for each level."""
    out = nodes.where("parent_id IS NULL").withColumn("path", F.array().cast("array<long>"))
    level = out
    for _ in range(depth):
        up = level.select("doc_id", F.col("node_id").alias("parent_id"), F.col("path").alias("above"))
        level = nodes.join(up, ["doc_id", "parent_id"]).withColumn("path", F.concat("above", F.array("ord"))).select(*out.columns)
        out = out.unionByName(level)
    return out


def lca(u: Column, v: Column) -> Column:
    """Lowest common ancestor in the binary tree, as ordinals: the shorter path if it leads to the other, else the common part
    and the smaller of the first ordinals that differ."""
    short = F.least(F.size(u), F.size(v))
    same = F.aggregate(
        F.sequence(F.lit(1), F.greatest(short, F.lit(1))),
        F.struct(F.lit(0).alias("n"), F.lit(True).alias("on")),
        lambda a, i: F.struct(
            F.when(a["on"] & (i <= short) & (F.get(u, i - 1) == F.get(v, i - 1)), a["n"] + 1).otherwise(a["n"]).alias("n"),
            (a["on"] & (i <= short) & F.coalesce(F.get(u, i - 1) == F.get(v, i - 1), F.lit(False))).alias("on"),
        ),
    )["n"]
    shorter = F.when(F.size(u) <= F.size(v), u).otherwise(v)
    return F.when(same == short, shorter).otherwise(F.concat(F.slice(u, 1, same), F.array(F.least(F.get(u, same), F.get(v, same)))))


def skeletons(placed: DataFrame) -> DataFrame:
    """(doc_id, fp, path, up, own): each node of each value's skeleton, its parent there (null at the top), and whether it has the value.

    placed: a node table with paths. One exchange by document and value, two sorts, no rounds.
    """
    group = ["doc_id", "fp"]
    w = Window.partitionBy(*group).orderBy("path")
    members = placed.select(*group, "path")
    before = F.lag("path").over(w)
    joints = members.select(*group, F.when(before.isNotNull(), lca(before, F.col("path"))).alias("path")).where("path IS NOT NULL")
    closure = members.withColumn("own", F.lit(1)).unionByName(joints.withColumn("own", F.lit(0))).groupBy(*group, "path").agg((F.max("own") == 1).alias("own"))
    up = F.when(F.lag("path").over(w).isNotNull(), lca(F.lag("path").over(w), F.col("path")))
    return closure.select(*group, "path", up.alias("up"), "own")


def class_numbers(nodes: DataFrame, scope: str = "forest") -> DataFrame:
    """Adds `class`, a number for each value, consecutive in no particular order (scope: one numbering for all, or for each document).

    Values are numbered within hash ranges, and a range's numbers start behind those of the ranges before it, so that no task
    sees all values.
    """
    keys = ["doc_id", "fp"] if scope == "doc" else ["fp"]
    values = nodes.select(*keys).distinct().withColumn("part", F.pmod(F.xxhash64("fp"), F.lit(1024)))
    family = ["doc_id", "part"] if scope == "doc" else ["part"]
    inside = values.withColumn("i", F.row_number().over(Window.partitionBy(*family).orderBy("fp")))
    counts = values.groupBy(*family).agg(F.count("*").alias("c"))
    over = Window.partitionBy("doc_id").orderBy("part") if scope == "doc" else Window.orderBy("part")
    ahead = counts.select(*family, (F.sum("c").over(over) - F.col("c")).alias("before"))  # 1024 rows at most, for each document
    numbered = inside.join(ahead, family).select(*keys, (F.col("before") + F.col("i")).alias("class"))
    return nodes.join(numbered, keys)


def with_links(nodes: DataFrame) -> DataFrame:
    """Adds the binary tree's links: first_child_id, next_id, prev_id."""
    w = Window.partitionBy("doc_id", "parent_id").orderBy("ord")
    linked = nodes.select(*nodes.columns, F.when(F.col("parent_id").isNotNull(), F.lead("node_id").over(w)).alias("next_id"), F.when(F.col("parent_id").isNotNull(), F.lag("node_id").over(w)).alias("prev_id"))
    first = nodes.where("parent_id IS NOT NULL").groupBy("doc_id", F.col("parent_id").alias("node_id")).agg(F.min("node_id").alias("first_child_id"))
    return linked.join(first, PLACE, "left")
