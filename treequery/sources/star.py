"""Trees from relational tables: each row an element, its columns attributes, foreign keys the nesting.

The node table (one row for each element or text node; attributes folded into a map, their numbers kept free):
  doc_id, node_id (preorder), parent_id (null at the root), end_id (last number below), ord (place among
  siblings, attributes first), depth, kind (E or T), name, attrs, fp (fingerprint of the string value), key
  (natural key of the row), rank (1-based place among siblings of its name), text (of a text node; else null)
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treequery.functions.joins import merge_join
from treequery.functions.running import running

NODE_COLUMNS = ("doc_id", "node_id", "parent_id", "end_id", "ord", "depth", "kind", "name", "attrs", "fp", "key", "rank", "text")
LONGEST_PLAIN = 64
NUMBER = "decimal(38,6)"


def canonical(df: DataFrame, column: str) -> Column:
    """One text form for each value: integers plain, doubles as decimals without trailing zeros, timestamps in full."""
    kind = dict(df.dtypes)[column]
    c = F.col(column)
    if kind in ("double", "float") or kind.startswith("decimal"):
        text = c.cast("decimal(38,6)").cast("string")
        return F.regexp_replace(F.regexp_replace(text, r"(\.\d*?)0+$", "$1"), r"\.$", "")
    if kind in ("timestamp", "timestamp_ntz"):
        return F.date_format(c, "yyyy-MM-dd HH:mm:ss")
    return c.cast("string")


def numeric(text: Column) -> Column:
    """The numeric reading of a text, null where there is none."""
    return F.trim(text).try_cast(NUMBER)


def fingerprint(text: Column) -> Column:
    """Equal for equal texts; a short text stands for itself, a long one for its length and digest, and its number if it is one."""
    digest = F.concat(F.lit("#"), F.length(text).cast("string"), F.lit("#"), F.sha2(text, 256))
    return F.when(F.length(text) <= LONGEST_PLAIN, F.concat(F.lit("="), text)).otherwise(F.concat(digest, F.coalesce(F.concat(F.lit("#"), numeric(text).cast("string")), F.lit(""))))


def fingerprint_number(fp: Column) -> Column:
    """The numeric reading of the text that a fingerprint stands for."""
    return F.when(fp.startswith("="), numeric(F.substring(fp, 2, 1 << 30))).otherwise(F.get(F.split(fp, "#"), F.lit(3)).try_cast(NUMBER))


@dataclass
class Level:
    """name of the elements; rows; key columns; (parent level, columns that hold its key); order among siblings; columns to keep as attributes."""

    name: str
    rows: DataFrame
    key: list[str]
    parent: tuple[str, list[str]] | None = None
    order: list[str] = field(default_factory=list)
    attrs: list[str] = field(default_factory=list)


def tree_from_star(levels: list[Level], root: str | None = None) -> DataFrame:
    """Levels in the order of siblings of one parent, parents before children. Each row of the first level is a document,
    or, with `root`, a child of one element of that name."""
    by_name = {x.name: x for x in levels}
    frames: dict[str, DataFrame] = {}
    for at, x in enumerate(levels):
        kept = F.map_filter(F.create_map(*(y for a in x.attrs for y in (F.lit(a), canonical(x.rows, a)))), lambda _, v: v.isNotNull()) if x.attrs else F.create_map().cast("map<string,string>")
        parent = [F.col(c).cast("long").alias(f"p{i}") for i, c in enumerate(x.parent[1])] if x.parent else [F.lit(0).cast("long").alias("p0")] if root else []
        whole = [F.col(c) for c in (x.order or x.key)]
        own = x.rows.select(*(F.col(c).cast("long").alias(f"k{i}") for i, c in enumerate(x.key)), *parent, kept.alias("attrs"), F.struct(*whole).alias("sort"))
        own = own.withColumn("n_attrs", F.size("attrs").cast("long")).withColumn("type_rank", F.lit(at))
        frames[x.name] = own
    children = {x.name: [y for y in levels if y.parent and y.parent[0] == x.name] for x in levels}
    sizes: dict[str, DataFrame] = {}

    def sized(x: Level) -> DataFrame:
        """Rows with the number of nodes in their subtree."""
        if x.name in sizes:
            return sizes[x.name]
        df = frames[x.name].withColumn("size", 1 + F.col("n_attrs"))
        keys = [f"k{i}" for i in range(len(x.key))]
        for child in children[x.name]:
            parents = [f"p{i}" for i in range(len(child.parent[1]))]
            total = sized(child).groupBy(*parents).agg(F.sum("size").alias("below"))
            total = total.select(*(F.col(p).alias(k) for p, k in zip(parents, keys, strict=True)), "below")
            df = merge_join(df, total, keys, "left").withColumn("size", F.col("size") + F.coalesce("below", F.lit(0))).drop("below")
        sizes[x.name] = df
        return df

    def placed(group: list[Level], parents: list[str]) -> dict[str, DataFrame]:
        """Siblings in order: nodes before each, place, place among those of its name."""
        alone = len(group) == 1
        out = {}
        for x in group:
            df = sized(x)
            if not parents:
                out[x.name] = df.withColumn("before", F.lit(0).cast("long")).withColumn("rank", F.lit(1))
                continue
            lead = (x.order or x.key)[0]
            held_by = [F.col(c) for c in x.parent[1]] if x.parent else []
            out[x.name] = running(df, parents, [F.col("sort")], F.col("sort").getField(lead), x.rows, held_by, F.col(lead))
        if not alone:
            ahead = None
            for x in group:
                if ahead is not None:
                    out[x.name] = merge_join(out[x.name], ahead, parents, "left").withColumn("before", F.col("before") + F.coalesce("ahead", F.lit(0)))
                    out[x.name] = out[x.name].withColumn("earlier", F.coalesce("earlier", F.lit(0))).drop("ahead")
                else:
                    out[x.name] = out[x.name].withColumn("earlier", F.lit(0).cast("long"))
                own = sized(x).groupBy(*parents).agg(F.sum("size").alias("ahead"), F.count("*").alias("earlier"))
                ahead = own if ahead is None else ahead.unionByName(own).groupBy(*parents).agg(F.sum("ahead").alias("ahead"), F.sum("earlier").alias("earlier"))
        else:
            x = group[0]
            out[x.name] = out[x.name].withColumn("earlier", F.lit(0).cast("long"))
        return out

    nodes: list[DataFrame] = []

    def emit(x: Level, df: DataFrame) -> None:
        nodes.append(
            df.select(
                "doc_id", "node_id", "parent_id", (F.col("node_id") + F.col("size") - 1).alias("end_id"), F.col("ord").cast("long").alias("ord"), "depth",
                F.lit("E").alias("kind"), F.lit(x.name).alias("name"), "attrs", fingerprint(F.lit("")).alias("fp"), F.col("k0").alias("key"), F.col("rank").cast("int").alias("rank"),
                F.lit(None).cast("string").alias("text"),
            )
        )
        keys = [f"k{i}" for i in range(len(x.key))]
        if not children[x.name]:
            return
        group = children[x.name]
        parents = [f"p{i}" for i in range(len(keys))]
        for name, kids in placed(group, parents).items():
            up = df.select(*(F.col(k).alias(p) for k, p in zip(keys, parents, strict=True)), "doc_id", F.col("node_id").alias("parent_id"), F.col("n_attrs").alias("up_attrs"), (F.col("depth") + 1).alias("depth"))
            joined = merge_join(kids, up, parents)
            joined = joined.withColumn("node_id", F.col("parent_id") + 1 + F.col("up_attrs") + F.col("before")).withColumn("ord", F.col("up_attrs") + F.col("earlier") + F.col("rank") - 1)
            emit(by_name[name], joined)

    top = [x for x in levels if x.parent is None]
    if root is None:
        for x in top:
            df = sized(x).withColumn("doc_id", F.col("k0")).withColumn("node_id", F.lit(0).cast("long")).withColumn("parent_id", F.lit(None).cast("long"))
            emit(x, df.withColumn("ord", F.lit(0)).withColumn("depth", F.lit(0)).withColumn("rank", F.lit(1)))
    else:
        total = None
        for x in top:
            one = sized(x).agg(F.coalesce(F.sum("size"), F.lit(0)).alias("s"))
            total = one if total is None else total.union(one)
        size = total.agg(F.sum("s").alias("s")).select((F.col("s") + 1).alias("size"))
        nodes.append(
            size.select(
                F.lit(0).cast("long").alias("doc_id"), F.lit(0).cast("long").alias("node_id"), F.lit(None).cast("long").alias("parent_id"), (F.col("size") - 1).alias("end_id"),
                F.lit(0).cast("long").alias("ord"), F.lit(0).alias("depth"), F.lit("E").alias("kind"), F.lit(root).alias("name"),
                F.create_map().cast("map<string,string>").alias("attrs"), fingerprint(F.lit("")).alias("fp"), F.lit(0).cast("long").alias("key"), F.lit(1).alias("rank"),
                F.lit(None).cast("string").alias("text"),
            )
        )
        for name, df in placed(top, ["p0"]).items():
            df = df.withColumn("doc_id", F.lit(0).cast("long")).withColumn("parent_id", F.lit(0).cast("long")).withColumn("node_id", 1 + F.col("before"))
            emit(by_name[name], df.withColumn("ord", F.col("earlier") + F.col("rank") - 1).withColumn("depth", F.lit(1)))
    out = nodes[0]
    for other in nodes[1:]:
        out = out.unionByName(other)
    return out.select(*NODE_COLUMNS)
