"""Places and running sums in groups of any size."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from treequery.functions.joins import merge_join

GROUP = 1 << 20  #: rows of a group that one task sums
CHUNKS = 256  #: at most so many chunks of a group


def _as_number(df: DataFrame, column: Column) -> Column:
    """A number that rises (not always strictly) with the column."""
    kind = df.select(column.alias("c")).dtypes[0][1]
    if kind == "string":
        return F.conv(F.rpad(F.hex(F.substring(column.cast("binary"), 1, 6)), 12, "0"), 16, 10).cast("double")
    return column.cast("double")


def _borders(keys: DataFrame, family: list[Column], lead: Column) -> list[float]:
    """Values of the leading sort column that part the largest groups into chunks; none where each group is small."""
    rows = keys.count()
    if rows <= GROUP:
        return []
    if family and (keys.groupBy(*family).count().agg(F.max("count")).first()[0] or 0) <= GROUP:
        return []
    n = min(CHUNKS, -(-rows // GROUP) * 2)
    found = keys.agg(F.percentile_approx(_as_number(keys, lead), [i / n for i in range(1, n)], 100 * n).alias("q")).first()["q"]
    return sorted(set(found or []))


def _chunk(x: Column, borders: list[float], first: int = 0) -> Column:
    """How many borders lie below x, by halving."""
    if not borders:
        return F.lit(first)
    k = len(borders) // 2
    return F.when(x <= borders[k], _chunk(x, borders[:k], first)).otherwise(_chunk(x, borders[k + 1 :], first + k + 1))


def running(df: DataFrame, family: list[str], sort: list[Column], lead: Column, keys: DataFrame, key_family: list[Column], key_lead: Column) -> DataFrame:
    """Adds `before` (the sum of `size` ahead) and `rank` (from 1) in each group.

    lead: the leading sort column. keys: the rows that the frame stems from, from where they are cheap to read, with the columns
    key_family and key_lead that stand for family and lead. Groups beyond GROUP rows are parted into chunks at quantiles of the lead (nulls come
    first): sums run within a chunk, and the chunks' totals, at most CHUNKS + 1 for a group, over the group.
    """
    borders = _borders(keys, key_family, key_lead)
    if not borders:
        w = Window.partitionBy(*family).orderBy(*sort)
        return df.withColumn("rank", F.row_number().over(w)).withColumn("before", F.sum("size").over(w.rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("size"))
    chunked = df.withColumn("_chunk", F.coalesce(F.when(lead.isNull(), F.lit(-1)), _chunk(_as_number(df, lead), borders)))
    w = Window.partitionBy(*family, "_chunk").orderBy(*sort)
    inside = chunked.withColumn("rank", F.row_number().over(w)).withColumn("before", F.sum("size").over(w.rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("size"))
    totals = chunked.groupBy(*family, "_chunk").agg(F.sum("size").alias("s"), F.count("*").alias("c"))
    over = Window.partitionBy(*family).orderBy("_chunk")
    ahead = totals.select(*family, "_chunk", (F.sum("s").over(over) - F.col("s")).alias("_s0"), (F.sum("c").over(over) - F.col("c")).alias("_c0"))
    joined = merge_join(inside, ahead, [*family, "_chunk"])
    return joined.withColumns({"before": F.col("before") + F.col("_s0"), "rank": (F.col("rank") + F.col("_c0")).cast("int")}).drop("_chunk", "_s0", "_c0")
