"""Streams: windows over events, a running record for each user, and queries on documents as they arrive."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from treequery.functions.shipping import ship
from treequery.functions.staging import fresh_folder
from treequery.operators.forest import Forest
from treequery.sources.texts import web_tree


def stream_of(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table's files as a stream."""
    schema = spark.read.parquet(f"{sf_dir}/{name}.parquet").schema
    return spark.readStream.schema(schema).parquet(f"{sf_dir}/{name}.parquet*")


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All that a stream yields for the files that are there, written to the shared folder and read back."""
    spark = stream.sparkSession
    out = fresh_folder(spark)
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", fresh_folder(spark)).trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").option("path", out).start().awaitTermination()
    else:  # the last batch has the whole result
        writer.foreachBatch(lambda df, _: df.write.mode("overwrite").parquet(out)).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def _marked(events: DataFrame, late: str | None) -> DataFrame:
    """With a watermark on `ts`, which has to be a point in time, where one is asked for."""
    if not (events.isStreaming and late):
        return events
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def tumbling(events: DataFrame, width: str = "1 day", late: str | None = "1 hour") -> DataFrame:
    """Events of each type in each window; with `late`, what comes later than `late` behind the watermark is dropped in append mode."""
    return _marked(events, late).groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, width: str = "7 days", step: str = "1 day", late: str | None = "1 hour") -> DataFrame:
    return _marked(events, late).groupBy(F.window("ts", width, step).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str | None = "1 hour") -> DataFrame:
    return _marked(events, late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def without_repeats(events: DataFrame, late: str | None = "1 hour") -> DataFrame:
    """One row for each event_id; on a stream, of those that come within the watermark."""
    return _marked(events, late).dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming and late else events.dropDuplicates(["event_id"])


def records(events: DataFrame, forget: str | None = None) -> DataFrame:
    """Events above all earlier ones of their user: the top-down pass of prev* in order of arrival, one number of state a user.

    forget: drop a user's state after so long without events ("2 hours"); none by default.
    """
    ship(events.sparkSession)
    span = pd.Timedelta(forget) if forget else None

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        best = state.get[0] if state.exists else None
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        earlier = rows["value"].cummax().shift(1)
        if best is not None:
            earlier = earlier.fillna(best).clip(lower=best)
        top = rows["value"].max()
        if not pd.isna(top):
            state.update((float(top if best is None else max(best, top)),))
        if span is not None:
            state.setTimeoutDuration(int(span.total_seconds() * 1000))
        kept = rows[earlier.isna() | (rows["value"] > earlier)]
        yield kept[["event_id", "user_id", "value"]]

    timeout = GroupStateTimeout.ProcessingTimeTimeout if forget else GroupStateTimeout.NoTimeout
    return events.groupBy("user_id").applyInPandasWithState(run, "event_id long, user_id long, value double", "best double", "append", timeout)


def matching_pages(pages: DataFrame, query: str, out: str, checkpoint: str, unescape: bool = True):
    """A running query that writes the page_id of each page with a node that satisfies `query`; pages are whole documents, so no state is kept."""

    def batch(df: DataFrame, _: int) -> None:
        Forest(web_tree(df, unescape)).staged().select(query).select(F.col("doc_id").alias("page_id")).distinct().write.mode("append").parquet(out)

    return pages.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
