"""Streams of events: windows with watermarks, running totals by key with state, and sorted runs written once for each batch."""

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from blockpar.sources.io import read_stream, shared_folder

EVENTS = T.StructType(
    [
        T.StructField("event_id", T.LongType()),
        T.StructField("ts", T.TimestampNTZType()),
        T.StructField("user_id", T.LongType()),
        T.StructField("event_type", T.StringType()),
        T.StructField("value", T.DoubleType()),
        T.StructField("props", T.StringType()),
    ]
)


def events(spark: SparkSession, folder: str) -> DataFrame:
    """The events as a stream, with ts as a timestamp (in UTC): watermarks take no timestamp without a zone."""
    stream = read_stream(spark, folder, "events", EVENTS)
    return stream.withColumn("ts", F.convert_timezone(F.lit("UTC"), F.current_timezone(), F.col("ts")).cast("timestamp")).withColumn("cents", F.round(F.col("value") * 100).cast("bigint"))


def tumbling(stream: DataFrame, every: str = "1 day", late: str = "2 hours") -> DataFrame:
    w = F.window("ts", every)
    return stream.withWatermark("ts", late).groupBy(w, "event_type").agg(F.count("*").alias("n"), F.sum("cents").alias("cents"))


def sliding(stream: DataFrame, length: str = "2 days", step: str = "1 day", late: str = "2 hours") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.window("ts", length, step)).agg(F.count("*").alias("n"))


def sessions(stream: DataFrame, gap: str = "6 hours", late: str = "2 hours") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))


def deduplicated(stream: DataFrame, late: str = "2 hours") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def with_static(stream: DataFrame, static: DataFrame, on: str) -> DataFrame:
    """Each event with the static table's row of its key; the table is read afresh for each batch."""
    return stream.join(static, on)


def within(left: DataFrame, right: DataFrame, by: str, span: str = "6 hours", late: str = "2 hours") -> DataFrame:
    """(by, event, other): pairs of events of two streams and one key, the other one at most `span` before. Watermarks let old state go."""
    a = left.withWatermark("ts", late).select(F.col(by), F.col("event_id").alias("event"), F.col("ts").alias("at"))
    b = right.withWatermark("ts", late).select(F.col(by).alias("__by"), F.col("event_id").alias("other"), F.col("ts").alias("since"))
    return a.join(b, F.expr(f"{by} = __by AND since <= at AND since >= at - INTERVAL {span}")).select(by, "event", "other")


def running_by_key(stream: DataFrame) -> DataFrame:
    """(event_id, user_id, running): the total of each user up to each event. State is one number a user, and rows of a batch are ordered by time."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        total = state.get[0] if state.exists else 0
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        running = rows["cents"].fillna(0).astype("int64").cumsum() + total
        if len(running):
            state.update((int(running.iloc[-1]),))
        yield pd.DataFrame({"event_id": rows["event_id"].to_numpy(), "user_id": key[0], "running": running.to_numpy()})

    grouped = stream.select("user_id", "event_id", "ts", "cents").groupBy("user_id")
    return grouped.applyInPandasWithState(step, "event_id bigint, user_id bigint, running bigint", "total bigint", "append", GroupStateTimeout.NoTimeout)


def finished(df: DataFrame, mode: str) -> DataFrame:
    """Runs a stream over what is there and returns the rows that it wrote, as a table in the shared folder.

    Append goes straight to files, each batch once; the other modes replace what they wrote before.
    """
    spark = df.sparkSession
    at = f"{shared_folder(spark).rstrip('/')}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        q = df.writeStream.format("parquet").option("path", f"{at}/out").option("checkpointLocation", f"{at}/state").outputMode(mode).trigger(availableNow=True).start()
    else:
        schema = df.schema

        def keep(batch: DataFrame, _: int) -> None:
            batch.write.mode("overwrite").parquet(f"{at}/out")

        spark.createDataFrame([], schema).write.parquet(f"{at}/out")
        q = df.writeStream.foreachBatch(keep).option("checkpointLocation", f"{at}/state").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{at}/out")


def sorted_runs(stream: DataFrame, path: str, *columns: str | Column) -> None:
    """Each batch as one sorted run in a folder named by its number: written again, a batch replaces itself.

    A run's files hold ranges of the order and follow each other by their names, so no task sorts more than a range.
    """

    def run(batch: DataFrame, number: int) -> None:
        batch.repartitionByRange(*columns).sortWithinPartitions(*columns).write.mode("overwrite").parquet(f"{path}/run={number}")

    q = stream.writeStream.foreachBatch(run).option("checkpointLocation", f"{path}-state").trigger(availableNow=True).start()
    q.awaitTermination()


def read_runs(spark: SparkSession, path: str, name: str = "at") -> DataFrame:
    """The rows of all sorted runs with their place (from 0) in their run: the place in the file, after the run's files before it.

    Places are those in the files, whichever tasks read them: large files are read in several pieces, and the largest pieces first.
    """
    rows = spark.read.parquet(path).select("*", F.col("_metadata.file_name").alias("__file"), F.col("_metadata.row_index").alias("__row"))
    sizes = rows.groupBy("run", "__file").agg(F.count("*").alias("__n"))  # one row for each file
    before = Window.partitionBy("run").orderBy("__file").rowsBetween(Window.unboundedPreceding, -1)
    first = sizes.select("run", "__file", F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__first"))
    return rows.join(F.broadcast(first), ["run", "__file"]).withColumn(name, F.col("__first") + F.col("__row")).drop("__file", "__row", "__first")
