"""Tables in and out: files of the usual formats, streams of files, sorted and bucketed output, and tables that cut a lineage."""

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

FORMATS = ("parquet", "csv", "json", "orc", "text")


def read_table(spark: SparkSession, folder: str, name: str, kind: str = "parquet", schema: T.StructType | None = None, **options: str) -> DataFrame:
    """A table of the folder. Formats without a schema of their own should be given one: inference reads everything twice."""
    if kind not in FORMATS:
        raise ValueError(f"kind is one of {FORMATS}")
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema is not None else reader).format(kind).load(f"{folder}/{name}.{kind}")


def read_stream(spark: SparkSession, folder: str, name: str, schema: T.StructType, files_at_once: int = 1) -> DataFrame:
    """The table's file as a stream; streams take no schema from files."""
    return spark.readStream.schema(schema).option("pathGlobFilter", f"{name}.parquet").option("maxFilesPerTrigger", files_at_once).parquet(folder)


def write_sorted(df: DataFrame, path: str, *columns: str, ranges: int = 8, kind: str = "parquet", mode: str = "errorifexists") -> None:
    """One shuffle by ranges of the columns, sorted files: later reads skip row groups by their bounds."""
    df.repartitionByRange(ranges, *columns).sortWithinPartitions(*columns).write.mode(mode).format(kind).save(path)


def write_bucketed(df: DataFrame, table: str, *columns: str, buckets: int = 8, mode: str = "errorifexists") -> None:
    """A table whose joins and groups on the columns need no shuffle."""
    df.write.mode(mode).bucketBy(buckets, *columns).sortBy(*columns).saveAsTable(table)


def write_nowhere(df: DataFrame) -> None:
    """Runs the whole plan and keeps nothing: for timing."""
    df.write.format("noop").mode("overwrite").save()


def shared_folder(spark: SparkSession) -> str:
    """Where all executors can read what any wrote: the session's spark.checkpoint.dir. Only a local session without one gets a folder of its own."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        there = spark.sparkContext._jsc.sc().getCheckpointDir()
        at = there.get() if there.isDefined() else None
    if not at:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="blockpar-"))
        at = spark.sparkContext._jsc.sc().getCheckpointDir().get()
    return at


def written(df: DataFrame, name: str) -> DataFrame:
    """The rows as a table in the shared folder: it cuts the lineage and outlives any executor."""
    path = f"{shared_folder(df.sparkSession).rstrip('/')}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def drop_written(df: DataFrame) -> None:
    """Deletes the files of a table that `written` made."""
    spark = df.sparkSession
    for at in {os.path.dirname(f) for f in df.inputFiles()}:
        path = spark._jvm.org.apache.hadoop.fs.Path(at)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
