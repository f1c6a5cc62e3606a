"""Multiway partitioning around sorted pivots: counts by segment and bucket, one scan for each bucket, and an address for every row."""

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from blockpar.functions.lookup import bucket
from blockpar.operators.order import lookup_sql, offsets, pieces, with_segment
from blockpar.operators.scan import vector_exclusive
from blockpar.plans.machine import KeySpec, Machine, literal

#: Segment and bucket counts that are broadcast at most.
BROADCAST_COUNTS = 1_000_000
#: Those that pass through the driver at most.
DRIVER_COUNTS = 10_000


def bucketed(df: DataFrame, column: str, pivots: list, name: str = "bucket") -> DataFrame:
    """Adds bucket (under the given name): the number of pivots strictly below the key. The first is everything up to the first pivot, the last all above the last one."""
    kind = df.schema[column].dataType
    return df.withColumn(name, bucket(sorted(pivots), kind, f"`{column}`"))


def local_counts(laid: DataFrame) -> DataFrame:
    return laid.groupBy("seg", "bucket").agg(F.count("*").alias("n"))


def by_pivots(df: DataFrame, column: str, pivots: list, mc: Machine, n: int | None = None, pos: str = "pos", name: str = "bucket", to: str = "dest") -> DataFrame:
    """Adds bucket and dest, the row's address after partitioning; rows of a bucket keep their order.

    dest = rows of earlier buckets + rows of this bucket in earlier segments + earlier ones in the own segment. Counting the segments' buckets
    gives the sizes too; the rows themselves are shuffled once, by segment and bucket. Columns of df that are called like the new ones are replaced.
    """
    n = df.count() if n is None else n
    laid = with_segment(bucketed(df, column, pivots, "__bucket"), n, pieces(df, mc.p), pos)
    counts = laid.groupBy(F.col("__seg").alias("seg"), F.col("__bucket").alias("bucket")).agg(F.count("*").alias("n"))
    rows = pieces(df, mc.p) * (len(pivots) + 1)
    if rows <= DRIVER_COUNTS:  # a small table of numbers: added up here, and looked up by row
        base, total = {}, 0
        for r in sorted(counts.collect(), key=lambda r: (r["bucket"], r["seg"])):
            base[r["seg"] * (len(pivots) + 1) + r["bucket"]] = total
            total += r["n"]
        laid = laid.withColumn("__base", F.expr(lookup_sql(base, f"(__seg * {len(pivots) + 1} + __bucket)")))
    else:
        sizes = counts.groupBy("bucket").agg(F.sum("n").alias("n"))
        earlier = {r["bucket"]: r["n"] for r in sizes.collect()}
        before = vector_exclusive(counts).select(F.col("seg").alias("__seg"), F.col("bucket").alias("__bucket"), (F.col("before") + F.expr(lookup_sql(offsets(earlier), "bucket"))).alias("__base"))
        laid = laid.join(F.broadcast(before) if rows <= BROADCAST_COUNTS else before, ["__seg", "__bucket"])
    local = F.row_number().over(Window.partitionBy("__seg", "__bucket").orderBy(pos)) - 1
    out = laid.withColumn(to, (F.col("__base") + local).cast("bigint")).withColumn(name, F.col("__bucket"))
    return out.drop("__seg", "__bucket", "__base")


def bucket_sizes(df: DataFrame, column: str, pivots: list) -> DataFrame:
    """(bucket, size) of all buckets, empty ones too."""
    found = bucketed(df, column, pivots).groupBy("bucket").agg(F.count("*").alias("size"))
    ids = df.sparkSession.range(len(pivots) + 1).select(F.col("id").cast("int").alias("bucket"))
    return ids.join(found, "bucket", "left").select("bucket", F.coalesce("size", F.lit(0)).cast("bigint").alias("size"))


def around(df: DataFrame, key: KeySpec, pivot: object, kind: T.DataType | None = None, sql: str | None = None) -> tuple[DataFrame, tuple[int, int, int]]:
    """Two-way partition: rows with side (0: at most the pivot, 1: above), and how many are less, equal and greater."""
    kind, sql = kind or key.kind(df), sql or key.sql(df)
    p = literal(pivot, kind)
    row = df.agg(F.expr(f"count_if({sql} < {p})"), F.expr(f"count_if({sql} = {p})"), F.expr(f"count_if({sql} > {p})")).first()
    return df.withColumn("side", F.expr(f"IF({sql} <= {p}, 0, 1)")), (row[0], row[1], row[2])
