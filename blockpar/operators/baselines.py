"""What the methods are compared with: Spark's own sort, one processor, the small sort, brute force, and sketches."""

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from blockpar.operators.order import lookup_sql, offsets
from blockpar.plans import cost
from blockpar.plans.machine import KeySpec, Machine
from blockpar.sources.io import written


def range_shuffle_sort(df: DataFrame, key: KeySpec, parts: int | None = None) -> DataFrame:
    """Sample, shuffle by ranges, sort locally: what every message-passing sort comes to, here by Spark's own operators."""
    return df.orderBy(*key.order(df))


def serial_scan(df: DataFrame, value: str, order: str) -> DataFrame:
    """One processor: a window over everything. For small tables only."""
    return df.withColumn("running", F.sum(value).over(Window.orderBy(order).rowsBetween(Window.unboundedPreceding, Window.currentRow)).cast("bigint"))


def serial_sort(df: DataFrame, key: KeySpec, name: str = "sorted") -> DataFrame:
    """One processor: one partition, sorted with spilling. For small tables only."""
    return df.coalesce(1).withColumn(name, (F.row_number().over(Window.orderBy(*key.order(df))) - 1).cast("bigint"))


def small_sort(df: DataFrame, key: KeySpec, most: int = 10_000) -> list:
    """At most so many items, ordered and read."""
    got = df.orderBy(*key.order(df)).limit(most + 1).collect()
    if len(got) > most:
        raise ValueError(f"more than {most} rows")
    return got


def sketch_pivots(df: DataFrame, column: str, count: int, accuracy: int = 10_000) -> list:
    """Approximate quantiles in one pass: pivots without samples that are kept."""
    share = [j / (count + 1) for j in range(1, count + 1)]
    return df.agg(F.percentile_approx(column, share, accuracy)).first()[0] or []


def pram_cost(n: int, mc: Machine, algorithm: str) -> float:
    """Every access of the shared-memory algorithm counted as a transfer."""
    return cost.pram(n, mc.p, algorithm)


def range_shuffle_positions(df: DataFrame, key: KeySpec, name: str = "pos") -> DataFrame:
    """Positions from Spark's own sort: the sorted table is written, its partitions are counted, and rows are numbered where they lie."""
    mask = (1 << 33) - 1
    placed = range_shuffle_sort(df, key).withColumn("__id", F.monotonically_increasing_id())
    placed = written(placed, "sorted").withColumn("__part", F.expr("CAST(shiftright(__id, 33) AS INT)"))
    sizes = {r["__part"]: r["count"] for r in placed.groupBy("__part").count().collect()}
    return placed.withColumn(name, (F.expr(lookup_sql(offsets(sizes), "__part")) + F.col("__id").bitwiseAND(F.lit(mask))).cast("bigint")).drop("__id", "__part")
