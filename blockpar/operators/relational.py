"""Operators around the methods: joins by range and as of a time, exact histograms, global ranks, top k by threshold."""

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from blockpar.functions.lookup import bucket, distinct_keys
from blockpar.operators import cascade_sort, select
from blockpar.operators.order import coded, cuts, keyed_bucket, parts_of, with_positions
from blockpar.plans.machine import KeySpec, Machine


def join(left: DataFrame, right: DataFrame, on, how: str = "inner", strategy: str | None = None) -> DataFrame:
    """An equi-join; strategy broadcast, shuffle_hash or merge is a hint, and none leaves it to the optimizer."""
    if strategy not in (None, "broadcast", "shuffle_hash", "merge"):
        raise ValueError("strategy is broadcast, shuffle_hash or merge")
    return left.join(right.hint(strategy) if strategy else right, on, how)


def range_join(points: DataFrame, ranges: DataFrame, point: str, low: str, high: str, parts: int = 64) -> DataFrame:
    """Every point with every range that holds it (low <= point < high): both fall into buckets of the points' order, which are joined by equality.

    A range is copied to the buckets that it meets; cut keys come from a sample of the points. Null ends hold nothing.
    """
    cut = [k[0] for k in cuts(points.select(point).where(F.col(point).isNotNull()), KeySpec.of(point, ties=()), parts)]
    kind = points.schema[point].dataType
    left = points.withColumn("__b", bucket(cut, kind, f"`{point}`"))
    spans = ranges.where(F.col(low) < F.col(high)).withColumn("__b", F.explode(F.sequence(bucket(cut, kind, f"CAST(`{low}` AS {kind.simpleString()})"), bucket(cut, kind, f"CAST(`{high}` AS {kind.simpleString()})"))))
    return left.join(spans, "__b").where((F.col(low) <= F.col(point)) & (F.col(point) < F.col(high))).drop("__b")


def asof_join(left: DataFrame, right: DataFrame, time: str, right_time: str, by: str, right_by: str, value: str) -> DataFrame:
    """Each left row with the value of the latest right row of its key at or before its time; null if there is none.

    One union and one window for each key, without any join; of several right rows at one time the largest value counts.
    """
    marked = left.withColumn("__v", F.lit(None).cast(right.schema[value].dataType)).withColumn("__left", F.lit(1))
    other = right.select(*(F.col(right_by).alias(c) if c == by else F.col(right_time).alias(c) if c == time else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns), F.col(value).alias("__v"), F.lit(0).alias("__left"))
    window = Window.partitionBy(by).orderBy(time, "__left", "__v").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = marked.unionByName(other).withColumn(value, F.last("__v", ignorenulls=True).over(window))
    return out.where("__left = 1").drop("__v", "__left")


def equi_depth(df: DataFrame, column: str, d: int) -> DataFrame:
    """(bucket, low, high, size): an exact histogram of d buckets of equal rows, by selection; equal values stay in one bucket, nulls in none."""
    keyed = df.select(column).where(F.col(column).isNotNull())
    n = keyed.count()
    if not n:
        return df.sparkSession.createDataFrame([], f"bucket int, low {df.schema[column].dataType.simpleString()}, high {df.schema[column].dataType.simpleString()}, size bigint")
    ranks = sorted({max(1, -(-n * j // d)) for j in range(1, d)})
    got = select.many(keyed, KeySpec.of(column, ties=()), ranks).keys if ranks else {}
    pivots = [k[0] for k in distinct_keys([got[r] for r in ranks])]
    found = keyed.withColumn("bucket", bucket(pivots, df.schema[column].dataType, f"`{column}`"))
    return found.groupBy("bucket").agg(F.min(column).alias("low"), F.max(column).alias("high"), F.count("*").alias("size"))


def global_rank(df: DataFrame, key: KeySpec, name: str = "rank") -> DataFrame:
    """row_number over the whole table without a window over the whole table."""
    return with_positions(df, key, name=name).withColumn(name, F.col(name) + 1)


def top_k(df: DataFrame, key: KeySpec, k: int, ordered_most: int = 100_000) -> DataFrame:
    """The k smallest rows: the optimizer's own top k up to a limit, beyond it a filter by the selected k-th key."""
    if k <= ordered_most:
        return df.orderBy(*key.order(df)).limit(k)
    n = df.count()
    if k >= n:
        return df
    last = select.many(df, key, [k]).keys[k]
    return coded(df, [last], key, "__code").where("__code <= 1").drop("__code")


def ordered_join(left: DataFrame, right: DataFrame, on: str, mc: Machine) -> DataFrame:
    """An equi-join in the merge sort's order: the left keys are merged into order, every so many of them cut it into ranges of equal rows, and
    the ranges of both sides are merged. A key that fills several ranges by itself is one range."""
    keys = left.select(on).where(F.col(on).isNotNull())
    placed = cascade_sort.sort(keys, KeySpec.of(on, ties=()), mc, pipelined=False, name="__pos")
    size = max(1, -(-keys.count() // parts_of(left)))
    cut = distinct_keys([(r[on],) for r in placed.where((F.col("__pos") + 1) % size == 0).orderBy("__pos").select(on).collect()])  # one for each range
    a, b = (keyed_bucket(x, cut, KeySpec.of(on, ties=()), "__range") for x in (left, right))
    return a.join(b.hint("merge"), ["__range", on]).drop("__range")


def sampled_by_key(df: DataFrame, key: str, share: float) -> DataFrame:
    """The rows whose key's hash falls into the share: the same ones in every run, and all rows of a key or none. Null keys are none."""
    most = int(share * 2**60)
    return df.where(F.conv(F.substring(F.md5(F.col(key).cast("string")), 1, 15), 16, 10).cast("bigint") < most)


def in_order(table: DataFrame, name: str) -> DataFrame:
    """Adds each row's place in a table just read from Parquet: the file, and the row in it. Numbers by task would depend on how the files are read."""
    return table.withColumn(name, F.struct("_metadata.file_path", "_metadata.row_index"))


def first_least(column: str, by: str, place: str) -> Column:
    """An aggregate: the column where `by` is least, and of several such rows the first in the table. Rows without either don't count."""
    both = F.col(column).isNotNull() & F.col(by).isNotNull()
    return F.min_by(column, F.when(both, F.struct(by, place)))
