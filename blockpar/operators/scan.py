"""Running totals in four phases: segments are summed, the sums are combined up and down a tree, and each segment adds its offset."""

import decimal
import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from blockpar.operators.order import lookup_sql, pieces, with_segment
from blockpar.plans.machine import Machine

#: Associative operators by name: the aggregate, and how two totals are joined.
OPERATORS = {
    "sum": (F.sum, lambda a, b: a + b),
    "count": (F.count, lambda a, b: a + b),
    "max": (F.max, lambda a, b: F.greatest(a, b)),
    "min": (F.min, lambda a, b: F.least(a, b)),
    "any": (F.bool_or, lambda a, b: a | b),
    "all": (F.bool_and, lambda a, b: a & b),
}


def cents(column: str) -> Column:
    """Money as whole cents, so that sums don't depend on the order of addition."""
    return F.round(F.col(column) * 100).cast("bigint")


def total_type(kind: T.DataType) -> T.DataType:
    """Totals of whole numbers are bigint, of decimals as wide as can be, of floating ones double."""
    if isinstance(kind, T.DecimalType):
        return T.DecimalType(38, kind.scale)
    return T.DoubleType() if isinstance(kind, (T.DoubleType, T.FloatType)) else T.LongType()


def running_total(df: DataFrame, value: str, mc: Machine, n: int | None = None, pos: str = "pos", name: str = "running") -> DataFrame:
    """Adds the total of `value` up to and with each row, in order of the dense `pos`. Nulls count as 0.

    One narrow sum for each piece of a segment, a number a piece on the driver, and a window inside each piece. Totals of doubles
    depend on the order of addition in their last digits; money is better as whole cents or decimals.
    """
    n = df.count() if n is None else n
    kind = total_type(df.schema[value].dataType)
    laid = with_segment(df, n, pieces(df, mc.p), pos)
    sums = {r["__seg"]: r["s"] for r in laid.groupBy("__seg").agg(F.sum(F.col(value).cast(kind)).cast(kind).alias("s")).collect()}
    zero = decimal.Decimal(0) if isinstance(kind, T.DecimalType) else kind.fromInternal(0) if isinstance(kind, T.LongType) else 0.0
    base, total = {}, zero
    for k in range(max(sums, default=-1) + 1):
        base[k] = total
        total += zero if sums.get(k) is None else sums[k]
    window = Window.partitionBy("__seg").orderBy(pos).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    own = F.coalesce(F.sum(F.col(value).cast(kind)).over(window).cast(kind), F.lit(zero).cast(kind))
    return laid.withColumn(name, (F.expr(lookup_sql(base, "__seg", kind)) + own).cast(kind)).drop("__seg")


def exclusive(df: DataFrame, value: str, mc: Machine, n: int | None = None, pos: str = "pos", name: str = "before") -> DataFrame:
    """Adds the total of `value` before each row: addresses, when values are sizes."""
    out = running_total(df, value, mc, n, pos, name)
    kind = out.schema[name].dataType
    return out.withColumn(name, (F.col(name) - F.coalesce(F.col(value).cast(kind), F.lit(0).cast(kind))).cast(kind))


def phases(df: DataFrame, value: str, mc: Machine, n: int | None = None, pos: str = "pos") -> dict[str, DataFrame]:
    """The phases one by one: local (seg, total), up (level, id, total), down (level, id, before), running. Nulls count as 0.

    The tree halves the number of totals on each level; `before` of a node is that of its parent and, for a right child, its left
    sibling's total.
    """
    n = df.count() if n is None else n
    kind = total_type(df.schema[value].dataType)
    laid = with_segment(df, n, mc.p, pos)
    item, zero = F.coalesce(F.col(value).cast(kind), F.lit(0).cast(kind)), F.lit(0).cast(kind)
    local = laid.groupBy("__seg").agg(F.sum(item).cast(kind).alias("total")).withColumnRenamed("__seg", "seg")
    all_ids = df.sparkSession.range(mc.p).select(F.col("id").cast("int").alias("seg"))
    level = all_ids.join(local, "seg", "left").select(F.col("seg").cast("bigint").alias("id"), F.coalesce("total", zero).alias("total"))
    height = math.ceil(math.log2(mc.p)) if mc.p > 1 else 0
    levels = [level]
    for _ in range(height):
        level = level.groupBy(F.floor(F.col("id") / 2).alias("id")).agg(F.sum("total").cast(kind).alias("total"))
        levels.append(level)
    up = None
    for h, t in enumerate(levels):
        t = t.select(F.lit(h).alias("level"), "id", "total")
        up = t if up is None else up.unionByName(t)
    before = levels[-1].select("id", zero.alias("before"))
    down = before.select(F.lit(height).alias("level"), "id", "before")
    for h in range(height - 1, -1, -1):
        own = levels[h]
        left = own.where("id % 2 = 0").select((F.col("id") + 1).alias("id"), F.col("total").alias("left"))
        above = before.select(F.col("id").alias("parent"), F.col("before").alias("above"))
        before = own.withColumn("parent", F.floor(F.col("id") / 2)).join(above, "parent").join(left, "id", "left")
        before = before.select("id", (F.col("above") + F.coalesce("left", zero)).cast(kind).alias("before"))
        down = down.unionByName(before.select(F.lit(h).alias("level"), "id", "before"))
    window = Window.partitionBy("__seg").orderBy(pos).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    base = before.select(F.col("id").cast("int").alias("__seg"), F.col("before").alias("__before"))
    running = laid.join(F.broadcast(base), "__seg").withColumn("running", (F.col("__before") + F.sum(item).over(window)).cast(kind))
    return {"local": local, "up": up, "down": down, "running": running.drop("__seg", "__before")}


def vector_exclusive(counts: DataFrame) -> DataFrame:
    """counts (seg, bucket, n) -> also `before`: one scan over the segments for each bucket, all at once."""
    window = Window.partitionBy("bucket").orderBy("seg").rowsBetween(Window.unboundedPreceding, -1)
    return counts.withColumn("before", F.coalesce(F.sum("n").over(window), F.lit(0)).cast("bigint"))


def running(df: DataFrame, value: str, op: str = "sum", mc: Machine | None = None, n: int | None = None, pos: str = "pos", by: str | None = None, order: tuple[str, ...] = (), name: str = "running") -> DataFrame:
    """Running results of any associative operator: over the whole order by segments, or by key, each key on its own.

    by: keys are a partition of their own each, in the given order. A single hot key is then one task's work; without `by`
    no task has more than a segment.
    """
    agg, join = OPERATORS[op]
    if by:
        window = Window.partitionBy(by).orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
        return df.withColumn(name, agg(value).over(window))
    n = df.count() if n is None else n
    laid = with_segment(df, n, pieces(df, mc.p), pos)
    totals = laid.groupBy("__seg").agg(agg(value).alias("__t"))
    # A few numbers for each task: each piece's total of all pieces before it.
    before = totals.alias("a").join(totals.alias("b"), F.col("b.__seg") < F.col("a.__seg"), "left").groupBy(F.col("a.__seg").alias("__seg"))
    before = before.agg(agg("b.__t").alias("__t") if op != "count" else F.sum("b.__t").alias("__t"))
    window = Window.partitionBy("__seg").orderBy(pos).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = laid.join(F.broadcast(before), "__seg").withColumn("__own", agg(value).over(window))
    both = F.when(F.col("__t").isNull(), F.col("__own")).when(F.col("__own").isNull(), F.col("__t")).otherwise(join(F.col("__t"), F.col("__own")))
    return out.withColumn(name, both).drop("__seg", "__t", "__own")
