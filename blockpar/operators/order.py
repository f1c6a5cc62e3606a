"""Addresses for rows: dense positions in a total order, and the segment, page and block that a position lies in."""

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from blockpar.functions.lookup import distinct_keys, located
from blockpar.plans.machine import KeySpec, Machine, literal

#: Keys that are sampled for each range.
PER_RANGE = 40


def parts_of(df: DataFrame) -> int:
    """Tasks that a shuffle of this session has."""
    return max(2, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))


def cuts(df: DataFrame, key: KeySpec, ranges: int, rows: int | None = None, seed: int = 5, besides: tuple[str, ...] = ()) -> list[tuple]:
    """At most ranges - 1 distinct keys that cut the order into ranges of about equal rows: from a sample of keys whose size follows the ranges."""
    rows = df.count() if rows is None else rows
    if rows == 0 or ranges < 2:
        return []
    share = min(1.0, 1.5 * PER_RANGE * ranges / rows)
    keys = df.select(key.struct(df, besides).alias("k"))
    # One job: what comes back is bounded by the ranges.
    sample = keys.sample(share, seed) if share < 1 else keys
    got = sample.agg(F.sort_array(F.collect_list("k"))).first()[0]
    at = sorted({len(got) * j // ranges for j in range(1, ranges)})
    return distinct_keys([tuple(got[i]) for i in at if 0 <= i < len(got)])


def coded(df: DataFrame, pivots: list[tuple], key: KeySpec, name: str, besides: tuple[str, ...] = ()) -> DataFrame:
    """Adds 2 * (pivots below the row) + (1 if it equals one), from the key alone: a retried task finds the same."""
    names = key.names(df, besides)
    if not pivots:
        return df.withColumn(name, F.lit(0))
    sql = located(pivots, [df.schema[c].dataType for c in names], names)
    if "__key" not in sql:
        return df.withColumn(name, F.expr(sql).cast("int"))
    return df.withColumn("__key", key.struct(df, besides)).withColumn(name, F.expr(sql).cast("int")).drop("__key")


def keyed_bucket(df: DataFrame, pivots: list[tuple], key: KeySpec, name: str, besides: tuple[str, ...] = ()) -> DataFrame:
    """The number of (distinct) pivots strictly below each row's key."""
    return coded(df, pivots, key, name, besides).withColumn(name, F.floor(F.col(name) / 2).cast("int"))


def offsets(counts: dict[int, int]) -> dict[int, int]:
    out, total = {}, 0
    for k in sorted(counts):
        out[k] = total
        total += counts[k]
    return out


def lookup_sql(values: dict, column: str, kind: T.DataType | None = None) -> str:
    """A small table of numbers under dense ones from 0, as one SQL expression: an array, so a look-up takes the same time at any size."""
    kind = kind or T.LongType()
    if not values:
        return f"CAST(0 AS {kind.simpleString()})"
    entries = ", ".join(literal(values.get(k, 0), kind) for k in range(max(values) + 1))
    return f"get(array({entries}), CAST({column} AS INT))"


def numbered(df: DataFrame, part: str, order: list[Column], name: str) -> DataFrame:
    """Adds positions of rows that carry the number of their range: the range's offset and the number within the range."""
    counts = {r[part]: r["count"] for r in df.groupBy(part).count().collect()}
    local = F.row_number().over(Window.partitionBy(part).orderBy(*order)) - 1
    return df.withColumn(name, (F.expr(lookup_sql(offsets(counts), part)) + local).cast("bigint"))


def with_positions(df: DataFrame, key: KeySpec, ranges: int | None = None, name: str = "pos", rows: int | None = None, pivots: list[tuple] | None = None) -> DataFrame:
    """Adds the dense position (from 0) of every row in the order.

    Ranges of keys are counted, and each row's position is its range's offset and its number within the range: no task sees
    more than a range. Only counts and cut keys pass through the driver. Equal rows get adjacent positions in any order.
    An empty table gives no rows. Rows move once. The plan reads df three times, so write it first where it is dear.
    """
    pivots = cuts(df, key, ranges or parts_of(df), rows) if pivots is None else pivots
    return numbered(keyed_bucket(df, pivots, key, "__range"), "__range", key.order(df), name).drop("__range")


def with_layout(df: DataFrame, n: int, mc: Machine, pos: str = "pos", prefix: str = "") -> DataFrame:
    """Adds seg (which processor's contiguous share), page (of m items within the segment) and block (of b items), under names with the prefix.

    Segments differ by at most one item where p does not divide n; with more processors than items some own none.
    """
    n, seg = max(1, n), f"{prefix}seg"
    first = f"((CAST({seg} AS BIGINT) * {n}L + {mc.p - 1}L) div {mc.p}L)"
    out = df.withColumn(seg, F.expr(f"CAST(({pos} * {mc.p}L) div {n}L AS INT)"))
    out = out.withColumn(f"{prefix}page", F.expr(f"CAST(({pos} - {first}) div {mc.m}L AS INT)"))
    return out.withColumn(f"{prefix}block", F.expr(f"{pos} div {mc.b}L"))


def with_segment(df: DataFrame, n: int, p: int, pos: str = "pos", name: str = "__seg") -> DataFrame:
    return df.withColumn(name, F.expr(f"CAST(({pos} * {p}L) div {max(1, n)}L AS INT)"))


def pieces(df: DataFrame, p: int) -> int:
    """Contiguous pieces that rows are worked on in: p, or a multiple of it that keeps all tasks of a shuffle busy.

    p is the model's; each of its segments is a whole number of pieces, so it never limits what the cluster does at once.
    """
    return p * max(1, -(-parts_of(df) // p))


def segment_bounds(n: int, p: int) -> list[int]:
    """The first position of each segment, and n."""
    return [-(-s * n // p) for s in range(p)] + [n]


def levels_of(p: int, d: int) -> int:
    """Levels of a tree of fan-out d over p leaves."""
    return max(1, math.ceil(math.log(p) / math.log(d) - 1e-9)) if p > 1 else 0
