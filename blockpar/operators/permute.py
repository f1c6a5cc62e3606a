"""Permuting: rows to the addresses that they name."""

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from blockpar.operators.order import parts_of
from blockpar.plans.cost import perm_lower
from blockpar.plans.machine import Machine, log


def strategy(n: int, mc: Machine) -> str:
    """The cheaper of moving each item by itself and of sorting by address, in modelled transfers."""
    return "move" if n / mc.p <= n / (mc.p * mc.b) * log(n / mc.b, mc.m / mc.b) else "sort"


def apply(df: DataFrame, dest: str, mc: Machine, n: int | None = None, parts: int | None = None, how: str | None = None, part: str = "part", at: str = "ordinal") -> DataFrame:
    """The rows, moved once to the range that holds their address, in order there; also part, the range's number, and ordinal, the place in it.

    Range i holds the addresses from i * size up to (i + 1) * size, with size = ceil(n / parts): that follows from the address alone. how
    "move": each item goes to its address and is there; its place is what the address says. "sort": the range is sorted
    by address and places are counted. By default the cheaper one on the machine. For a permutation both give the same.
    """
    n = df.count() if n is None else n
    parts = parts or parts_of(df)
    size = max(1, -(-n // parts))
    how = how or strategy(n, mc)
    if how not in ("move", "sort"):
        raise ValueError("how is move or sort")
    ranged = df.withColumn("__part", F.expr(f"CAST({dest} div {size}L AS INT)"))
    if how == "move":
        out = ranged.repartitionById(parts, "__part").sortWithinPartitions(dest).withColumn("__at", F.expr(f"{dest} % {size}L").cast("bigint"))
    else:
        out = ranged.withColumn("__at", (F.row_number().over(Window.partitionBy("__part").orderBy(dest)) - 1).cast("bigint"))
    return out.withColumn(part, F.col("__part")).withColumn(at, F.col("__at")).drop("__part", "__at")


def inverse(df: DataFrame, source: str, dest: str) -> DataFrame:
    """The permutation that undoes one: where each address came from."""
    return df.withColumn("__at", F.col(source)).withColumn(source, F.col(dest)).withColumn(dest, F.col("__at")).drop("__at")


def is_permutation(df: DataFrame, dest: str) -> DataFrame:
    """(n, distinct, least, most, valid): whether the addresses are 0 to n - 1, each once."""
    out = df.agg(F.count("*").alias("n"), F.countDistinct(dest).alias("distinct"), F.min(dest).cast("bigint").alias("least"), F.max(dest).cast("bigint").alias("most"))
    return out.withColumn("valid", (F.col("n") == F.col("distinct")) & ((F.col("n") == 0) | ((F.col("least") == 0) & (F.col("most") == F.col("n") - 1))))


def lower_bound(n: int, mc: Machine) -> float:
    return perm_lower(n, mc.p, mc.m, mc.b)
