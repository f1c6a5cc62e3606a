"""Packing: marked rows, scattered over the addresses, into dense ones."""

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from blockpar.operators.order import numbered, pieces, with_positions, with_segment
from blockpar.plans.machine import KeySpec, Machine


def pack(df: DataFrame, mark: Column, mc: Machine, n: int | None = None, pos: str = "pos", name: str = "packed") -> DataFrame:
    """The marked rows with dense positions in the order of their old ones: a scan over the marks, without the unmarked rows.

    A null mark is none.
    """
    n = df.count() if n is None else n
    laid = with_segment(df, n, pieces(df, mc.p), pos).where(mark)
    return numbered(laid, "__seg", [F.col(pos)], name).drop("__seg")


def by_sort(df: DataFrame, mark: Column, pos: str = "pos", name: str = "packed") -> DataFrame:
    """The same by sorting on (not marked, position): packing is no harder than sorting."""
    marked = df.withColumn("__off", ~F.coalesce(mark, F.lit(False)))
    return with_positions(marked, KeySpec.of("__off", pos, ties=()), name=name).where("NOT __off").drop("__off")
