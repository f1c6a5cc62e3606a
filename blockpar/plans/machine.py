"""The machine that costs are counted on, and the total order that every method sorts by."""

import datetime
import decimal
import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: How processors may touch one block at the same time.
ACCESS = ("crcw", "crew", "erew")


@dataclass(frozen=True)
class Machine:
    """p processors with a cache of m items each, moved in blocks of b items. A model for counting, not a setting of the cluster."""

    p: int = 16
    m: int = 1024
    b: int = 16
    access: str = "crew"

    def __post_init__(self) -> None:
        if min(self.p, self.m, self.b) < 1 or self.m < self.b:
            raise ValueError("need p, m, b of at least 1, and a cache of at least a block")
        if self.access not in ACCESS:
            raise ValueError(f"access is one of {ACCESS}")


def literal(value: object, kind: T.DataType) -> str:
    """A value as SQL text of exactly that type."""
    name = kind.simpleString()
    if value is None:
        return f"CAST(NULL AS {name})"
    if isinstance(kind, T.StructType):
        return "named_struct(" + ", ".join(f"'{f.name}', {literal(v, f.dataType)}" for f, v in zip(kind.fields, value)) + ")"
    if isinstance(kind, T.ArrayType):
        return f"CAST(array({', '.join(literal(v, kind.elementType) for v in value)}) AS {name})"
    # One literal each where SQL has one of just that type: fewer nodes to plan than a cast.
    if isinstance(kind, T.LongType) and value > -(2**63):
        return f"{value}L" if value >= 0 else f"(-{-value}L)"
    if isinstance(kind, T.IntegerType) and value > -(2**31):
        return str(int(value))
    if isinstance(kind, T.DoubleType) and math.isfinite(value):
        return f"{float(value)!r}D" if not math.copysign(1, value) < 0 else f"(-{-float(value)!r}D)"
    if isinstance(kind, T.TimestampNTZType) and isinstance(value, datetime.datetime):
        return f"TIMESTAMP_NTZ'{value}'"
    if isinstance(kind, (T.DoubleType, T.FloatType)):
        word = repr(float(value)) if math.isfinite(value) else {True: "NaN"}.get(value != value, "Infinity" if value > 0 else "-Infinity")
        return f"CAST('{word}' AS {name})"
    if isinstance(kind, T.StringType):
        plain = str(value)
        if plain.isascii() and plain.isprintable() and "'" not in plain and "\\" not in plain:
            return f"'{plain}'"
        return "CAST(unhex('" + plain.encode().hex() + "') AS STRING)"
    if isinstance(kind, T.BinaryType):
        return f"unhex('{bytes(value).hex()}')"
    if isinstance(kind, T.BooleanType):
        return str(bool(value)).lower()
    if isinstance(kind, (T.TimestampType, T.TimestampNTZType, T.DateType)):
        return f"CAST('{value}' AS {name})"
    if isinstance(kind, T.DayTimeIntervalType) and isinstance(value, datetime.timedelta):
        return f"make_dt_interval(0, 0, 0, CAST('{decimal.Decimal(value // datetime.timedelta(microseconds=1)) / 1_000_000}' AS DECIMAL(18,6)))"
    return f"CAST('{value}' AS {name})"


@dataclass(frozen=True)
class KeySpec:
    """Ascending order by columns, then by tie-breaking ones: nulls first, NaN last, -0.0 equal to 0.0.

    Without ties, all other columns break them: only rows that are equal throughout may then tie.
    """

    columns: tuple[str, ...]
    ties: tuple[str, ...] | None = None

    @staticmethod
    def of(*columns: str, ties: tuple[str, ...] | None = None) -> "KeySpec":
        return KeySpec(tuple(columns), ties)

    def names(self, df: DataFrame, besides: tuple[str, ...] = ()) -> list[str]:
        """All columns of the order, checked to exist and to be of types that have one."""
        rest = self.ties if self.ties is not None else tuple(c for c in df.columns if c not in self.columns and c not in besides)
        out = []
        for c in (*self.columns, *rest):
            kind = df.schema[c].dataType
            if orderable(kind):
                out.append(c)
            elif c in self.columns:
                raise TypeError(f"column {c} of type {kind.simpleString()} has no order")
        return out

    def order(self, df: DataFrame, besides: tuple[str, ...] = ()) -> list[Column]:
        return [F.col(c).asc_nulls_first() for c in self.names(df, besides)]

    def kind(self, df: DataFrame, besides: tuple[str, ...] = ()) -> T.StructType:
        return T.StructType([T.StructField(f"c{i}", df.schema[c].dataType) for i, c in enumerate(self.names(df, besides))])

    def sql(self, df: DataFrame, besides: tuple[str, ...] = ()) -> str:
        """The key as one struct, which compares field by field."""
        return "named_struct(" + ", ".join(f"'c{i}', `{c}`" for i, c in enumerate(self.names(df, besides))) + ")"

    def struct(self, df: DataFrame, besides: tuple[str, ...] = ()) -> Column:
        return F.expr(self.sql(df, besides))


def orderable(kind: T.DataType) -> bool:
    if isinstance(kind, (T.MapType, T.VariantType, T.CalendarIntervalType)):
        return False
    if isinstance(kind, T.ArrayType):
        return orderable(kind.elementType)
    if isinstance(kind, T.StructType):
        return all(orderable(f.dataType) for f in kind.fields)
    return True


def log(x: float, base: float = 2.0) -> float:
    """Logarithm guarded from below at 1, as all bounds use it."""
    return max(1.0, math.log(x) / math.log(base)) if x > 0 and base > 1 else 1.0
