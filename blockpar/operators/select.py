"""Exact selection by rank: the faithful rounds of medians, and a wide strategy of a few passes for any number of ranks at once."""

from bisect import bisect_left
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from blockpar.functions.lookup import distinct_keys
from blockpar.operators.order import coded, cuts, with_segment
from blockpar.plans.machine import KeySpec, Machine
from blockpar.sources.io import drop_written, written

#: Candidates that are few enough to be ordered and read at once.
SMALL = 20_000
#: Pivots of one wide round, and pivots for each rank at least.
WIDE, PER_RANK = 60, 2


@dataclass
class Found:
    """The keys at the ranks that were asked for, and what each round counted: (round, n, less, equal, greater)."""

    keys: dict[int, tuple]
    trace: list[tuple[int, int, int, int, int]] = field(default_factory=list)


def checked(ks: list[int], n: int) -> None:
    for k in ks:
        if not 1 <= k <= n:
            raise ValueError(f"rank {k} is not in 1..{n}")


def flat(df: DataFrame, key: KeySpec, besides: tuple[str, ...] = ()) -> tuple[DataFrame, KeySpec]:
    """The key's columns alone, as c0, c1, ...: nothing else is read."""
    names = key.names(df, besides)
    return df.select(*(F.col(c).alias(f"c{i}") for i, c in enumerate(names))), KeySpec(tuple(f"c{i}" for i in range(len(names))), ())


def in_order(df: DataFrame) -> list[tuple]:
    """All rows, ordered in one job; for few."""
    return [tuple(k) for k in df.agg(F.sort_array(F.collect_list(F.struct(*df.columns)))).first()[0]]


def segment_medians(df: DataFrame, key: KeySpec, seg: str = "seg") -> DataFrame:
    """(seg, k, n): each segment's lower median, the item of rank ceil(n / 2)."""
    w = Window.partitionBy(seg)
    keyed = df.select(seg, key.struct(df, (seg,)).alias("k"))
    numbered = keyed.withColumn("rn", F.row_number().over(w.orderBy(F.col("k").asc_nulls_first()))).withColumn("n", F.count("*").over(w))
    return numbered.where(F.col("rn") == F.ceil(F.col("n") / 2)).select(seg, "k", "n")


def middle(medians: list[tuple[tuple, int]]) -> tuple:
    """The weighted lower median of (median, items of its segment), in order: a quarter of all items at least is on either side of it."""
    total, at = sum(n for _, n in medians), 0
    for k, n in medians:
        at += n
        if 2 * at >= total:
            return k
    return medians[-1][0]


def rounds(df: DataFrame, key: KeySpec, k: int, mc: Machine, pos: str | None = None, small: int = SMALL) -> Found:
    """The k-th smallest by medians of segments: partition around the weighted median of the p medians, keep the side that holds rank k.

    Three counts a round (less, equal, greater), so equal keys end the search. With `pos`, the dense addresses, each processor keeps its
    contiguous segment and what is left of it, and medians are weighted by that; without, segments are made by a hash of the
    key: any cut serves the argument. Candidates are written whenever they have halved, so each round reads geometrically less.
    From `small` candidates on the same rounds run on the driver.
    """
    n = df.count()
    checked([k], n)
    here, whole = flat(df, key, (pos,) if pos else ())
    if pos:
        names = key.names(df, (pos,))
        here = with_segment(df.select(*(F.col(c).alias(f"c{i}") for i, c in enumerate(names)), F.col(pos).alias("__pos")), n, mc.p, "__pos").drop("__pos")
    else:
        here = here.withColumn("__seg", F.pmod(F.xxhash64(*here.columns), F.lit(mc.p)).cast("int"))
    aside, held, size, rank, trace = ("__seg",), None, n, k, []
    while n > max(mc.p, 2, small):
        medians = segment_medians(here, whole, "__seg").select("k", "n")
        pivot = middle([(tuple(r["k"]), r["n"]) for r in medians.orderBy(F.col("k").asc_nulls_first()).collect()])
        found = coded(here, [pivot], whole, "__code", aside)
        row = found.groupBy(F.col("__code").alias("c")).count().collect()
        less, equal, greater = (sum(r["count"] for r in row if r["c"] == c) for c in (0, 1, 2))
        trace.append((len(trace) + 1, n, less, equal, greater))
        if less < rank <= less + equal:
            if held is not None:
                drop_written(held)
            return Found({k: pivot}, trace)
        below = rank <= less
        here = found.where(F.col("__code") == (0 if below else 2)).drop("__code")
        n, rank = (less, rank) if below else (greater, rank - less - equal)
        if 2 * n <= size:
            after = written(here, "candidates")
            if held is not None:
                drop_written(held)
            here, held, size = after, after, n
    got = in_order(here.select(*whole.columns, "__seg"))
    if held is not None:
        drop_written(held)
    return Found({k: on_driver(got, rank, mc, trace)}, trace)


def on_driver(ordered: list[tuple], rank: int, mc: Machine, trace: list) -> tuple:
    """The remaining rounds over few candidates (columns and segment, in order), by their places in the order; at most p are taken outright."""
    places = distinct_keys([x[:-1] for x in ordered])
    number, at = [], -1
    for i, x in enumerate(ordered):
        at += i == 0 or not distinct_keys([ordered[i - 1][:-1], x[:-1]])[1:] == []
        number.append(at)
    lo, hi = 0, len(ordered)
    while hi - lo > max(mc.p, 2):
        by: dict[int, list[int]] = {}
        for i in range(lo, hi):
            by.setdefault(ordered[i][-1], []).append(number[i])
        pivot = middle(sorted((v[(len(v) - 1) // 2], len(v)) for v in by.values()))
        less, most = bisect_left(number, pivot), bisect_left(number, pivot + 1)
        trace.append((len(trace) + 1, hi - lo, max(less, lo) - lo, most - less, hi - most))
        if rank <= less - lo:
            hi = less
        elif rank <= most - lo:
            return places[pivot]
        else:
            rank, lo = rank - (most - lo), most
    return places[number[lo + rank - 1]]


def many(df: DataFrame, key: KeySpec, ks: list[int], small: int = SMALL, besides: tuple[str, ...] = (), rows: int | None = None) -> Found:
    """The keys of all given ranks in a few passes, without any shuffle of rows.

    Each pass counts the rows between pivots that were sampled from the intervals still open, and those equal to a pivot, for all ranks at once;
    each rank keeps the one interval that holds it. What is left is written when it has halved, and when the open
    intervals hold at most `small` rows together, those are ordered and read.
    """
    here, whole = flat(df, key, besides)
    n = here.count() if rows is None else rows
    ks = sorted(set(ks))
    checked(ks, n)
    found: dict[int, tuple] = {}
    trace: list[tuple[int, int, int, int, int]] = []
    held, size, total, turn = None, n, n, 0
    open_ = [(0, n, ks)] if ks else []  # (rows before the interval, rows in it, ranks in it), in order; `here` holds these rows only
    befores: list[tuple] | None = None  # the pivots between the intervals
    while open_ and total > small:
        # A sample of the candidates serves all intervals: larger ones get more pivots. The old pivots keep them apart.
        sampled = cuts(here, whole, max(WIDE, PER_RANK * len(ks)), total, seed=5 + turn)
        pivots = in_spark_order(here, {*sampled, *(befores or [])}) if befores else sampled
        placed = coded(here, pivots, whole, "__code")
        counts = {r["__code"]: r["count"] for r in placed.groupBy("__code").count().collect()}
        # Intervals hold all rows of `here`, and none lies across an old pivot: their rows follow each other in the order of codes.
        starts, left = iter(open_), []
        before, m, ranks = next(starts)
        at = 0
        for c in sorted(counts):
            if at >= m:
                before, m, ranks = next(starts)
                at = 0
            inside = [k for k in ranks if before + at < k <= before + at + counts[c]]
            if inside and c % 2:
                found |= {k: pivots[c // 2] for k in inside}
            elif inside:
                left.append((c, before + at, counts[c], inside))
            at += counts[c]
        kept = sum(x[2] for x in left)
        trace.append((len(trace) + 1, total, 0, total - kept, kept))
        here = placed.where(F.col("__code").isin([x[0] for x in left])).drop("__code")
        open_ = [x[1:] for x in left]
        befores = [pivots[j] for x in left for j in (x[0] // 2 - 1, x[0] // 2) if 0 <= j < len(pivots)]
        total, turn = kept, turn + 1
        if left and 2 * total <= size:
            after = written(here, "candidates")
            if held is not None:
                drop_written(held)
            here, held, size = after, after, total
    if open_:
        got, at = in_order(here), 0
        for before, m, ranks in open_:
            found |= {k: got[at + k - before - 1] for k in ranks}
            at += m
    if held is not None:
        drop_written(held)
    return Found(found, trace)


def in_spark_order(df: DataFrame, keys: set[tuple]) -> list[tuple]:
    """Distinct keys in Spark's order, which knows where nulls and NaN go."""
    return distinct_keys(in_order(df.sparkSession.createDataFrame(list(keys), df.schema)))


def kth(df: DataFrame, key: KeySpec, k: int, mc: Machine, strategy: str = "wide", besides: tuple[str, ...] = ()) -> DataFrame:
    """One row: k and the key columns of the k-th smallest row (from 1). strategy: "wide" (a few passes) or "rounds" (the medians)."""
    if strategy not in ("wide", "rounds"):
        raise ValueError("strategy is wide or rounds")
    got = many(df, key, [k], besides=besides) if strategy == "wide" else rounds(df, key, k, mc)
    return as_rows(df, key, got, besides)


def as_rows(df: DataFrame, key: KeySpec, found: Found, besides: tuple[str, ...] = ()) -> DataFrame:
    """(k, the key's columns) of what was found."""
    names = key.names(df, besides)
    schema = "k bigint, " + ", ".join(f"`{c}` {df.schema[c].dataType.simpleString()}" for c in names)
    return df.sparkSession.createDataFrame([(k, *v) for k, v in sorted(found.keys.items())], schema)
