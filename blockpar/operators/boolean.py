"""The logical or of many bits, which inputs are critical for a function, and how far an input's influence has spread."""

import itertools
from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockpar.operators.order import with_layout
from blockpar.plans.machine import Machine


def any_of(df: DataFrame, bit: str, by: str | None = None) -> DataFrame:
    """One row, or one for each value of `by`: whether any bit is set. Null bits count as unset."""
    value = F.coalesce(F.bool_or(F.coalesce(F.col(bit), F.lit(False))), F.lit(False)).alias("any")
    return df.groupBy(by).agg(value) if by else df.agg(value)


def any_tree(df: DataFrame, bit: str, mc: Machine, n: int | None = None, pos: str = "pos") -> DataFrame:
    """(round, id, value): blocks first, then pairs of results until one is left: the rounds that the lower bound speaks of."""
    n = df.count() if n is None else n
    level = with_layout(df, n, mc, pos).groupBy(F.col("block").alias("id")).agg(F.bool_or(F.coalesce(F.col(bit), F.lit(False))).alias("value"))
    out, width, t = level.select(F.lit(0).alias("round"), "id", "value"), max(1, -(-n // mc.b)), 0
    while width > 1:
        level = level.groupBy(F.floor(F.col("id") / 2).alias("id")).agg(F.bool_or("value").alias("value"))
        width, t = -(-width // 2), t + 1
        out = out.unionByName(level.select(F.lit(t).alias("round"), "id", "value"))
    return out


def is_critical(f: Callable[[Sequence[bool]], bool], bits: Sequence[bool]) -> bool:
    """Whether flipping any one bit changes f."""
    bits = list(bits)
    return all(f(bits) != f([b != (i == k) for i, b in enumerate(bits)]) for k in range(len(bits)))


def critical_inputs(f: Callable[[Sequence[bool]], bool], n: int) -> list[tuple[bool, ...]]:
    return [x for x in itertools.product((False, True), repeat=n) if is_critical(f, x)]


def tournament(bits: Sequence[bool], b: int) -> list[dict]:
    """The or of bits on a machine of any number of processors: the contents of blocks and states of processors after each round.

    Blocks hold b bits. In each round processor i reads a block and writes its or into the next level's block.
    """
    blocks = {("x", i): tuple(bits[i * b : (i + 1) * b]) for i in range(-(-len(bits) // b))}
    states: dict = {}
    trace = [{"blocks": dict(blocks), "states": dict(states)}]
    width, level = len(blocks), 0
    names = sorted(blocks)
    while width > 1 or level == 0:
        values = []
        for i, name in enumerate(names):
            states[(level, i)] = any(blocks[name])
            values.append(states[(level, i)])
        level += 1
        names = []
        for i in range(0, len(values), 2):
            name = (f"l{level}", i // 2)
            blocks[name] = tuple(values[i : i + 2])
            names.append(name)
        width = len(names)
        trace.append({"blocks": dict(blocks), "states": dict(states)})
    return trace


def influence(run: Callable[[Sequence[bool]], list[dict]], bits: Sequence[bool]) -> list[tuple[int, int]]:
    """(most inputs that affect one processor, most that affect one block) after each round, by running on every one-bit change."""
    bits = list(bits)
    base = run(bits)
    others = [run([x != (i == k) for i, x in enumerate(bits)]) for k in range(len(bits))]
    out = []
    for t, now in enumerate(base):
        most = []
        for part in ("states", "blocks"):
            names = set(now[part]).union(*(o[t][part] for o in others))
            most.append(max((sum(o[t][part].get(x) != now[part].get(x) for o in others) for x in names), default=0))
        out.append((most[0], most[1]))
    return out


def conflicts(writers: dict[int, int], affects: Callable[[int, int], set[int]]) -> list[tuple[int, int]]:
    """Pairs of inputs that would make two processors write one block in one round, though neither affects the other: there must be none.

    writers: which processor an input causes to write; affects(processor, input): what affects that processor when that input is flipped.
    """
    out = []
    for i, j in itertools.combinations(sorted(writers), 2):
        p, q = writers[i], writers[j]
        if p != q and i not in affects(q, j) and j not in affects(p, i):
            out.append((i, j))
    return out
