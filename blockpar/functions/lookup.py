"""Which bucket a key falls into: the number of pivots that are strictly below it."""

import math

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

from blockpar.plans.machine import literal

#: Comparisons in one nested expression: more would outgrow one generated method.
TREE = 64


def tree(pivots: list, kind: T.DataType, key: str, low: int = 0, high: int | None = None) -> str:
    """A balanced nest of IFs, as SQL text: parsing it is far cheaper than building it from Column objects."""
    high = len(pivots) if high is None else high
    if low == high:
        return str(low)
    mid = (low + high) // 2
    return f"IF({key} <= {literal(pivots[mid], kind)}, {tree(pivots, kind, key, low, mid)}, {tree(pivots, kind, key, mid + 1, high)})"


def bucket(pivots: list, kind: T.DataType, key: str) -> Column:
    """The bucket as an int column; key is SQL text of type kind. Pivots ascend, may repeat, and are never null.

    Up to 64 pivots of a plain type: one tree. Otherwise two steps, over every so many pivots and then over the few between: a tree
    and a count, or for structs, whose comparisons are long code, two counts over constant arrays. A null key is below every
    pivot where the key is a struct; a bare null key goes to bucket 0 as well.
    """
    if not pivots:
        return F.lit(0)
    struct = isinstance(kind, T.StructType)
    if len(pivots) <= TREE and not struct:
        found = F.expr(f"CAST({tree(pivots, kind, key)} AS INT)")
    else:
        step = max(math.isqrt(len(pivots)), -(-len(pivots) // TREE))
        coarse = pivots[step - 1 :: step]
        groups = [pivots[i : i + step] for i in range(0, len(pivots), step)]
        top = f"size(filter({array(coarse, kind)}, p -> p < {key}))" if struct else tree(coarse, kind, key)
        top = f"least({top}, {len(groups) - 1})"
        inside = f"size(filter(element_at(array({', '.join(array(g, kind) for g in groups)}), {top} + 1), p -> p < {key}))"
        found = F.expr(f"CAST({top} * {step} + {inside} AS INT)")
    return found if struct else F.when(F.expr(key).isNull(), F.lit(0)).otherwise(found)


def array(values: list, kind: T.DataType) -> str:
    return "array(" + ", ".join(literal(v, kind) for v in values) + ")"


#: Pivots of equal beginnings that are compared one by one; more are told apart by their next column first.
ALIKE = 8
#: Different values of a column in one tree; of more, blocks are told apart by a tree and looked through.
WIDEST = 512


def located(pivots: list[tuple], kinds: list[T.DataType], columns: list[str], whole: str = "__key") -> str:
    """SQL for 2 * (number of pivots below the row) + (1 if the row equals one); pivots are distinct and ascend, nulls first.

    Rows are told apart by comparing the first column in a tree, which is compiled. Only rows that tie with a pivot there look at
    the columns behind it, in a struct of all of them called `whole`, so it costs little to have all columns in the order.
    """
    return _located(list(enumerate(pivots)), kinds, [f"`{c}`" for c in columns], 0, whole) if pivots else "0"


def _located(pv: list[tuple[int, tuple]], kinds: list[T.DataType], columns: list[str], at: int, whole: str) -> str:
    if at == len(columns):
        return str(2 * pv[0][0] + 1)
    groups: list[list] = []
    for i, p in pv:
        if groups and _same(groups[-1][0][1][at], p[at]):
            groups[-1].append((i, p))
        else:
            groups.append([(i, p)])
    null = groups.pop(0) if groups[0][0][1][at] is None else None
    below = 2 * pv[0][0] if null is None else 2 * (null[-1][0] + 1)
    column = columns[at]

    def one_by_one(group: list) -> str:
        kind = T.StructType([T.StructField(f"c{j}", k) for j, k in enumerate(kinds)])
        return f"aggregate({array([p for _, p in group], kind)}, {2 * group[0][0]}, (n, p) -> n + IF(p < {whole}, 2, IF(p = {whole}, 1, 0)))"

    def tied(group: list) -> str:
        if at + 1 == len(columns) or len(group) > ALIKE:
            return _located(group, kinds, columns, at + 1, whole)
        return one_by_one(group)

    def nest(lo: int, hi: int) -> str:
        if lo == hi:
            return str(below if lo == 0 else 2 * (groups[lo - 1][-1][0] + 1))
        mid = (lo + hi) // 2
        value = literal(groups[mid][0][1][at], kinds[at])
        return f"IF({column} < {value}, {nest(lo, mid)}, IF({column} = {value}, {tied(groups[mid])}, {nest(mid + 1, hi)}))"

    def blocks(lo: int, hi: int, size: int) -> str:
        if hi - lo <= size:
            return one_by_one([p for g in groups[lo:hi] for p in g])
        mid = lo + max(size, (hi - lo) // 2 // size * size)
        return f"IF({column} < {literal(groups[mid][0][1][at], kinds[at])}, {blocks(lo, mid, size)}, {blocks(mid, hi, size)})"

    found = nest(0, len(groups)) if len(groups) <= WIDEST else blocks(0, len(groups), -(-len(groups) // (WIDEST // 2)))
    return f"IF({column} IS NULL, {2 * pv[0][0] if null is None else tied(null)}, {found})"


def _same(a: object, b: object) -> bool:
    return a == b or (a is None and b is None) or (a != a and b != b)


def distinct_keys(keys: list[tuple]) -> list[tuple]:
    """Neighbours that differ, of keys in order."""
    return [k for i, k in enumerate(keys) if not i or not all(_same(x, y) for x, y in zip(k, keys[i - 1]))]
