"""Connected components of a large graph by alternating large and small stars, each round a table in the shared folder."""

from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockpar.llm.common import drop_written, written


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """Every node links neighbours to the smallest node around it: the larger neighbours (large) or the smaller ones and itself."""
    both = edges.select("a", "b")
    if large:
        both = both.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    else:
        both = both.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
    out = both.join(least, "a")
    if large:
        out = out.where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    else:
        out = out.select(F.col("b").alias("a"), F.col("m").alias("b")).union(least.select("a", F.col("m").alias("b")))
    return out.where("a != b").distinct()


def components(edges: DataFrame) -> DataFrame:
    """edges (a, b), of any order, repeated or looped -> (node, root): the smallest node of its component, roots included.

    No node's neighbours are ever gathered in one row, so a hub with millions of them is only a skewed key. The number of
    rounds grows with the logarithm of the longest path. No edges give no rows.
    """
    edges = edges.where("a != b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    edges = written(edges, "edges")
    while True:
        # Done when every node has one edge, to a node that has none of its own: stars around their smallest nodes.
        twice = edges.groupBy("a").count().where("count > 1").select("a")
        chained = edges.join(edges.select(F.col("a").alias("b")), "b", "left_semi").select("a")
        if not twice.unionByName(chained).take(1):
            break
        after = written(_star(_star(edges, True), False), "edges")
        drop_written(edges)
        edges = after
    roots = edges.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct()
    return edges.select(F.col("a").alias("node"), F.col("b").alias("root")).union(roots)


#: Members of a bucket that are compared in one task. Larger buckets are dealt to several tasks.
HOT = 8192


def dealt(members: DataFrame, most: int = HOT) -> DataFrame:
    """members (k, n, ...), n the size of the row's bucket -> also part: any two members of a bucket have a part in common.

    A bucket of up to `most` members is one part. A larger one is cut into shares by a hash of k, and each pair of shares is a part
    of up to 2 * most members, so no task ever holds more than that, however many members a bucket has.
    """
    shares = F.ceil(F.col("n") / most).cast("bigint")
    mine = F.pmod(F.xxhash64("k"), F.col("__shares"))
    others = F.transform(F.sequence(F.lit(0).cast("bigint"), F.col("__shares") - 1), lambda j: F.least(j, F.col("__mine")) * F.col("__shares") + F.greatest(j, F.col("__mine")))
    cut = members.withColumn("__shares", shares).withColumn("__mine", mine)
    return cut.withColumn("part", F.explode(F.when(F.col("__shares") == 1, F.array(F.lit(0).cast("bigint"))).otherwise(others))).drop("__shares", "__mine")


def buckets(batches, by: int = 2):
    """Sorted batches whose first columns (`by` of them) name a bucket -> (table, first and last row of a bucket) for buckets of two rows or more.

    Only what may still go on is held: one bucket, and the batch that it ends in.
    """
    held: list[pa.RecordBatch] = []
    for b in chain(batches, [None]):
        if b is not None:
            if not b.num_rows:
                continue
            held.append(b)
            first, last = held[0], b
            if all(first.column(i)[0].equals(last.column(i)[-1]) for i in range(by)):
                continue
        if not held:
            continue
        whole = pa.Table.from_batches(held).combine_chunks()
        new = np.zeros(max(0, whole.num_rows - 1), dtype=bool)
        for i in range(by):
            x = np.asarray(whole.column(i))
            new |= x[1:] != x[:-1]
        cut = np.flatnonzero(new) + 1
        end = whole.num_rows if b is None else int(cut[-1])
        bounds = np.concatenate([[0], cut[cut < end], [end]])
        held = [] if b is None else whole.slice(end).to_batches()
        for s in np.flatnonzero(np.diff(bounds) > 1).tolist():
            yield whole, int(bounds[s]), int(bounds[s + 1])


def runs(batches):
    """Sorted batches -> (table, 0, rows): whole buckets, as many at once as a batch ends."""
    last = None
    for table, lo, hi in buckets(batches, 2):
        if last is not None and last[0] is table:
            last = (table, last[1], hi)
            continue
        if last is not None:
            yield last
        last = (table, lo, hi)
    if last is not None:
        yield last


def bounds(table: pa.Table, lo: int, hi: int) -> tuple[np.ndarray, np.ndarray]:
    """(first row, rows) of each bucket, named by the first two columns, from row lo to row hi; first rows count from lo."""
    x, y = (np.asarray(table.column(i))[lo:hi] for i in (0, 1))
    start = np.flatnonzero(np.append(True, (x[1:] != x[:-1]) | (y[1:] != y[:-1])))
    return start, np.diff(np.append(start, hi - lo))


def root_of(parent: np.ndarray, i: int) -> int:
    while parent[i] != i:
        parent[i] = parent[parent[i]]
        i = parent[i]
    return i


def spanning(n: int, similar, block: int = 256) -> list[tuple[int, int]]:
    """Links that connect all that the similar pairs of n members connect; fewer than n of them.

    similar(rows) -> matrix of rows by all members. What is similar to the first member is linked to it and not compared among
    itself: a bucket of near copies takes one row of comparisons. What is not similar to the first one is compared with all.
    """
    parent = np.arange(n)
    links: list[tuple[int, int]] = []

    def link(i: int, j: int) -> None:
        p, q = root_of(parent, i), root_of(parent, j)
        if p != q:
            parent[max(p, q)] = min(p, q)
            links.append((i, j))

    hits = similar(np.array([0]))[0]
    for j in np.flatnonzero(hits).tolist():
        link(0, j)
    hits[0] = True
    left = np.flatnonzero(~hits)
    # Members of the first one's cluster need no comparison with each other; everything else is compared with all members.
    for a in range(0, len(left), block):
        mine = left[a : a + block]
        for i, j in zip(*(x.tolist() for x in np.nonzero(similar(mine)))):
            link(int(mine[i]), j)
    return links
