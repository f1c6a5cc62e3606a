"""Pipelined merge sort: ever finer samples of sorted runs are merged up a tree, and ranks among the samples of one stage say where
the items of the next one go, so no merge ever looks at more than a segment."""

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from blockpar.operators.order import cuts, keyed_bucket, lookup_sql, offsets, parts_of
from blockpar.plans.cost import merge_fan_out
from blockpar.plans.machine import KeySpec, Machine
from blockpar.sources.io import drop_written, written


@dataclass(frozen=True)
class Tree:
    """Leaves 0 to p - 1 at level 0; the parent of node v is v // d one level up."""

    p: int
    d: int
    height: int

    def nodes(self, level: int) -> int:
        return -(-self.p // self.d**level)


def tree(p: int, d: int) -> Tree:
    height, n = 0, p
    while n > 1:
        n, height = -(-n // d), height + 1
    return Tree(p, d, height)


def stride(level: int, stage: int, d: int) -> int | None:
    """Every how many-th item of a node is its sample in a stage; None: the node is not active any more. Level h is full from stage 3 h on."""
    since = stage - 3 * level
    return d * d if since <= 0 else d if since == 1 else 1 if since == 2 else None


def every_kth(df: DataFrame, k: int, idx: str = "idx") -> DataFrame:
    """A k-sample of rows that are numbered from 1."""
    return df.where(F.col(idx) % k == 0)


def leaves(df: DataFrame, key: KeySpec, mc: Machine, seg: str | None = None) -> DataFrame:
    """(node, idx, key): each processor's items sorted. Rows are dealt to leaves by a hash of the key, or by a segment column."""
    besides = (seg,) if seg else ()
    keyed = df.select((F.col(seg).cast("bigint") if seg else F.lit(None).cast("bigint")).alias("node"), key.struct(df, besides).alias("u"))
    keyed = keyed.withColumn("node", F.coalesce("node", F.pmod(F.xxhash64("u"), F.lit(mc.p))))
    number = F.row_number().over(Window.partitionBy("node").orderBy(F.col("u").asc_nulls_first()))
    numbered = keyed.withColumn("idx", number.cast("bigint"))
    # Leaf and number make equal rows distinct, so ranks are exact.
    return numbered.select("node", "idx", F.struct("u", F.col("node").alias("leaf"), F.col("idx").alias("at")).alias("key"))


def gap_ranges(sample: DataFrame) -> DataFrame:
    """sample (level, node, idx, key, prev) -> (level, node, gap, lo, hi): which of its items fall between two neighbours of the stage before."""
    return sample.groupBy("level", "node", F.col("prev").alias("gap")).agg(F.min("idx").alias("lo"), F.max("idx").alias("hi"))


def leaf_sample(full: DataFrame, level: int, d: int, stage: int) -> DataFrame | None:
    """The sample of nodes that are full: its ranks in the coarser one before follow from the strides."""
    now, before = stride(level, stage, d), stride(level, stage - 1, d) if stage > 3 * level else None
    if now is None:
        return None
    picked = every_kth(full, now)
    prev = F.lit(0) if before is None else F.floor(F.col("idx") / before)
    return picked.select(F.lit(level).alias("level"), "node", (F.col("idx") / now).cast("bigint").alias("idx"), "key", F.col("idx").alias("at"), prev.cast("bigint").alias("prev"))


def rebalance(items: DataFrame, size: int, name: str = "seg") -> DataFrame:
    """Adds which processor of its node is responsible for each item (numbered from 1): contiguous segments of `size` items, the last one shorter."""
    return items.withColumn(name, F.floor((F.col("idx") - 1) / max(1, size)).cast("bigint"))


def fetch(items: DataFrame, ranks: DataFrame, child: DataFrame, size: int, d: int) -> DataFrame:
    """(node, child, key, seg): what each segment of the node's items reads of the children's finer samples.

    items (node, idx, key), ranks (node, idx, child, rank) of them in the children's samples of the stage before; child (node, child, idx, key,
    rank), the finer samples with their ranks in the coarser ones. Every join is on equal (node, child, rank). A gap between two
    coarser samples may be wanted by several segments; each takes what lies from its start to the next one's.
    """
    placed = rebalance(items, size)
    starts = placed.where((F.col("idx") - 1) % size == 0).select("node", "seg", F.col("key").alias("start"))
    bounds = starts.join(starts.select("node", (F.col("seg") - 1).alias("seg"), F.col("start").alias("stop")), ["node", "seg"], "left")
    wanted = rebalance(ranks, size).select("node", "seg", "child", "rank").distinct()
    everyone = items.sparkSession.range(d).select(F.col("id").alias("child"))
    zero = items.select("node").distinct().crossJoin(F.broadcast(everyone)).select("node", F.lit(0).cast("bigint").alias("seg"), "child", F.lit(0).cast("bigint").alias("rank"))
    wanted = wanted.unionByName(zero).distinct()
    got = child.join(wanted, ["node", "child", "rank"]).join(bounds, ["node", "seg"])
    got = got.where(((F.col("seg") == 0) | (F.col("key") >= F.col("start"))) & (F.col("stop").isNull() | (F.col("key") < F.col("stop"))))
    return got.select("node", "child", "key", "seg")


def merge_segments(tagged: DataFrame, d: int) -> DataFrame:
    """tagged (node, child, key, seg), child -1 for the node's own old sample -> (node, child, key, idx, r-1, r0, r1, ...): d-way merges of all segments.

    r of a child counts its items that are at most this key, r-1 those of the old sample. The place in the merged array is the sum of the ranks
    in all children. An old item stands before the new one that it is.
    """
    every = [-1, *range(d)]
    counts = tagged.groupBy("node", "seg").pivot("child", every).count().na.fill(0)
    base = Window.partitionBy("node").orderBy("seg").rowsBetween(Window.unboundedPreceding, -1)  # over a node's few segments
    before = counts.select("node", "seg", *(F.coalesce(F.sum(f"`{c}`").over(base), F.lit(0)).alias(f"b{c}") for c in every))
    inner = Window.partitionBy("node", "seg").orderBy("key", "child").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    run = tagged.join(before, ["node", "seg"])
    run = run.select("node", "seg", "key", "child", *((F.col(f"b{c}") + F.sum(F.when(F.col("child") == c, 1).otherwise(0)).over(inner)).alias(f"r{c}") for c in every))
    return run.where("child >= 0").withColumn("idx", sum((F.col(f"r{c}") for c in range(d)), F.lit(0)))


def cross_rank(x: DataFrame, y: DataFrame, ranges: int | None = None) -> DataFrame:
    """x, y (key): two arrays in order, key a struct -> (side, key, idx, rank): each item's place (from 1) in its own array, and how many of the other are at most it.

    Ranges of the keys of both are counted for each side; within a range running counts do. No task sees more than a range.
    """
    both = x.select(F.lit("x").alias("side"), "key.*").unionByName(y.select(F.lit("y").alias("side"), "key.*"))
    names = [c for c in both.columns if c != "side"]
    key = KeySpec(tuple(names), ())
    cut = cuts(both.select(*names), key, ranges or parts_of(x))
    ranged = keyed_bucket(both, cut, key, "__range", ("side",))
    counts = {(r["__range"], r["side"]): r["count"] for r in ranged.groupBy("__range", "side").count().collect()}
    base = {s: lookup_sql(offsets({k: counts.get((k, s), 0) for k in range(len(cut) + 1)}), "__range") for s in ("x", "y")}
    w = Window.partitionBy("__range").orderBy(*(F.col(c).asc_nulls_first() for c in names))
    upto = w.rangeBetween(Window.unboundedPreceding, Window.currentRow)  # equal items of the other side count
    seen = {s: F.expr(base[s]) + F.count_if(F.col("side") == s).over(upto) for s in ("x", "y")}
    own = Window.partitionBy("__range", "side").orderBy(*(F.col(c).asc_nulls_first() for c in names))
    at = F.row_number().over(own) + F.when(F.col("side") == "x", F.expr(base["x"])).otherwise(F.expr(base["y"]))
    out = ranged.select("side", F.struct(*names).alias("key"), at.cast("bigint").alias("idx"), F.when(F.col("side") == "x", seen["y"]).otherwise(seen["x"]).cast("bigint").alias("rank"))
    return out


def merged(t: Tree, mc: Machine, n: int, stage: int, level: int, items: DataFrame | None, ranks: DataFrame | None, below: DataFrame, own_sample: DataFrame | None, watch: list | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Items, ranks and sample of a level in stage + 1, from the samples of its children in this stage.

    items and ranks are the level's own of this stage (None while it is empty); below is the children's sample with `prev`; own_sample
    this level's sample of this stage. Every join is on equal (node, child, rank): no range is ever searched.
    """
    r = share(n, mc, t.d)
    child = below.select(F.floor(F.col("node") / t.d).alias("node"), F.pmod("node", F.lit(t.d)).alias("child"), "idx", "key", F.col("prev").alias("rank"))
    if items is None:
        # The first samples of a node are no more than one segment: all goes to its only one.
        fetched = child.select("node", "child", "key", F.lit(0).cast("bigint").alias("seg"))
        old = None
    else:
        fetched = fetch(items, ranks, child, r, t.d)
        old = None if own_sample is None else own_sample.select("node", F.lit(-1).cast("bigint").alias("child"), "key", F.floor((F.col("at") - 1) / r).alias("seg"))
    tagged = written(fetched if old is None else fetched.unionByName(old), "fetched")
    new = written(merge_segments(tagged, t.d), "merged")
    if watch is not None and items is not None:
        read = tagged.where("child >= 0").groupBy("node", "seg", "child").agg(F.count("*").alias("n"))
        own = rebalance(items, r).groupBy("node", "seg").agg(F.count("*").alias("k"))
        found = read.groupBy("node", "seg").agg(F.sum("n").cast("bigint").alias("found"), F.sum(F.ceil(F.col("n") / mc.b)).cast("bigint").alias("blocks"))
        watch += [(level, stage, x["node"], x["seg"], x["k"], x["found"], x["blocks"]) for x in found.join(own, ["node", "seg"], "left").na.fill(0).collect()]
    drop_written(tagged)
    after = new.select("node", "idx", "key")
    rank = new.select("node", "idx", F.explode(F.array(*(F.struct(F.lit(c).alias("child"), F.col(f"r{c}").alias("rank")) for c in range(t.d)))).alias("x")).select("node", "idx", F.col("x.child").cast("bigint").alias("child"), F.col("x.rank").alias("rank"))
    every = stride(level, stage + 1, t.d)
    picked = new.where(F.col("idx") % every == 0).select(F.lit(level).alias("level"), "node", (F.col("idx") / every).cast("bigint").alias("idx"), "key", F.col("idx").alias("at"), F.col("r-1").alias("prev"))
    return after, rank, picked


def share(n: int, mc: Machine, d: int) -> int:
    """Items of a node that isn't full which one processor is responsible for."""
    return max(1, n // (mc.p * d))


def sort(df: DataFrame, key: KeySpec, mc: Machine, pipelined: bool = True, n: int | None = None, d: int | None = None, name: str = "sorted", report: list | None = None, strict_p: bool = False, seg: str | None = None, watch: list | None = None, segments: list | None = None) -> DataFrame:
    """The key's columns and the position (from 0) of each row in the order.

    Pipelined: 3 stages for each level of the tree, all active levels in one stage; state is written to the shared folder after each.
    Otherwise finished runs are merged level by level. report, if given, gets (stage, level, items, full) after each stage. With
    more than n / b^2 processors the result is right, but the published bound is not promised: strict_p refuses that. seg: a column that
    says whose leaf a row is in. watch gets (level, stage, node, segment, its items, items that it reads for the next stage, blocks of those, child by child);
    segments gets (level, stage, node, segment, items) after each rebalancing.
    """
    n = df.count() if n is None else n
    if strict_p and mc.p > n / mc.b**2:
        raise ValueError("more processors than n / b^2")
    t = tree(mc.p, d or merge_fan_out(max(n, 1), mc.p, mc.m, mc.b))
    besides = (seg,) if seg else ()
    leaf = written(leaves(df, key, mc, seg), "leaves")
    if t.height == 0:
        root = leaf
    elif pipelined:
        root = cascade(leaf, t, mc, n, report, watch, segments)
    else:
        root = leaf
        for _ in range(t.height):
            after = level_merge(root, t.d)
            drop_written(root)
            root = after
    names = key.names(df, besides)
    return root.select(*(F.col(f"key.u.c{i}").alias(c) for i, c in enumerate(names)), (F.col("idx") - 1).cast("bigint").alias(name))


def cascade(leaf: DataFrame, t: Tree, mc: Machine, n: int, report: list | None = None, watch: list | None = None, segments: list | None = None) -> DataFrame:
    full: dict[int, DataFrame] = {0: leaf}
    items: dict[int, DataFrame] = {}
    ranks: dict[int, DataFrame] = {}
    samples: dict[int, DataFrame] = {0: leaf_sample(leaf, 0, t.d, 0)}
    for stage in range(3 * t.height):
        new_items, new_ranks, new_samples = {}, {}, {}
        for level in range(1, t.height + 1):
            if level - 1 not in samples or level in full:
                continue
            after, rank, picked = merged(t, mc, n, stage, level, items.get(level), ranks.get(level), samples[level - 1], samples.get(level), watch)
            if level not in items and not after.take(1):
                continue
            new_items[level], new_ranks[level], new_samples[level] = after, rank, picked
        for level, f in list(full.items()):
            s = leaf_sample(f, level, t.d, stage + 1)
            if s is not None:
                new_samples[level] = s
        items, ranks, samples = new_items, new_ranks, new_samples
        for level in list(items):
            done = stage + 1 == 3 * level
            if report is not None:
                report.append((stage + 1, level, items[level].count(), done))
            if segments is not None:
                size = max(1, n // mc.p) if done else share(n, mc, t.d)
                segments += [(level, stage + 1, x["node"], x["seg"], x["count"]) for x in rebalance(items[level], size).groupBy("node", "seg").count().collect()]
            if done:
                full[level] = items.pop(level)
                ranks.pop(level)
    return full[t.height]


def level_merge(runs: DataFrame, d: int) -> DataFrame:
    """Sorted runs (node, idx, key) merged d at a time, each parent's in ranges of the key, so no task gets a whole run.

    The ranges come from a sample that follows their number. A row's place is its range's offset in the parent and its number within the range.
    """
    flat = runs.select(F.floor(F.col("node") / d).alias("node"), "key.u.*", "key.leaf", "key.at")
    names = [c for c in flat.columns if c != "node"]
    key = KeySpec(tuple(names), ())
    ranged = keyed_bucket(flat, cuts(flat.select(*names), key, parts_of(runs)), key, "range")
    counts = ranged.groupBy("node", "range").count()
    base = Window.partitionBy("node").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)  # over a node's few ranges
    before = counts.select("node", "range", F.coalesce(F.sum("count").over(base), F.lit(0)).alias("before"))
    number = F.row_number().over(Window.partitionBy("node", "range").orderBy(*key.order(flat.select(*names))))
    out = ranged.withColumn("local", number).join(F.broadcast(before), ["node", "range"])
    u = F.struct(*names[:-2]).alias("u")
    return written(out.select("node", (F.col("before") + F.col("local")).cast("bigint").alias("idx"), F.struct(u, "leaf", "at").alias("key")), "runs")
