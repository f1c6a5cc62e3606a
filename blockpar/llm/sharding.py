"""Shards by extendible hashing: a directory over the leading bits of a hash; only a bucket over its byte limit splits on another bit."""

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from blockpar.llm.common import few, written

#: Bits of the hash that can be used.
BITS = 60
#: Bits by which the cells of a round are finer than even shards would need.
SLACK = 6


def key_hash(key: Column) -> Column:
    """60 bits of the key's MD5: any engine can recompute them."""
    return F.conv(F.substring(F.md5(F.coalesce(key.cast("string"), F.lit("")).cast("binary")), 1, 15), 16, 10).cast("bigint")


def fitting(limit: int, below: int, step: int):
    """For the cells of one group, at `below` bits: the fewest of the last `step` bits at which their bucket fits."""

    def f(pdf: pd.DataFrame) -> pd.DataFrame:
        cell, n = pdf["cell"].to_numpy(), pdf["bytes"].to_numpy()
        depth = np.zeros(len(cell), dtype=np.int64)
        for d in range(below, below - step, -1):
            _, at = np.unique(cell >> (below - d), return_inverse=True)
            total = np.zeros(at.max() + 1, dtype=np.int64)
            np.add.at(total, at, n)
            depth = np.where(total[at] <= limit, d, depth)
        return pd.DataFrame({"cell": cell, "depth": depth})

    return f


def resolve(cells: DataFrame, limit: int, above: int, below: int) -> DataFrame:
    """cells (cell, bytes) at `below` bits -> (cell, depth): the fewest bits, over `above`, at which its bucket fits; 0 if none.

    Sixteen levels are settled at once, in groups of at most 65,536 cells; the levels above them come from the groups' totals.
    """
    step = min(16, below - above)
    group = F.shiftright("cell", step)
    fine = cells.groupBy(group.alias("g")).applyInPandas(fitting(limit, below, step), "cell bigint, depth bigint")
    if below - step <= above:
        return fine
    totals = cells.groupBy(group.alias("cell")).agg(F.sum("bytes").alias("bytes"))
    coarse = resolve(totals, limit, above, below - step).select(F.col("cell").alias("g"), F.col("depth").alias("d"))
    settled = F.when(F.col("d") > 0, F.col("d")).otherwise(F.col("depth"))
    return fine.withColumn("g", group).join(coarse, "g").select("cell", settled.alias("depth"))


def shards(docs: DataFrame, limit: int, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Assigns every row to a shard of at most `limit` bytes.

    Result: key, n_bytes, shard (the bucket's hash bits as a string of 0 and 1), depth (how many), page, shard_bytes.
    The whole input is one bucket of depth 0 if it fits. Rows of one key share a hash. Where even all 60 bits leave a
    bucket over the limit (repeated keys, or one text that is longer than the limit), the bucket keeps depth 60 and
    overflow pages: a row starts page floor(bytes of the rows before it / limit), by size and then key. A page
    passes the limit by less than its last row. Null keys hash like the empty string; a null text has 0 bytes.
    Other columns are ignored. An empty table gives no rows.
    """
    if limit < 1:
        raise ValueError("limit must be positive")
    rows = docs.select(
        F.col(key).alias("k"),
        key_hash(F.col(key)).alias("h"),
        F.coalesce(F.octet_length(text), F.lit(0)).cast("bigint").alias("n"),
    )
    rows = written(rows, "shard-rows")  # a few numbers a document: the texts are read once
    total = rows.agg(F.sum("n")).first()[0] or 0
    above, below = 0, min(BITS, max(1, math.ceil(math.log2(max(1, total / limit)))) + SLACK)
    todo, done = rows, None
    if total <= limit:
        todo, done = None, rows.select("k", "h", "n", F.lit(0).cast("bigint").alias("depth"))
    while todo is not None:
        cell = F.shiftright("h", BITS - below)
        cells = written(todo.groupBy(cell.alias("cell")).agg(F.sum("n").alias("bytes")), "shard-cells")
        found = written(resolve(cells, limit, above, below), "shard-depths")
        counts = found.agg(F.count("*"), F.count_if(F.col("depth") == 0)).first()
        todo = todo.withColumn("cell", cell).join(few(found, counts[0]), "cell").select("k", "h", "n", "depth")
        last = not counts[1] or below == BITS
        part = todo if last else todo.where("depth > 0")
        if last:
            part = part.withColumn("depth", F.when(F.col("depth") == 0, BITS).otherwise(F.col("depth")))
        done = part if done is None else done.unionByName(part)
        todo = None if last else written(todo.where("depth = 0").drop("depth"), "shard-over")
        above, below = below, min(BITS, below + SLACK)
    bucket = Window.partitionBy("depth", "bucket")
    bits = F.when(F.col("depth") == 0, "").otherwise(F.expr("lpad(bin(bucket), int(depth), '0')"))
    sized = done.withColumn("bucket", F.expr(f"shiftright(h, int({BITS} - depth))"))
    # Pages are only for buckets that no bit can split: they alone are ordered.
    deep = sized.where(F.col("depth") == BITS)
    before = F.sum("n").over(bucket.orderBy("n", "k").rowsBetween(Window.unboundedPreceding, -1))
    deep = deep.withColumn("page", F.floor(F.coalesce(before, F.lit(0)) / limit).cast("bigint"))
    flat = sized.where(F.col("depth") < BITS).withColumn("page", F.lit(0).cast("bigint"))
    both = flat.unionByName(deep)
    total_of = both.groupBy("depth", "bucket", "page").agg(F.sum("n").alias("shard_bytes"))
    return both.join(total_of, ["depth", "bucket", "page"]).select(
        F.col("k").alias(key), F.col("n").alias("n_bytes"), bits.alias("shard"), "depth", "page", "shard_bytes"
    )
