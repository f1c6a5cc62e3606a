"""Packing into windows of equal capacity by Karmarkar-Karp multiway differencing."""

import heapq

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockpar.llm.common import written

#: Items that are differenced together. Every group of this size ends within a few tokens of even windows.
GROUP_ITEMS = 1024


def differenced(sizes: np.ndarray, m: int) -> np.ndarray:
    """The part (0 to m - 1) of each item: the two most uneven partial partitions are merged, largest part on smallest, until one is left.

    A partial partition holds only its filled parts, sorted by size; the empty ones need no room.
    """
    if m <= 1 or len(sizes) == 0:
        return np.zeros(len(sizes), dtype=np.int64)
    parent = list(range(len(sizes)))  # a forest: the items of a part have one root
    heap = [(-int(s), i, np.array([s], dtype=np.int64), np.array([i])) for i, s in enumerate(sizes)]
    heapq.heapify(heap)
    tie = len(sizes)
    while len(heap) > 1:
        _, _, a, ra = heapq.heappop(heap)
        _, _, b, rb = heapq.heappop(heap)
        both = len(a) + len(b) - m
        if both > 0:  # the smallest filled parts of each meet
            x, y = a[len(a) - both :], b[len(b) - both :][::-1]
            rx, ry = ra[len(ra) - both :], rb[len(rb) - both :][::-1]
            for p, q in zip(rx.tolist(), ry.tolist()):
                parent[q] = p
            total = np.concatenate([a[: len(a) - both], x + y, b[: len(b) - both]])
            roots = np.concatenate([ra[: len(ra) - both], rx, rb[: len(rb) - both]])
        else:
            total, roots = np.concatenate([a, b]), np.concatenate([ra, rb])
        order = np.argsort(-total, kind="stable")
        total, roots = total[order], roots[order]
        spread = int(total[0] - (total[-1] if len(total) == m else 0))
        heapq.heappush(heap, (-spread, tie, total, roots))
        tie += 1
    part = {r: k for k, r in enumerate(heap[0][3].tolist())}
    out = np.empty(len(sizes), dtype=np.int64)
    for i in range(len(sizes)):
        r = i
        while parent[r] != r:
            parent[r] = parent[parent[r]]
            r = parent[r]
        out[i] = part[r]
    return out


def windows_of(sizes: np.ndarray, capacity: int) -> np.ndarray:
    """The window of each item; as few windows as the total needs and as items over half a window, and one more for as long as one is over the capacity."""
    m = max(1, -(-int(sizes.sum()) // capacity), int((2 * sizes > capacity).sum()))
    while True:
        part = differenced(sizes, m)
        if np.bincount(part, weights=sizes, minlength=1).max() <= capacity:
            return part
        m += 1


def pack_group(capacity: int):
    def f(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["n_tokens", "k", "piece", "r"], ascending=[False, True, True, True], na_position="last").reset_index(drop=True)
        pdf["w"] = windows_of(pdf["n_tokens"].to_numpy(dtype=np.int64), capacity)
        return pdf[["g", "w", "k", "piece", "n_tokens"]]

    return f


def token_count(text: str = "text"):
    """Words between white space, as the JVM counts them."""
    return F.coalesce(F.regexp_count(F.col(text), F.lit(r"\S+")), F.lit(0)).cast("bigint")


def pack(docs: DataFrame, capacity: int = 2048, key: str = "doc_id", text: str = "text", group_items: int = GROUP_ITEMS) -> DataFrame:
    """Packs the tokens of all documents into windows of at most `capacity` tokens.

    Result: window (its name), key, piece, first_token, n_tokens, window_tokens. A document of more
    than `capacity` tokens gives full pieces, each a window of its own, and one remainder that is packed with others.
    Remainders are grouped by hash into groups of about `group_items`, and each group is packed by differencing: near-equal
    windows, and one more window as often as one would pass the capacity. Null and empty texts have no tokens and take
    no part. Rows that repeat are packed as often as they occur; a null key is packed like any other. Other columns are
    ignored. An empty table gives no rows.
    """
    if capacity < 1:
        raise ValueError("capacity must be positive")
    items = docs.select(F.col(key).alias("k"), token_count(text).alias("n")).where("n > 0")
    items = written(items, "pack-items")  # the texts are read once
    rest = items.withColumn("piece", F.floor(F.col("n") / capacity)).withColumn("n_tokens", F.col("n") % capacity).where("n_tokens > 0")
    groups = max(1, round(rest.count() / group_items))
    kind = dict(items.dtypes)["k"]
    grouped = rest.select(F.pmod(F.xxhash64("k", "n"), F.lit(groups)).alias("g"), "k", "piece", "n_tokens", F.xxhash64("k", "n").alias("r"))
    packed = grouped.groupBy("g").applyInPandas(pack_group(capacity), f"g bigint, w bigint, k {kind}, piece bigint, n_tokens bigint")
    name = F.concat(F.col("g").cast("string"), F.lit("-"), F.col("w").cast("string"))
    packed = packed.select(name.alias("window"), "k", "piece", "n_tokens")
    total = packed.groupBy("window").agg(F.sum("n_tokens").alias("window_tokens"))
    packed = packed.join(total, "window")
    full = items.where(F.col("n") >= capacity).groupBy("k", "n").agg(F.count("*").alias("times"))
    full = full.withColumn("time", F.explode(F.expr("sequence(1L, times)")))
    full = full.withColumn("piece", F.explode(F.sequence(F.lit(0), F.floor(F.col("n") / capacity) - 1)))
    name = F.concat_ws("-", F.lit("full"), F.coalesce(F.col("k").cast("string"), F.lit("null")), F.col("n"), F.col("time"), F.col("piece"))
    size = F.lit(capacity).cast("bigint")
    full = full.select(name.alias("window"), "k", "piece", size.alias("n_tokens"), size.alias("window_tokens"))
    both = packed.unionByName(full)
    return both.select("window", F.col("k").alias(key), F.col("piece").cast("bigint").alias("piece"), (F.col("piece") * capacity).alias("first_token"), "n_tokens", "window_tokens")
