"""Near duplicates of texts by DartMinHash: weighted signatures from hashed darts, a banded join, verified links, components."""

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from blockpar.llm.common import drop_written, few, hashes, mixed, owners, slices, words_of, written
from blockpar.llm.components import HOT, bounds, components, dealt, root_of, runs, spanning

#: Coordinates of a signature; bands of it, each of COORDINATES / BANDS coordinates. Bands of 3 meet with a chance of
#: 1 - (1 - s ** 3) ** 32 at similarity s: 0.986 at the threshold, 0.997 at 0.55, over 0.999 at 0.6.
COORDINATES, BANDS = 96, 32
#: Documents are linked from this weighted Jaccard similarity on.
THRESHOLD = 0.5
#: Pairs whose share of equal coordinates is within so many standard errors below, above the threshold are decided by their words.
BELOW, ABOVE = 3, 4
#: Bits of each coordinate that go to the buckets. Coordinates that differ agree in them by chance, one time in four, which the bounds allow for.
SMALL_BITS = 2
#: Buckets of up to so many members are compared pair by pair, many buckets at once.
PAIRWISE = 8
#: Words in an element of a document. The weight of an element is the number of times it occurs.
SHINGLE = 2

#: The chance that a cell of unit area holds at most 0, 1, 2, ... darts (Poisson of mean 1).
_AT_MOST = np.cumsum([math.exp(-1) / math.factorial(k) for k in range(18)])
_C1, _C2, _C3 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0x165667B19E3779F9)


def elements(texts: pa.Array, shingle: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(element, layer, text, words of each text): one row for each occurrence; layer counts the earlier ones of that element in that text.

    Elements are the runs of `shingle` words, or all words where there are fewer.
    """
    words, codes, lens = words_of(texts)
    if not len(codes):
        return np.zeros(0, dtype=np.uint64), np.zeros(0, dtype=np.uint64), np.zeros(0, dtype=np.int64), lens
    h = mixed(hashes(words))[codes]
    doc = owners(lens)
    ends = np.cumsum(lens)
    left = ends[doc] - np.arange(len(h))  # words from here to the text's end
    g = h
    for k in range(1, shingle):
        nxt = np.zeros_like(h)
        nxt[:-k] = h[k:]
        g = np.where(left > k, mixed(g * _C1 + nxt), g)
    short = lens < shingle
    keep = left >= shingle
    if short.any():
        keep |= short[doc] & (np.arange(len(h)) == (ends - lens)[doc])
    g, doc = g[keep], doc[keep]
    both = mixed(g + doc.astype(np.uint64) * _C2)
    order = np.argsort(both)
    both = both[order]
    new = np.ones(len(g), dtype=bool)
    new[1:] = both[1:] != both[:-1]
    start = np.flatnonzero(new)
    layer = np.arange(len(g)) - np.repeat(start, np.diff(np.append(start, len(g))))
    return g[order], layer.astype(np.uint64), doc[order], lens


def thrown(element: np.ndarray, layer: np.ndarray, row: np.ndarray, cell: np.ndarray):
    """The darts in the unit cells (element, layer of weight, cell of rank): (row, rank, dart). The same for every document that has the cell."""
    at = mixed(element + layer * _C2 + cell.astype(np.uint64) * _C3, 1)
    u = (at >> np.uint64(11)) * 2.0**-53
    n = np.zeros(len(at), dtype=np.int8)
    for most in _AT_MOST:
        more = u >= most
        if not more.any():
            break
        n += more
    some = n > 0
    at, row, cell, n = at[some], row[some], cell[some], n[some].astype(np.int64)
    nth = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
    dart = mixed(np.repeat(at, n) + nth.astype(np.uint64) * _C1, 2)
    return np.repeat(row, n), np.repeat(cell, n) + (dart >> np.uint64(11)) * 2.0**-53, dart


def signatures(texts: pa.Array, k: int = COORDINATES, shingle: int = SHINGLE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(signatures of 32-bit numbers, words of each text, a number for its elements and their weights). A text without words has a row of zeros.

    The weights of a document's elements are areas under a line of rank. Unit cells of that area hold Poisson many darts, placed
    by hashes alone. Ranks up to theta are looked at, with theta such that about k ln k + 2 k darts are met; where a
    coordinate is still empty then, theta doubles for that document. The earliest dart of each coordinate is its value.
    """
    element, layer, doc, lens = elements(texts, shingle)
    n = len(lens)
    mass = np.bincount(doc, minlength=n)
    low = np.zeros(n)
    high = np.where(mass > 0, (k * math.log(k) + 2 * k) / np.maximum(mass, 1), 0)
    best = np.full(n * k, np.inf)
    value = np.zeros(n * k, dtype=np.uint64)
    open_ = mass > 0
    mine = slice(None)
    while open_.any():
        e, l, d = element[mine], layer[mine], doc[mine]
        c0 = np.floor(low)[d].astype(np.int64)
        times = np.ceil(high)[d].astype(np.int64) - c0
        cell = np.arange(int(times.sum())) - np.repeat(np.cumsum(times) - times - c0, times)
        row, rank, dart = thrown(np.repeat(e, times), np.repeat(l, times), np.repeat(d, times), cell)
        keep = (rank < high[row]) & (rank >= low[row])
        row, rank, dart = row[keep], rank[keep], dart[keep]
        slot = row * k + (mixed(dart, 3) % np.uint64(k)).astype(np.int64)
        np.minimum.at(best, slot, rank)
        first = rank == best[slot]
        np.maximum.at(value, slot[first], dart[first])
        open_ &= np.isinf(best.reshape(n, k)).any(axis=1)
        low, high = np.where(open_, high, low), np.where(open_, high * 2, high)
        mine = np.flatnonzero(open_[doc])
    sig = (mixed(value, 4) >> np.uint64(32)).astype(np.uint32).reshape(n, k)
    sig[mass == 0] = 0
    return sig, lens, content(element, layer, doc, n)


def content(element: np.ndarray, layer: np.ndarray, doc: np.ndarray, n: int) -> np.ndarray:
    """A 64-bit number for the elements and weights of each text, in any order."""
    out = np.zeros(n, dtype=np.uint64)
    np.add.at(out, doc, mixed(element + layer * _C2, 6))
    return out.view(np.int64)


def packed(sig: np.ndarray) -> np.ndarray:
    """The lowest SMALL_BITS bits of each coordinate, as whole 64-bit words for each row."""
    bits = ((sig[:, :, None] >> np.arange(SMALL_BITS, dtype=np.uint32)) & 1).astype(np.uint8).reshape(len(sig), -1)
    short = -bits.shape[1] % 64
    return np.packbits(np.pad(bits, ((0, 0), (0, short))), axis=1).view(np.uint64)


def differing(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """In how many coordinates two packed rows differ."""
    d = x ^ y
    return np.bitwise_count((d | (d >> np.uint64(1))) & np.uint64(0x5555555555555555)).sum(axis=-1, dtype=np.int64)


def signed(docs: DataFrame, key: str, text: str, k: int, bands: int, shingle: int) -> DataFrame:
    """(k, t, w, sig, small, bands): a signature for every document that has words. t numbers its text, w its words; small has a few bits of each
    coordinate; bands are the numbers of its buckets."""
    kind = dict(docs.dtypes)[key]
    per = k // bands

    def sign(batches):
        for b in batches:
            for a, texts in slices(b.column(1)):
                sig, lens, content_of = signatures(texts, k, shingle)
                has = lens > 0
                band = np.zeros((len(lens), bands), dtype=np.uint64)
                for j in range(k):
                    band[:, j // per] = mixed(band[:, j // per] * _C1 + sig[:, j], j // per)
                sig, band, keep = sig[has], band[has], pa.array(has)
                yield pa.RecordBatch.from_arrays(
                    [
                        b.column(0).slice(a, len(texts)).filter(keep),
                        b.column(2).slice(a, len(texts)).filter(keep),
                        pa.array(content_of[has]),
                        pa.array([r.tobytes() for r in sig], pa.binary()),
                        pa.array([r.tobytes() for r in packed(sig)], pa.binary()),
                        pa.FixedSizeListArray.from_arrays(pa.array(band.view(np.int64).ravel()), bands).cast(pa.list_(pa.int64())),
                    ],
                    ["k", "t", "w", "sig", "small", "bands"],
                )

    t = F.col(text).cast("string")
    rows = docs.where(F.col(key).isNotNull() & F.col(text).isNotNull()).select(F.col(key), t, F.xxhash64(t))
    return rows.mapInArrow(sign, f"k {kind}, t bigint, w bigint, sig binary, small binary, bands array<bigint>")


def agreement(a: str, b: str, k: int):
    """The share of equal coordinates of two signatures."""

    def share(x: pd.Series, y: pd.Series) -> pd.Series:
        p = np.frombuffer(b"".join(x), dtype=np.uint32).reshape(-1, k)
        q = np.frombuffer(b"".join(y), dtype=np.uint32).reshape(-1, k)
        return pd.Series((p == q).mean(axis=1))

    return F.pandas_udf(share, "double")(F.col(a), F.col(b))


def links(same: DataFrame, k: int, threshold: float, hot: int = HOT) -> DataFrame:
    """same (w, small, bands), one row for each content -> pairs (a, b, sure) among those that share a bucket.

    The sure ones connect what is similar by signatures, ABOVE standard errors over the threshold. Of all pairs that these
    don't connect within the bucket, those down to BELOW standard errors under it are given too, to be decided by words. Members go to each of
    their buckets once, with a few bits of each coordinate, and are counted where they are compared. Every member is compared with the first one,
    and all that is not surely similar to that with all: nothing is dropped uncompared, and a bucket of near copies takes time in
    proportion. A bucket of more than `hot` members is dealt to tasks by pairs of shares.
    """
    bucketed = same.select(F.explode("bands").alias("h"), F.col("w").alias("k"), "small").withColumn("n", F.count("*").over(Window.partitionBy("h")))
    calm = bucketed.where(f"n > 1 AND n <= {hot}").select("h", F.lit(0).cast("bigint").alias("part"), "k", "small")
    crowded = dealt(bucketed.where(f"n > {hot}"), hot).select("h", "part", "k", "small").repartition("h", "part").sortWithinPartitions("h", "part")
    agree = threshold + (1 - threshold) / 2**SMALL_BITS
    error = math.sqrt(agree * (1 - agree) * k)
    most, sure_most = k - (agree * k - BELOW * error), k - (agree * k + ABOVE * error)  # of differing coordinates

    def linked(batches):
        for table, lo, hi in runs(batches):
            names = np.asarray(table.column(2))[lo:hi]
            word = np.frombuffer(b"".join(table.column(3).slice(lo, hi - lo).to_pylist()), dtype=np.uint64).reshape(hi - lo, -1)
            start, size = bounds(table, lo, hi)
            few = np.repeat(size, size) <= PAIRWISE
            left = np.where(few, np.repeat(size, size) - (np.arange(hi - lo) - np.repeat(start, size)) - 1, 0)
            x, y, sure = [], [], []
            for step in range(1, PAIRWISE):
                i = np.flatnonzero(left >= step)
                if not len(i):
                    break
                apart = differing(word[i], word[i + step])
                ok = apart <= most
                x.append(i[ok]), y.append(i[ok] + step), sure.append(apart[ok] <= sure_most)
            for s, n in zip(start[size > PAIRWISE].tolist(), size[size > PAIRWISE].tolist()):
                mine = word[s : s + n]
                apart_of = lambda rows, m=mine: np.stack([differing(m, m[r]) for r in rows.tolist()])
                found = spanning(n, lambda rows, f=apart_of: f(rows) <= sure_most)
                x.append(np.array([s + i for i, _ in found], dtype=np.int64)), y.append(np.array([s + j for _, j in found], dtype=np.int64)), sure.append(np.ones(len(found), dtype=bool))
                parent = np.arange(n)
                for i, j in found:
                    p, q = root_of(parent, i), root_of(parent, j)
                    parent[max(p, q)] = min(p, q)
                group = np.array([root_of(parent, i) for i in range(n)])
                rest = np.flatnonzero(group != np.bincount(group).argmax())  # every pair of two groups has a member outside the largest
                for i in range(0, len(rest), 256):
                    p, q = np.nonzero((apart_of(rest[i : i + 256]) <= most) & (group[rest[i : i + 256]][:, None] != group))
                    x.append(s + rest[i + p]), y.append(s + q), sure.append(np.zeros(len(p), dtype=bool))
            if x:
                yield pa.RecordBatch.from_arrays([pa.array(names[np.concatenate(x)]), pa.array(names[np.concatenate(y)]), pa.array(np.concatenate(sure))], ["a", "b", "sure"])

    form = "a bigint, b bigint, sure boolean"
    return calm.mapInArrow(linked, form).union(crowded.mapInArrow(linked, form)).where("a != b")


def verified(docs: DataFrame, sigs: DataFrame, pairs: DataFrame, key: str, text: str, threshold: float, shingle: int) -> DataFrame:
    """The pairs (a, b) of contents whose weighted Jaccard similarity is at least the threshold, by all their elements as numbers of 32 bits."""
    kind = dict(docs.dtypes)[key]
    wanted = pairs.select(F.col("a").alias("w")).union(pairs.select(F.col("b").alias("w"))).distinct()
    # One document of each content is read again.
    read = sigs.join(wanted, "w", "left_semi").groupBy("w").agg(F.min("k").alias("k"))
    read = written(read, "wanted")

    def sets(batches):
        for b in batches:
            for a, texts in slices(b.column(1)):
                element, layer, doc, _ = elements(texts, shingle)
                at = (mixed(element + layer * _C2, 5) >> np.uint64(32)).astype(np.uint32)
                order = np.lexsort((at, doc))
                parts = np.split(at[order], np.cumsum(np.bincount(doc, minlength=len(texts)))[:-1])
                yield pa.RecordBatch.from_arrays([b.column(0).slice(a, len(texts)), pa.array(content(element, layer, doc, len(texts))), pa.array([x.tobytes() for x in parts], pa.binary())], ["k", "w", "e"])

    def jaccard(x: pd.Series, y: pd.Series) -> pd.Series:
        out = np.zeros(len(x))
        for i, (p, q) in enumerate(zip(x, y)):
            p, q = np.frombuffer(p, dtype=np.uint32), np.frombuffer(q, dtype=np.uint32)
            both = len(np.intersect1d(p, q))
            out[i] = both / max(1, len(p) + len(q) - both)
        return pd.Series(out)

    n = read.count()
    rows = docs.where(F.col(text).isNotNull()).select(F.col(key).alias("k"), F.col(text).cast("string").alias("t")).join(few(read.select("k"), n), "k", "left_semi")
    # Of a key's several texts only the one that is asked for, and one of those with equal words.
    sized = rows.mapInArrow(sets, f"k {kind}, w bigint, e binary").join(few(read, n), ["k", "w"], "left_semi").groupBy("w").agg(F.first("e").alias("e"))
    sized = written(sized, "elements")
    both = pairs.join(sized.select(F.col("w").alias("a"), F.col("e").alias("ea")), "a").join(sized.select(F.col("w").alias("b"), F.col("e").alias("eb")), "b")
    close = written(both.where(F.pandas_udf(jaccard, "double")("ea", "eb") >= threshold).select("a", "b"), "close")
    for t in (read, sized):
        drop_written(t)
    return close


def grouped(docs: DataFrame, key: str, text: str, threshold: float, k: int, bands: int, shingle: int, hot: int) -> tuple[DataFrame, DataFrame]:
    """(signatures, (node, root)): every document, and the smallest one of its group where that is another one.

    A document is its key and its words, (k, w), w a number of 64 bits that two different contents share with a chance of one in 2^64. So each text of a key that repeats is judged by itself. Documents of equal words are one content
    in the search; only at the end do contents' groups become groups of documents.
    """
    sigs = written(signed(docs, key, text, k, bands, shingle), "signatures")
    same = written(sigs.groupBy("w").agg(F.min("k").alias("k"), F.first("small").alias("small"), F.first("bands").alias("bands")), "contents")
    near = written(links(same, k, threshold, hot), "pairs")
    sure = written(components(near.where("sure").select("a", "b")), "sure")
    # Only pairs that the sure links leave apart need their words looked at.
    tie = lambda side: sure.select(F.col("node").alias(side), F.col("root").alias(f"{side}_root"))
    open_ = near.where("not sure").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct().join(tie("a"), "a", "left").join(tie("b"), "b", "left")
    unsure = written(open_.where("coalesce(a_root, a) != coalesce(b_root, b)").select("a", "b"), "unsure")
    close = verified(docs, sigs, unsure, key, text, threshold, shingle)
    groups = components(sure.select(F.col("node").alias("a"), F.col("root").alias("b")).union(close))
    member = same.select("w", "k").join(groups.withColumnRenamed("node", "w"), "w", "left").select("w", F.coalesce("root", "w").alias("g"), F.struct("k", "w").alias("node"))
    best = member.groupBy("g").agg(F.min("node").alias("root"))
    best = written(member.select("w", "g").join(best, "g").select("w", "root"), "best")
    roots = sigs.select("k", "w").join(best, "w").select(F.struct("k", "w").alias("node"), "root").where("node != root").distinct()
    roots = written(roots, "roots")
    for t in (same, near, sure, unsure, close, best):
        drop_written(t)
    return sigs, roots


def duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", threshold: float = THRESHOLD, k: int = COORDINATES, bands: int = BANDS, shingle: int = SHINGLE, hot: int = HOT) -> DataFrame:
    """Result: key, duplicate_of, similarity; one row for each document that is to go, with the one of its group that stays.

    The smallest key of a group stays. A group is a connected component of links, which near the threshold are decided by the
    documents' words and else by signatures; similarity is that of the two documents of the row, by their signatures, and may be below the threshold where others link them. Documents of equal
    words are one document in the banded join, so any number of copies costs one row each. Null keys, null texts and texts
    without letters or digits are in no group. Rows that repeat a key and words are one document; the same key with other
    words is another one, so a key may be listed for one of its texts and stay for the others. Other columns are ignored. An empty table gives no rows.
    """
    sigs, roots = grouped(docs, key, text, threshold, k, bands, shingle, hot)
    members = roots
    sig = sigs.select(F.struct("k", "w").alias("node"), "sig").dropDuplicates(["node"])
    scored = members.join(sig.withColumnRenamed("sig", "sa"), "node")
    scored = scored.join(sig.select(F.col("node").alias("root"), F.col("sig").alias("sb")), "root")
    return scored.select(F.col("node.k").alias(key), F.col("root.k").alias("duplicate_of"), agreement("sa", "sb", k).alias("similarity"))


def without_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", threshold: float = THRESHOLD, k: int = COORDINATES, bands: int = BANDS, shingle: int = SHINGLE, hot: int = HOT) -> DataFrame:
    """The documents without those that `duplicates` lists, and one row of each key that repeats with equal words; columns as they are.

    What goes is named by its key and its text, so another text of the same key is not touched. Rows without a key or without
    words stay, repeated or not. An empty table gives no rows.
    """
    sigs, roots = grouped(docs, key, text, threshold, k, bands, shingle, hot)
    mine = F.struct("k", "w").alias("node")
    texts = sigs.select(mine, "t")
    lost = texts.join(roots.select("node"), "node", "left_semi")
    # Several texts of equal words under one key: the one of the smallest number stands for them.
    several = texts.groupBy("node").agg(F.min("t").alias("first"), F.max("t").alias("last")).where("first != last")
    lost = lost.union(texts.join(several, "node").where("t != first").select("node", "t"))
    gone = written(lost.select(F.col("node.k").alias(key), F.col("t").alias("__text")).distinct(), "gone")
    again = written(sigs.groupBy("k", "t").count().where("count > 1").select(F.col("k").alias(key), F.col("t").alias("__text")), "repeated")
    drop_written(roots)
    drop_written(sigs)
    kept, n, m = docs.withColumn("__text", F.xxhash64(F.col(text).cast("string"))), gone.count(), again.count()
    if n:
        kept = kept.join(few(gone, n), [key, "__text"], "left_anti")
    if not m:
        return kept.select(docs.columns)
    once = kept.join(few(again, m), [key, "__text"], "left_anti").select(docs.columns)
    twice = kept.join(few(again, m), [key, "__text"], "left_semi").dropDuplicates([key, text]).select(docs.columns)
    return once.unionByName(twice)
