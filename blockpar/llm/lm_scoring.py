"""Language-model scores by a probabilistic suffix tree over words: contexts of varying length, kept where a divergence test says
that they change the next word, smoothed by their shorter suffixes; the longest kept suffix is the state that scores a word.

Every word and every run of words that occurs twice is in the tree, whatever the input's size. `score` never holds the tree
in one place: what follows a word is a subtree of its own, grown in the task that the word's runs are sent to, and only chances come
back. `grown` has the same tree whole on the driver, for tables that are small enough, and to test against.
"""

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockpar.llm.common import drop_written, hashes, mixed, slices, words_of, written

#: Contexts of at most so many words.
DEPTH = 3
#: A word is a symbol of its own, a run of words a possible context, and a next word remembered with its context from so many times on.
LEAST = 2
#: The same as shares of all words, for smaller trees on the driver; 0 leaves it at LEAST.
SHARE = NEXT_SHARE = 0.0
#: A context is kept if the words after it diverge from those after its suffix by this many nats in all, and half a nat for each kind of word.
DIVERGENCE = 12.0
#: A suffix counts like so many occurrences when its distribution smooths the next longer one.
KAPPA = 5.0
#: Symbols that stand for any rarer word, and for the start of a text.
RARE, START, FIRST = 0, 1, 2
#: Distinct keys that a task holds before it passes them on, and bytes of symbols that are looked at together.
HELD, CHUNK = 1_000_000, 1 << 20
#: Words and texts of a block, whose distinct words and runs are sent out together; and runs that one task grows a part of the tree from, more or less.
BLOCK, BLOCK_TEXTS, PART = 1 << 20, 1 << 16, 1 << 20


class Tally:
    """Counts of numbers, passed on in batches of distinct ones."""

    def __init__(self, most: int = HELD):
        self.most, self.parts, self.size = most, [], 0

    def add(self, keys: np.ndarray):
        """Takes the keys; gives back a batch when enough are held."""
        self.parts.append(np.unique(keys, return_counts=True))
        self.size += len(self.parts[-1][0])
        if self.size >= self.most:
            yield from self.rest()

    def rest(self):
        if self.parts:
            keys, counts = (np.concatenate(c) for c in zip(*self.parts))
            self.parts, self.size = [], 0
            order = np.argsort(keys, kind="stable")
            keys, counts = keys[order], counts[order]
            at = np.flatnonzero(np.append(True, keys[1:] != keys[:-1])) if len(keys) else np.zeros(0, dtype=np.int64)
            if len(at):
                yield pa.RecordBatch.from_arrays([pa.array(keys[at]), pa.array(np.add.reduceat(counts, at))], ["key", "n"])


def place(sorted_keys: np.ndarray, keys: np.ndarray) -> np.ndarray:
    """The place of each key, or -1."""
    if not len(sorted_keys):
        return np.full(len(keys), -1)
    at = np.minimum(np.searchsorted(sorted_keys, keys), len(sorted_keys) - 1)
    return np.where(sorted_keys[at] == keys, at, -1)


class Tree:
    """Contexts level by level as sorted arrays, which is what is broadcast.

    A context of d words is its earliest word and the context of the other d - 1: the number `earliest * contexts of the
    level before + place of the suffix` names it exactly. Every suffix of a context is there too.
    """

    def __init__(self, symbols: np.ndarray, vocabulary: int, words: int):
        self.symbols, self.vocabulary, self.words = np.sort(symbols), vocabulary, words
        self.width = len(symbols) + FIRST
        self.contexts: list[np.ndarray] = [np.zeros(1, dtype=np.int64)]  # of level 0: the empty one
        self.kept: list[np.ndarray] = []  # whether the divergence test keeps the context
        self.backoffs: list[np.ndarray] = []  # log weight of the suffix
        self.pairs: list[np.ndarray] = []  # sorted numbers: place of the context * width + next word
        self.logs: list[np.ndarray] = []  # log chance of those next words

    def read(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(symbol of each word, words of each text)"""
        words, codes, lens = words_of(texts, letters_only=False)
        at = place(self.symbols, hashes(words).view(np.int64)) if len(words) else np.zeros(0, dtype=np.int64)
        return np.where(at >= 0, at + FIRST, RARE)[codes], lens

    def walk(self, words: np.ndarray, lens: np.ndarray):
        """For each level: (numbers of the words that have a context of this length, the contexts' places)."""
        nth = np.arange(len(words)) - np.repeat(np.cumsum(lens) - lens, lens)
        who, at = np.arange(len(words)), np.zeros(len(words), dtype=np.int64)
        yield who, at
        for d in range(1, len(self.contexts)):
            more = nth[who] >= d - 1  # the first word's context is the start of the text, and ends there
            who, at = who[more], at[more]
            before = np.where(nth[who] >= d, words[np.maximum(who - d, 0)], START)
            at = place(self.contexts[d], before * len(self.contexts[d - 1]) + at)
            who, at = who[at >= 0], at[at >= 0]
            yield who, at

    def score(self, words: np.ndarray, lens: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(log chance of each word in its state, the state's length)"""
        logs, depth = np.zeros(len(words)), np.zeros(len(words), dtype=np.int64)
        for d, (who, at) in enumerate(self.walk(words, lens)):
            if d >= len(self.kept):
                break
            state = self.kept[d][at]
            who, at = who[state], at[state]
            pair = place(self.pairs[d], at * self.width + words[who])
            told = pair >= 0
            logs[who[told]] = self.logs[d][pair[told]]
            logs[who[~told]] += self.backoffs[d][at[~told]]
            depth[who] = d
        return logs - np.where(words == RARE, math.log(max(1, self.vocabulary - len(self.symbols))), 0.0), depth


def counted_words(docs: DataFrame, text: str) -> DataFrame:
    """(key, n): the hash of every distinct word of all texts, and how often it occurs."""

    def count(batches):
        tally = Tally()
        for b in batches:
            for _, texts in slices(b.column(0)):
                words, codes, _ = words_of(texts, letters_only=False)
                yield from tally.add(hashes(words).view(np.int64)[codes] if len(words) else np.zeros(0, dtype=np.int64))
        yield from tally.rest()

    return docs.select(F.col(text).cast("string")).mapInArrow(count, "key bigint, n bigint").groupBy("key").agg(F.sum("n").alias("n"))


def encoded(docs: DataFrame, key: str, text: str, tree: Tree) -> DataFrame:
    """(k, ids): every text as its symbols, in two or four bytes each: texts are tokenised once, and all levels read these."""
    held = docs.sparkSession.sparkContext.broadcast(tree)
    kind, size = dict(docs.dtypes)[key], symbol_type(tree)

    def encode(batches):
        tree = held.value
        for b in batches:
            for a, texts in slices(b.column(1)):
                words, lens = tree.read(texts)
                ends = np.cumsum(lens)
                flat = words.astype(size)
                yield pa.RecordBatch.from_arrays([b.column(0).slice(a, len(texts)), pa.array([flat[e - n : e].tobytes() for e, n in zip(ends.tolist(), lens.tolist())], pa.binary())], ["k", "ids"])

    return docs.select(F.col(key), F.col(text).cast("string")).mapInArrow(encode, f"k {kind}, ids binary")


def symbol_type(tree: Tree):
    return np.uint16 if tree.width <= 1 << 16 else np.uint32


def chunks(column: pa.Array, size):
    """(first row, symbols, symbols of each row) of a column of encoded texts, about CHUNK bytes at a time."""
    for a, part in slices(column, CHUNK):
        rows = part.to_pylist()
        lens = np.array([len(r) for r in rows], dtype=np.int64) // np.dtype(size).itemsize
        yield a, np.frombuffer(b"".join(rows), dtype=size).astype(np.int64), lens


def counted_next(ids: DataFrame, tree: Tree) -> DataFrame:
    """(key, n): for every context of the tree's last level, how often each next word follows, over all texts."""
    held = ids.sparkSession.sparkContext.broadcast(tree)
    size = symbol_type(tree)

    def count(batches):
        tree, tally = held.value, Tally()
        for b in batches:
            for _, words, lens in chunks(b.column(0), size):
                *_, (who, at) = tree.walk(words, lens)
                yield from tally.add(at * tree.width + words[who])
        yield from tally.rest()

    return ids.select("ids").mapInArrow(count, "key bigint, n bigint").groupBy("key").agg(F.sum("n").alias("n"))


def columns(df: DataFrame, *names: str) -> list[np.ndarray]:
    got = df.select(*names).toPandas()
    return [got[n].to_numpy() for n in names]


def grown(docs: DataFrame, key: str = "doc_id", text: str = "text", depth: int = DEPTH, share: float = SHARE, next_share: float = NEXT_SHARE, divergence: float = DIVERGENCE, kappa: float = KAPPA) -> tuple[Tree, DataFrame]:
    """The tree of all texts, and the texts as symbols. Each level counts what follows every frequent run of words, over all documents.

    The driver and every task hold the whole tree, so this is for small tables; `score` has no such bound. With thresholds as
    shares of all words, each level has at most 1 / share contexts and 1 / next_share remembered next words.
    """
    spark = docs.sparkSession
    words = written(counted_words(docs, text), "words")
    total, vocabulary = words.agg(F.sum("n"), F.count("*")).first()
    total = total or 0
    least, least_next = max(LEAST, math.ceil(share * total)), max(LEAST, math.ceil(next_share * total))
    (symbols,) = columns(words.where(F.col("n") >= least), "key")
    tree = Tree(symbols.astype(np.int64), vocabulary, total)
    drop_written(words)
    ids = written(encoded(docs, key, text, tree), "symbols")
    width, before, old = tree.width, None, []
    for d in range(depth + 1):
        runs = written(counted_next(ids, tree), f"next-{d}")
        at_least = 1 if d == 0 else least_next
        context, told = F.expr(f"key div {width}"), F.col("n") >= at_least
        loose = F.sum(F.when(told, 0).otherwise(F.col("n")))
        sizes = runs.groupBy(context.alias("context")).agg(F.sum("n").alias("size"), loose.alias("loose"), F.count("*").alias("kinds"))
        at, size, rest, kinds = (c.astype(np.int64) for c in columns(sizes, "context", "size", "loose", "kinds"))
        if d == 0:
            scored = runs.withColumn("q", F.lit(1.0 / max(1, vocabulary)))
        else:
            suffix = tree.contexts[d] % len(tree.contexts[d - 1])
            keyed = joined(runs, context, {"context": np.arange(len(suffix)), "suffix": suffix})
            keyed = keyed.withColumn("suffix_key", F.col("suffix") * width + F.expr(f"key % {width}"))
            scored = keyed.join(before.select(F.col("key").alias("suffix_key"), F.col("p").alias("q")), "suffix_key").select("key", "n", "q")
            scored = written(scored, f"scored-{d}")
        told_more = scored.groupBy(context.alias("context")).agg(F.sum(F.col("n") * F.log(F.col("n") / F.col("q"))).alias("gain"))
        where, gain = columns(told_more, "context", "gain")
        m = len(tree.contexts[d])
        all_size, all_rest, all_kinds, all_gain = np.zeros(m), np.zeros(m), np.zeros(m), np.zeros(m)
        all_size[at], all_rest[at], all_kinds[at] = size, rest, kinds
        all_gain[where.astype(np.int64)] = gain
        seen = all_size > 0
        all_gain -= all_size * np.log(np.maximum(all_size, 1))
        keep = seen if d == 0 else seen & (all_gain > divergence + all_kinds / 2)
        tree.kept.append(keep)
        tree.backoffs.append(np.where(keep, np.log((all_rest + kappa) / (all_size + kappa)), 0.0))
        # Remembered words have their counts; what the others have, and kappa, is shared out as the suffix does. It sums to 1.
        verdict = joined(scored, context, {"context": at, "size": size, "loose": rest, "keep": keep[at].astype(np.int64)})
        smooth = (F.when(told, F.col("n")).otherwise(0) + (F.col("loose") + kappa) * F.col("q")) / (F.col("size") + kappa)
        # A context that isn't kept passes on its suffix's chances, so the next level smooths with the longest kept suffix.
        before = verdict.select("key", "n", "keep", F.when(F.col("keep") == 1, smooth).otherwise(F.col("q")).alias("p"))
        pair, p = columns(before.where("keep = 1").where(told), "key", "p")
        order = np.argsort(pair)
        tree.pairs.append(pair[order].astype(np.int64))
        tree.logs.append(np.log(p[order].astype(np.float64)))
        if d == depth:
            break
        frequent = columns(runs.where(F.col("n") >= least), "key")[0].astype(np.int64)
        contexts = contexts_of(tree, frequent, d)
        for t in old:
            drop_written(t)
        old = [runs] if d == 0 else [runs, scored]
        if not len(contexts):
            break
        tree.contexts.append(contexts)
    return tree, ids


def joined(df: DataFrame, context, table: dict[str, np.ndarray]) -> DataFrame:
    """Rows with their context's numbers: a table of the level's contexts, which is broadcast."""
    kind = ", ".join(f"{c} bigint" for c in table)
    small = df.sparkSession.createDataFrame(pd.DataFrame({c: v.astype(np.int64) for c, v in table.items()}), kind)
    return df.withColumn("context", context).join(F.broadcast(small), "context")


def contexts_of(tree: Tree, runs: np.ndarray, d: int) -> np.ndarray:
    """The contexts of d + 1 words that frequent runs (a context of d words and a next word) are: sorted numbers."""
    at, last = runs // tree.width, runs % tree.width
    words = []  # of the run's context, the earliest first
    for level in range(d, 0, -1):
        words.append(tree.contexts[level][at] // len(tree.contexts[level - 1]))
        at = tree.contexts[level][at] % len(tree.contexts[level - 1])
    suffix, ok = np.zeros(len(runs), dtype=np.int64), np.ones(len(runs), dtype=bool)
    run = [*words, last]
    for level in range(1, d + 1):  # the run's own suffixes, from its last word
        suffix = place(tree.contexts[level], run[-level] * len(tree.contexts[level - 1]) + suffix)
        ok &= suffix >= 0
        suffix = np.maximum(suffix, 0)
    found = (run[0] * len(tree.contexts[d]) + suffix)[ok]
    if d == 0:
        found = np.append(found, START)
    return np.unique(found)


def scores(ids: DataFrame, tree: Tree, key: str = "doc_id") -> DataFrame:
    """ids (k, ids), as `encoded` makes them -> key, n_words, log_prob (nats), bits_per_word, mean_depth (of the states); one row for every row.

    Null and empty texts have 0 words, log_prob 0 and null means. Null keys are passed on; rows that repeat are scored each.
    Other columns are ignored. An empty table gives no rows.
    """
    kind, size = dict(ids.dtypes)["k"], symbol_type(tree)
    held = ids.sparkSession.sparkContext.broadcast(tree)

    def scored(batches):
        tree = held.value
        for b in batches:
            for a, words, lens in chunks(b.column(1), size):
                logs, depth = tree.score(words, lens)
                doc = np.repeat(np.arange(len(lens)), lens)
                total = np.bincount(doc, weights=logs, minlength=len(lens))
                deep = np.bincount(doc, weights=depth, minlength=len(lens))
                n, none = np.maximum(lens, 1), lens == 0
                yield pa.RecordBatch.from_arrays(
                    [b.column(0).slice(a, len(lens)), pa.array(lens), pa.array(total), pa.array(-total / n / math.log(2), mask=none), pa.array(deep / n, mask=none)],
                    ["k", "n_words", "log_prob", "bits_per_word", "mean_depth"],
                )

    out = ids.select("k", "ids").mapInArrow(scored, f"k {kind}, n_words bigint, log_prob double, bits_per_word double, mean_depth double")
    return out.withColumnRenamed("k", key)


def packed(x: np.ndarray) -> bytes:
    """Numbers as bytes: all first bytes, then all second ones, ..., compressed."""
    return len(x).to_bytes(8, "little") + pa.compress(np.ascontiguousarray(np.ascontiguousarray(x).view(np.uint8).reshape(len(x), x.itemsize).T).tobytes(), "zstd", asbytes=True) if len(x) else b""


def unpacked(b: bytes, kind) -> np.ndarray:
    if not b:
        return np.zeros(0, dtype=kind)
    n, size = int.from_bytes(b[:8], "little"), np.dtype(kind).itemsize
    planes = np.frombuffer(pa.decompress(b[8:], n * size, "zstd", asbytes=True), dtype=np.uint8).reshape(size, n)
    return np.ascontiguousarray(planes.T).reshape(-1).view(kind)


class Words:
    """What every task knows: how the symbols are numbered, and to which part of the tree a run of words belongs.

    Symbols are numbered by how often they occur, the most frequent first, so a few first numbers tell how often each one occurs.
    Runs belong where their last word is; those of a word with many runs are dealt by the word before it, too.
    """

    def __init__(self, total: int, texts: int, found: tuple[np.ndarray, np.ndarray, np.ndarray], lots: int, depth: int, least: int, divergence: float, kappa: float, part: int):
        """found: (times, lot, words): how many words of each lot of the vocabulary occur so many times."""
        times, lot, words = found
        self.total, self.vocabulary, self.depth, self.least, self.divergence, self.kappa = total, int(words.sum()), depth, least, divergence, kappa
        self.lots = lots
        own = times >= least
        self.rare, self.known = int((times * words)[~own].sum()), int(words[own].sum())
        times, lot, words = (x[own] for x in (times, lot, words))
        order = np.lexsort((lot, -times))
        times, lot, words = (x[order] for x in (times, lot, words))
        first = FIRST + np.cumsum(words) - words
        new = np.append(True, times[1:] != times[:-1])[: len(times)]
        self.times, self.first = times[new], first[new]
        by_key = np.argsort(times * self.lots + lot)
        self.keys, self.starts = (times * self.lots + lot)[by_key], first[by_key]
        self.width = self.known + FIRST
        self.none, self.end, self.base = self.width, self.width + 1, self.width + 2  # no word so far back; the end of a text
        self.texts = texts
        self.parts = max(1, -(-(total + texts) // part))
        often = max(1, part // 4)
        many = FIRST + int(words[times > often].sum())
        self.many = np.array([s for s, n in ((RARE, self.rare), (START, texts)) if n > often] + list(range(FIRST, many)), dtype=np.int64) if self.parts > 1 else np.zeros(0, dtype=np.int64)
        self.shares = np.minimum(self.parts, -(-4 * self.counts(self.many) // part))

    def counts(self, symbols: np.ndarray) -> np.ndarray:
        """How often each symbol occurs; the start of a text, as often as there are texts."""
        n = np.append(self.times, 0)[np.searchsorted(self.first, symbols, "right") - 1]
        return np.where(symbols == RARE, self.rare, np.where(symbols == START, self.texts, n))

    def symbols(self, times: np.ndarray, lot: np.ndarray, rank: np.ndarray) -> np.ndarray:
        """The numbers of words: how often they occur, their lots, and their ranks among the words of the lot that occur as often."""
        at = place(self.keys, times * self.lots + lot)
        return np.where(at >= 0, np.append(self.starts, 0)[at] + rank, RARE)

    def parts_of(self, last: np.ndarray, before: np.ndarray) -> np.ndarray:
        first = (mixed(last.astype(np.uint64)) % np.uint64(self.parts)).astype(np.int64)
        at = place(self.many, last)
        many = at >= 0
        first[many] += (mixed(before[many].astype(np.uint64), 1) % self.shares[at[many]].astype(np.uint64)).astype(np.int64)
        return first % self.parts

    def runs(self, words: np.ndarray, lens: np.ndarray) -> tuple[np.ndarray, ...]:
        """Texts -> (last, before, earliest, next): for each word and each end of a text that has words, the symbols before it."""
        ends = lens + (lens > 0)
        nth = np.arange(ends.sum()) - np.repeat(np.cumsum(ends) - ends, ends)
        flat = np.full(len(nth), self.end, dtype=np.int64)
        flat[nth < np.repeat(lens, ends)] = words
        back = []
        for d in (1, 2, 3):
            at = np.full(len(nth), self.none, dtype=np.int64)
            at[nth == d - 1] = START
            far = np.flatnonzero(nth >= d)
            at[far] = flat[far - d]
            back.append(at if d <= self.depth else np.full(len(nth), self.none, dtype=np.int64))
        return *back, flat

    def distinct(self, words: np.ndarray, lens: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Texts -> (rows of the distinct runs by part and then in order, their columns, counts and parts, the place of every word's run in them)"""
        last, before, earliest, following = self.runs(words, lens)
        order, new = ranked(last * self.base + before, earliest * self.base + following)
        at = order[new]
        number = np.cumsum(new) - 1
        part = self.parts_of(last[at], before[at])
        by_part = np.argsort(part, kind="stable")
        n = np.bincount(number, minlength=len(at))
        back = np.empty(len(at), dtype=np.int64)
        back[by_part] = np.arange(len(at))
        where = np.empty(len(order), dtype=np.int64)
        where[order] = back[number]
        rows = at[by_part]
        return np.stack([x[rows] for x in (last, before, earliest, following)]).astype(np.uint32), n[by_part], part[by_part], where[following != self.end]


def ranked(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(order by x and y, which rows in this order differ from the one before)"""
    order = np.lexsort((y, x))
    new = np.ones(len(order), dtype=bool)
    new[1:] = (x[order[1:]] != x[order[:-1]]) | (y[order[1:]] != y[order[:-1]])
    return order, new


def blocks(docs: DataFrame, key: str, text: str) -> DataFrame:
    """(block, ks, lens, words, codes, n): about BLOCK words in a row: the hash of each distinct word, the most frequent first, each word's place there, and their number.

    Blocks are numbered by the task that makes them, so they must be written before they are read twice.
    """
    kind = dict(docs.dtypes)[key]

    def block(batches):
        serial = TaskContext.get().partitionId() << 32
        ks, lens, known, codes, most, texts, kinds = [], [], [], [], 0, 0, 0

        def row():
            k, flat = pa.concat_arrays(ks), np.concatenate(codes)
            words, same = np.unique(np.concatenate(known), return_inverse=True)
            flat = same[flat]
            n = np.bincount(flat, minlength=len(words))
            order = np.argsort(-n, kind="stable")[: np.count_nonzero(n)]
            rank = np.zeros(len(words), dtype=np.uint32)
            rank[order] = np.arange(len(order))
            blobs = [packed(x) for x in (np.concatenate(lens).astype(np.int64), words[order], rank[flat])]
            return pa.RecordBatch.from_arrays([pa.array([serial]), pa.ListArray.from_arrays(pa.array([0, len(k)], pa.int32()), k), *(pa.array([x], pa.binary()) for x in blobs), pa.array([len(flat)])], ["block", "ks", "lens", "words", "codes", "n"])

        for b in batches:
            for a, some in slices(b.column(1)):
                words, code, n = words_of(some, letters_only=False)
                ks.append(b.column(0).slice(a, len(some))), lens.append(n), codes.append(code.astype(np.int64) + kinds)
                known.append(hashes(words).view(np.int64) if len(words) else np.zeros(0, dtype=np.int64))
                most, texts, kinds = most + len(code), texts + len(n), kinds + len(words)
                if most >= BLOCK or texts >= BLOCK_TEXTS:
                    yield row()
                    serial += 1
                    ks, lens, known, codes, most, texts, kinds = [], [], [], [], 0, 0, 0
        if ks:
            yield row()

    return docs.select(F.col(key).alias("k"), F.col(text).cast("string")).mapInArrow(block, f"block bigint, ks array<{kind}>, lens binary, words binary, codes binary, n bigint")


def by_lot(words: np.ndarray, lots: int) -> tuple[np.ndarray, np.ndarray]:
    """(order of the words by lot, the lot of each one in this order)"""
    lot = (mixed(words.view(np.uint64), 2) % np.uint64(lots)).astype(np.int64)
    order = np.argsort(lot, kind="stable")
    return order, lot[order]


def counted_by_lot(raw: DataFrame, lots: int) -> DataFrame:
    """(block, lot, times, ranks): for the distinct words of each block and lot, in their order there, how often each occurs in all
    texts, and its rank among the lot's words that occur as often. Block -1: each number of times that occurs, and its words."""

    def send(batches):
        for b in batches:
            for block, words, codes in zip(*(b.column(c).to_pylist() for c in ("block", "words", "codes"))):
                words = unpacked(words, np.int64)
                n = np.bincount(unpacked(codes, np.uint32), minlength=len(words))
                order, lot = by_lot(words, lots)
                cut = np.flatnonzero(np.append(True, lot[1:] != lot[:-1])) if len(lot) else np.zeros(0, dtype=np.int64)
                for s, e in zip(cut.tolist(), [*cut[1:].tolist(), len(lot)]):
                    blobs = [packed(x[order[s:e]]) for x in (words, n)]
                    yield pa.RecordBatch.from_arrays([pa.array([int(lot[s])]), pa.array([block]), *(pa.array([x], pa.binary()) for x in blobs)], ["lot", "block", "words", "n"])

    def count(table):
        block, lot = (np.asarray(table.column(c).combine_chunks()) for c in ("block", "lot"))
        words, n = ([unpacked(x, np.int64) for x in table.column(c).to_pylist()] for c in ("words", "n"))
        cuts = np.cumsum([0, *map(len, words)]).tolist()
        _, at = np.unique(np.concatenate(words), return_inverse=True)
        times = np.bincount(at, weights=np.concatenate(n)).astype(np.int64)
        order = np.argsort(times, kind="stable")
        all_times, start, size = np.unique(times[order], return_index=True, return_counts=True)
        rank = np.empty(len(times), dtype=np.int64)
        rank[order] = np.arange(len(times)) - np.repeat(start, size)
        blobs = [[packed(x[at[s:e]]) for s, e in zip(cuts, cuts[1:])] + [packed(y)] for x, y in ((times, all_times), (rank, size.astype(np.int64)))]
        return pa.Table.from_arrays([pa.array([*block.tolist(), -1]), pa.array([*lot.tolist(), int(lot[0])]), *(pa.array(x, pa.binary()) for x in blobs)], ["block", "lot", "times", "ranks"])

    return raw.select("block", "words", "codes").mapInArrow(send, "lot bigint, block bigint, words binary, n binary").groupBy("lot").applyInArrow(count, "block bigint, lot bigint, times binary, ranks binary")


def named(held, left: pa.Table, right: pa.Table) -> pa.Table:
    """A block with what the vocabulary says of its words -> (block, ks, lens, ids): its texts as symbols."""
    known = held.value
    words, codes = unpacked(left.column("words")[0].as_py(), np.int64), unpacked(left.column("codes")[0].as_py(), np.uint32)
    order, lot = by_lot(words, known.lots)
    rows = np.argsort(np.asarray(right.column("lot").combine_chunks()), kind="stable").tolist() if right.num_rows else []
    times, ranks = (np.concatenate([np.zeros(0, dtype=np.int64), *(unpacked(right.column(c)[i].as_py(), np.int64) for i in rows)]) for c in ("times", "ranks"))
    symbol = np.empty(len(words), dtype=np.uint32)
    symbol[order] = known.symbols(times, lot, ranks)
    return pa.Table.from_arrays([left.column("block"), left.column("ks"), left.column("lens"), pa.array([packed(symbol[codes])], pa.binary())], ["block", "ks", "lens", "ids"])


def opened(lens: bytes, ids: bytes) -> tuple[np.ndarray, np.ndarray]:
    return unpacked(ids, np.uint32).astype(np.int64), unpacked(lens, np.int64)


#: Distinct runs of a block, or what follows a word of many runs in all texts (block -1), on the way to a part of the tree.
SENT = "part bigint, block bigint, last binary, before binary, earliest binary, following binary, n binary"


def sent(held, batches):
    """Rows of blocks -> rows of SENT: the distinct runs of each block for every part."""
    known = held.value
    for b in batches:
        for block, lens, ids in zip(*(b.column(c).to_pylist() for c in ("block", "lens", "ids"))):
            columns, n, part, _ = known.distinct(*opened(lens, ids))
            cut = np.flatnonzero(np.append(True, part[1:] != part[:-1])) if len(part) else np.zeros(0, dtype=np.int64)
            for s, e in zip(cut.tolist(), [*cut[1:].tolist(), len(part)]):
                row = [pa.array([packed(x[s:e])], pa.binary()) for x in (*columns, n.astype(np.uint32))]
                yield pa.RecordBatch.from_arrays([pa.array([int(part[s])]), pa.array([block]), *row], ["part", "block", "last", "before", "earliest", "following", "n"])


def followers(encoded: DataFrame, words: Words, held) -> DataFrame:
    """SENT rows of block -1: all that follows each word of many runs, for each part that has some of its runs."""
    base = words.base

    def count(batches):
        known = held.value
        for b in batches:
            for lens, ids in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                last, _, _, following = known.runs(*opened(lens, ids))
                at = place(known.many, last)
                some = (at >= 0) & (following != known.end)
                keys, n = np.unique(at[some] * base + following[some], return_counts=True)
                part = known.parts_of(known.many[keys // base], keys % base)
                order = np.argsort(part, kind="stable")
                yield from cut(part[order], "part", keys[order], n[order])

    def cut(by, name, keys, n):
        at = np.flatnonzero(np.append(True, by[1:] != by[:-1])[: len(by)])
        for s, e in zip(at.tolist(), [*at[1:].tolist(), len(by)]):
            yield pa.RecordBatch.from_arrays([pa.array([int(by[s])]), pa.array([packed(keys[s:e])], pa.binary()), pa.array([packed(n[s:e].astype(np.int64))], pa.binary())], [name, "keys", "n"])

    def merged(table):
        keys, n = (np.concatenate([unpacked(x, np.int64) for x in table.column(c).to_pylist()]) for c in ("keys", "n"))
        keys, at = np.unique(keys, return_inverse=True)
        return keys, np.bincount(at, weights=n).astype(np.int64)

    def of_part(table):
        keys, n = merged(table)
        return pa.Table.from_batches(list(cut(keys // base, "which", keys, n)))

    def whole(table):
        known = held.value
        keys, n = merged(table)
        which = int(keys[0] // base)
        last = int(known.many[which])
        first = int(known.parts_of(np.array([last]), np.array([0]))[0]) - int(mixed(np.array([0], dtype=np.uint64), 1)[0] % np.uint64(known.shares[which]))
        to = [(first + i) % known.parts for i in range(int(known.shares[which]))]
        blobs = [packed(np.full(len(keys), last, dtype=np.uint32)), b"", b"", packed((keys % base).astype(np.uint32)), packed(n.astype(np.int64))]
        return pa.Table.from_arrays([pa.array(to), pa.array([-1] * len(to)), *(pa.array([x] * len(to), pa.binary()) for x in blobs)], ["part", "block", "last", "before", "earliest", "following", "n"])

    pairs = encoded.select("lens", "ids").mapInArrow(count, "part bigint, keys binary, n binary")
    return pairs.groupBy("part").applyInArrow(of_part, "which bigint, keys binary, n binary").groupBy("which").applyInArrow(whole, SENT)


def chances(known: Words, runs: list[np.ndarray], n: np.ndarray, more: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """The subtrees of some words. runs (last, before, earliest, following), each once, in order, and how often; more (last,
    following, n): what follows words of many runs in all texts -> (chance of what follows in its state, the state's length) for each run.
    """
    last, before, earliest, following = runs
    said = following != known.end
    single = lambda symbols: (known.counts(symbols) + known.kappa / max(1, known.vocabulary)) / (known.total + known.kappa)
    p, depth = single(np.where(said, following, RARE)), np.zeros(len(last), dtype=np.int64)
    first = np.ones(len(last), dtype=bool)
    for d in range(1, known.depth + 1):
        new = (last, before, earliest)[d - 1]
        start = first if d > 1 else np.zeros(len(last), dtype=bool)
        start = start | np.append(True, new[1:] != new[:-1])[: len(last)]
        context = np.cumsum(start) - 1
        first = start
        occurs, symbol = np.bincount(context, weights=n), new[start]
        there = (occurs >= known.least) & (symbol != known.none)
        if d == 1:
            there = (known.counts(symbol) >= known.least) | (symbol == START)
        told = np.flatnonzero(said & there[context])
        keys, at, pair = np.unique(context[told] * known.base + following[told], return_index=True, return_inverse=True)
        often = np.bincount(pair, weights=n[told], minlength=len(keys))
        of, q = keys // known.base, p[told[at]]
        if d == 1 and len(more[0]):  # of a word of many runs, only some are here: its followers are counted elsewhere
            mine = np.minimum(np.searchsorted(symbol, more[0]), len(symbol) - 1)
            mine = np.where(symbol[mine] == more[0], mine, -1)
            here = mine >= 0
            others = ~np.isin(symbol[of], more[0])
            all_keys = np.concatenate([keys[others], mine[here] * known.base + more[1][here]])
            all_n = np.concatenate([often[others], more[2][here]])
            order = np.argsort(all_keys)
            all_keys, often = all_keys[order], all_n[order]
            pair = np.searchsorted(all_keys, keys)[pair]
            keys, of = all_keys, all_keys // known.base
            q = single(keys % known.base)
        size, kinds = np.bincount(of, weights=often, minlength=len(symbol)), np.bincount(of, minlength=len(symbol))
        loose = np.bincount(of, weights=np.where(often < known.least, often, 0), minlength=len(symbol))
        gain = np.bincount(of, weights=often * np.log(often / q), minlength=len(symbol)) - size * np.log(np.maximum(size, 1))
        keep = (size > 0) & (gain > known.divergence + kinds / 2)
        smooth = (np.where(often >= known.least, often, 0) + (loose[of] + known.kappa) * q) / (size[of] + known.kappa)
        kept = keep[context[told]]
        p[told[kept]] = smooth[pair[kept]]
        depth[told[kept]] = d
    return p, depth


#: Log chances come back as whole numbers of this share of a nat, which take little more than half the bytes.
FINE = 2.0**-32


def answered(held, table: pa.Table) -> pa.Table:
    """Rows of SENT of one part -> (block, part, logs, depths): for each block's runs, in the order in which they came."""
    known = held.value
    block = np.asarray(table.column("block").combine_chunks())
    took = lambda c, kind, which: [unpacked(table.column(c)[i].as_py(), kind) for i in which]
    own, wide = np.flatnonzero(block >= 0).tolist(), np.flatnonzero(block < 0).tolist()
    if not own:
        return pa.Table.from_arrays([pa.array([], pa.int64()), pa.array([], pa.int64()), pa.array([], pa.binary()), pa.array([], pa.binary())], ["block", "part", "logs", "depths"])
    got = [took(c, np.uint32, own) for c in ("last", "before", "earliest", "following", "n")]
    lens = [len(x) for x in got[0]]
    last, before, earliest, following, n = (np.concatenate([*c, np.zeros(0, dtype=np.uint32)]).astype(np.int64) for c in got)
    order, new = ranked(last * known.base + before, earliest * known.base + following)
    number = np.empty(len(order), dtype=np.int64)
    number[order] = np.cumsum(new) - 1
    more = [np.concatenate([*took(c, kind, wide), np.zeros(0, dtype=kind)]).astype(np.int64) for c, kind in (("last", np.uint32), ("following", np.uint32), ("n", np.int64))]
    at = order[new]
    p, depth = chances(known, [x[at] for x in (last, before, earliest, following)], np.bincount(number, weights=n, minlength=len(at)), more)
    logs, depth = np.rint(np.log(p) / -FINE).astype(np.int64)[number], depth[number].astype(np.uint8)
    cuts = np.cumsum([0, *lens]).tolist()
    blobs = [[packed(x[s:e]) for s, e in zip(cuts, cuts[1:])] for x in (logs, depth)]
    return pa.Table.from_arrays([pa.array(block[own]), table.column("part").combine_chunks().take(pa.array(own, pa.int64())), *(pa.array(x, pa.binary()) for x in blobs)], ["block", "part", "logs", "depths"])


def summed(held, left: pa.Table, right: pa.Table) -> pa.Table:
    """A block and the answers of all parts to it -> its texts' scores."""
    known = held.value
    row = {c: left.column(c)[0] for c in ("ks", "lens", "ids")}
    words, lens = opened(row["lens"].as_py(), row["ids"].as_py())
    *_, where = known.distinct(words, lens)
    order = np.argsort(np.asarray(right.column("part").combine_chunks()), kind="stable").tolist() if right.num_rows else []
    logs, depth = (np.concatenate([*(unpacked(right.column(c)[i].as_py(), kind) for i in order), np.zeros(0, dtype=kind)])[where] for c, kind in (("logs", np.int64), ("depths", np.uint8)))
    logs = logs * -FINE - np.where(words == RARE, math.log(max(1, known.vocabulary - known.known)), 0.0)
    doc = np.repeat(np.arange(len(lens)), lens)
    total, deep = (np.bincount(doc, weights=x, minlength=len(lens)).astype(np.float64) for x in (logs, depth))  # of no words, whole numbers
    n, none = np.maximum(lens, 1), lens == 0
    return pa.Table.from_arrays([row["ks"].values, pa.array(lens), pa.array(total), pa.array(-total / n / math.log(2), mask=none), pa.array(deep / n, mask=none)], ["k", "n_words", "log_prob", "bits_per_word", "mean_depth"])


def score(docs: DataFrame, key: str = "doc_id", text: str = "text", depth: int = DEPTH, least: int = LEAST, divergence: float = DIVERGENCE, kappa: float = KAPPA, part: int = PART) -> DataFrame:
    """Grows the tree of all documents and scores each of them -> key, n_words, log_prob (nats), bits_per_word, mean_depth (of the states);
    a row for every row, with null means for null and empty texts.

    The tree has contexts of up to `depth` words, three at most, and nothing that occurs `least` times is left out of it. A
    task holds about `part` runs of words; only those of one pair of words are never cut. No table of words or runs is ever in one place.
    Null keys are passed on, rows that repeat are counted and scored each, other columns are ignored, and an empty table gives no rows.
    """
    context, kind = docs.sparkSession.sparkContext, dict(docs.dtypes)[key]
    raw = written(blocks(docs, key, text), "blocks")
    total, texts = (x or 0 for x in raw.agg(F.sum("n"), F.sum(F.size("ks"))).first())
    lots = max(1, -(-total // (8 * part)))
    counted = written(counted_by_lot(raw, lots), "words")
    found = [(unpacked(r["times"], np.int64), r["lot"], unpacked(r["ranks"], np.int64)) for r in counted.where("block = -1").collect()]
    none = [np.zeros(0, dtype=np.int64)]
    times, lot, n = (np.concatenate(none + c) for c in ([t for t, _, _ in found], [np.full(len(t), x) for t, x, _ in found], [m for _, _, m in found]))
    words = Words(total, texts, (times, lot, n), lots, min(depth, 3), least, divergence, kappa, part)
    held = context.broadcast(words)
    encoded = raw.groupBy("block").cogroup(counted.where("block >= 0").groupBy("block")).applyInArrow(lambda left, right: named(held, left, right), f"block bigint, ks array<{kind}>, lens binary, ids binary")
    encoded = written(encoded, "symbols")
    drop_written(raw), drop_written(counted)
    runs = encoded.select("block", "lens", "ids").mapInArrow(lambda batches: sent(held, batches), SENT)
    if len(words.many):
        runs = runs.unionByName(followers(encoded, words, held))
    answers = runs.groupBy("part").applyInArrow(lambda table: answered(held, table), "block bigint, part bigint, logs binary, depths binary")
    out = encoded.groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(lambda left, right: summed(held, left, right), f"k {kind}, n_words bigint, log_prob double, bits_per_word double, mean_depth double")
    return out.withColumnRenamed("k", key)
