"""Linear models over hashed pieces of words. A word's score is worked out once a slice, however often it occurs."""

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockpar.llm.common import hashes, mixed, owners, slices, words_of


def pieces(words: pa.Array, bits: int, orders: tuple[int, ...], whole: bool) -> tuple[np.ndarray, np.ndarray]:
    """(word, feature) for every run of characters of the given lengths, the word's ends included; whole: also the word itself."""
    text = "\n".join(words.to_pylist())
    code = np.frombuffer(f"\n{text}\n".encode("utf-32-le"), dtype=np.uint32)
    end = code == 10
    word = np.cumsum(end) - 1
    at, feature = [], []
    mask = np.uint64((1 << bits) - 1)
    for n in orders:
        if len(code) < n + 1:
            continue
        gram = np.zeros(len(code) - n + 1, dtype=np.uint64)
        inside = np.zeros(len(gram), dtype=np.int64)
        for k in range(n):
            gram = gram * np.uint64(1_000_003) + code[k : len(gram) + k]
            inside += end[k : len(gram) + k]
        if n == 1:
            keep = inside == 0
        else:  # a word's end may only be the first or the last character
            first, last = end[: len(gram)], end[n - 1 : n - 1 + len(gram)]
            keep = (inside == first.astype(np.int64) + last) & ~(first & last)
        at.append(word[: len(gram)][keep])
        feature.append((mixed(gram[keep], n) & mask).astype(np.int64))
    if whole and len(words):
        at.append(np.arange(len(words)))
        feature.append((mixed(hashes(words), 99) & mask).astype(np.int64))
    if not at:
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
    return np.concatenate(at), np.concatenate(feature)


class Pieces:
    """How texts become features: the share of each hashed piece among all pieces of a text."""

    def __init__(self, bits: int = 12, orders: tuple[int, ...] = (1, 2, 3), whole: bool = False, letters_only: bool = True):
        self.bits, self.orders, self.whole, self.letters_only = bits, orders, whole, letters_only

    def words(self, texts: pa.Array):
        return words_of(texts, self.letters_only)

    def scores(self, texts: pa.Array, weights: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(mean weights of the pieces of each text, words of each text)."""
        words, codes, lens = self.words(texts)
        word, feature = pieces(words, self.bits, self.orders, self.whole)
        n = np.bincount(word, minlength=len(words))
        per = np.stack([np.bincount(word, weights=w[feature], minlength=len(words)) for w in weights.T], axis=1) if len(weights.T) else np.zeros((len(words), 0))
        doc = owners(lens)
        count = np.bincount(doc, weights=n[codes], minlength=len(lens))
        total = np.stack([np.bincount(doc, weights=p[codes], minlength=len(lens)) for p in per.T], axis=1) if per.shape[1] else np.zeros((len(lens), 0))
        return total / np.maximum(count, 1)[:, None], lens

    def sparse(self, texts: pa.Array) -> list[tuple[np.ndarray, np.ndarray]]:
        """The features of each text, for training."""
        words, codes, lens = self.words(texts)
        word, feature = pieces(words, self.bits, self.orders, self.whole)
        order = np.argsort(word, kind="stable")
        word, feature = word[order], feature[order]
        start = np.searchsorted(word, np.arange(len(words) + 1))
        out, at = [], 0
        for n in lens.tolist():
            mine, times = np.unique(codes[at : at + n], return_counts=True)
            at += n
            count = np.zeros(1 << self.bits)
            size = start[mine + 1] - start[mine]
            flat = np.repeat(start[mine] - np.concatenate([[0], np.cumsum(size)[:-1]]) if len(mine) else start[:0], size) + np.arange(size.sum())
            np.add.at(count, feature[flat], np.repeat(times, size))
            idx = np.flatnonzero(count)
            out.append((idx, count[idx] / max(1.0, count.sum())))
        return out


def labelled(docs: DataFrame, labels: DataFrame, key: str, text: str, rows: int) -> DataFrame:
    """(k, label, t) of at most `rows` labelled keys, those with the smallest hashes; of a key's several labels the smallest counts."""
    one = labels.where("k is not null and label is not null").groupBy("k").agg(F.min("label").alias("label"))
    chosen = docs.sparkSession.createDataFrame(one.orderBy(F.xxhash64("k"), "k").limit(rows).collect(), one.schema)
    texts = docs.select(F.col(key).alias("k"), F.col(text).cast("string").alias("t")).where("t is not null")
    return texts.join(F.broadcast(chosen), "k").select("k", "label", "t")


def sampled(docs: DataFrame, labels: DataFrame, key: str, text: str, rows: int, how: Pieces) -> tuple[list, list]:
    """(labels, features) of at most `rows` labelled documents, those with the smallest hashes of the key.

    labels: (k, label). Only the keys are ordered; the texts of the chosen ones are then fetched by a broadcast of at most `rows` keys.
    """
    found = labelled(docs, labels, key, text, rows)

    def features(batches):
        for b in batches:
            for a, texts in slices(b.column(2)):
                got = how.sparse(texts)
                yield pa.RecordBatch.from_arrays(
                    [b.column(0).slice(a, len(texts)), b.column(1).slice(a, len(texts)), pa.array([i for i, _ in got], pa.list_(pa.int32())), pa.array([v for _, v in got], pa.list_(pa.float32()))],
                    ["k", "label", "i", "v"],
                )

    kinds = dict(labels.dtypes)
    got = found.mapInArrow(features, f"k {kinds['k']}, label {kinds['label']}, i array<int>, v array<float>").toPandas()
    got = got.sort_values("k", kind="stable").drop_duplicates("k")  # the same order, whichever task came first
    return got["label"].tolist(), [(np.asarray(i, dtype=np.int64), np.asarray(v, dtype=np.float64)) for i, v in zip(got["i"], got["v"])]


class Matrix:
    """Rows of sparse features, each column divided by its root mean square."""

    def __init__(self, rows: list, width: int):
        self.n, self.width = len(rows), width
        self.lens = np.array([len(i) for i, _ in rows], dtype=np.int64)
        self.cols = np.concatenate([i for i, _ in rows]) if rows else np.zeros(0, dtype=np.int64)
        vals = np.concatenate([v for _, v in rows]) if rows else np.zeros(0)
        self.scale = np.sqrt(np.bincount(self.cols, weights=vals**2, minlength=width) / max(1, self.n))
        self.scale[self.scale == 0] = np.inf
        self.vals = vals / self.scale[self.cols]
        self.rows = owners(self.lens)

    def times(self, w: np.ndarray) -> np.ndarray:
        return np.stack([np.bincount(self.rows, weights=self.vals * c[self.cols], minlength=self.n) for c in w.T], axis=1)

    def back(self, r: np.ndarray) -> np.ndarray:
        return np.stack([np.bincount(self.cols, weights=self.vals * c[self.rows], minlength=self.width) for c in r.T], axis=1)


def fit(x: Matrix, slope, outputs: int, ridge: float = 1e-3, steps: int = 80) -> tuple[np.ndarray, np.ndarray]:
    """Accelerated gradient descent. slope(scores) -> the loss's gradient by score, of curvature at most 1. Returns (weights of unscaled features, offsets)."""
    v = np.ones((x.width, 1)) / np.sqrt(x.width)
    for _ in range(12):
        v = x.back(x.times(v)) / max(1, x.n)
        top = float(np.linalg.norm(v)) or 1.0
        v /= top
    step = 1 / (top * 1.1 + 1 + ridge)
    w, b = np.zeros((x.width, outputs)), np.zeros(outputs)
    pw, pb, t = w, b, 1.0
    for _ in range(steps):
        u = (1 + np.sqrt(1 + 4 * t * t)) / 2
        yw, yb = w + (t - 1) / u * (w - pw), b + (t - 1) / u * (b - pb)
        g = slope(x.times(yw) + yb) / max(1, x.n)
        pw, pb, t = w, b, u
        w, b = yw - step * (x.back(g) + ridge * yw), yb - step * g.sum(axis=0)
    return w / x.scale[:, None], b
