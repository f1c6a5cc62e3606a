"""Toxicity by gradient-boosted trees over dense features of a text, calibrated by isotonic regression."""

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockpar.llm.common import drop_written, owners, slices, written
from blockpar.llm.linear_text import labelled

#: A start that needs no labels; the rest of the lexicon is learned.
INSULTS = "stupid idiot idiots moron morons trash scum pathetic loser losers clown worthless disgusting dumb imbecile fool jerk creep garbage vermin".split()
SECOND_PERSON = frozenset("you your yours yourself u ur du dich dir dein deine deiner deinem deinen ihr euch euer tu toi te ton ta tes vous votre vos tú ti tus usted ustedes vosotros vuestro".split())
#: Words on either side of a hit in which a second person counts as near.
NEAR = 5
STEMS = (4, 5, 6)
LEET = str.maketrans("013457$@!", "oieastsai")
FEATURES = ("words", "hits", "hit_share", "weight_share", "heaviest", "stem_hits", "stem_share", "near_you", "you_share", "capitals", "shouted", "marks", "symbols", "masked", "unmasked_hits")


class Lexicon:
    """Words and beginnings of words with their weights: the log odds of toxic documents among those that hold them."""

    def __init__(self, words: dict[str, float], stems: dict[str, float]):
        self.words, self.stems = words, stems


def word_keys(texts: pa.Array) -> list[set[str]]:
    """The distinct words of each text, and their beginnings marked by their length."""
    low = pc.utf8_lower(pc.fill_null(texts.cast(pa.large_string()), ""))
    parts = pc.split_pattern(pc.replace_substring_regex(low, r"[^\p{L}\p{N}]+", " "), " ").to_pylist()
    out = []
    for p in parts:
        mine = {w for w in p if w}
        mine |= {f"{n}:{w[:n]}" for w in list(mine) for n in STEMS if len(w) > n}
        out.append(mine)
    return out


def learn(sample: DataFrame) -> Lexicon:
    """sample (k, label, t) -> the words and beginnings that occur in toxic documents far more often than chance allows.

    Kept is what has n * KL(share of toxic among its n documents, share among all) over ln(number of keys) + 2: so about one key in
    seven samples is kept by mere chance.
    """

    def keys(batches):
        for b in batches:
            for a, texts in slices(b.column(1)):
                label = b.column(0).slice(a, len(texts)).to_pylist()
                key, toxic = [], []
                for y, mine in zip(label, word_keys(texts)):
                    key += sorted(mine)
                    toxic += [y] * len(mine)
                yield pa.RecordBatch.from_arrays([pa.array(key, pa.string()), pa.array(toxic, pa.int32())], ["key", "toxic"])

    base = sample.agg(F.avg("label"), F.count("*")).first()
    q = min(max(base[0] or 0.0, 1e-4), 1 - 1e-4)
    counts = sample.select("label", "t").mapInArrow(keys, "key string, toxic int").groupBy("key").agg(F.count("*").alias("n"), F.sum("toxic").alias("y"))
    counts = written(counts, "toxic-words")
    keys_n = max(2, counts.count())
    p = F.least(F.lit(1 - 1e-9), F.greatest(F.lit(1e-9), F.col("y") / F.col("n")))
    surprise = F.col("n") * (p * F.log(p / q) + (1 - p) * F.log((1 - p) / (1 - q)))
    got = counts.where((p > q) & (surprise > float(np.log(keys_n) + 2))).collect()
    drop_written(counts)
    weight = {r["key"]: float(np.log((r["y"] + 0.5) / (r["n"] - r["y"] + 0.5)) - np.log(q / (1 - q))) for r in got}
    words = {k: w for k, w in weight.items() if ":" not in k and w > 2}
    stems = {k.split(":", 1)[1]: w for k, w in weight.items() if ":" in k and w > 2}
    return Lexicon({w: 4.0 for w in INSULTS} | words, stems)


def lookup(words: pa.Array, table: dict[str, float]) -> np.ndarray:
    if not table:
        return np.zeros(len(words))
    at = pc.index_in(words, value_set=pa.array(list(table), words.type))
    return np.append(np.array(list(table.values())), 0.0)[np.asarray(pc.fill_null(at, len(table)))]


def features(texts: pa.Array, lexicon: Lexicon) -> np.ndarray:
    """A row of FEATURES for each text. What depends on a word alone is worked out once for each distinct word."""
    parts = pc.utf8_split_whitespace(pc.fill_null(texts.cast(pa.large_string()), ""))
    flat = parts.flatten().dictionary_encode()
    lens = np.asarray(pc.list_value_length(parts), dtype=np.int64)
    word, codes = flat.dictionary, np.asarray(flat.indices, dtype=np.int64)
    size = np.asarray(pc.utf8_length(word), dtype=np.float64)
    low = pc.utf8_lower(word)
    core = pc.replace_substring_regex(low, r"^[^\p{L}\p{N}]+|[^\p{L}\p{N}]+$", "")
    letters = np.asarray(pc.count_substring_regex(word, r"\p{L}"), dtype=np.float64)
    upper = np.asarray(pc.count_substring_regex(word, r"\p{Lu}"), dtype=np.float64)
    marks = np.asarray(pc.count_substring_regex(word, r"[!?]"), dtype=np.float64)
    symbols = np.asarray(pc.count_substring_regex(word, r"[^\p{L}\p{N}\s.,;:!?'\"()-]"), dtype=np.float64)
    whole = lookup(core, lexicon.words)
    core_size = np.asarray(pc.utf8_length(core), dtype=np.int64)
    stem = np.zeros(len(word))
    for n in STEMS:
        mine = {k: w for k, w in lexicon.stems.items() if len(k) == n}
        if mine:
            stem = np.maximum(stem, np.where(core_size > n, lookup(pc.utf8_slice_codeunits(core, 0, n), mine), 0))
    masked = np.asarray(pc.match_substring_regex(core, r"^\p{L}[\p{L}]*[0-9$@*!_.-]+\p{L}*\p{L}$|^[0-9$@!]+\p{L}{2,}$"), dtype=bool)
    bare = np.zeros(len(word))
    some = np.flatnonzero(masked)
    if len(some):
        plain = pa.array([w.translate(LEET).replace("*", "").replace("_", "").replace(".", "").replace("-", "") for w in core.take(pa.array(some)).to_pylist()], core.type)
        bare[some] = lookup(plain, lexicon.words)
    you = np.asarray(pc.is_in(core, value_set=pa.array(sorted(SECOND_PERSON), core.type)), dtype=np.float64)
    hit = (whole > 0) | (bare > 0)
    doc, n = owners(lens), len(lens)

    def total(per_word: np.ndarray) -> np.ndarray:
        return np.bincount(doc, weights=per_word[codes], minlength=n)

    at = np.flatnonzero(hit[codes] | (stem[codes] > 0))
    said = np.concatenate([[0], np.cumsum(you[codes])])
    ends = np.cumsum(lens)
    first, last = (ends - lens)[doc[at]], ends[doc[at]]
    close = said[np.minimum(last, at + NEAR + 1)] > said[np.maximum(first, at - NEAR)]
    heaviest = np.zeros(n)
    np.maximum.at(heaviest, doc[at], np.maximum(whole, np.maximum(bare, stem))[codes[at]])
    count = np.maximum(lens, 1)
    hits, stems = total(hit.astype(float)), total((stem > 0).astype(float))
    chars, alpha = np.maximum(total(size), 1), np.maximum(total(letters), 1)
    shouted = (letters > 1) & (upper == letters)
    return np.stack(
        [
            np.log1p(lens), np.log1p(hits), hits / count, total(np.maximum(whole, bare)) / count, heaviest, np.log1p(stems), stems / count,
            np.bincount(doc[at], weights=close, minlength=n) / np.maximum(hits + stems, 1), total(you) / count, total(upper) / alpha,
            total(shouted.astype(float)) / count, total(marks) / chars, total(symbols) / chars, total(masked.astype(float)) / count, np.log1p(total((bare > 0).astype(float))),
        ],
        axis=1,
    )


class Trees:
    """Boosted regression trees on the logistic loss, by histograms of at most `bins` values of each feature."""

    def __init__(self, depth: int = 3, rounds: int = 60, rate: float = 0.15, bins: int = 32, ridge: float = 1.0):
        self.depth, self.rounds, self.rate, self.bins, self.ridge = depth, rounds, rate, bins, ridge
        self.base, self.trees = 0.0, []

    def fit(self, x: np.ndarray, y: np.ndarray) -> "Trees":
        share = np.clip(y.mean() if len(y) else 0.0, 1e-4, 1 - 1e-4)
        self.base = float(np.log(share / (1 - share)))
        if not len(y) or y.min() == y.max():
            return self
        self.cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, self.bins + 1)[1:-1])) for j in range(x.shape[1])]
        # A feature that is mostly zero still needs a cut right above zero.
        self.cuts = [np.unique(np.concatenate([c, [np.min(v[v > 0]) / 2] if (v > 0).any() else []])) for c, v in zip(self.cuts, x.T)]
        binned = np.stack([np.searchsorted(c, x[:, j], side="left") for j, c in enumerate(self.cuts)], axis=1)
        width = max(len(c) for c in self.cuts) + 1
        score = np.full(len(y), self.base)
        for _ in range(self.rounds):
            p = 1 / (1 + np.exp(-score))
            g, h = p - y, p * (1 - p)
            node = np.zeros(len(y), dtype=np.int64)
            split = []
            for level in range(self.depth):
                m = 2**level
                best_gain, best_at = np.zeros(m), np.full((m, 2), -1)
                for j in range(x.shape[1]):
                    cell = node * width + binned[:, j]
                    gs = np.bincount(cell, weights=g, minlength=m * width).reshape(m, width).cumsum(axis=1)
                    hs = np.bincount(cell, weights=h, minlength=m * width).reshape(m, width).cumsum(axis=1)
                    gt, ht = gs[:, -1:], hs[:, -1:]
                    gain = gs**2 / (hs + self.ridge) + (gt - gs) ** 2 / (ht - hs + self.ridge) - gt**2 / (ht + self.ridge)
                    gain[(hs < 1e-3) | (ht - hs < 1e-3)] = 0
                    k = gain.argmax(axis=1)
                    better = gain[np.arange(m), k] > best_gain + 1e-9
                    best_gain = np.where(better, gain[np.arange(m), k], best_gain)
                    best_at[better] = np.stack([np.full(m, j), k], axis=1)[better]
                split.append(best_at)
                f, c = best_at[node, 0], best_at[node, 1]
                node = 2 * node + ((f >= 0) & (binned[np.arange(len(y)), np.maximum(f, 0)] > c))
            m = 2**self.depth
            value = -self.rate * np.bincount(node, weights=g, minlength=m) / (np.bincount(node, weights=h, minlength=m) + self.ridge)
            score += value[node]
            self.trees.append(([[(int(f), float(self.cuts[f][c]) if f >= 0 and c < len(self.cuts[f]) else np.inf) for f, c in s] for s in split], value))
        return self

    def score(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.base)
        rows = np.arange(len(x))
        for split, value in self.trees:
            node = np.zeros(len(x), dtype=np.int64)
            for level in split:
                f = np.array([s[0] for s in level])[node]
                cut = np.array([s[1] for s in level])[node]
                node = 2 * node + ((f >= 0) & (x[rows, np.maximum(f, 0)] > cut))
            out += value[node]
        return out


class Isotonic:
    """The nondecreasing step function of least squares, by pooling adjacent violators; straight lines between the steps' middles."""

    def __init__(self, x: np.ndarray, y: np.ndarray):
        order = np.argsort(x, kind="stable")
        stack: list[list[float]] = []
        for xi, yi in zip(x[order].tolist(), y[order].tolist()):
            stack.append([yi, 1.0, xi])
            while len(stack) > 1 and (stack[-2][0] >= stack[-1][0] or stack[-2][2] / stack[-2][1] == stack[-1][2] / stack[-1][1]):
                b, n, s = stack.pop()
                a, m, r = stack.pop()
                stack.append([(a * m + b * n) / (m + n), m + n, r + s])
        self.x = np.array([s / n for _, n, s in stack])
        self.y = np.array([v for v, _, _ in stack])

    def __call__(self, x: np.ndarray) -> np.ndarray:
        return np.interp(x, self.x, self.y) if len(self.x) else 1 / (1 + np.exp(-x))


class Model:
    def __init__(self, lexicon: Lexicon, trees: Trees, curve: Isotonic):
        self.lexicon, self.trees, self.curve = lexicon, trees, curve

    def chance(self, texts: pa.Array) -> np.ndarray:
        return self.curve(self.trees.score(features(texts, self.lexicon)))


def train(docs: DataFrame, labels: DataFrame, label: str = "toxic", key: str = "doc_id", text: str = "text", sample_rows: int = 8000) -> Model:
    """Fits on at most `sample_rows` labelled documents: half of them teach the lexicon, a third the trees, the rest the calibration."""
    chosen = labels.select(F.col(key).alias("k"), (F.col(label) > 0).cast("int").alias("label"))
    sample = written(labelled(docs, chosen, key, text, sample_rows), "toxic-sample")
    part = F.pmod(F.xxhash64("k", F.lit(11)), F.lit(6))
    lexicon = learn(sample.where(part < 3))

    def rows(batches):
        for b in batches:
            for a, texts in slices(b.column(2)):
                x = features(texts, lexicon)
                flat = pa.FixedSizeListArray.from_arrays(pa.array(x.ravel()), x.shape[1]).cast(pa.list_(pa.float64()))
                yield pa.RecordBatch.from_arrays([b.column(0).slice(a, len(texts)), b.column(1).slice(a, len(texts)), flat], ["part", "label", "x"])

    got = sample.select(part.cast("int").alias("part"), "label", "t").mapInArrow(rows, "part int, label int, x array<double>").toPandas()
    drop_written(sample)
    x = np.array(got["x"].tolist()).reshape(-1, len(FEATURES))
    x, y, part_of = (v[np.lexsort(x.T)] for v in (x, got["label"].to_numpy(dtype=np.float64), got["part"].to_numpy()))
    fit, calibrate = (part_of == 3) | (part_of == 4), part_of == 5
    trees = Trees().fit(x[fit], y[fit])
    return Model(lexicon, trees, Isotonic(trees.score(x[calibrate]), y[calibrate]))


def scores(docs: DataFrame, model: Model, key: str = "doc_id", text: str = "text", threshold: float = 0.5) -> DataFrame:
    """Result: key, toxicity (a calibrated chance), is_toxic; one row for every row.

    Null and empty texts have null toxicity and are not toxic. A null key is passed on; rows that repeat are scored each. Without
    labelled rows the fixed word list counts for nothing but features, and every text has the trees' base chance. Other
    columns are ignored. An empty table gives no rows.
    """
    kind = dict(docs.dtypes)[key]

    def scored(batches):
        for b in batches:
            for a, texts in slices(b.column(1)):
                p = model.chance(texts)
                none = ~np.asarray(pc.fill_null(pc.match_substring_regex(texts, r"\S"), False))
                yield pa.RecordBatch.from_arrays([b.column(0).slice(a, len(texts)), pa.array(p, mask=none), pa.array(~none & (p >= threshold))], ["k", "toxicity", "is_toxic"])

    rows = docs.select(F.col(key), F.col(text).cast("string"))
    return rows.mapInArrow(scored, f"k {kind}, toxicity double, is_toxic boolean").withColumnRenamed("k", key)
