"""Mixing to target weights by soft membership: a classifier learned from a labelled table gives each document a chance of each domain;
projected-gradient least squares fits nonnegative rates whose expected domain token totals match the targets."""

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from blockpar.llm.common import drop_written, hashes, mixed, slices, written
from blockpar.llm.linear_text import Matrix, Pieces, fit, sampled


def softmax(s: np.ndarray) -> np.ndarray:
    e = np.exp(s - s.max(axis=1, keepdims=True))
    return e / e.sum(axis=1, keepdims=True)


class Domains:
    """Multinomial logistic regression over hashed pieces of words."""

    def __init__(self, names: list[str], how: Pieces, weights: np.ndarray, offsets: np.ndarray):
        self.names, self.how, self.weights, self.offsets = names, how, weights, offsets

    def posteriors(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(chance of each domain, tokens) for each text; a text without tokens has the chances that the offsets give."""
        score, lens = self.how.scores(texts, self.weights)
        return softmax(score + self.offsets), lens


def train(docs: DataFrame, labels: DataFrame, domain: Column, key: str = "doc_id", text: str = "text", sample_rows: int = 2000) -> Domains:
    """Fits the classifier on at most `sample_rows` labelled documents. domain: a column of `labels`; null is no label."""
    how = Pieces(bits=14, orders=(1, 3), whole=True, letters_only=False)
    names, rows = sampled(docs, labels.select(F.col(key).alias("k"), domain.cast("string").alias("label")), key, text, sample_rows, how)
    known = sorted(set(names)) or ["all"]
    target = np.array([[n == k for k in known] for n in names], dtype=np.float64).reshape(-1, len(known))
    if len(known) == 1:
        return Domains(known, how, np.zeros((1 << how.bits, 1)), np.zeros(1))
    weights, offsets = fit(Matrix(rows, 1 << how.bits), lambda s: softmax(s) - target, len(known), ridge=1e-4)
    return Domains(known, how, weights, offsets)


#: Steps that are replayed for a document at most while rates are fitted; then each document's rate so far is written beside its chances.
REPLAYED = 10


class Rates:
    """Rates as a function of a document's chances: the projected steps, taken one after the other."""

    def __init__(self, ridge: float, most: float | None):
        self.ridge, self.most = ridge, np.inf if most is None else most
        self.steps: list[tuple[np.ndarray, float, float]] = []  # residual, length of the step, momentum
        self.reached: dict[str, tuple[float, float]] = {}  # of each domain: its tokens at these rates, and its target

    def of(self, p: np.ndarray, r: np.ndarray | None = None, y: np.ndarray | None = None, first: int = 0) -> tuple[np.ndarray, np.ndarray]:
        """(rates, the point that the next gradient is taken at); r and y, if given, are those before step `first`."""
        if r is None or y is None:
            r = y = np.ones(len(p))
        for residual, eta, momentum in self.steps[first:]:
            new = np.clip(y - eta * (p @ residual + self.ridge * (y - 1)), 0, self.most)
            r, y = new, new + momentum * (new - r)
        return r, y


def scored(docs: DataFrame, model: Domains, key: str, text: str) -> DataFrame:
    """(k, n, p): tokens and chances of every document."""
    kind = dict(docs.dtypes)[key]
    width = len(model.names)

    def score(batches):
        for b in batches:
            for a, texts in slices(b.column(1)):
                p, n = model.posteriors(texts)
                flat = pa.FixedSizeListArray.from_arrays(pa.array(p.ravel()), width).cast(pa.list_(pa.float64()))
                yield pa.RecordBatch.from_arrays([b.column(0).slice(a, len(texts)), pa.array(n, pa.int64()), flat], ["k", "n", "p"])

    rows = docs.select(F.col(key), F.col(text).cast("string"))
    return rows.mapInArrow(score, f"k {kind}, n bigint, p array<double>")


def chances(column: pa.Array, width: int) -> np.ndarray:
    return np.asarray(column.flatten(), dtype=np.float64).reshape(-1, width)


def totals(table: DataFrame, rates: Rates, width: int, first: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(tokens of each domain at the current rates, at the point of the next gradient, and the second moments of the chances)."""

    def add(batches):
        sums = np.zeros((2 + width, width))
        for b in batches:
            p, n = chances(b.column(1), width), np.asarray(b.column(0), dtype=np.float64)
            r, y = rates.of(p, *(np.asarray(c) for c in b.columns[2:]), first=first)
            sums[0] += (r * n) @ p
            sums[1] += (y * n) @ p
            sums[2:] += p.T @ (p * n[:, None])
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(sums.size)), pa.array(sums.ravel())], ["i", "x"])

    got = table.select("n", "p", *(c for c in ("r", "y") if c in table.columns)).mapInArrow(add, "i bigint, x double").groupBy("i").agg(F.sum("x").alias("x")).collect()
    out = np.zeros((2 + width) * width)
    for row in got:
        out[row["i"]] = row["x"]
    out = out.reshape(2 + width, width)
    return out[0], out[1], out[2:]


def advanced(table: DataFrame, rates: Rates, width: int, first: int) -> DataFrame:
    """(n, p, r, y): the table with each document's rate and gradient point after the steps so far, written."""

    def step(batches):
        for b in batches:
            r, y = rates.of(chances(b.column(1), width), *(np.asarray(c) for c in b.columns[2:]), first=first)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(r), pa.array(y)], ["n", "p", "r", "y"])

    some = table.select("n", "p", *(c for c in ("r", "y") if c in table.columns))
    return written(some.mapInArrow(step, "n bigint, p array<double>, r double, y double"), "rates")


def fitted(table: DataFrame, names: list[str], weights: dict[str, float], budget: float | None = None, most: float | None = None, ridge: float = 1e-3, rounds: int = 60, tolerance: float = 2e-2) -> Rates:
    """Accelerated projected gradient; each round is one pass over the chances, and only a number for each domain comes back.

    Minimises half the squared distance of the domains' expected tokens to their targets, plus ridge times the token-weighted
    squared distance of the rates to 1, over rates of at least 0 and at most `most`. Targets are the weights (of domains that
    the classifier knows, scaled to sum to 1) times the budget; without one, the largest budget that asks no domain for
    more tokens than it has. Ends when every domain is within `tolerance` of its own target, however small that is, or after `rounds`;
    `reached` says how near each one came. Every few rounds the documents' rates are written, so no round replays all steps.
    """
    width = len(names)
    share = np.array([max(0.0, weights.get(n, 0.0)) for n in names])
    rates = Rates(ridge, most)
    if not share.sum():
        return rates
    share = share / share.sum()
    have, _, moments = totals(table, rates, width)
    if not have.sum():
        return rates
    at = have
    all_tokens = have.sum()
    if budget is None:
        budget = float(np.min(have[share > 0] / share[share > 0]))
    target = share * budget
    eta = 1 / (np.linalg.eigvalsh(moments / all_tokens).max() + ridge)
    t, first, now = 1.0, 0, table
    for _ in range(rounds):
        if (np.abs(have - target) <= tolerance * target).all():
            break
        u = (1 + np.sqrt(1 + 4 * t * t)) / 2
        rates.steps.append(((at - target) / all_tokens, eta, (t - 1) / u))
        t = u
        if len(rates.steps) - first == REPLAYED:
            after = advanced(now, rates, width, first)
            if now is not table:
                drop_written(now)
            now, first = after, len(rates.steps)
        have, at, _ = totals(now, rates, width, first)
    if now is not table:
        drop_written(now)
    rates.reached = {name: (float(h), float(g)) for name, h, g in zip(names, have, target)}
    return rates


def draws(keys: pa.Array) -> np.ndarray:
    """A number from 0 to 1 for each key, always the same for one key."""
    return (mixed(hashes(pc.fill_null(keys.cast(pa.string()), "")), 7) >> np.uint64(11)) * 2.0**-53


def mix(docs: DataFrame, labels: DataFrame, domain: Column, weights: dict[str, float], key: str = "doc_id", text: str = "text", budget: float | None = None, most: float | None = None, sample_rows: int = 2000) -> DataFrame:
    """Result: key, n_tokens, domain (the likeliest), chance (its), rate, copies; one row for every row.

    copies is the rate rounded down or up by a hash of the key, so that its expectation is the rate; equal keys share it. Null and empty
    texts have no tokens and take the chances of a text that nothing is known of. Without labelled rows all documents are
    of one domain, "all", and keep rate 1, as they do if no weight names a known domain. Null keys are passed on. Other
    columns are ignored. An empty table gives no rows.
    """
    model = train(docs, labels, domain, key, text, sample_rows)
    table = written(scored(docs, model, key, text), "chances")  # a few numbers a document: texts are read once
    rates = fitted(table, model.names, weights, budget, most)
    names, kind = pa.array(model.names), dict(docs.dtypes)[key]

    def rated(batches):
        for b in batches:
            p = chances(b.column(2), len(names))
            r, _ = rates.of(p)
            best = p.argmax(axis=1)
            copies = np.floor(r + draws(b.column(0))).astype(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), names.take(pa.array(best)), pa.array(p[np.arange(len(p)), best]), pa.array(r), pa.array(copies)], ["k", "n_tokens", "domain", "chance", "rate", "copies"])

    out = table.select("k", "n", "p").mapInArrow(rated, f"k {kind}, n_tokens bigint, domain string, chance double, rate double, copies bigint")
    return out.withColumnRenamed("k", key)


def thinned(docs: DataFrame, labels: DataFrame, domain: Column, weights: dict[str, float], key: str = "doc_id", text: str = "text", sample_rows: int = 2000) -> DataFrame:
    """The documents after mixing without repeats: rates are at most 1, and a row stays if its draw is below its rate; columns as they are.

    The draw is a hash of the key, or of the text where there is no key, so rows that repeat stay or go together. Null
    and empty texts have the rate of a text that nothing is known of. Without labelled rows all rows stay. An empty table gives no rows.
    """
    model = train(docs, labels, domain, key, text, sample_rows)
    table = written(scored(docs, model, key, text), "chances")
    rates = fitted(table, model.names, weights, most=1.0)
    drop_written(table)
    at, who = docs.columns.index(text), docs.columns.index(key)

    def kept(batches):
        for b in batches:
            for a, texts in slices(b.column(at)):
                p, _ = model.posteriors(texts)
                part = b.slice(a, len(texts))
                none = np.asarray(pc.is_null(part.column(who)))
                draw = draws(part.column(who))
                if none.any():
                    draw[none] = draws(texts)[none]
                yield part.filter(pa.array(draw < rates.of(p)[0]))

    return docs.mapInArrow(kept, docs.schema)
