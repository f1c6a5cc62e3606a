"""Language identification by hierarchical discrimination: the family first, then one-versus-one linear support vector machines within it."""

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockpar.llm.common import slices
from blockpar.llm.linear_text import Matrix, Pieces, fit, sampled

#: Closely related languages. A language that is in no family is one of its own.
FAMILIES = {
    "germanic": "en de nl sv da no nb nn is af fy lb",
    "romance": "fr es it pt ro ca gl oc",
    "slavic": "ru uk be pl cs sk sl hr sr bs bg mk",
    "uralic": "fi et hu",
    "turkic": "tr az kk uz",
    "indic": "hi bn ur mr gu pa ne",
}
FAMILY = {lang: family for family, langs in FAMILIES.items() for lang in langs.split()}


def family_of(lang: str) -> str:
    return FAMILY.get(lang, lang)


class Hierarchy:
    """Families by one-versus-rest machines, and in each family a machine for each pair of its languages."""

    def __init__(self, how: Pieces, langs: list[str]):
        self.how = how
        self.langs = sorted(set(langs))
        self.families = sorted({family_of(x) for x in self.langs})
        self.pairs = [(a, b) for a, b in combinations(self.langs, 2) if family_of(a) == family_of(b)]
        self.weights = np.zeros((1 << how.bits, 0))
        self.offsets = np.zeros(0)

    def train(self, labels: list[str], rows: list, ridge: float = 1e-3) -> "Hierarchy":
        """Squared hinge loss; classes weigh the same whatever their number of rows."""
        tasks = []
        if len(self.families) > 1:
            tasks += [(lambda x, f=f: 1 if family_of(x) == f else -1) for f in self.families]
        tasks += [(lambda x, a=a, b=b: 1 if x == a else -1 if x == b else 0) for a, b in self.pairs]
        if not tasks:
            return self
        target = np.array([[t(x) for t in tasks] for x in labels], dtype=np.float64)
        share = np.stack([np.where(target == s, 0.5 * len(labels) / np.maximum(1, (target == s).sum(axis=0)), 0) for s in (1, -1)]).sum(axis=0)
        share = np.minimum(share, 4.0) / 4.0
        x = Matrix(rows, 1 << self.how.bits)
        self.weights, self.offsets = fit(x, lambda s: -share * target * np.maximum(0, 1 - target * s), len(tasks), ridge)
        return self

    def judge(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(family, language, margin, words) of each text, families and languages as numbers. margin: of the closest decision on the way."""
        score, lens = self.how.scores(texts, self.weights)
        score = score + self.offsets
        n = len(lens)
        many = len(self.families) if len(self.families) > 1 else 0
        if many:
            family = score[:, :many].argmax(axis=1)
            ordered = np.sort(score[:, :many], axis=1)
            margin = (ordered[:, -1] - ordered[:, -2]) / 2
        else:
            family, margin = np.zeros(n, dtype=np.int64), np.full(n, 1.0)
        votes = np.zeros((n, max(1, len(self.langs))))
        own = np.array([[family_of(x) == f for x in self.langs] for f in self.families]) if self.langs else np.zeros((1, 1), dtype=bool)
        index = {x: k for k, x in enumerate(self.langs)}
        for k, (a, b) in enumerate(self.pairs):
            s = score[:, many + k]
            votes[:, index[a]] += (s >= 0) + 1e-3 * np.tanh(s)
            votes[:, index[b]] += (s < 0) - 1e-3 * np.tanh(s)
        if self.langs:
            votes = np.where(own[family], votes, -np.inf)
        lang = votes.argmax(axis=1)
        for k, (a, b) in enumerate(self.pairs):
            s = score[:, many + k]
            part = (lang == index[a]) | (lang == index[b])
            margin = np.where(part, np.minimum(margin, np.where(lang == index[a], s, -s)), margin)
        return family, lang, margin, lens


def train(docs: DataFrame, key: str = "doc_id", text: str = "text", lang: str = "lang", sample_rows: int = 1200) -> Hierarchy:
    """Fits the machines on at most `sample_rows` documents that carry a language."""
    labels = docs.select(F.col(key).alias("k"), F.col(lang).alias("label"))
    how = Pieces(bits=12, orders=(1, 2, 3))
    names, rows = sampled(docs, labels, key, text, sample_rows, how)
    return Hierarchy(how, names).train(names, rows)


def identify(docs: DataFrame, model: Hierarchy, key: str = "doc_id", text: str = "text", min_margin: float = 0.02) -> DataFrame:
    """Result: key, family, lang, margin, accepted; one row for every row.

    margin is that of the closest decision on the way from the root, in units of the machines' margin. Accepted is a text with
    a word in it whose margin is at least `min_margin`. A null or empty text, or one without letters or digits, has null
    family, lang and margin and is not accepted; so has every text where no row carries a language to learn from. A null
    key is passed on. Other columns are ignored. An empty table gives no rows.
    """
    kind = dict(docs.dtypes)[key]
    rows = docs.select(F.col(key), F.col(text).cast("string"))
    families, langs = pa.array(model.families, pa.string()), pa.array(model.langs, pa.string())

    def judged(batches):
        for b in batches:
            for a, texts in slices(b.column(1)):
                family, lang, margin, lens = model.judge(texts)
                none = (lens == 0) | (not model.langs)
                yield pa.RecordBatch.from_arrays(
                    [
                        b.column(0).slice(a, len(texts)),
                        families.take(pa.array(family, mask=none)) if model.langs else pa.nulls(len(texts), pa.string()),
                        langs.take(pa.array(lang, mask=none)) if model.langs else pa.nulls(len(texts), pa.string()),
                        pa.array(margin, pa.float64(), mask=none),
                        pa.array(~none & (margin >= min_margin)),
                    ],
                    ["k", "family", "lang", "margin", "accepted"],
                )

    return rows.mapInArrow(judged, f"k {kind}, family string, lang string, margin double, accepted boolean").withColumnRenamed("k", key)


def accepted_only(docs: DataFrame, model: Hierarchy, text: str = "text", min_margin: float = 0.02) -> DataFrame:
    """The rows that `identify` accepts, with all their columns as they are.

    Null and empty texts and those without letters or digits go; so does every row where no row carries a language to learn from. Keys don't
    matter: rows that repeat stay or go together. An empty table gives no rows.
    """
    at = docs.columns.index(text)

    def kept(batches):
        for b in batches:
            for a, texts in slices(b.column(at)):
                _, _, margin, lens = model.judge(texts)
                keep = (lens > 0) & (margin >= min_margin) & bool(model.langs)
                yield b.slice(a, len(texts)).filter(pa.array(keep))

    return docs.mapInArrow(kept, docs.schema)
