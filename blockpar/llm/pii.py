"""Personal data by weak supervision: regex, gazetteer and context labelers vote on candidate spans, expectation-maximisation
estimates how reliable each is, and a span classifier is trained on the posteriors."""

import re
from collections import Counter

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockpar.llm.common import slices

#: Runs are taken whole, however long they are, and never given back (possessive), and each is entered at its start only: time grows with
#: the text's length. Limits are those of the formats themselves; how long a find may be is for the length labeler to say.
CANDIDATE = re.compile(
    r"""(?<![\w.+%-])(?P<email>[\w.+%-]++@[\w-]++(?:\.[\w-]++)++)
    | (?<![^\W_])(?:password|passwd|pwd|token|secret|api[_-]?key|access[_-]?key)\s*+[:=]\s*+["']?(?P<secret>[^\s"',;]{4,}+)
    | (?<![\w@])(?:
      (?P<key>(?:AKIA|ASIA|ghp_|gho_|sk-|xox[bp]-)[\w-]{8,}+)
    | (?<!\d\.)(?P<ip>\d{1,3}(?:\.\d{1,3}){3})(?!\d|\.\d)
    | (?P<iban>[A-Z]{2}\d{2}(?:[ ]?[A-Z0-9]{4}){3,7}(?:[ ]?[A-Z0-9]{1,3})?)(?![\w@])
    | (?P<card>\d(?:[ -]?\d){12,18})(?![\w@])
    | (?P<ssn>\d{3}-\d{2}-\d{4})(?![\w@])
    | (?P<phone>(?:\+\d{1,3}[ .-]?)?(?:\(\d{2,4}\)[ .-]?|\d{2,4}[ .-])\d{3,4}[ .-]?\d{3,4})(?![\w@])
    | (?P<phone2>\+\d{8,15})(?![\w@])
    | (?P<phone4>(?:\+\d{1,3}[ .-]?\d{1,3}|0\d{1,2})(?:[ .-]\d{2}){3,5})(?![\w@])
    | (?P<hex>(?=[a-f]*+\d)[0-9a-f]{16,}+)(?![\w@])
    | (?<!\d\.)(?P<phone5>\d{7,12})(?![\w@]|\.\d)
    ) | (?<!\w)(?P<phone3>\+\d{1,3}[ ]?\(\d{2,4}\)[ ]?\d{3,4}[ .-]?\d{3,4})(?!\w)""",
    re.X | re.I,
)
#: Any other word with a digit, which is looked for only between what CANDIDATE finds: it never hides a candidate of a kind.
OTHER = re.compile(r"(?<![\w@])[^\W\d]*+\d[\w.,:/-]*+")
#: Digits alone that are written as national numbers often are: ten digits of the North American plan, or a leading zero.
NATIONAL = re.compile(r"1?[2-9]\d\d[2-9]\d{6}|0\d{8,11}")
#: What a text with a candidate always holds; a cheap scan leaves out all others. Every alternative above has one of these.
HINT = r"[@\p{Nd}]|(?i:password|passwd|pwd|token|secret|key|akia|asia|ghp_|gho_|sk-|xox[bp]-)"
SAME = {"phone2": "phone", "phone3": "phone", "phone4": "phone", "phone5": "phone", "key": "secret", "hex": "secret"}
KINDS = ("email", "phone", "ip", "card", "iban", "ssn", "secret", "other")
TLDS = frozenset("com org net edu gov mil int info biz io co us uk de fr es it nl eu ch at be pl ru cn jp in br ca au se no fi dk ie pt mx ar".split())
SECRET_STARTS = ("AKIA", "ASIA", "ghp_", "gho_", "sk-", "xox")
FOR = re.compile(r"(?:card|visa|account|iban|phone|tel|call|mobile|fax|e-?mail|contact|address|ssn|passw|pwd|token|secret|key)\W{0,4}(?:\w{1,10}\W{1,3})?$", re.I)
AGAINST = re.compile(r"(?:version|licen[sc]ed?|section|chapter|page|figure|table|vol|no|by|cc|by-nc|isbn|issn|doi|v)\W{0,3}$", re.I)
LABELERS = ("form", "gazetteer", "context", "standing", "variety", "length")


def luhn(digits: str) -> bool:
    odd, even = digits[-1::-2], digits[-2::-2]
    return (sum(map(int, odd)) + sum(sum(divmod(2 * int(d), 10)) for d in even)) % 10 == 0


def votes(kind: str, found: str, before: str, after: str) -> str:
    """One letter for each labeler: + personal, - not, 0 no opinion."""
    digits = re.sub(r"\D", "", found)
    # digits alone are a phone number's only if they are grouped like one, or if the words before say so
    bare = kind == "phone" and found == digits and not NATIONAL.fullmatch(found) and not FOR.search(before)
    # form: a strict pattern of the kind
    if kind == "email":
        form = "+" if re.fullmatch(r"[A-Za-z0-9][\w.+%-]*@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,}", found, re.A) else "0"
    elif kind == "ip":
        form = "+" if all(int(x) < 256 for x in found.split(".")) else "-"
    elif kind == "card":
        form = "+" if luhn(digits) else "0"
    elif kind == "phone":
        form = "-" if bare else "+" if found[0] == "+" or "(" in found else "0"
    elif kind in ("iban", "ssn"):
        form = "+"
    elif kind == "secret":
        form = "+" if re.fullmatch(r"[0-9a-fA-F]{16,}|[A-Z0-9]{20}|[\w-]{20,}", found) else "0"
    else:
        form = "-"
    # gazetteer: top-level domains, issuers of cards, address ranges, beginnings of keys
    if kind == "email":
        gazetteer = "+" if found.rsplit(".", 1)[-1].lower() in TLDS else "-"
    elif kind == "ip":
        gazetteer = "-" if found.startswith(("0.", "127.", "255.")) else "+"
    elif kind == "card":
        gazetteer = "+" if digits[0] in "3456" else "-"
    elif kind == "phone":
        gazetteer = "-" if bare else "+" if found.startswith("+") and not found.startswith("+0") else "0"
    elif kind == "secret":
        gazetteer = "+" if found.startswith(SECRET_STARTS) else "0"
    else:
        gazetteer = "0"
    context = "+" if FOR.search(before) else "-" if AGAINST.search(before) else "0"
    standing = "+" if (not before or not before[-1].isalnum()) and (not after or not after[0].isalnum()) else "-"
    kinds = len(set(found))
    variety = "-" if kinds <= 3 else "+" if kinds >= 7 else "0"
    n = len(digits)
    fits = {"email": 6 <= len(found) <= 254, "ip": 7 <= len(found) <= 15, "card": 13 <= n <= 19, "phone": 7 + (found != digits) <= n <= 15 and not bare, "iban": 15 <= len(found) <= 42, "ssn": n == 9, "secret": len(found) >= 8}.get(kind, False)
    return form + gazetteer + context + standing + variety + ("+" if fits else "-")


def matches(text: str):
    """(name, start, end) of all that CANDIDATE finds, and of the other words with digits in the gaps, in order."""
    last = 0
    for m in CANDIDATE.finditer(text):
        name = m.lastgroup
        a, b = m.span(name)
        for o in OTHER.finditer(text, last, m.start()):
            yield "other", *o.span()
        yield name, a, b
        last = b
    for o in OTHER.finditer(text, last):
        yield "other", *o.span()


def candidates(text: str):
    """(start, end, kind, pattern) of every candidate; a pattern is all that the models see of it."""
    for name, a, b in matches(text):
        kind = SAME.get(name, name)
        found = text[a:b]
        if kind in ("email", "other", "secret"):
            found = found.rstrip(".,:;-/")
            b = a + len(found)
        if kind == "email":
            found = found.lstrip(".+%-")
            a = b - len(found)
        yield a, b, kind, kind + votes(kind, found, text[max(0, a - 32) : a], text[b : b + 1]) + str(min(9, len(found) // 4))


def scanned(texts: pa.Array):
    """(row, candidates) of the texts that have any."""
    hit = pc.match_substring_regex(pc.fill_null(texts, ""), HINT)
    for i in np.flatnonzero(np.asarray(hit)).tolist():
        found = list(candidates(texts[i].as_py()))
        if found:
            yield i, found


class SpanModel:
    """Reliabilities of the labelers and the span classifier, from how often each pattern occurs in all documents."""

    def __init__(self, counts: dict[str, int], rounds: int = 60, steps: int = 400):
        self.patterns = sorted(counts)
        self.counts = np.array([counts[p] for p in self.patterns], dtype=np.float64)
        self.posterior = self._expect(rounds)
        self.weights = self._classifier(steps)

    @staticmethod
    def _split(pattern: str) -> tuple[str, str, str]:
        return pattern[: -len(LABELERS) - 1], pattern[-len(LABELERS) - 1 : -1], pattern[-1]

    def _expect(self, rounds: int) -> np.ndarray:
        """Each labeler has a chance of each vote for either class, each kind a share of personal spans; pseudo-counts say that labelers beat chance."""
        if not self.patterns:
            return np.zeros(0)
        parts = [self._split(p) for p in self.patterns]
        kind = np.array([KINDS.index(k) for k, _, _ in parts])
        vote = np.array([["-0+".index(v) for v in vs] for _, vs, _ in parts])
        prior = np.array([[0.5, 0.3, 0.2], [0.2, 0.3, 0.5]])  # by class: of -, 0, +
        strength = 0.05 * self.counts.sum() + 1
        share = np.array([0.1 if k == "other" else 0.7 for k in KINDS])
        rates = np.repeat(prior[:, None, :], len(LABELERS), axis=1)
        for _ in range(rounds):
            like = np.stack([np.log(rates[c][np.arange(len(LABELERS)), vote]).sum(axis=1) for c in (0, 1)])
            odds = np.log(share[kind]) - np.log(1 - share[kind]) + like[1] - like[0]
            p = 1 / (1 + np.exp(-np.clip(odds, -50, 50)))
            n1 = np.bincount(kind, weights=self.counts * p, minlength=len(KINDS))
            n = np.bincount(kind, weights=self.counts, minlength=len(KINDS))
            start = np.array([0.1 if k == "other" else 0.7 for k in KINDS])
            share = np.clip((n1 + start * (0.1 * n + 2)) / (1.1 * n + 2), 1e-4, 1 - 1e-4)
            for c, q in ((0, self.counts * (1 - p)), (1, self.counts * p)):
                for j in range(len(LABELERS)):
                    got = np.bincount(vote[:, j], weights=q, minlength=3) + strength * prior[c]
                    rates[c, j] = got / got.sum()
        self.rates, self.share = rates, share
        return p

    def _features(self, patterns: list[str]) -> np.ndarray:
        x = np.zeros((len(patterns), len(KINDS) + 2 * len(LABELERS) + 10))
        for i, p in enumerate(patterns):
            k, vs, size = self._split(p)
            x[i, KINDS.index(k)] = 1
            for j, v in enumerate(vs):
                if v != "0":
                    x[i, len(KINDS) + 2 * j + (v == "+")] = 1
            x[i, len(KINDS) + 2 * len(LABELERS) + int(size)] = 1
        return x

    def _classifier(self, steps: int) -> np.ndarray:
        """Logistic regression on the posteriors, every span counted."""
        x = self._features(self.patterns)
        w = np.zeros(x.shape[1])
        if not len(x):
            return w
        share = self.counts / self.counts.sum()
        for _ in range(steps):  # Newton steps would do too; plain ones need no solver
            p = 1 / (1 + np.exp(-(x @ w)))
            w -= 0.5 * (x.T @ (share * (p - self.posterior)) + 1e-5 * w) * 4
        return w

    def chance(self, patterns: list[str]) -> np.ndarray:
        return 1 / (1 + np.exp(-(self._features(patterns) @ self.weights)))


def train(docs: DataFrame, text: str = "text") -> SpanModel:
    """Counts the patterns of all candidates of all documents; there are some thousands of patterns at most, however large the input."""

    def counted(batches):
        counts: Counter = Counter()
        for b in batches:
            for _, texts in slices(b.column(0)):
                for _, found in scanned(texts):
                    counts.update(p for _, _, _, p in found)
        if counts:
            yield pa.RecordBatch.from_arrays([pa.array(list(counts)), pa.array(list(counts.values()), pa.int64())], ["p", "n"])

    got = docs.select(F.col(text).cast("string")).mapInArrow(counted, "p string, n bigint").groupBy("p").agg(F.sum("n").alias("n"))
    return SpanModel({r["p"]: r["n"] for r in got.collect()})


def spans(docs: DataFrame, model: SpanModel, key: str = "doc_id", text: str = "text", threshold: float = 0.5) -> DataFrame:
    """Result: key, span_start, span_end, kind, probability; one row for each span of personal data or secrets.

    Positions count characters from 0, the end excluded. Spans of a text don't overlap. Null and empty texts have none; a null
    key is passed on; rows that repeat give their spans each. Other columns are ignored. An empty table gives no rows.
    """
    kind = dict(docs.dtypes)[key]
    known = dict(zip(model.patterns, model.chance(model.patterns).tolist()))

    def found(batches):
        for b in batches:
            for a, texts in slices(b.column(1)):
                row, start, end, what, p = [], [], [], [], []
                for i, cs in scanned(texts):
                    for x, y, k, pattern in cs:
                        chance = known[pattern] if pattern in known else float(model.chance([pattern])[0])
                        if chance >= threshold:
                            row.append(a + i), start.append(x), end.append(y), what.append(k), p.append(chance)
                yield pa.RecordBatch.from_arrays(
                    [b.column(0).take(pa.array(row, pa.int64())), pa.array(start, pa.int32()), pa.array(end, pa.int32()), pa.array(what, pa.string()), pa.array(p, pa.float64())],
                    ["k", "span_start", "span_end", "kind", "probability"],
                )

    rows = docs.select(F.col(key), F.col(text).cast("string"))
    return rows.mapInArrow(found, f"k {kind}, span_start int, span_end int, kind string, probability double").withColumnRenamed("k", key)


def redacted(docs: DataFrame, model: SpanModel, text: str = "text", threshold: float = 0.5, length: str | None = None) -> DataFrame:
    """All rows, with <KIND> in the text in place of each span; other columns as they are, but `length`, if given and present, is the new text's.

    Null and empty texts stay as they are, and so does their `length`; rows that repeat are changed alike; a null key doesn't matter. An empty
    table gives no rows.
    """
    at = docs.columns.index(text)
    size = docs.columns.index(length) if length in docs.columns else None
    known = dict(zip(model.patterns, model.chance(model.patterns).tolist()))

    def cleaned(batches):
        for b in batches:
            for a, texts in slices(b.column(at)):
                part = b.slice(a, len(texts))
                new = None
                for i, cs in scanned(texts):
                    bad = [c for c in cs if (known[c[3]] if c[3] in known else float(model.chance([c[3]])[0])) >= threshold]
                    if bad:
                        new = new or texts.to_pylist()
                        t, out, last = new[i], [], 0
                        for x, y, k, _ in bad:
                            out += [t[last:x], f"<{k.upper()}>"]
                            last = y
                        new[i] = "".join(out) + t[last:]
                if new:
                    cols = part.columns
                    cols[at] = pa.array(new, part.schema.types[at])
                    if size is not None:
                        cols[size] = pc.utf8_length(cols[at]).cast(part.schema.types[size])
                    part = pa.RecordBatch.from_arrays(cols, schema=part.schema)
                yield part

    return docs.mapInArrow(cleaned, docs.schema)
