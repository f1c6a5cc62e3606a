"""Exact top-k search by MaxScore: each shard of documents has postings with a bound for each term; terms that can't lift a document
over the threshold by themselves are only looked up for documents that still compete; the shards' lists are merged."""

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from blockpar.llm.common import owners, slices, words_of

K1, B = 1.2, 0.75
#: Scores are whole numbers: each term's weight in a document times this, rounded down. So sums are exact in any order.
SCALE = 1000
#: Postings that a shard holds, and documents that are gone through between two looks at the threshold.
SHARD_POSTINGS, BLOCK = 4_000_000, 2048
#: Queries that are searched in one pass over the documents.
QUERY_BATCH = 5000


class Queries:
    """The distinct terms of some queries. What is broadcast; bounded by the batch."""

    def __init__(self, texts: list[str | None]):
        words, codes, lens = words_of(pa.array(texts, pa.string()))
        self.terms = words.cast(pa.large_string())
        at = np.cumsum(lens)
        self.of = [np.unique(codes[e - n : e]) for e, n in zip(at.tolist(), lens.tolist())]


def postings(texts: pa.Array, terms: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(term, document, times) of the given terms, by term and document; words of each document."""
    words, codes, lens = words_of(texts)
    if not len(codes) or not len(terms):
        return *(np.zeros(0, dtype=np.int64) for _ in range(3)), lens
    at = np.asarray(pc.fill_null(pc.index_in(words, value_set=terms), -1), dtype=np.int64)[codes]
    doc = owners(lens)[at >= 0]
    key, times = np.unique(at[at >= 0] * len(lens) + doc, return_counts=True)
    return key // len(lens), key % len(lens), times, lens


def statistics(docs: DataFrame, text: str, queries: Queries) -> tuple[int, int, np.ndarray]:
    """(documents, their words, documents that hold each term), over all documents."""
    terms = queries.terms

    def count(batches):
        held = np.zeros(len(terms) + 2, dtype=np.int64)
        for b in batches:
            for _, texts in slices(b.column(0)):
                term, _, _, lens = postings(texts, terms)
                held[:-2] += np.bincount(term, minlength=len(terms))
                held[-2] += len(lens)
                held[-1] += lens.sum()
        some = np.flatnonzero(held)
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(held[some])], ["i", "n"])

    got = docs.select(F.col(text).cast("string")).mapInArrow(count, "i bigint, n bigint").groupBy("i").agg(F.sum("n").alias("n")).collect()
    held = np.zeros(len(terms) + 2, dtype=np.int64)
    for r in got:
        held[r["i"]] = r["n"]
    return int(held[-2]), int(held[-1]), held[:-2]


class Shard:
    """Postings of some documents by term, each term with the largest of its weights."""

    def __init__(self, term: np.ndarray, doc: np.ndarray, weight: np.ndarray, terms: int, docs: int):
        order = np.lexsort((doc, term))
        term, self.doc, self.weight = term[order], doc[order], weight[order]
        self.start = np.searchsorted(term, np.arange(terms + 1))
        self.docs = docs
        self.most = np.zeros(terms, dtype=np.int64)
        np.maximum.at(self.most, term, self.weight)

    def top(self, terms: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
        """(documents, scores) of the k best, the earlier document first among equals; documents that hold no term are none."""
        terms = terms[self.most[terms] > 0]
        terms = terms[np.argsort(self.most[terms], kind="stable")]
        bound = np.cumsum(self.most[terms])  # of each term together with all weaker ones
        lists = [(self.doc[self.start[t] : self.start[t + 1]], self.weight[self.start[t] : self.start[t + 1]]) for t in terms.tolist()]
        edges = np.append(np.arange(0, self.docs, BLOCK), self.docs)
        cuts = [np.searchsorted(d, edges) for d, _ in lists]
        best_doc, best = np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
        threshold = 1  # the least score that still matters
        for i in range(len(edges) - 1):
            lo = int(edges[i])
            first = int(np.searchsorted(bound, threshold))  # the first essential term: weaker ones together stay under the threshold
            if first == len(terms):
                break
            score = np.zeros(int(edges[i + 1]) - lo, dtype=np.int64)
            for j in range(first, len(terms)):
                a, b = cuts[j][i], cuts[j][i + 1]
                score[lists[j][0][a:b] - lo] += lists[j][1][a:b]
            left = np.flatnonzero(score)
            for j in range(first - 1, -1, -1):  # strongest first, for those that can still reach the threshold
                left = left[score[left] + bound[j] >= threshold]
                if not len(left):
                    break
                a, b = cuts[j][i], cuts[j][i + 1]
                if b > a:
                    docs = lists[j][0][a:b] - lo
                    at = np.minimum(np.searchsorted(docs, left), len(docs) - 1)
                    hit = docs[at] == left
                    score[left[hit]] += lists[j][1][a:b][at[hit]]
            left = left[score[left] >= threshold]
            if len(left):
                best_doc, best = np.concatenate([best_doc, left + lo]), np.concatenate([best, score[left]])
                order = np.lexsort((best_doc, -best))[:k]
                best_doc, best = best_doc[order], best[order]
                if len(best) == k:
                    threshold = int(best[-1])
        return best_doc, best


def search(docs: DataFrame, queries: DataFrame, k: int = 10, key: str = "doc_id", text: str = "text", query_key: str = "item_id", query_text: str = "text", batch: int = QUERY_BATCH) -> DataFrame:
    """Result: query_key, rank (from 1), key, score; at most k rows for every row of queries.

    Scores are sums over the distinct words that query and document share of floor(1000 * idf * saturated frequency), with
    idf = ln(1 + (N - df + 0.5) / (df + 0.5)) and the usual k1 = 1.2 and b = 0.75; counts are over all documents. The smaller
    key comes first among equal scores; a null key last. Every row of queries is a query, repeated or not. Queries without
    a word, or with none that occurs, give no rows. Null and empty documents count as documents without words. Other columns are
    ignored. Empty tables give no rows. Queries are taken in batches of `batch`, one pass over the documents for each.
    """
    asked = queries.select(F.col(query_key).alias("q"), F.col(query_text).cast("string").alias("t"))
    q_kind, kind = asked.schema["q"].dataType.simpleString(), dict(docs.dtypes)[key]
    # A number for every query, in batches; the order of equal rows doesn't matter.
    parts = max(1, -(-asked.count() // batch))
    out = None
    for part in range(parts):
        mine = asked.where(F.pmod(F.xxhash64("q", "t"), F.lit(parts)) == part).orderBy("q", "t").collect()
        found = searched(docs, [r["q"] for r in mine], Queries([r["t"] for r in mine]), k, key, text, q_kind, kind)
        out = found if out is None else out.unionByName(found)
    return out.select(F.col("q").alias(query_key), "rank", F.col("k").alias(key), "score")


def searched(docs: DataFrame, keys: list, queries: Queries, k: int, key: str, text: str, q_kind: str, kind: str) -> DataFrame:
    spark = docs.sparkSession
    n, words, held = statistics(docs, text, queries)
    idf = np.log(1 + (n - held + 0.5) / (held + 0.5))
    mean = words / n if n else 1.0
    at = spark.sparkContext.broadcast((queries, idf))

    def best(batches):
        queries, idf = at.value
        terms, kept = queries.terms, []

        def flushed():
            base, parts, names = 0, [], []
            for ks, term, doc, weight in kept:
                parts.append((term, doc + base, weight))
                names.append(ks)
                base += len(ks)
            kept.clear()
            term, doc, weight = (np.concatenate(c) for c in zip(*parts))
            names = pa.concat_arrays(names)
            order = np.asarray(pc.sort_indices(names, null_placement="at_end"))  # ties go to the smaller key
            rank = np.empty(len(order), dtype=np.int64)
            rank[order] = np.arange(len(order))
            names = names.take(pa.array(order))
            shard = Shard(term, rank[doc], weight, len(terms), base)
            number, found, score = [], [], []
            for i, ts in enumerate(queries.of):
                d, s = shard.top(ts, k)
                number.append(np.full(len(d), i)), found.append(d), score.append(s)
            number, found, score = (np.concatenate(c).astype(np.int64) if c else np.zeros(0, dtype=np.int64) for c in (number, found, score))
            return pa.RecordBatch.from_arrays([pa.array(number), names.take(pa.array(found)), pa.array(score)], ["i", "k", "score"])

        size = 0
        for b in batches:
            for a, texts in slices(b.column(1)):
                term, doc, times, lens = postings(texts, terms)
                weight = np.floor(SCALE * idf[term] * (times * (K1 + 1)) / (times + K1 * (1 - B + B * lens[doc] / mean))).astype(np.int64)
                some = weight > 0
                kept.append((b.column(0).slice(a, len(texts)), term[some], doc[some], weight[some]))
                size += len(term)
                if size >= SHARD_POSTINGS:
                    yield flushed()
                    size = 0
        if kept:
            yield flushed()

    rows = docs.select(F.col(key), F.col(text).cast("string"))
    found = rows.mapInArrow(best, f"i bigint, k {kind}, score bigint")
    order = Window.partitionBy("i").orderBy(F.desc("score"), F.asc_nulls_last("k"))
    merged = found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
    names = spark.createDataFrame(list(enumerate(keys)), f"i bigint, q {q_kind}")  # at most a batch of queries
    return merged.join(F.broadcast(names), "i").select("q", F.col("rank").cast("bigint").alias("rank"), "k", "score")
