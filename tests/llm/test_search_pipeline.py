import collections
import math
import random
import re

import corpus_pipeline
from blockpar.llm import top_k
from blockpar.llm.queries import QUERIES, SQL

from .conftest import frame, sentence


def brute(docs, queries, k):
    tokens = [(i, re.findall(r"[^\W_]+", (t or "").lower())) for i, t in docs]
    n, mean = len(tokens), sum(len(t) for _, t in tokens) / len(tokens)
    df = collections.Counter(w for _, t in tokens for w in set(t))
    out = []
    for q, text in queries:
        scored = []
        for i, t in tokens:
            tf, s = collections.Counter(t), 0
            for w in set(re.findall(r"[^\W_]+", (text or "").lower())):
                if tf[w]:
                    s += math.floor(1000 * math.log(1 + (n - df[w] + 0.5) / (df[w] + 0.5)) * (tf[w] * 2.2) / (tf[w] + 1.2 * (0.25 + 0.75 * len(t) / mean)))
            if s:
                scored.append((-s, i is None, i or 0, i))
        out += [(q, r + 1, i, -s) for r, (s, _, _, i) in enumerate(sorted(scored)[:k])]
    return sorted(out, key=str)


def test_search_is_exact(spark, awkward, nothing, monkeypatch):
    monkeypatch.setattr(top_k, "BLOCK", 16)  # many blocks, so that the threshold works
    rng = random.Random(9)
    rows = [(i, sentence(rng, rng.randrange(1, 60)), "en") for i in range(400)]
    asked = [(i, sentence(rng, 6)) for i in range(20)] + [(50, None), (51, "zzzz"), (1, rows[7][1]), (None, rows[9][1])]
    queries = spark.createDataFrame(asked, "item_id bigint, text string")
    got = top_k.search(frame(spark, rows), queries, 5, batch=8)
    assert sorted(((r["item_id"], r["rank"], r["doc_id"], r["score"]) for r in got.collect()), key=str) == brute([r[:2] for r in rows], asked, 5)
    docs = [(r["doc_id"], r["text"]) for r in awkward.collect()]
    got = top_k.search(awkward, queries, 5)
    assert sorted(((r["item_id"], r["rank"], r["doc_id"], r["score"]) for r in got.collect()), key=str) == brute(docs, asked, 5)
    assert top_k.search(nothing, queries, 5).count() == 0 and top_k.search(awkward, queries.limit(0), 5).count() == 0


def test_pipeline_keeps_what_it_should(spark, sf):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language ID", "MinHash near-dedup", "PII", "mixing", "packing"]
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, sf)
        if name != "packing":
            assert out.columns == docs.columns
            out = out.cache()
            assert 0 < out.count() <= docs.count()
            if name == "PII":
                assert out.count() == docs.count() and not out.where("text rlike '@mail[0-9]'").count()
        docs = out
    packed = collections.Counter()
    for r in docs.collect():
        packed[r["window"]] += r["n_tokens"]
    assert max(packed.values()) <= 2048


def test_pipeline_on_awkward_rows(spark, awkward, sf):
    docs = awkward
    for name, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, sf)
        assert docs.columns == awkward.columns or name == "packing"
        docs = docs.cache()
        docs.count()


def test_every_operator_has_a_query():
    assert sorted(int(re.match(r"op(\d+)_", n).group(1)) for n in QUERIES) == list(range(1, 11)) and set(SQL) <= set(QUERIES)
