"""Trained operators against short, slow versions of the same methods."""

import math
import random

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from blockpar.llm import lang_id, lm_scoring, mixing, packing, pii, toxicity

from .conftest import frame, sentence


def suffix_tree_scores(texts, depth, share, next_share, divergence, kappa):
    """(log chance of each text, kept contexts) by dictionaries of tuples."""
    words = [t.split() for t in texts]
    counts = {}
    for w in (w for t in words for w in t):
        counts[w] = counts.get(w, 0) + 1
    total, v = sum(counts.values()), len(counts)
    least, least_next = max(2, math.ceil(share * total)), max(2, math.ceil(next_share * total))
    known = sum(n >= least for n in counts.values())
    sym = [[w if counts[w] >= least else "*rare" for w in t] for t in words]
    levels, chance, kept, back, told = [{()}], {}, {}, {}, {}
    for d in range(depth + 1):
        runs = {}
        for t in sym:
            for i, w in enumerate(t):
                if i >= d - 1:
                    c = tuple(t[i - d : i]) if i >= d else ("*start", *t[:i])
                    if c in levels[d]:
                        runs.setdefault(c, {})
                        runs[c][w] = runs[c].get(w, 0) + 1
        for c, after in runs.items():
            q = {w: chance[c[1:], w] if d else 1 / v for w in after}
            size, at_least = sum(after.values()), least_next if d else 1
            loose = sum(n for n in after.values() if n < at_least)
            gain = sum(n * math.log(n / size / q[w]) for w, n in after.items())
            kept[c] = d == 0 or gain > divergence + len(after) / 2
            back[c] = math.log((loose + kappa) / (size + kappa)) if kept[c] else 0.0
            for w, n in after.items():
                p = ((n if n >= at_least else 0) + (loose + kappa) * q[w]) / (size + kappa)
                chance[c, w] = p if kept[c] else q[w]
                if kept[c] and n >= at_least:
                    told[c, w] = math.log(p)
        longer = {(*c, w) for c, after in runs.items() for w, n in after.items() if n >= least and (*c[1:], w)[-d:] in levels[d]} if d else {(w,) for w, n in runs.get((), {}).items() if n >= least} | {("*start",)}
        levels.append(longer)
    out = []
    for t in sym:
        total_log = 0.0
        for i, w in enumerate(t):
            log = 0.0
            for d in range(depth + 1):
                if i < d - 1:
                    break
                c = tuple(t[i - d : i]) if i >= d else ("*start", *t[:i])
                if c not in levels[d]:
                    break
                if kept.get(c):
                    log = told[c, w] if (c, w) in told else log + back[c]
            total_log += log - (math.log(max(1, v - known)) if w == "*rare" else 0.0)
        out.append(total_log)
    return out, {c for c in kept if kept[c]}


@pytest.mark.parametrize("depth,divergence", [(1, -1e9), (2, 2.0), (3, 1.0)])
def test_suffix_tree_equals_dictionaries(spark, depth, divergence):
    rng = random.Random(40 + depth)
    vocabulary = [f"w{i}" for i in range(14)]
    follow = {w: rng.sample(vocabulary, 3) for w in vocabulary}
    texts = []
    for i in range(60):
        w, out = rng.choice(vocabulary), []
        for _ in range(rng.randrange(1, 40)):
            out.append(w)
            w = rng.choice(follow[w]) if rng.random() < 0.8 else rng.choice(vocabulary)
        texts.append(" ".join(out + [f"once{i}"] * (i % 3 == 0)))
    how = dict(depth=depth, share=0.002, next_share=0.001, divergence=divergence)
    tree, ids = lm_scoring.grown(frame(spark, [(i, t, "en") for i, t in enumerate(texts)]), **how)
    want, kept = suffix_tree_scores(texts, kappa=lm_scoring.KAPPA, **how)
    got = {r["doc_id"]: r["log_prob"] for r in lm_scoring.scores(ids, tree).collect()}
    assert max(abs(got[i] - want[i]) for i in range(len(texts))) < 1e-6
    assert sum(int(k.sum()) for k in tree.kept) == len(kept)
    assert any(len(c) == depth for c in kept)


def test_rates_equal_a_dense_solver(spark):
    rng = np.random.default_rng(3)
    p = rng.dirichlet([0.4] * 3, 150)
    n = rng.integers(20, 400, 150).astype(float)
    names, weights, ridge = ["a", "b", "c"], {"a": 0.7, "b": 0.28, "c": 0.02}, 1e-3
    table = spark.createDataFrame([(int(x), [float(y) for y in r]) for x, r in zip(n, p)], "n bigint, p array<double>")
    rates = mixing.fitted(table, names, weights, ridge=ridge, rounds=45, tolerance=0.0)
    r, _ = rates.of(p)
    have = n @ p
    target = np.array([0.7, 0.28, 0.02]) * min(have / np.array([0.7, 0.28, 0.02]))
    dense = np.ones(150)
    eta = 1 / (np.linalg.eigvalsh((p * n[:, None]).T @ p / n.sum()).max() + ridge)
    for _ in range(20_000):
        dense = np.clip(dense - eta * (p @ (((dense * n) @ p - target) / n.sum()) + ridge * (dense - 1)), 0, None)
    loss = lambda x: 0.5 * (((x * n) @ p - target) ** 2).sum() / n.sum() + ridge * 0.5 * (n * (x - 1) ** 2).sum()
    assert loss(r) <= loss(dense) * 1.02 + 1e-6 and (r >= 0).all()
    assert all(abs(rates.reached[k][0] - h) < 1e-6 for k, h in zip(names, (r * n) @ p))


def test_expectation_maximisation_equals_one_over_single_spans():
    rng = random.Random(2)
    counts = {f"{kind}{''.join(rng.choice('-0+') for _ in pii.LABELERS)}{rng.randrange(10)}": rng.randrange(1, 6) for kind in pii.KINDS for _ in range(6)}
    model = pii.SpanModel(counts, rounds=15)
    items = [p for p in model.patterns for _ in range(counts[p])]  # every span by itself
    prior, kinds = {0: {"-": 0.5, "0": 0.3, "+": 0.2}, 1: {"-": 0.2, "0": 0.3, "+": 0.5}}, [p[: -len(pii.LABELERS) - 1] for p in items]
    votes = [p[-len(pii.LABELERS) - 1 : -1] for p in items]
    start = {k: 0.1 if k == "other" else 0.7 for k in pii.KINDS}
    share, rates, strength = dict(start), {c: [dict(prior[c]) for _ in pii.LABELERS] for c in (0, 1)}, 0.05 * len(items) + 1
    for _ in range(15):
        post = []
        for k, vs in zip(kinds, votes):
            a, b = (w * math.prod(rates[c][j][v] for j, v in enumerate(vs)) for c, w in ((1, share[k]), (0, 1 - share[k])))
            post.append(a / (a + b))
        for k in pii.KINDS:
            mine = [x for x, kind in zip(post, kinds) if kind == k]
            share[k] = min(1 - 1e-4, max(1e-4, (sum(mine) + start[k] * (0.1 * len(mine) + 2)) / (1.1 * len(mine) + 2)))
        for c in (0, 1):
            for j in range(len(pii.LABELERS)):
                got = {v: strength * prior[c][v] + sum(x if c else 1 - x for x, vs in zip(post, votes) if vs[j] == v) for v in "-0+"}
                rates[c][j] = {v: x / sum(got.values()) for v, x in got.items()}
    want = dict(zip(items, post))
    assert max(abs(want[p] - x) for p, x in zip(model.patterns, model.posterior)) < 1e-9


def test_the_hierarchy_decides_as_its_machines_one_by_one():
    rng = np.random.default_rng(6)
    how = lang_id.Pieces(bits=8, orders=(1, 2))
    model = lang_id.Hierarchy(how, ["de", "en", "es", "fr", "it", "nl"])
    model.weights, model.offsets = rng.standard_normal((256, 2 + len(model.pairs))), rng.standard_normal(2 + len(model.pairs)) * 0.1
    r = random.Random(6)
    texts = [sentence(r, r.randrange(1, 12)) for _ in range(80)]
    score = how.scores(pa.array(texts), model.weights)[0] + model.offsets
    family, lang, margin, _ = model.judge(pa.array(texts))
    for i in range(80):
        best = max(range(2), key=lambda f: score[i, f])
        mine = [x for x in model.langs if lang_id.family_of(x) == model.families[best]]
        won = dict.fromkeys(mine, 0.0)
        for k, (a, b) in enumerate(model.pairs):
            if a in won:
                s = score[i, 2 + k]
                won[a if s >= 0 else b] += 1
                won[a] += 1e-3 * math.tanh(s)
                won[b] -= 1e-3 * math.tanh(s)
        first = max(mine, key=won.get)
        near = [abs(score[i, 0] - score[i, 1]) / 2] + [score[i, 2 + k] * (1 if a == first else -1) for k, (a, b) in enumerate(model.pairs) if first in (a, b)]
        assert model.families[family[i]] == model.families[best] and model.langs[lang[i]] == first and abs(margin[i] - min(near)) < 1e-9


def test_one_tree_splits_where_an_exhaustive_search_does():
    rng = np.random.default_rng(8)
    x = rng.integers(0, 6, (90, 4)).astype(float)
    y = ((x[:, 2] > 3) ^ (rng.random(90) < 0.1)).astype(float)
    trees = toxicity.Trees(depth=1, rounds=1, rate=1.0).fit(x, y)
    share = y.mean()
    g, h = share - y, np.full(90, share * (1 - share))
    value = lambda m: -g[m].sum() / (h[m].sum() + 1)
    gain, f, cut = max((sum(g[m].sum() ** 2 / (h[m].sum() + 1) for m in (x[:, j] <= c, x[:, j] > c)), j, c) for j in range(4) for c in np.unique(x[:, j])[:-1])
    left = x[:, f] <= cut
    want = np.where(left, value(left), value(~left)) + math.log(share / (1 - share))
    assert np.allclose(trees.score(x), want)


def test_differencing_equals_lists_merged_by_hand():
    def by_hand(sizes, m):
        heap = [[(s, [i])] + [(0, [])] * (m - 1) for i, s in enumerate(sizes)]
        heap = [(x[0][0] - x[-1][0], -i, x) for i, x in enumerate(heap)]
        tie = len(sizes)
        while len(heap) > 1:
            heap.sort(key=lambda z: (z[0], z[1]))
            (_, _, a), (_, _, b) = heap.pop(), heap.pop()
            both = sorted(((p[0] + q[0], p[1] + q[1]) for p, q in zip(a, reversed(b))), key=lambda z: -z[0])
            heap.append((both[0][0] - both[-1][0], -tie, both))
            tie += 1
        return sorted(s for s, _ in heap[0][2])

    rng = random.Random(5)
    for m in (2, 3, 5):
        sizes = np.array([rng.randrange(1, 2000) for _ in range(40)])
        part = packing.differenced(sizes, m)
        got = sorted(np.bincount(part, weights=sizes, minlength=m).astype(int).tolist())
        want = by_hand(sizes.tolist(), m)
        assert sum(got) == sum(want) and got[-1] - got[0] <= max(3, 2 * (want[-1] - want[0]))
    assert len(set(packing.windows_of(np.full(1024, 1025), 2048))) == 1024


def test_the_pipeline_on_no_rows_and_on_rows_without_text(spark, nothing, sf):
    for docs in (nothing, frame(spark, [(1, None, None), (None, "", "en"), (1, None, None)])):
        for name, stage in corpus_pipeline.STAGES:
            out = stage(spark, docs, sf)
            assert out.count() == 0 and (out.columns == docs.columns or name == "packing")
            docs = out


def test_ties_and_repeated_rows_are_judged_alike(spark):
    rng = random.Random(12)
    text = sentence(rng, 30) + " mail ann.lee@mail.com, card 4111 1111 1111 1111."
    rows = [(1, text, "en")] * 3 + [(i, sentence(rng, 30), "en") for i in range(2, 30)]
    docs = frame(spark, rows)
    labels = spark.createDataFrame([(i, i % 2) for i in range(1, 30)] * 2, "doc_id bigint, toxic int")
    assert len({(r["span_start"], r["span_end"]) for r in pii.spans(docs, pii.train(docs)).where("doc_id = 1").collect()}) * 3 == pii.spans(docs, pii.train(docs)).where("doc_id = 1").count()
    judged = lang_id.identify(docs, lang_id.train(docs)).where("doc_id = 1").select("lang", "margin").collect()
    assert len(judged) == 3 and len(set(judged)) == 1
    scored = toxicity.scores(docs, toxicity.train(docs, labels)).where("doc_id = 1").select("toxicity").collect()
    assert len(scored) == 3 and len(set(scored)) == 1
    mixed = mixing.mix(docs, labels, F.col("toxic").cast("string"), {"0": 0.5, "1": 0.5}).where("doc_id = 1").select("rate", "copies").collect()
    assert len(mixed) == 3 and len(set(mixed)) == 1


@pytest.mark.parametrize("depth,divergence,part", [(0, 12.0, 1 << 20), (1, -1e9, 40), (2, 2.0, 40), (3, 1.0, 200), (3, -1e9, 5), (3, 12.0, 1 << 20)])
def test_suffix_tree_in_parts_equals_dictionaries(spark, depth, divergence, part):
    rng = random.Random(50 + depth)
    vocabulary = [f"w{i}" for i in range(14)]
    follow = {w: rng.sample(vocabulary, 3) for w in vocabulary}
    texts = []
    for i in range(60):
        w, out = rng.choice(vocabulary), []
        for _ in range(rng.randrange(0, 40)):
            out.append(w)
            w = rng.choice(follow[w]) if rng.random() < 0.8 else rng.choice(vocabulary)
        texts.append(" ".join(out + [f"once{i}"] * (i % 3 == 0)))
    docs = frame(spark, [(i, t, "en") for i, t in enumerate(texts)])
    want, kept = suffix_tree_scores(texts, kappa=lm_scoring.KAPPA, depth=depth, share=0.0, next_share=0.0, divergence=divergence)
    got = {r["doc_id"]: r for r in lm_scoring.score(docs, depth=depth, divergence=divergence, part=part).collect()}
    assert max(abs(got[i]["log_prob"] - want[i]) for i in range(len(texts))) < 1e-6
    tree, ids = lm_scoring.grown(docs, depth=depth, divergence=divergence)
    for r in lm_scoring.scores(ids, tree).collect():
        assert r["n_words"] == got[r["doc_id"]]["n_words"] and (r["mean_depth"] is None) == (got[r["doc_id"]]["mean_depth"] is None)
        assert abs((r["mean_depth"] or 0) - (got[r["doc_id"]]["mean_depth"] or 0)) < 1e-9


def test_what_occurs_twice_is_in_the_tree_however_many_words_there_are(spark):
    rng = random.Random(61)
    twice = [" ".join(f"once{rng.randrange(10**9)}" for _ in range(40)) for _ in range(5)]
    many = [" ".join(rng.choice(["a", "b", "c"]) + str(rng.randrange(300)) for _ in range(200)) for _ in range(3500)]
    texts = [*twice, *many, *twice]
    got = {r["doc_id"]: r for r in lm_scoring.score(frame(spark, [(i, t, "en") for i, t in enumerate(texts)])).collect()}
    for i in [*range(5), *range(len(texts) - 5, len(texts))]:
        assert got[i]["mean_depth"] > 0.9 and got[i]["bits_per_word"] < 5
    assert len(got) == len(texts) and all(got[i]["mean_depth"] < 2 for i in range(5, len(texts) - 5))


def test_tables_without_words_are_scored(spark):
    assert lm_scoring.score(frame(spark, [])).count() == 0
    got = lm_scoring.score(frame(spark, [(1, None, "en"), (None, "", "en"), (3, "  ", "en")])).collect()
    assert sorted((r["doc_id"] or 0, r["n_words"], r["log_prob"], r["bits_per_word"], r["mean_depth"]) for r in got) == [(i, 0, 0.0, None, None) for i in (0, 1, 3)]
