import itertools
import math
import random

import numpy as np
import pyarrow as pa

from blockpar.llm import embedding_dup, near_dup
from blockpar.llm.components import components, dealt, spanning

from .conftest import frame, sentence


def test_components_match_union_find(spark):
    rng = random.Random(1)
    edges = [(i, i + 1) for i in range(60)] + [(rng.randrange(100, 200), rng.randrange(100, 200)) for _ in range(70)] + [(5, 5), (300, 301), (301, 300)]
    parent = {}

    def find(x):
        parent.setdefault(x, x)
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        a, b = sorted((find(a), find(b)))
        parent[b] = a
    want = {x: find(x) for a, b in edges if a != b for x in (a, b)}
    got = {r["node"]: r["root"] for r in components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert got == want
    assert components(spark.createDataFrame([], "a bigint, b bigint")).count() == 0


def test_spanning_links_connect_what_pairs_connect():
    rng = np.random.default_rng(2)
    sim = rng.random((40, 40)) > 0.95
    sim = sim | sim.T | np.eye(40, dtype=bool)
    links = spanning(40, lambda rows: sim[rows], block=7)
    reach = np.eye(40, dtype=bool)
    for i, j in links:
        reach[i, j] = reach[j, i] = True
    power = lambda m: np.linalg.matrix_power(m.astype(float), 40) > 0
    assert (power(reach) == power(sim)).all() and len(links) < 40


def test_signatures_estimate_weighted_jaccard():
    rng = random.Random(5)
    base = sentence(rng, 300).split()
    texts = []
    for share in (0.0, 0.05, 0.2, 0.5):
        texts.append(" ".join(w if rng.random() >= share else "zz%d" % rng.randrange(10**6) for w in base))
    sig, *_ = near_dup.signatures(pa.array(texts), k=1024, shingle=1)

    def jaccard(x, y):
        from collections import Counter

        a, b = Counter(x.split()), Counter(y.split())
        return sum((a & b).values()) / sum((a | b).values())

    for i, j in itertools.combinations(range(4), 2):
        want = jaccard(texts[i], texts[j])
        assert abs((sig[i] == sig[j]).mean() - want) < 4 * math.sqrt(want * (1 - want) / 1024) + 0.01


def test_signature_does_not_depend_on_the_batch():
    rng = random.Random(6)
    texts = [sentence(rng, n) for n in (1, 2, 5, 50, 3000)] + ["", None]
    all_, lens, words = near_dup.signatures(pa.array(texts))
    for i, t in enumerate(texts):
        one, _, same = near_dup.signatures(pa.array([t], pa.string()))
        assert (one[0] == all_[i]).all() and same[0] == words[i]
    assert lens.tolist() == [1, 2, 5, 50, 3000, 0, 0] and not all_[5].any()


def planted(spark):
    rng = random.Random(8)
    rows = [(i, sentence(rng, 200) + f" unique{i}", "en") for i in range(40)]
    for i in range(10):
        words = rows[i][1].split()
        for _ in range(6):
            words[rng.randrange(len(words))] = "changed"
        rows.append((100 + i, " ".join(words), "en"))
    rows += [(200 + i, rows[20][1], "en") for i in range(15)]
    return rows


def test_near_and_exact_copies_are_found_and_others_left(spark, awkward, nothing):
    rows = planted(spark)
    got = {r["doc_id"]: (r["duplicate_of"], r["similarity"]) for r in near_dup.duplicates(frame(spark, rows)).collect()}
    assert {k: v[0] for k, v in got.items()} == {**{100 + i: i for i in range(10)}, **{200 + i: 20 for i in range(15)}}
    assert all(v[1] == 1 for k, v in got.items() if k >= 200)
    kept = near_dup.without_duplicates(frame(spark, rows + [rows[3]]))
    assert sorted(r["doc_id"] for r in kept.collect()) == list(range(40))
    got = {(r["doc_id"], r["duplicate_of"]) for r in near_dup.duplicates(awkward).collect()}
    assert got == {(104, 1)}
    left = near_dup.without_duplicates(awkward)
    assert left.columns == awkward.columns
    ids = [r["doc_id"] for r in left.collect()]
    assert ids.count(0) == 1 and ids.count(None) == 2 and 104 not in ids and {100, 101, 102, 105} <= set(ids)
    assert near_dup.duplicates(nothing).count() == 0


def test_pairs_near_the_threshold_are_found_as_by_brute_force(spark):
    from collections import Counter

    rng = random.Random(12)
    word = lambda: "w%d" % rng.randrange(10**7)
    rows, want = [], {}
    for i in range(400):
        base = [word() for _ in range(150)]
        copy = list(base)
        for j in rng.sample(range(150), rng.randrange(14, 38)):
            copy[j] = word()
        a, b = (Counter(zip(x, x[1:])) for x in (base, copy))
        want[1000 + i] = sum((a & b).values()) / sum((a | b).values())
        rows += [(i, " ".join(base), "en"), (1000 + i, " ".join(copy), "en")]
    got = {r["doc_id"]: r["duplicate_of"] for r in near_dup.duplicates(frame(spark, rows)).collect()}
    assert all(k - v == 1000 for k, v in got.items())
    for lo, hi, least in ((0.5, 0.55, 0.94), (0.55, 0.6, 0.96), (0.6, 0.7, 0.98)):
        near = [k for k, s in want.items() if lo <= s < hi]
        assert len(near) > 30 and sum(k in got for k in near) >= least * len(near), (lo, len(near), sum(k in got for k in near))
    assert not any(k in got for k, s in want.items() if s < 0.5)


def test_embedding_recall_against_brute_force(spark):
    rng = np.random.default_rng(4)
    x = rng.standard_normal((300, 32))
    near = x[:60] + rng.standard_normal((60, 32)) * 0.12
    v = np.concatenate([x, near, x[:5]]).astype(np.float32)
    rows = [(i, [float(y) for y in r], 0) for i, r in enumerate(v)]
    odd = [(900, None, 0), (901, [], 0), (902, [0.0] * 32, 0), (903, [float("nan")] * 32, 0), (None, rows[0][1], 0), (904, [1.0, 2.0], 0), (905, [2.0, 4.0], 0), (906, [0.0] * 32, 0)]
    df = spark.createDataFrame(rows + odd, "vec_id bigint, embedding array<float>, k int")
    root = {r["vec_id"]: r["duplicate_of"] for r in embedding_dup.duplicates(df).collect()}
    unit = v / np.linalg.norm(v, axis=1)[:, None]
    pairs = [(i, j) for i, j in zip(*np.nonzero(unit @ unit.T >= 0.95)) if i < j]
    found = sum(root.get(i, i) == root.get(j, j) for i, j in pairs)
    assert pairs and found >= 0.9 * len(pairs)
    assert root[905] == 904 and not {900, 901, 902, 903, 906, None} & set(root)
    cos = unit @ unit.T
    assert all(cos[k, r] > 0.9 for k, r in root.items() if k < 900)
    assert embedding_dup.duplicates(df.limit(0)).count() == 0


def all_pairs(rows, threshold):
    """Groups by brute force: every pair of texts, weighted Jaccard of word pairs, union-find; (key, key of its group that stays)."""
    from collections import Counter

    shingles = lambda t: Counter(zip(t.split(), t.split()[1:]))
    bags = [(k, shingles(t)) for k, t, _ in rows]
    parent = {k: k for k, _ in bags}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for (i, a), (j, b) in itertools.combinations(bags, 2):
        if sum((a & b).values()) >= threshold * sum((a | b).values()):
            x, y = sorted((find(i), find(j)))
            parent[y] = x
    return {(k, find(k)) for k in parent if find(k) != k}


def test_groups_match_all_pairs_whether_buckets_are_dealt_or_not(spark):
    rng = random.Random(21)
    rows = []
    for i in range(30):
        base = [f"w{rng.randrange(10**6)}" for _ in range(120)]
        for c in range(rng.randrange(1, 9)):
            copy = list(base)
            for j in rng.sample(range(120), 4 * c):
                copy[j] = f"w{rng.randrange(10**6)}"
            rows.append((len(rows), " ".join(copy), "en"))
    docs = frame(spark, rows)
    want = all_pairs(rows, near_dup.THRESHOLD)
    whole = {(r["doc_id"], r["duplicate_of"]) for r in near_dup.duplicates(docs).collect()}
    cut = {(r["doc_id"], r["duplicate_of"]) for r in near_dup.duplicates(docs, hot=3).collect()}
    assert whole == cut and len(whole ^ want) <= 0.03 * len(want)


def test_dealt_members_meet_in_some_part(spark):
    from pyspark.sql import functions as F

    members = spark.range(40).select(F.col("id").alias("k"), F.lit(40).alias("n"))
    parts = {}
    for r in dealt(members, 7).collect():
        parts.setdefault(r["part"], set()).add(r["k"])
    assert all(any({a, b} <= p for p in parts.values()) for a, b in itertools.combinations(range(40), 2))
    assert max(map(len, parts.values())) < 40 and {r["part"] for r in dealt(members, 40).collect()} == {0}


def test_a_repeated_key_loses_only_the_text_that_is_a_copy(spark):
    rng = random.Random(22)
    w, u = sentence(rng, 80), sentence(rng, 80) + " unique"
    kept = near_dup.without_duplicates(frame(spark, [(1, w, "en"), (5, w, "en"), (5, u, "en"), (6, u + "!", "en"), (7, w, "en"), (7, w.replace(" ", "  "), "fr")]))
    assert sorted((r["doc_id"], r["text"]) for r in kept.collect()) == [(1, w), (5, u)]
    same = near_dup.without_duplicates(frame(spark, [(9, w, "en"), (9, w + " .", "en"), (9, w, "en")]))
    assert same.count() == 1


def test_embedding_pairs_match_brute_force_in_hot_buckets_too(spark):
    rng = np.random.default_rng(9)
    x = rng.standard_normal((60, 16))
    v = np.concatenate([x, *(x[:20] + rng.standard_normal((20, 16)) * s for s in (0.02, 0.05, 0.08))]).astype(np.float32)
    df = spark.createDataFrame([(i, [float(y) for y in r]) for i, r in enumerate(v)], "vec_id bigint, embedding array<float>")
    unit = v / np.linalg.norm(v, axis=1)[:, None]
    parent = list(range(len(v)))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i, j in zip(*np.nonzero(unit @ unit.T >= 0.95)):
        a, b = sorted((find(int(i)), find(int(j))))
        parent[b] = a
    want = {(i, find(i)) for i in range(len(v)) if find(i) != i}
    for hot in (8192, 2):
        got = {(r["vec_id"], r["duplicate_of"]) for r in embedding_dup.duplicates(df, recall=0.9999, hot=hot).collect()}
        assert got == want


def embedding_groups(v, threshold=0.95):
    """Groups by brute force: all cosines, union-find; (key, key of its group that stays)."""
    unit = v.astype(np.float64) / np.linalg.norm(v.astype(np.float64), axis=1)[:, None]
    parent = list(range(len(v)))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i, j in zip(*np.nonzero(unit @ unit.T >= threshold)):
        a, b = sorted((find(int(i)), find(int(j))))
        parent[b] = a
    return {(i, find(i)) for i in range(len(v)) if find(i) != i}


def test_embedding_pairs_at_the_threshold_are_all_found(spark):
    rng = np.random.default_rng(31)
    x, away = rng.standard_normal((2, 400, 24))
    x /= np.linalg.norm(x, axis=1)[:, None]
    away -= (away * x).sum(axis=1)[:, None] * x
    away /= np.linalg.norm(away, axis=1)[:, None]
    v = np.concatenate([x, 0.9502 * x + math.sqrt(1 - 0.9502**2) * away]).astype(np.float32)
    arc = np.deg2rad(np.concatenate([np.arange(200) * 0.2, 75 + np.arange(200) * 0.2, [94 + 40, 170]]))  # two dense arcs and two that are alone
    flat = np.stack([np.cos(arc), np.sin(arc)], axis=1).astype(np.float32)
    for vectors in (v, flat):
        df = spark.createDataFrame([(i, [float(y) for y in r]) for i, r in enumerate(vectors)], "vec_id bigint, embedding array<float>")
        want = embedding_groups(vectors)
        for hot in (8192, 20):  # one cell; many cells with visitors
            assert {(r["vec_id"], r["duplicate_of"]) for r in embedding_dup.duplicates(df, hot=hot).collect()} == want


def test_shares_of_a_full_cell_and_tasks_of_its_visitors_lose_no_link(spark):
    rng = np.random.default_rng(32)
    x = rng.standard_normal((150, 6)).astype(np.float32)
    x = np.concatenate([x, x[:60] + rng.standard_normal((60, 6)) * 0.15, rng.standard_normal((90, 3)) @ np.eye(3, 6)]).astype(np.float32)
    df = spark.createDataFrame([(i, [float(y) for y in r]) for i, r in enumerate(x)], "vec_id bigint, embedding array<float>")
    one = df.selectExpr("vec_id AS k", "xxhash64(embedding) AS v1", "embedding AS v")
    cells = embedding_dup.Cells({6: next(embedding_dup.unit(pa.array([r.tolist() for r in x[:3]])))[1]}, 0.95, 9)
    embedding_dup.counted(one, cells)
    assert max(cells.members.values()) > 2 * 9 and sum(cells.members.values()) == len(x)
    members = embedding_dup.placed(one, cells).repartition("bucket", "part").sortWithinPartitions("bucket", "part", "visits")
    assert members.where("part > 0").take(1)
    edges = embedding_dup.close_pairs(members, 0.95)
    assert {(r["node"], r["root"]) for r in components(edges).collect() if r["node"] != r["root"]} == embedding_groups(x)
