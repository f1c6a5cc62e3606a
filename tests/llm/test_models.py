import math
import random
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from blockpar.llm import lang_id, lm_scoring, mixing, pii, toxicity
from blockpar.llm.common import words_of

from .conftest import WORDS, frame, sentence

SOUNDS = {"en": "th er on an re he in ed nd ha".split(), "de": "sch ein ung lich ge ver ber ach keit tz".split(), "fr": "eau oux ment tion ai ou elle eux on que".split(), "es": "cion ado mente os as que la ar ez ie".split()}


def spoken(rng, lang, n):
    return " ".join("".join(rng.choice(SOUNDS[lang]) for _ in range(rng.randrange(1, 4))) for _ in range(n))


def test_words_of():
    words, codes, lens = words_of(pa.array(["Ab, ab! C", None, "", "...", "é-1"]))
    w = words.to_pylist()
    assert lens.tolist() == [3, 0, 0, 0, 2] and [w[c] for c in codes] == ["ab", "ab", "c", "é", "1"]


def test_language_families_and_pairs(spark, awkward, nothing):
    rng = random.Random(1)
    rows = [(i, spoken(rng, lang, 40), lang) for i, lang in enumerate(list(SOUNDS) * 60)]
    docs = frame(spark, rows)
    model = lang_id.train(docs, sample_rows=120)
    got = {r["doc_id"]: r for r in lang_id.identify(docs, model).collect()}
    assert sum(got[i]["lang"] == lang for i, _, lang in rows) >= 0.98 * len(rows)
    assert {(r["family"], r["lang"]) for r in got.values()} <= {("germanic", "en"), ("germanic", "de"), ("romance", "fr"), ("romance", "es")}
    odd = {r["doc_id"]: r for r in lang_id.identify(awkward, model).collect() if r["doc_id"]}
    assert all(not odd[i]["accepted"] and odd[i]["lang"] is None for i in (100, 101, 102, 105))
    kept = lang_id.accepted_only(awkward, model, min_margin=-9.0)
    assert kept.columns == awkward.columns and kept.count() == awkward.count() - 5
    none = lang_id.train(nothing)
    assert lang_id.identify(nothing, none).count() == 0
    assert {r["accepted"] for r in lang_id.identify(awkward, none).collect()} == {False}


def test_suffix_tree_is_a_distribution_and_beats_single_words(spark, awkward, nothing):
    rng = random.Random(2)
    nxt = {w: rng.sample(WORDS, 3) for w in WORDS}
    texts = []
    for _ in range(150):
        w, out = rng.choice(WORDS), []
        for _ in range(60):
            out.append(w)
            w = rng.choice(nxt[w])
        texts.append(" ".join(out))
    docs = frame(spark, [(i, t, "en") for i, t in enumerate(texts)])
    tree, ids = lm_scoring.grown(docs, depth=2)
    flat, flat_ids = lm_scoring.grown(docs, depth=0)
    bits = lambda m, i: lm_scoring.scores(i, m).agg(F.sum("log_prob")).first()[0] / -len(texts) / 60 / math.log(2)
    assert bits(tree, ids) < 2.1 < 4 < bits(flat, flat_ids)
    words = np.arange(lm_scoring.FIRST, tree.width)
    for context in ([], [5], [5, 9]):
        chance = [math.exp(tree.score(np.array([*context, w]), np.array([len(context) + 1]))[0][-1]) for w in words]
        assert abs(sum(chance) - 1) < 0.02
    odd = lm_scoring.scores(lm_scoring.encoded(awkward, "doc_id", "text", tree), tree).collect()
    assert len(odd) == awkward.count() and {r["log_prob"] for r in odd if r["doc_id"] in (100, 101, 102)} == {0.0}
    empty, ids = lm_scoring.grown(nothing)
    assert lm_scoring.scores(ids, empty).count() == 0
    assert lm_scoring.scores(lm_scoring.encoded(awkward, "doc_id", "text", empty), empty).count() == awkward.count()
    assert lm_scoring.score(awkward).count() == awkward.count()


def test_suffix_tree_counts_match_brute_force(spark):
    rng = random.Random(4)
    texts = [sentence(rng, 30) for _ in range(40)]
    docs = frame(spark, [(i, t, "en") for i, t in enumerate(texts)])
    tree, ids = lm_scoring.grown(docs, depth=1, share=1e-9, next_share=1e-9, divergence=-1e9)
    uni, pair, after = {}, {}, {}
    for t in texts:
        before = None
        for w in t.split():
            uni[w] = uni.get(w, 0) + 1
            pair[(before, w)] = pair.get((before, w), 0) + 1
            after[before] = after.get(before, 0) + 1
            before = w
    total, v, kappa = sum(uni.values()), len(uni), lm_scoring.KAPPA
    name = {w: n if n >= 2 else "rare" for w, n in uni.items()}
    frequent = {w for w in uni if name[w] != "rare"}
    got = {r["doc_id"]: r["log_prob"] for r in lm_scoring.scores(ids, tree).collect()}
    if len(frequent) == len(uni):  # no rare words: the closed form is short
        for i, t in enumerate(texts):
            want, before = 0.0, None
            for w in t.split():
                q = (uni[w] + kappa / v) / (total + kappa)
                loose = sum(n for (c, _), n in pair.items() if c == before and n < 2)
                n = pair[(before, w)]
                want += math.log(((n if n >= 2 else 0) + (loose + kappa) * q) / (after[before] + kappa))
                before = w
            assert abs(got[i] - want) < 1e-6


def test_rates_meet_targets_and_stay_in_bounds(spark, awkward, nothing):
    rng = random.Random(5)
    kinds = ["alpha", "beta", "gamma"]
    rows = [(i, " ".join(rng.choice([kinds[i % 3] + str(rng.randrange(9)), "the", "of"]) for _ in range(50)), "en") for i in range(300)]
    docs = frame(spark, rows)
    labels = spark.createDataFrame([(i, kinds[i % 3]) for i in range(0, 300, 2)], "doc_id bigint, kind string")
    want = {"alpha": 0.6, "beta": 0.3, "gamma": 0.1}
    got = mixing.mix(docs, labels, F.col("kind"), want).collect()
    tokens = {}
    for r in got:
        assert r["rate"] >= 0 and r["copies"] in (math.floor(r["rate"]), math.floor(r["rate"]) + 1)
        tokens[r["domain"]] = tokens.get(r["domain"], 0) + r["rate"] * r["n_tokens"]
    assert all(abs(tokens[k] / sum(tokens.values()) - w) < 0.03 for k, w in want.items())
    kept = mixing.thinned(docs, labels, F.col("kind"), want)
    assert kept.columns == docs.columns and kept.where("doc_id % 3 = 0").count() >= 95 and kept.where("doc_id % 3 = 2").count() < 35
    assert len(mixing.mix(awkward, labels, F.col("kind"), want).collect()) == awkward.count()
    assert mixing.mix(nothing, labels, F.col("kind"), want).count() == 0
    assert {r["rate"] for r in mixing.mix(awkward, labels.limit(0), F.col("kind"), want).collect()} == {1.0}


def test_personal_spans(spark, awkward, nothing):
    rng = random.Random(6)
    plant = lambda i: ["ann.%02d@mail.example.com" % i, "+1 (%03d) 555-%04d" % (200 + i, 1000 + i), "10.2%d.7.%d" % (i % 10, i), "4%015d" % (i * 7919), 'token = "%040x"' % (i * 10**30 + 12345678912345), "AKIA" + "ABCDEFGHIJKLMN%02d" % (i % 100)][i % 6]
    rows, spans = [], {}
    for i in range(120):
        a, s, b = sentence(rng, 20), plant(i), sentence(rng, 20)
        value = re.search(r'"(\w+)"', s).group(1) if '"' in s else s
        text = f"{a} {s} {b} Licensed under version 4.0."
        rows.append((i, text, "en"))
        spans[i] = (text.index(value), text.index(value) + len(value))
    docs = frame(spark, rows)
    model = pii.train(docs)
    got = {}
    for r in pii.spans(docs, model).collect():
        got.setdefault(r["doc_id"], []).append((r["span_start"], r["span_end"]))
    assert got == {i: [s] for i, s in spans.items()}
    clean = {r["doc_id"]: r for r in pii.redacted(docs, model, length="n_chars").collect()}
    for i, t, _ in rows:
        a, b = spans[i]
        assert t[a:b] not in clean[i]["text"] and clean[i]["text"].startswith(t[:a]) and clean[i]["text"].endswith(t[b:]) and clean[i]["n_chars"] == len(clean[i]["text"])
    same = pii.redacted(awkward, model)
    assert same.columns == awkward.columns and same.exceptAll(awkward).count() == 0
    assert pii.spans(nothing, pii.train(nothing)).count() == 0 and pii.spans(awkward, pii.train(nothing)).count() == 0


def test_personal_data_joined_to_other_digits_is_a_candidate():
    for before, value, kind in [
        ("1,", "john@x.com", "email"),
        ("2024-01-05,", "jane@mail.com", "email"),
        ("id7:", "ann@mail.com", "email"),
        ("user1/", "ann.lee@mail.example.com", "email"),
        ("host1:", "10.0.0.1", "ip"),
        ("12:30:45,", "192.168.1.5", "ip"),
        ("7,", "5551234567", "phone"),
        ("id12 mail from ", "anna@x.com", "email"),
        ("row3:", "(555)123-4567", "phone"),
        ("a1/", "06 12 34 56 78", "phone"),
        ("3,token=", "abcdef123456", "secret"),
    ]:
        found = [(a, b, k) for a, b, k, _ in pii.candidates(f"x {before}{value} and 9z")]
        at = 2 + len(before)
        assert (at, at + len(value), kind) in found and found[-1][2] == "other", (before, value, found)
        assert all(x[1] <= y[0] for x, y in zip(found, found[1:]))
    assert [k for _, _, k, _ in pii.candidates("on 2024-01-05 12:30 it was 0.12345678")] == ["other"] * 3


def test_personal_spans_in_rows_of_values(spark):
    plant = lambda i: ["ann%d@mail.com" % i, "192.168.%d.7" % i, "55523%05d" % i, "(555)123-%04d" % i][i % 4]
    rows = [(i, f"{i},2024-01-05,{plant(i)},17{i:08d},x{i}", "en") for i in range(80)]
    docs = frame(spark, rows)
    got = {(r["doc_id"], r["span_start"], r["span_end"]) for r in pii.spans(docs, pii.train(docs)).collect()}
    assert got == {(i, t.index(plant(i)), t.index(plant(i)) + len(plant(i))) for i, t, _ in rows}


def test_many_joined_numbers_take_linear_time():
    for piece in ("1.", "1,", "1:1.1.1.1.", "(12)", "12 ", "0 12-34."):
        assert len(list(pii.candidates(piece * 30_000))) <= 30_000 * len(piece)


def test_long_texts_without_spaces_take_linear_time():
    assert list(pii.candidates("a" * 400_000)) == []
    assert len(list(pii.candidates("1" * 200_000))) <= 200_000
    assert list(pii.candidates("a." * 100_000)) == []


def test_toxicity_is_learned_and_calibrated(spark, awkward, nothing):
    rng = random.Random(7)
    rows, labels = [], []
    for i in range(900):
        bad = i % 5 == 0
        words = sentence(rng, 60).split()
        if bad:
            for _ in range(4):
                words[rng.randrange(60)] = rng.choice(["vexor" + e for e in ("a", "ing", "ed", "er")] + ["idiot", "scum"])
        rows.append((i, " ".join(words), "en"))
        labels.append((i, int(bad), None))
    docs, table = frame(spark, rows), spark.createDataFrame(labels + [(None, 1, None), (5000, 0, None), (3, None, None)], "doc_id bigint, toxic int, k string")
    model = toxicity.train(docs, table, sample_rows=600)
    got = {r["doc_id"]: r for r in toxicity.scores(docs, model).collect()}
    assert sum(got[i]["is_toxic"] == (i % 5 == 0) for i in range(900)) >= 890
    share = sum(r["toxicity"] for r in got.values()) / 900
    assert abs(share - 0.2) < 0.03
    odd = {r["doc_id"]: r for r in toxicity.scores(awkward, model).collect()}
    assert all(odd[i]["toxicity"] is None and not odd[i]["is_toxic"] for i in (100, 101, 102))
    assert toxicity.scores(nothing, model).count() == 0
    none = toxicity.train(docs, table.limit(0))
    assert len(toxicity.scores(awkward, none).collect()) == awkward.count()


def test_isotonic_is_the_monotone_least_squares_fit():
    curve = toxicity.Isotonic(np.array([1.0, 2, 3, 4, 5]), np.array([0.0, 1, 0, 1, 1]))
    assert curve(np.array([0.0, 2.5, 9])).tolist() == [0.0, 0.5, 1.0]


def test_long_secrets_go_whole_and_the_scan_before_leaves_nothing_out(spark):
    rng = random.Random(31)
    word = lambda n: "".join(rng.choice("abcXYZ0189") for _ in range(n))
    rows, lost = [], []
    for i, n in enumerate([180, 200, 5000] * 4):
        value = [word(n), "sk-" + word(n), "0123456789abcdef" * (n // 16), word(n)][i // 3]
        rows.append((i, f"{sentence(rng, 8)} {['password: ', '', '', 'token='][i // 3]}{value} {sentence(rng, 8)}", "en"))
        lost.append(value)
    train = rows + [(100 + i, f"{sentence(rng, 6)} password: {word(12)}x9 sk-{word(20)} {word(3)} {sentence(rng, 5)} version 4.{i} of 20{i}", "en") for i in range(80)]
    model = pii.train(frame(spark, train))
    clean = {r["doc_id"]: r["text"] for r in pii.redacted(frame(spark, rows), model).collect()}
    for i, value in enumerate(lost):
        assert value[-20:] not in clean[i] and "<SECRET>" in clean[i] and len(clean[i]) < 200, (i, clean[i][:300])


def test_whatever_has_a_candidate_passes_the_scan_before(spark):
    from hypothesis import given, settings
    from hypothesis import strategies as st
    from blockpar.llm.pii import CANDIDATE, HINT, OTHER
    import pyarrow.compute as pc

    bits = ["AKIA", "xoxb-", "ghp_", "sk-", "password", ": ", "=", "token", "api_key", "abcdefgh", "@", ".", "x", "com", "1", "٣", "+", "-", " ", "é", "ſecret", "K", "ey:"]

    @settings(max_examples=400, deadline=None)
    @given(st.lists(st.sampled_from(bits), max_size=12).map("".join))
    def holds(text):
        if CANDIDATE.search(text) or OTHER.search(text):
            assert pc.match_substring_regex(pa.array([text]), HINT)[0].as_py(), text

    holds()
