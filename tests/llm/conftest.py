import random

import pytest

WORDS = "the of and to in is that for it as was with be by on not he his but at are this have from or had an they which one you were her all".split()


def sentence(rng, n):
    return " ".join(rng.choice(WORDS) + rng.choice(["", "er", "ing", "ed"]) for _ in range(n))


#: Columns whose names the operators use inside.
CLASH = ["k", "n", "p", "h", "t", "a", "b", "shard", "depth", "page", "window", "piece", "rank", "score", "label", "sig", "band", "node", "root", "rate", "lang_", "key"]


def frame(spark, rows):
    """rows of (doc_id, text, lang) as a table like documents, with clashing columns that hold nulls."""
    extra = ", ".join(f"`{c}` string" for c in CLASH)
    return spark.createDataFrame([(i, t, lang, None, None if t is None else len(t), *[None] * len(CLASH)) for i, t, lang in rows], f"doc_id bigint, text string, lang string, source string, n_chars bigint, {extra}")


@pytest.fixture(scope="session")
def awkward(spark):
    rng = random.Random(3)
    rows = [(i, sentence(rng, 40), rng.choice(["en", "de", "fr"])) for i in range(30)]
    rows += [(100, None, None), (101, "", "en"), (102, " \n ", None), (None, sentence(rng, 10), "en"), (None, None, None)]
    rows += [(103, sentence(rng, 30_000), "en")]
    rows += [rows[0], rows[0], (104, rows[1][1], "en"), (105, "!!! ... ???", "fr")]
    return frame(spark, rows).cache()


@pytest.fixture(scope="session")
def nothing(spark):
    return frame(spark, [])
