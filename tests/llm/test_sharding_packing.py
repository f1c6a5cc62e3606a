import collections

import numpy as np
import pytest

from blockpar.llm.packing import differenced, pack, windows_of
from blockpar.llm.sharding import shards

from .conftest import frame


def test_shards_fit_and_only_oversized_ones_split(spark, awkward):
    limit = 2000
    got = shards(awkward, limit).collect()
    assert len(got) == awkward.count()
    total = collections.Counter()
    for r in got:
        total[(r["shard"], r["page"])] += r["n_bytes"]
        assert len(r["shard"]) == r["depth"]
    for r in got:
        assert r["shard_bytes"] == total[(r["shard"], r["page"])]
        if r["depth"] < 60:
            assert r["shard_bytes"] <= limit
    by_prefix = collections.Counter()
    for r in got:
        for d in range(r["depth"]):
            by_prefix[r["shard"][:d]] += r["n_bytes"]
    assert all(n > limit for n in by_prefix.values())  # every split was needed


def test_repeated_keys_end_in_overflow_pages(spark):
    got = shards(frame(spark, [(7, "x" * 60, "en")] * 10), 100).collect()
    assert {r["depth"] for r in got} == {60} and len({r["page"] for r in got}) > 1


def test_one_shard_where_all_fits_and_none_of_nothing(spark, awkward, nothing):
    assert {r["shard"] for r in shards(awkward, 10**9).collect()} == {""}
    assert shards(nothing, 10).count() == 0
    with pytest.raises(ValueError):
        shards(nothing, 0)


def test_differencing_is_near_even():
    rng = np.random.default_rng(0)
    sizes = rng.integers(1, 1000, 300)
    part = differenced(sizes, 20)
    sums = np.bincount(part, weights=sizes, minlength=20)
    assert sums.max() - sums.min() <= 0.02 * sums.mean()
    assert np.bincount(differenced(np.array([8, 7, 6, 5, 4]), 2), weights=[8, 7, 6, 5, 4]).max() == 16  # the textbook case


def test_window_count_rises_when_capacity_is_passed():
    part = windows_of(np.array([6, 6, 6]), 10)
    assert len(set(part.tolist())) == 3  # 18 tokens would fit two windows by their sum


def test_pack_covers_every_token_once(spark, awkward, nothing):
    got = pack(awkward, 64, group_items=16).collect()
    want = collections.Counter()
    for r in awkward.collect():
        want[r["doc_id"]] += len((r["text"] or "").split())
    have, windows = collections.Counter(), collections.Counter()
    for r in got:
        have[r["doc_id"]] += r["n_tokens"]
        windows[r["window"]] += r["n_tokens"]
        assert r["first_token"] == r["piece"] * 64
    assert +want == +have
    assert max(windows.values()) <= 64
    assert all(r["window_tokens"] == windows[r["window"]] for r in got)
    assert pack(nothing, 64).count() == 0
