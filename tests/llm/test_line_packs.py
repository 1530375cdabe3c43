"""Samples of one permutation, and buckets whose keys cross the cluster as sorted arrays, against brute force."""

from collections import defaultdict

import numpy as np
import pytest

from mixscan.llm import clusters, line_dedup, sketches


@pytest.mark.parametrize("size", [1, 9, 60, 500])
def test_samples_agree_as_often_as_sets_are_similar(size):
    rng = np.random.default_rng(size)
    factors = sketches.multipliers(64, 2)
    both, own = rng.integers(0, 1 << 32, (800, 8 * size), dtype=np.uint32), rng.integers(0, 1 << 32, (2, 800, size), dtype=np.uint32)
    a, b = (sketches.bin_signatures(np.concatenate([both, x], axis=1), factors) for x in own)
    equal = (a == b).reshape(800, line_dedup.BANDS, line_dedup.ROWS)
    assert abs(equal.mean() - 0.8) < 0.01
    assert equal.all(axis=2).any(axis=1).mean() > 0.995
    # hashes that repeat, in any order, change nothing
    again = np.concatenate([both[:, ::-1], own[0], both[:, :1]], axis=1)
    assert (sketches.bin_signatures(again, factors) == a).all()


def test_lines_signed_alone_or_together_get_equal_keys():
    factors = sketches.multipliers(64, 2)
    rng = np.random.default_rng(4)
    lines = [bytes(rng.integers(97, 123, n, np.uint8)) for n in (1, 5, 8, 9, 30, 31, 200, 205, 4200, 9000)] + ["straße über alles".encode(), "漢字かな交じり文を読む".encode()]
    together = line_dedup.line_signatures(lines, factors)
    for line, own in zip(lines, together):
        assert (line_dedup.line_signatures([line], factors)[0] == own).all()


def test_packed_buckets(spark):
    """Buckets of one, two and a few members, and keys that a pack or several have more often than CROWD."""
    rng = np.random.default_rng(5)
    rows, want = [], defaultdict(set)
    top = lambda n: rng.integers(-(1 << 63), 1 << 63, n)
    crowd, some, least = top(3), top(40), top(1000)
    for task in range(4):
        items, keys = top(300), top((300, 2))
        keys[: 100 + 50 * task, 0] = crowd[0]
        keys[200 : 200 + (90 if task == 2 else 20), 1] = crowd[1]
        keys[: (70 if task == 0 else 0), 1] = crowd[2]
        keys[290:, 0] = rng.choice(some, 10)
        # members that come with their keys in several packs
        if rows:
            items[:3], keys[:3] = first
        first = items[:3].copy(), keys[:3].copy()
        for i, k in zip(items, keys):
            for x in k:
                want[int(x)].add(int(i))
        packs = clusters.packs(items, keys, 8)
        # keys cross as arrays: far fewer rows than keys
        assert len(packs) <= 17
        rows += packs
    packed = spark.createDataFrame([(k, p, bytearray(d)) for k, p, d in rows], "kind int, part int, data binary").repartition(3)
    found = clusters.packed_candidates(packed, ["data"], "packs")
    want = {k: v for k, v in want.items() if len(v) > 1}
    assert any(len(v) > 200 for v in want.values()) and any(len(v) == 2 for v in want.values())
    pairs = {(r["a"], r["b"]) for r in found.pairs.collect()}
    assert pairs == {(min(v), i) for v in want.values() for i in v if i != min(v)}
    shared = defaultdict(list)
    for r in found.shared.collect():
        shared[r["key"]].append(r["item"])
    assert {k: sorted(v) for k, v in shared.items()} == {k: sorted(v) for k, v in want.items() if len(v) > 2}
