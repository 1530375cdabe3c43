"""The pipeline's finding of round 2: the quality stage fitted on the driver, with all features there."""

import random
import tracemalloc

import numpy as np
import pytest

from mixscan.llm import quality


@pytest.fixture(scope="module")
def rated(spark):
    """1,500 rated documents of about 3 MB of features, some rows and ratings twice, some null."""
    rng = random.Random(8)
    words = [f"w{k}" for k in range(2500)]
    rows = [(i, " ".join(rng.sample(words[: 1500 + 500 * (i % 3)], 500))) for i in range(1500)]
    rows += rows[:40] + [(i, "another text " + t[:200]) for i, t in rows[40:60]] + [(None, "no id"), (1500, None), (1501, "")]
    labels = [(i, int(i % 3 > 0), int(i % 3 == 1)) for i in [*range(1502), *range(30), 9999]] + [(None, 1, 0), (3, None, None), (5, 0, 0)]
    return spark.createDataFrame(rows, "doc_id long, text string").repartition(3), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")


@pytest.mark.parametrize("most, most_bytes", [(quality.SAMPLE, quality.SAMPLE_BYTES), (900, quality.SAMPLE_BYTES), (quality.SAMPLE, 300_000), (quality.SAMPLE, 10)])
def test_fit_in_a_task_is_the_fit_of_all_rated_features(rated, monkeypatch, most, most_bytes):
    """Blocks smaller than a row, and of many rows, among them."""
    docs, labels = rated
    rows, grades = quality.rated_features(docs, quality.graded(labels), most, most_bytes)
    monkeypatch.setattr(quality, "BLOCK", 300 if most == 900 else 1 << 14)
    want, got = quality.fit_ordinal(rows, grades, 3), quality.fit_rated(docs, quality.graded(labels), 3, most, most_bytes)
    assert np.array_equal(want.weights, got.weights) and np.array_equal(want.thresholds, got.thresholds)
    assert (len(rows) > 0) == (most_bytes > 10) == bool(got.weights.any())


def test_loss_in_blocks_is_the_loss_at_once(monkeypatch):
    rng = np.random.default_rng(4)
    kept = [np.flatnonzero(rng.random(50) < rng.random()).astype(np.int32) for _ in range(200)] + [np.zeros(0, np.int32)] * 3
    grades = rng.integers(0, 3, len(kept))
    w, t = rng.standard_normal(50), np.array([-0.4, 0.7])
    found = []
    for block in (1, 7, 100, 1 << 30):
        monkeypatch.setattr(quality, "BLOCK", block)
        found.append(quality._Problem(kept, grades, 3).loss(w, t))
    for loss, gw, gt in found[1:]:
        assert loss == found[0][0] and np.array_equal(gw, found[0][1]) and np.array_equal(gt, found[0][2])


def test_features_do_not_come_to_the_driver(rated, monkeypatch):
    """Neither through Spark, nor in what the driver's Python holds besides a model of 4 MB and its copies."""
    docs, labels = rated
    came = []
    collect = type(docs).collect

    def seen(frame):
        rows = collect(frame)
        came.append(sum(len(x) for r in rows for x in r if isinstance(x, (bytes, bytearray))))
        return rows

    monkeypatch.setattr(type(docs), "collect", seen)
    tracemalloc.start()
    try:
        model = quality.fit(docs, labels)
        peak = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert model.weights.any() and sum(came) < 200_000 and peak < 12 << 20
