"""One small test per finding of the round's review."""

import numpy as np
import pytest

from mixscan import queries
from mixscan.config import MixtureSpec
from mixscan.operators import candidates, detect, spans
from mixscan.operators import significance as sig
from mixscan.plans import workloads


@pytest.mark.parametrize("measure", ["simpson", "entropy", "richness", "mnss"])
@pytest.mark.parametrize("k, skew", [(3, 4.0), (25, 0.05)])
def test_limits_hold_every_candidate(measure, k, skew):
    """F1: no score of a block lies beyond what the counts at its edges say; with many types the limits are close."""
    rng = np.random.default_rng(k)
    share = rng.random(k) * skew + 1
    own = rng.choice(k, 4000, p=share / share.sum()).astype(np.uint8)
    own[1500:1700] = 0
    totals = np.bincount(own, minlength=k) + rng.integers(0, 300, k)
    edges = spans.edges_of(4000, 30, True)
    counts = np.cumsum(own[:, None] == np.arange(k), axis=0).T
    sizes = np.arange(1, 4001, dtype=float)
    f = spans.value_of(spans.theta_of(counts, measure, totals), sizes, measure, totals)
    low, high = spans.limits(counts[:, edges - 1], edges, measure, totals)
    for i, (p, q) in enumerate(zip(edges, edges[1:])):
        assert low[i] <= f[p:q].min() + 1e-9 and f[p:q].max() - 1e-9 <= high[i]
        assert np.allclose(spans.value_of(spans.running(own[p:q], counts[:, p - 1], measure, totals), sizes[p:q], measure, totals), f[p:q], atol=1e-8)
    if measure == "simpson" and k == 25:
        assert np.median(high - low) < 0.5 * np.median((1 - spans.theta_of(counts[:, edges - 1], measure)[:-1] / (edges[1:] * (edges[1:] - 1.0))) - f[edges[1:] - 1])


def plain(df):
    return sorted(tuple(round(v, 9) if isinstance(v, float) else v for v in r) for r in df.collect())


def test_first_rounds_of_a_study_are_one_search(spark, sf_dir, monkeypatch):
    """nine searches for patterns in the same points count the same random data sets once, and hold no sequences."""
    want = plain(workloads.case_study(spark, sf_dir, "orders_nation", 3, 1))
    calls, whole = [], spans.Spans.search_all
    monkeypatch.setattr(spans.Spans, "search_all", lambda self, *a: calls.append(len(self.specs)) or whole(self, *a))
    monkeypatch.setattr(workloads, "TASK_POINTS", 0)
    monkeypatch.setattr(sig, "Sorted", None)
    assert plain(workloads.case_study(spark, sf_dir, "orders_nation", 3, 1)) == want and calls == [9]


def test_spans_search_by_the_ratio(spark, monkeypatch):
    """the multinomial scan needs no sequences either."""
    rng = np.random.default_rng(3)
    x, y = rng.integers(0, 10_000, (2, 1500))
    codes = np.where((x - 5000) ** 2 + (y - 5000) ** 2 < 1500**2, rng.integers(0, 3, 1500), rng.integers(0, 12, 1500)).astype(np.int8)
    arrays, centers = (x, y, codes, [chr(97 + i) for i in range(12)], np.arange(1500)), candidates.grid_centers(spark, 3)
    spec = MixtureSpec(statistic="mnss", alpha=0.2, m=2, M=6, min_size=20, r_max=2)
    want = plain(detect.detect_arrays(spark, arrays, centers, spec, tasks=3)[0].drop("composition"))
    monkeypatch.setattr(sig, "SPANS_FROM", 0)
    monkeypatch.setattr(sig, "Sorted", None)
    assert plain(detect.detect_arrays(spark, arrays, centers, spec, tasks=3)[0].drop("composition")) == want and want[0][10]


def test_blocks_do_the_whole_search(spark, sf_dir, monkeypatch):
    """the query has the centres, random data sets and rounds of the search of all candidates; blocks of so many rows hold no rows."""
    want = plain(queries.detect_planted(spark, sf_dir).drop("composition"))
    monkeypatch.setattr(sig, "Sorted", None)
    assert plain(queries.REGISTRY["detect_blocked"](spark, sf_dir).drop("composition")) == want
    assert len(want) >= 2 and want[0][8] == 1 / 40
