"""One small test per finding of the round's review."""

import datetime
import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from mixscan import queries
from mixscan.config import MixtureSpec
from mixscan.functions.measures import e6, mnss_llr
from mixscan.operators import calibrate, candidates, detect, kernels, spans
from mixscan.operators import significance as sig
from mixscan.plans import workloads
from mixscan.sources import points as src


def longs(values):
    return F.array(*(F.lit(v).cast("long") for v in values))


def test_ratio_is_right_to_the_last_millionth(spark):
    """the exact values are 207469781.49999982 and 135006109.50000001 millionths; sums of n ln n missed one of them."""
    totals = (1486, 6062, 944, 1508)
    row = spark.range(1).select(*(e6(mnss_llr(longs(c), longs(totals))).alias(k) for k, c in {"a": (2, 877, 62, 176), "b": (5, 644, 49, 108), "all": totals, "one": (1, 0, 0, 0)}.items())).first()
    assert (row["a"], row["b"], row["all"]) == (207469781, 135006110, 0)
    assert row["one"] > 0


@pytest.mark.parametrize("change", [{}, {"direction": "low"}, {"measure": "entropy"}, {"measure": "richness", "zero_reference": "floor"}, {"statistic": "simpson", "direction": "low"}, {"early_stop": True}])
def test_spans_find_what_arrays_find(spark, monkeypatch, change):
    """the search that holds no sequences gives every round of the array tier, levels but for the last bits."""
    rng = random.Random(5)
    rows = []
    for i in range(1500):
        x, y = rng.randrange(10_000), rng.randrange(10_000)
        rows.append((3 * i, x // 100 * 100, y // 100 * 100, rng.choice("abc" if (x - 5000) ** 2 + (y - 5000) ** 2 < 1500**2 else "aaaaaaaaab")))
    points, centers = spark.createDataFrame(rows, "pid long, x long, y long, type string"), candidates.grid_centers(spark, 4)
    spec = MixtureSpec(beta_permille=900, alpha=0.2, m=2, M=6, min_size=20, r_max=2).with_(**change)
    want, points_found, _ = detect.detect_arrays(spark, points, centers, spec, tasks=3)
    monkeypatch.setattr(sig, "SPANS_FROM", 0)
    monkeypatch.setattr(sig, "Sorted", None)
    got, found, _ = detect.detect_arrays(spark, points, centers, spec, tasks=3)
    plain = lambda df: [r.asDict() | {"r": None if r["r"] is None else round(r["r"], 9)} for r in df.collect()]
    assert plain(got) == plain(want) and got.count() >= 1
    assert [set(a.tolist()) for a in found] == [set(a.tolist()) for a in points_found]


@pytest.mark.parametrize("kinds, near", [("abcde", 60), ("aaaaab", 60), ("abcde", 600)])
def test_null_scores_are_those_of_whole_scans(spark, kinds, near):
    """a data set whose search ends early has the score of a scan of all its candidates; where no bound ends it, it is searched whole."""
    rng = np.random.default_rng(2)
    n, spec = 1200, MixtureSpec(beta_permille=900, alpha=0.2, m=2, M=4, min_size=20)
    codes = np.array(sorted(range(len(set(kinds)))), np.int8)[[sorted(set(kinds)).index(kinds[i % len(kinds)]) for i in range(n)]]
    arrays = rng.integers(0, 10_000, n), rng.integers(0, 10_000, n), codes, sorted(set(kinds)), np.arange(n)
    centers = candidates.grid_centers(spark, 3).orderBy("cid").collect()
    got = spans.null_scores(spark, centers, arrays, spec, list(range(3, 13)), near, 2)
    order, _ = kernels.sorted_points(arrays[0], arrays[1], [r["cx"] for r in centers], [r["cy"] for r in centers], 600)
    dealt = np.stack([kernels.permuted(codes, spec.seed, t) for t in (1, 2)])
    levels = kernels.pooled_levels(kernels.Scan(600, len(arrays[3]), "simpson", np.ones(600)), order, dealt, 900)
    deal = spans.NearFirst(np.unique(order[:near]), np.bincount(codes))
    every = np.stack([deal(codes, spec.seed, t) for t in range(3, 13)])
    assert all(np.array_equal(np.bincount(e), np.bincount(codes)) for e in every)
    want = [v for _, _, v, _, _ in kernels.best_of(kernels.Scan(600, len(arrays[3]), "simpson", levels, min_size=20), order, every)]
    assert [got[t] for t in range(3, 13)] == want


def test_error_rate_holds_no_sequences(spark, sf_dir, monkeypatch):
    """the rate of large tables needs neither the sequences nor rows on the driver."""
    monkeypatch.setattr(sig, "SPANS_FROM", 0)
    monkeypatch.setattr(sig, "Sorted", None)
    row = workloads.type1_rate(spark, sf_dir, n_null=20).first()
    assert row["n_null"] == 20 and row["n_reject"] <= 5


def written(spark, folder, name, rows, schema):
    spark.createDataFrame(rows, schema).write.parquet(f"{folder}/{name}.parquet")
    return str(folder)


def test_centres_lie_over_the_orders(spark, tmp_path):
    """the lattice follows the table's extent."""
    at = written(spark, tmp_path, "orders", [(100, datetime.datetime(1970, 1, 11)), (600, datetime.datetime(1970, 4, 21))], "o_custkey long, o_orderdate timestamp_ntz")
    got = {r["cid"]: (r["cx"], r["cy"]) for r in queries.centers_grid(spark, at).collect()}
    assert len(got) == 25 and got[0] == (100, 10) and got[24] == (500, 90) and got[1] == (100, 30)


def test_exact_levels_follow_the_lines(spark, tmp_path):
    """F8: the type totals are those of the table."""
    at = written(spark, tmp_path, "lineitem", [(f,) for f in "A" * 30 + "N" * 3 + "R" * 2], "l_returnflag string")
    got = {(r["size"], r["measure"]): r["r_e6"] / 1e6 for r in queries.exact_levels(spark, at).collect()}
    assert got == {(n, m): pytest.approx(calibrate.exact_level([30, 3, 2], n, 900, m), abs=1e-6) for n in (3, 16) for m in ("simpson", "entropy")}


def test_share_counts_whole_sequences(spark, tmp_path):
    """25 sequences of the orders of a nation, in steps of which the last is shorter."""
    written(spark, tmp_path, "customer", [(1, 7), (2, 8)], "c_custkey long, c_nationkey int")
    at = written(spark, tmp_path, "orders", [(1,)] * 47 + [(2,)], "o_custkey long")
    got = {(r["nation"], r["lam"], r["gamma_percent"]): r["share_e6"] for r in queries.space_share(spark, at).collect()}
    # 23 positions: seven steps of 3 and one of 2; sequences left at each
    left = [25, 13, 7, 4, 2, 1, 1, 1]
    assert len(got) == 4 and got[7, 10, 50] == round(1e6 * (3 * sum(left[:7]) + 2 * left[7]) / (23 * 25))


def test_scores_are_those_of_the_orders(spark, tmp_path):
    """priorities as candidates, statuses as types; a status that a priority lacks counts as none."""
    at = written(spark, tmp_path, "orders", [("1", "F")] * 4 + [("2", "F")] * 2 + [("2", "O")] * 2 + [("2", "P")], "o_orderpriority string, o_orderstatus string")
    got = {r["cand"]: (r["si_e6"], r["mnss_e6"]) for r in queries.table1_scores(spark, at).collect()}
    llr = 4 * math.log(4 * 9 / (4 * 6)) + 2 * math.log(2 * 9 / (5 * 6)) + 2 * math.log(2 * 9 / (5 * 2)) + math.log(9 / 5)
    assert got == {"1": (0, round(llr * 1e6)), "2": (800000, round(llr * 1e6))}


def test_case_study_deals_trials_or_statistics_alike(spark, sf_dir, monkeypatch):
    """with the random data sets dealt to the tasks, the study has the same rows."""
    rows = lambda: sorted(tuple(round(v, 9) if isinstance(v, float) else v for v in r) for r in workloads.case_study(spark, sf_dir, "orders_nation", 3).collect())
    want = rows()
    monkeypatch.setattr(workloads, "TASK_POINTS", 0)
    monkeypatch.setattr(detect, "detect_local", None)
    assert rows() == want and len(want) >= 9


def test_running_ratio_equals_the_recount():
    """the multinomial ratio from the earlier points of a type is that from all counts."""
    rng = np.random.default_rng(4)
    codes = rng.integers(0, 25, 700).astype(np.int8)
    order = np.stack([rng.permutation(700).astype(np.int32) for _ in range(3)], axis=1)
    scan = kernels.Scan(700, 25, "mnss", np.ones(700), np.bincount(codes, minlength=25))
    a, b = (kernels.Lanes(scan, order, codes[None, :], recount) for recount in (True, False))
    for width in (100, 250, 350):
        assert np.allclose(a.advance(width), b.advance(width), atol=1e-8)


def test_large_blocks_are_spans(spark, sf_dir, monkeypatch):
    """blocks of large point sets need no shuffled rows; the pattern is that of the search of all candidates."""
    spec = queries.PLANTED.with_(M=4, m=2, alpha=0.2, r_max=1)
    points, centers = src.planted_orders(spark, sf_dir).drop("region"), candidates.grid_centers(spark, 4)
    want = detect.detect_arrays(spark, points, centers, spec)[0].collect()
    monkeypatch.setattr(sig, "SPANS_FROM", 0)
    monkeypatch.setattr(detect, "detect_blocked", None)
    assert queries.detect_tier("blocked", spark, sf_dir).collect() == want and len(want) == 1
