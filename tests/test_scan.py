import math
import random

import numpy as np
import pytest

from mixscan.config import MixtureSpec, same_algorithm
from mixscan.operators import calibrate, candidates, cells, detect, kernels, reduce, score
from mixscan.operators import significance as sig
from mixscan.plans import measures
from mixscan.queries import EXAMPLE, EXAMPLE_TOTALS, example_scores


@pytest.fixture(scope="module")
def points(spark):
    rng = random.Random(3)
    rows = [(i, rng.randrange(10_000), rng.randrange(10_000), rng.choice("aaabbc")) for i in range(120)]
    return spark.createDataFrame(rows, "pid long, x long, y long, type string").cache()


@pytest.fixture(scope="module")
def seq(spark, points):
    return candidates.build_sequences(points, candidates.grid_centers(spark, 3), 60).cache()


def rows_of(df, *cols):
    return sorted(tuple(r[c] for c in cols) for r in df.collect())


def test_worked_example(spark):
    from pyspark.sql import functions as F

    rows = spark.createDataFrame([(k, list(v)) for k, v in EXAMPLE.items()], "cand string, counts array<bigint>")
    got = {r["cand"]: r for r in example_scores(rows, F.array(*(F.lit(t).cast("long") for t in EXAMPLE_TOTALS))).collect()}
    mnss = {"C1": 2.9, "C2": 0.6, "C3": 29.2, "C4": 35.6, "C5": 7.5}
    simpson = {"C1": 0.7, "C2": 1, "C3": 0.1, "C4": 0, "C5": 0}
    entropy = {"C1": 1.095, "C2": 1.099, "C3": 0.2, "C4": 0, "C5": 0}
    for k in EXAMPLE:
        assert got[k]["mnss_e6"] / 1e6 == pytest.approx(mnss[k], abs=0.05)
        assert got[k]["si_e6"] / 1e6 == pytest.approx(simpson[k], abs=0.05)
        assert got[k]["se_e6"] / 1e6 == pytest.approx(entropy[k], abs=0.05 if entropy[k] < 1 else 0.0006)


def test_index_of_the_worked_example_prefers_the_large_mixed_candidate():
    for measure in ("simpson", "entropy"):
        levels = {n: calibrate.exact_level(list(EXAMPLE_TOTALS), n, 900, measure) for n in (3, 16)}
        index = {k: calibrate.plain_measure(list(v), measure) / levels[sum(v)] for k, v in EXAMPLE.items()}
        assert index["C2"] == pytest.approx(1)
        assert index["C1"] > index["C2"] > index["C3"] > index["C4"] == index["C5"] == 0
        assert index["C1"] == pytest.approx(1.1, abs=0.05)


def test_running_update_equals_full_recount(seq):
    types = ["a", "b", "c"]
    for measure in ("simpson", "entropy", "richness"):
        full = {k[:2]: k[2] for k in rows_of(score.score_full(seq, types, measure).filter("size >= 2"), "cid", "size", "f")}
        fast = {k[:2]: k[2] for k in rows_of(score.score_incremental(seq, measure), "cid", "size", "f")}
        assert full.keys() == fast.keys()
        assert all(full[k] == pytest.approx(fast[k], abs=1e-9) for k in full)


def test_blocks_equal_one_scan(spark, points, seq):
    for measure in ("simpson", "entropy", "richness"):
        one = rows_of(score.score_incremental(seq, measure), "cid", "size", "f")
        for ring in (300, 5000):
            block = rows_of(score.score_blocked(points, candidates.grid_centers(spark, 3), 60, measure, ring), "cid", "size", "f")
            assert [r[:2] for r in one] == [r[:2] for r in block]
            assert np.allclose([r[2] for r in one], [r[2] for r in block])


def test_prefixes_equal_range_queries(spark, points):
    centers = candidates.grid_centers(spark, 2)
    closed = candidates.build_sequences(points, centers, None, "closed")
    counts = score.prefix_counts(closed, ["a", "b", "c"]).filter("rim").collect()
    plain = {(r["cid"], r["size"], r["type"]): r["n"] for r in candidates.enumerate_by_range(points, centers).collect()}
    assert counts
    for r in counts:
        for t in "abc":
            assert plain.get((r["cid"], r["pos"], t), 0) == r[f"n_{t}"]


def test_reduction_without_reduction_is_exact_and_never_beats_it(spark, points, seq):
    spec = MixtureSpec(beta_permille=900, alpha=0.2, m=3, M=9, min_size=5)
    ref = calibrate.reference_levels(seq, points, spec).cache()
    exact = score.best_candidate(score.indexed(score.score_incremental(seq, "simpson", 5), ref)).first()
    for lam, gamma in ((1, 0.5), (4, 1.0)):
        top = reduce.score_reduced(seq, ref, 60, lam=lam, gamma=gamma, min_size=5)[0].first()
        assert (top["cid"], top["size"]) == (exact["cid"], exact["size"])
    top, kept = reduce.score_reduced(seq, ref, 60, lam=4, gamma=0.4, min_size=5)
    assert top.first()["index"] <= exact["index"] + 1e-9
    assert [k.count() for k in kept] == [4, 2, 1]


def window_levels(ref, n):
    levels = np.full(n, np.nan)
    for r in ref.collect():
        levels[r["size"] - 1] = r["r"]
    return levels


@pytest.mark.parametrize("ties", ["sequential", "closed"])
def test_array_tier_equals_window_tier(spark, ties):
    rng = random.Random(4)
    # few places, so that many points are equally far
    points = spark.createDataFrame([(i, 100 * rng.randrange(20), 100 * rng.randrange(20), rng.choice("aaabbc")) for i in range(120)], "pid long, x long, y long, type string").cache()
    spec = MixtureSpec(beta_permille=900, alpha=0.2, m=3, M=9, min_size=5, ties=ties)
    arrays, centers = sig.point_arrays(points), candidates.grid_centers(spark, 3)
    seq = candidates.build_sequences(points, centers, 60, ties).cache()
    ref = calibrate.reference_levels(seq, points, spec).cache()
    levels, held = window_levels(ref, 60), sig.Sorted(centers, arrays, spec, 60, 2)
    for direction in ("high", "low"):
        for algorithm in ("exact", "baseline", "reduced"):
            s = spec.with_(direction=direction, algorithm=algorithm, lam=4, gamma=0.4)
            w = sig.observed_best(seq, ref, s, ["a", "b", "c"]).first()
            for tasks in (1, 3):
                a = sig.array_scan(held, s, [0, 1, 2], levels, tasks=tasks).filter("trial = 0").first()
                assert (a["cid"], a["size"]) == (w["cid"], w["size"]), (direction, algorithm)
                assert a["score"] == pytest.approx(w["score"], abs=2e-6)
    s = spec.with_(statistic="mnss")
    a = sig.array_scan(held, s, [0], None).first()
    w = sig.observed_best(seq, None, s, ["a", "b", "c"], np.bincount(arrays[2]).tolist()).first()
    assert (a["cid"], a["size"]) == (w["cid"], w["size"])
    if ties == "closed":
        rims = {(r["cid"], r["pos"]) for r in seq.filter("rim").collect()}
        assert (a["cid"], a["size"]) in rims and len(rims) < 9 * 60


def plain_best(order, dealt, direction, min_size, k):
    """Every prefix counted anew: sequence, size and Simpson mixture of the best of each data set."""
    out = []
    for codes in dealt:
        best = None
        for s in range(order.shape[1]):
            for n in range(min_size, len(order) + 1):
                v = calibrate.plain_measure(np.bincount(codes[order[:n, s]], minlength=k).tolist(), "simpson")
                key = (math.floor(v * 1e6 + 0.5) * (1 if direction == "high" else -1), n, -s)
                best = key if best is None or key > best else best
        out.append((-best[2], best[1], abs(best[0]) / 1e6))
    return out


@pytest.mark.parametrize("k", [3, 20])
def test_kernels_against_plain_counts(k):
    rng = np.random.default_rng(k)
    order = np.stack([rng.permutation(90)[:60] for _ in range(5)], axis=1).astype(np.int32)
    dealt = rng.integers(0, k, (4, 90)).astype(np.int8)
    for direction in ("high", "low"):
        want = plain_best(order, dealt, direction, 6, k)
        scan = kernels.Scan(60, k, "simpson", np.ones(60), direction=direction, min_size=6)
        for algorithm, more in (("exact", (10, 0.5)), ("baseline", (10, 0.5)), ("reduced", (6, 1.0))):
            got = list(kernels.best_of(scan, order, dealt, algorithm, *more))
            assert [(s, n) for s, n, *_ in got] == [(s, n) for s, n, _ in want] and [g[2] for g in got] == pytest.approx([w[2] for w in want])
            assert all(c == 300 and w == 300 * (k if algorithm == "baseline" else 1) for *_, c, w in got)


def test_reduced_kernel_scores_its_share():
    rng = np.random.default_rng(1)
    order = np.stack([rng.permutation(200) for _ in range(40)], axis=1).astype(np.int32)
    dealt = rng.integers(0, 3, (3, 200)).astype(np.int8)
    scan = kernels.Scan(200, 3, "simpson", np.ones(200), min_size=10)
    exact = list(kernels.best_of(scan, order, dealt, "exact"))
    for lam, gamma in ((10, 0.75), (10, 0.5), (20, 0.75), (20, 0.5)):
        less = list(kernels.best_of(scan, order, dealt, "reduced", lam, gamma))
        assert all(a[2] <= b[2] for a, b in zip(less, exact))
        # whole sequences are kept, so shares are rounded up
        n, want = 40, 0
        for _ in range(lam):
            want, n = want + n * (200 // lam), kernels.kept_of(n, gamma)
        assert all(a[3] == want for a in less) and want / 8000 == pytest.approx(measures.space_share(lam, gamma), abs=0.05)


def test_zero_levels(spark, points, seq):
    """A level of 0: sizes are left out, 0 over 0 counts as 1, or the least positive value stands for it."""
    scores = spark.createDataFrame([(0, 5, 0.0), (0, 6, 0.2), (0, 7, 0.3)], "cid int, size long, f double")
    ref = spark.createDataFrame([(5, 0.0), (6, 0.0), (7, 0.3)], "size long, r double")
    got = {z: sorted((r["size"], r["index"]) for r in score.indexed(scores, calibrate.zero_handled(ref, MixtureSpec(zero_reference=z)), z).collect()) for z in ("skip", "neutral", "floor")}
    assert got["skip"] == [(7, 1.0)] and got["neutral"] == [(5, 1.0), (7, 1.0)]
    assert [s for s, _ in got["floor"]] == [5, 6, 7] and got["floor"][1][1] == pytest.approx(0.6)
    order, dealt = np.arange(7, dtype=np.int32)[:, None], np.array([[0, 0, 0, 0, 0, 1, 1]], np.int8)
    for zero, want in (("skip", 7), ("neutral", 5)):
        scan = kernels.Scan(7, 2, "simpson", np.array([np.nan] * 4 + [0, 0, 0.6]), min_size=5, zero=zero)
        assert next(iter(kernels.best_of(scan, order, dealt)))[1] == want


def test_tiers_find_the_same_pattern(spark):
    """All tiers on one planted region; a tier that looks at all candidates gives the same first pattern."""
    rng = random.Random(6)
    rows = []
    for i in range(900):
        x, y = rng.randrange(10_000), rng.randrange(10_000)
        inside = (x - 5000) ** 2 + (y - 5000) ** 2 < 2000**2
        rows.append((i, x, y, rng.choice("abc") if inside else rng.choice("aaaaaaaaab")))
    points, centers = spark.createDataFrame(rows, "pid long, x long, y long, type string").cache(), candidates.grid_centers(spark, 4)
    spec = MixtureSpec(beta_permille=900, alpha=0.2, m=2, M=4, min_size=30, r_max=1)
    a = detect.detect_arrays(spark, points, centers, spec)[0].first()
    early = detect.detect_arrays(spark, points, centers, spec.with_(early_stop=True))[0].first()
    b = detect.detect(points, centers, spec.with_(algorithm="blocked")).first()
    c, cells_found = cells.detect_cells(points, centers, spec.with_(algorithm="cells"), 250)
    c = c.first()
    local = detect.detect_local(sig.point_arrays(points), {r["cid"]: (r["cx"], r["cy"]) for r in centers.collect()}, spec)[0][0]
    assert (local[1], local[5], local[6]) == (a["cid"], a["size"], pytest.approx(a["score"]))
    assert (early["cid"], early["size"]) == (a["cid"], a["size"])
    assert a["cid"] == b["cid"] == c["cid"] == 10 and all(r["significant"] for r in (a, b, c))
    # blocks take their levels from other random labels
    assert abs(b["size"] - a["size"]) < 60 and abs(c["size"] - a["size"]) < 90
    assert b["composition"] and sum(b["composition"].values()) == b["size"]
    assert cells.members_of(points, cells_found[0], 250).count() == c["size"]


def test_own_measure_and_drawn_places(spark, points, seq):
    from pyspark.sql import functions as F

    from mixscan.functions.measures import MEASURES, register_measure

    register_measure("largest_share", lambda c: 1 - F.array_max(c) / F.aggregate(c, F.lit(0).cast("long"), lambda s, x: s + x))
    try:
        spec = MixtureSpec(measure="largest_share", beta_permille=900, alpha=0.2, m=2, M=4, min_size=5, r_max=1)
        top = detect.detect(points, candidates.grid_centers(spark, 3), spec).first()
        assert 0 < top["score"] and top["size"] >= 5
    finally:
        del MEASURES["largest_share"]
    moved = detect.detect(points, candidates.grid_centers(spark, 3), MixtureSpec(beta_permille=900, alpha=0.2, m=2, M=4, min_size=5, r_max=1, null_model="locations")).first()
    assert moved["p_value"] > 0
    with pytest.raises(NotImplementedError):
        sig.Sorted(candidates.grid_centers(spark, 3), sig.point_arrays(points), MixtureSpec(null_model="locations"), 60)
    assert candidates.random_centers(spark, 7).count() == 7
    diamonds = candidates.build_sequences(points, candidates.grid_centers(spark, 2), 10, metric="manhattan")
    at = {r["pid"]: (r["x"], r["y"]) for r in points.collect()}
    first = [r["pid"] for r in diamonds.filter("cid = 0").orderBy("pos").collect()]
    assert first == sorted(at, key=lambda p: (at[p][0] + at[p][1], p))[:10]


def test_ordered_classes():
    """Pooling against all ways to cut the classes into runs of falling shares."""
    from mixscan.functions.udfs import ordered_llr

    def plain(counts, totals):
        k, best = len(counts), -1e9
        part = lambda a, b: a * math.log(a / b) if a > 0 else 0.0
        for cut in range(1 << (k - 1)):
            ends = [i + 1 for i in range(k - 1) if cut >> i & 1] + [k]
            blocks, a = [], 0
            for e in ends:
                blocks.append((sum(counts[a:e]), sum(totals[a:e])))
                a = e
            if all(x[0] * y[1] <= y[0] * x[1] for x, y in zip(blocks, blocks[1:])):
                best = max(best, sum(part(c, t) + part(t - c, t) for c, t in blocks))
        c0, t0 = sum(counts), sum(totals)
        return max(0.0, best - part(c0, t0) - part(t0 - c0, t0))

    rng = random.Random(1)
    for _ in range(200):
        totals = [rng.randrange(1, 30) for _ in range(rng.randrange(2, 6))]
        counts = [rng.randrange(t + 1) for t in totals]
        assert ordered_llr(counts, totals) == pytest.approx(plain(counts, totals), abs=1e-9)


def test_ranks_are_those_of_one_sort(spark):
    from pyspark.sql import functions as F

    from mixscan.sources.points import numbered

    rng = random.Random(2)
    rows = [(i, rng.choice([5, 5, 5, rng.randrange(100)])) for i in range(500)]
    got = numbered(spark.createDataFrame(rows, "id long, v long").repartition(5), [F.col("v"), F.col("id")], "rank").collect()
    assert [r["id"] for r in sorted(got, key=lambda r: r["rank"])] == [i for i, _ in sorted(rows, key=lambda r: (r[1], r[0]))]
    assert sorted(r["rank"] for r in got) == list(range(500))


def test_accuracy_table(spark, sf_dir):
    from mixscan.plans import workloads

    before = workloads.GRIDS["n"], workloads.HEURISTICS
    workloads.GRIDS["n"], workloads.HEURISTICS = [1500, 2500], [(10, 0.5)]
    try:
        rows = workloads.quality_table("n", spark, sf_dir, seeds=2).collect()
    finally:
        workloads.GRIDS["n"], workloads.HEURISTICS = before
    assert len(rows) == 8 and all(r["n_sets"] == 2 for r in rows)
    by = {(r["value"], r["measure"], r["algorithm"]): r for r in rows}
    assert all(by[v, m, "exact"]["agreement"] == 1 for v in ("1500", "2500") for m in ("simpson", "entropy"))
    assert all(0 <= r["mean_f1"] <= 1 and 0 <= r["pooled_f1"] <= 1 and r["spread"] >= 0 for r in rows)
    assert by["2500", "simpson", "exact"]["mean_f1"] > 0.8


def test_space_shares():
    want = {(10, 0.75): 0.3775, (10, 0.5): 0.1998, (20, 0.75): 0.1994, (20, 0.5): 0.1000}
    for (lam, gamma), share in want.items():
        assert measures.space_share(lam, gamma) == pytest.approx(share, abs=5e-5)


def test_exact_level_agrees_with_simulation():
    totals, n = [30, 20, 10], 8
    rng = np.random.default_rng(5)
    labels = np.repeat(range(3), totals)
    draws = sorted(calibrate.plain_measure(np.bincount(rng.permutation(labels)[:n], minlength=3).tolist(), "simpson") for _ in range(4000))
    assert calibrate.exact_level(totals, n, 900) == pytest.approx(draws[3600], abs=0.04)


def test_detection_finds_planted_targets(spark, sf_dir):
    from mixscan.sources.points import planted_lines

    points = planted_lines(spark, sf_dir, 2500)
    spec = MixtureSpec(beta_permille=900, alpha=0.05, min_size=30, m=5, M=19)
    got, found, _ = detect.detect_arrays(spark, points.drop("region"), candidates.grid_centers(spark, 10), spec, tasks=4)
    truth = {r["pid"] for r in points.filter("region < 2").collect()}
    hit = {int(p) for part in found for p in part}
    assert 2 * len(hit & truth) / (len(hit) + len(truth)) > 0.85
    rows = got.collect()
    assert all(30 <= r["size"] <= 1250 for r in rows)
    assert len(hit) == sum(len(p) for p in found)


def test_window_tier_detection(spark, points):
    spec = MixtureSpec(beta_permille=900, alpha=0.2, m=3, M=4, min_size=5, r_max=2)
    got = detect.detect_patterns(points, candidates.grid_centers(spark, 3), spec).collect()
    assert 1 <= len(got) <= 2
    assert all(0 < r["p_value"] <= 1 and sum(r["composition"].values()) == r["size"] for r in got)


def test_cells_of_one_point_equal_sequences(spark):
    rows = [(i, 100 * (i % 10) + 50, 100 * (i // 10) + 50, "abc"[i * 7 % 3]) for i in range(60)]
    p = spark.createDataFrame(rows, "pid long, x long, y long, type string")
    centers = candidates.grid_centers(spark, 2)
    got = rows_of(cells.cell_scores(cells.cell_counts(p, 100), centers, ["a", "b", "c"], 100, 60), "cid", "size", "f")
    sizes = {(c, s) for c, s, _ in got}
    assert len(sizes) == 4 * 59
    assert all(0 <= f <= 1 for *_, f in got)


def test_shuffled_cells_keep_sizes_and_totals():
    sizes, totals = np.array([5, 0, 7, 3, 10]), np.array([12, 8, 5])
    out = cells.shuffled_cells(sizes, totals, 1, 2)
    assert out.sum(axis=1).tolist() == sizes.tolist() and out.sum(axis=0).tolist() == totals.tolist()


def test_settings_are_checked():
    for bad in ({"rho": 0}, {"alpha": 1}, {"min_size": 1}, {"M": 5}, {"gamma": 0}, {"direction": "up"}):
        with pytest.raises(ValueError):
            MixtureSpec(**bad)
    with pytest.raises(ValueError):
        same_algorithm(MixtureSpec(), MixtureSpec(algorithm="reduced"))
    assert MixtureSpec(direction="low", beta_permille=900).quantile_permille == 100
    assert MixtureSpec(beta_permille=905, quantile_rule="whole_percent").quantile_permille == 910


def test_p_value_never_is_zero(spark):
    seen = spark.createDataFrame([(0, 5, 2.0)], "cid int, size long, score double")
    null = spark.createDataFrame([(i, 1.0) for i in range(9)], "trial int, score double")
    row = sig.p_values(seen, null).first()
    assert (row["b"], row["m"], row["p_value"]) == (0, 9, pytest.approx(0.1))


def test_cost_model_matches_its_parts():
    c = measures.cost_model(3, 400, 5000, 5, 999)
    assert c["baseline"] == 3 * c["exact"] and c["reduced"] < 0.25 * c["exact"]
    assert measures.choose_tier(1000, 25, 10) == "windows" and measures.choose_tier(10**12, 400, 1000) == "cells"
    assert math.isclose(c["exact"], 1005 * 400 * 5000)


def test_tiers_refuse_what_they_do_not_compute(spark, points):
    centers = candidates.grid_centers(spark, 2)
    scan = kernels.Scan(4, 2, "simpson", np.ones(4))
    for algorithm in ("blocked", "cells"):
        with pytest.raises(NotImplementedError):
            list(kernels.best_of(scan, np.zeros((4, 1), np.int32), np.zeros((1, 4), np.int8), algorithm))
        with pytest.raises(NotImplementedError):
            score.scored(None, "simpson", algorithm)
        for more in ({"ties": "closed"}, {"metric": "manhattan"}, {"statistic": "mnss"}, {"null_model": "locations"}):
            with pytest.raises(NotImplementedError):
                detect.detect(points, centers, MixtureSpec(algorithm=algorithm, **more))
    with pytest.raises(NotImplementedError):
        kernels.Scan(4, 2, "own", np.ones(4))
    with pytest.raises(NotImplementedError):
        cells.measured(np.ones((1, 2)), "richness")
