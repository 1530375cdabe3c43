"""The experiment workloads: quality grids, times, null data and case studies, on points made from the given tables."""

from __future__ import annotations

from functools import partial, reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from mixscan.config import MixtureSpec
from mixscan.operators import candidates, detect, spans
from mixscan.operators import significance as sig
from mixscan.plans.measures import space_share, timed
from mixscan.sources import points as src

# Fixed values of the given tables and of the published grids.
SEGMENTS = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]
EPOCH = 1_704_067_200
HEURISTICS = [(10, 0.75), (10, 0.5), (20, 0.75), (20, 0.5)]
GRIDS = {"n": [2500, 5000, 10000], "radius": [1000, 1500, 2000], "density": ["30/70", "35/65", "45/55"], "side": [10, 20, 50]}
DEFAULT = {"n": 5000, "radius": 1500, "density": "35/65", "side": 20}
SPEC = MixtureSpec(beta_permille=900, alpha=0.05, min_size=30, m=5, M=39)


def variants(spec: MixtureSpec) -> list[tuple[str, MixtureSpec]]:
    return [("exact", spec), *((f"reduced {lam} {g}", spec.with_(algorithm="reduced", lam=lam, gamma=g)) for lam, g in HEURISTICS)]


def grid_of(side: int) -> dict[int, tuple[int, int]]:
    return {i * side + j: (i * (src.SIDE // side), j * (src.SIDE // side)) for i in range(side) for j in range(side)}


def arrays_of(rows: pd.DataFrame) -> tuple:
    rows = rows.sort_values("pid", kind="stable")
    names = sorted(rows["type"].unique())
    return rows["x"].to_numpy(np.int64), rows["y"].to_numpy(np.int64), rows["type"].map({t: i for i, t in enumerate(names)}).to_numpy(np.int8), names, rows["pid"].to_numpy(np.int64)


def accuracy(rows: pd.DataFrame, found: list[np.ndarray]) -> tuple[int, int, int, float]:
    """tp, fp, fn and F1 of points: both target disks are to be found."""
    truth, hit = set(rows.loc[rows["region"] < 2, "pid"].tolist()), {int(p) for part in found for p in part}
    tp = len(hit & truth)
    return tp, len(hit - truth), len(truth - hit), 2 * tp / max(1, len(hit) + len(truth))


def seeded(spark: SparkSession, sf_dir: str, seeds: int, n: int, **options) -> DataFrame:
    """Planted data sets of ``n`` points over the first row numbers of lineitem, one for each seed."""
    rows = spark.range(src.load(spark, sf_dir, "lineitem").count()).filter(F.col("id") < 2 * n)
    each = rows.crossJoin(F.broadcast(spark.range(1, seeds + 1).select(F.col("id").cast("int").alias("seed"))))
    return src.planted(each, "id", "seed", n=n, **options)


PER_SET = "vary string, value string, measure string, algorithm string, seed int, tp long, fp long, fn long, f1 double, patterns long, agreement double"


def quality_sets(spark: SparkSession, sf_dir: str, vary: str, seeds: int = 2, spec: MixtureSpec = SPEC.with_(M=19), scenario: str = "kept") -> DataFrame:
    """F1 of every data set over one parameter, for both indices, the exact and the reduced searches; agreement: Jaccard with the exact search's points.

    Data sets are small and many: each is searched in one task.
    """
    sets = []
    for value in GRIDS[vary]:
        own = DEFAULT | {vary: value}
        sets.append(seeded(spark, sf_dir, seeds, own["n"], radius=own["radius"], density=own["density"], scenario=scenario).withColumns({"value": F.lit(str(value)), "side": F.lit(own["side"])}))
    each = reduce(DataFrame.unionByName, sets).crossJoin(F.broadcast(spark.createDataFrame([("simpson",), ("entropy",)], "measure string")))

    def search(rows: pd.DataFrame) -> pd.DataFrame:
        first, out, exact = rows.iloc[0], [], set()
        for name, s in variants(spec.with_(measure=str(first["measure"]))):
            patterns, found, *_ = detect.detect_local(arrays_of(rows), grid_of(int(first["side"])), s)
            hit = {int(p) for part in found for p in part}
            exact = hit if name == "exact" else exact
            out.append((vary, first["value"], first["measure"], name, int(first["seed"]), *accuracy(rows, found), len(found), len(hit & exact) / max(1, len(hit | exact)) if hit or exact else 1.0))
        return pd.DataFrame(out, columns=[c.split()[0] for c in PER_SET.split(", ")])

    return each.groupBy("value", "seed", "measure").applyInPandas(search, PER_SET)


def quality_table(vary: str, spark: SparkSession, sf_dir: str, **options) -> DataFrame:
    """A published accuracy table: per value, index and search the mean F1 of the data sets and that of their pooled counts,
    the mean agreement with the exact search, and how far the mean F1 moves over the parameter's values (spread)."""
    per = quality_sets(spark, sf_dir, vary, **options)
    by = ["vary", "value", "measure", "algorithm"]
    s = {k: F.sum(k) for k in ("tp", "fp", "fn")}
    pooled = 2 * s["tp"] / (2 * s["tp"] + s["fp"] + s["fn"])
    table = per.groupBy(*by).agg(F.avg("f1").alias("mean_f1"), pooled.alias("pooled_f1"), F.count("*").alias("n_sets"), F.avg("agreement").alias("agreement"), F.avg("patterns").alias("patterns"))
    over = Window.partitionBy("vary", "measure", "algorithm")
    return table.withColumn("spread", F.max("mean_f1").over(over) - F.min("mean_f1").over(over))


METHODS = {
    "index simpson": SPEC, "index entropy": SPEC.with_(measure="entropy"), "mnss": SPEC.with_(statistic="mnss", r_max=4),
    "simpson": SPEC.with_(statistic="simpson"), "entropy": SPEC.with_(statistic="entropy"),
}


def compare_methods(spark: SparkSession, sf_dir: str, n: int = 2000, side: int = 10, seeds: int = 1) -> DataFrame:
    """Accuracy of every statistic on every scenario, with one floor and one set of centres: n points, as in the published comparison."""
    sets = [seeded(spark, sf_dir, seeds, n, scenario=name).withColumn("scenario", F.lit(name)) for name in src.SCENARIOS]
    each = reduce(DataFrame.unionByName, sets).crossJoin(F.broadcast(spark.createDataFrame([(m,) for m in METHODS], "method string")))

    def search(rows: pd.DataFrame) -> pd.DataFrame:
        first = rows.iloc[0]
        _, found, *_ = detect.detect_local(arrays_of(rows), grid_of(side), METHODS[first["method"]])
        return pd.DataFrame([(first["scenario"], first["method"], int(first["seed"]), *accuracy(rows, found), len(found))], columns=["scenario", "method", "seed", "tp", "fp", "fn", "f1", "patterns"])

    return each.groupBy("scenario", "seed", "method").applyInPandas(search, "scenario string, method string, seed int, tp long, fp long, fn long, f1 double, patterns long")


TIMES = "algorithm string, measure string, n long, t long, trials long, lam int, gamma double, seconds double, n_scored long, work long, share double, expected_share double"


def timings(spark: SparkSession, sf_dir: str, sizes: list[tuple[int, int]], specs: list[MixtureSpec], trials: int, tasks: int = 8) -> DataFrame:
    """Seconds, candidates scored, counts looked at and the share of all candidates, per planted set (n, side) and settings: the same trials for all."""
    rows = []
    for n, side in sizes:
        arrays = sig.point_arrays(src.planted_lines(spark, sf_dir, n).drop("region"))
        held = sig.Sorted(candidates.grid_centers(spark, side), arrays, SPEC, SPEC.cap(len(arrays[0])), tasks)
        levels = {m: sig.array_levels(held, SPEC.with_(measure=m), tasks) for m in {s.measure for s in specs}}
        for s in specs:
            seconds, got = timed(lambda s=s, held=held, levels=levels: sig.array_scan(held, s, list(range(trials)), levels[s.measure], tasks=tasks).agg(F.sum("n_scored"), F.sum("work")).first())
            all_ = trials * side * side * held.cap
            rows.append((s.algorithm, s.measure, len(arrays[0]), side * side, trials, s.lam, s.gamma, seconds, got[0], got[1], got[0] / all_, space_share(s.lam, s.gamma) if s.algorithm == "reduced" else 1.0))
        held.close()
    return spark.createDataFrame(rows, TIMES)


THREE = [SPEC.with_(algorithm=a, measure=m, lam=10, gamma=0.7) for m in ("simpson", "entropy") for a in ("baseline", "exact", "reduced")]


def times_over_n(spark: SparkSession, sf_dir: str, trials: int = 24) -> DataFrame:
    """Published sizes up to what the table has, with equal centres and trials."""
    most = src.load(spark, sf_dir, "lineitem").count()
    return timings(spark, sf_dir, [(n, 10) for n in (2500, 25_000, 250_000) if n <= most], THREE, trials)


def times_over_t(spark: SparkSession, sf_dir: str, trials: int = 24) -> DataFrame:
    return timings(spark, sf_dir, [(2500, side) for side in (5, 10, 20, 50)], THREE, trials)


def times_over_lambda(spark: SparkSession, sf_dir: str, trials: int = 24) -> DataFrame:
    return timings(spark, sf_dir, [(5000, 20)], [SPEC.with_(algorithm="reduced", lam=k, gamma=0.7) for k in (2, 5, 10, 20)], trials)


def times_over_gamma(spark: SparkSession, sf_dir: str, trials: int = 24) -> DataFrame:
    return timings(spark, sf_dir, [(5000, 20)], [SPEC.with_(algorithm="reduced", lam=10, gamma=g) for g in (0.3, 0.5, 0.7, 0.9)], trials)


def algorithm_work(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each algorithm looks at, as counts: types times candidates for the baseline, candidates for the exact update, a share of them for the reduction."""
    return timings(spark, sf_dir, [(2500, 10)], THREE, 8).select("algorithm", "measure", "n", "t", "trials", "n_scored", "work")


def heuristic_shares(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The enumerated share of the published settings, counted and expected."""
    got = timings(spark, sf_dir, [(2500, 20)], [SPEC.with_(algorithm="reduced", lam=lam, gamma=g) for lam, g in HEURISTICS], 4)
    return got.select("lam", "gamma", "n_scored", F.round("share", 6).alias("share"), F.round("expected_share", 6).alias("expected_share"))


CASE = "method string, direction string, round int, cid int, size long, score double, p_value double, significant boolean, simpson double, n_types int, overlap double"


def case_study(spark: SparkSession, sf_dir: str, fixture: str = "documents", side: int = 10, r_max: int = 2) -> DataFrame:
    """The two most prominent patterns of natural points, high and low, of every statistic, with a floor of 0.4 % of the points, at least 30.

    overlap: Jaccard of all points found with those of the Simpson index in the same direction.
    """
    points = src.FIXTURES[fixture](spark, sf_dir)
    n = points.count()
    if n > detect.kernels.MOST_POINTS // 10:
        raise ValueError("too many points for a task; use the cell tier")
    floor = max(30, n * 4 // 1000)
    if n > TASK_POINTS:
        return _case_by_trials(spark, points, side, r_max, floor)
    runs = [(m, d) for d in ("high", "low") for m in METHODS if m != "mnss" or d == "high"]
    each = points.crossJoin(F.broadcast(spark.createDataFrame(runs, "method string, direction string")))

    def search(rows: pd.DataFrame) -> pd.DataFrame:
        first, out = rows.iloc[0], []
        spec = METHODS[first["method"]].with_(direction=str(first["direction"]), r_max=r_max, min_size=floor)
        arrays = arrays_of(rows)
        patterns, found, *_ = detect.detect_local(arrays, grid_of(side), spec)
        _, main, *_ = (patterns, found) if first["method"] == "index simpson" else detect.detect_local(arrays, grid_of(side), SPEC.with_(direction=spec.direction, r_max=r_max, min_size=floor))
        a, b = ({int(p) for part in x for p in part} for x in (found, main))
        for round_, cid, _, _, _, size, score, _, p, _, ok, simpson, held in patterns:
            out.append((first["method"], spec.direction, round_, cid, size, score, p, ok, simpson, len(held), len(a & b) / len(a | b) if a | b else 1.0))
        return pd.DataFrame(out, columns=[c.split()[0] for c in CASE.split(", ")])

    return each.groupBy("method", "direction").applyInPandas(search, CASE)


#: Points of a case study up to which a task searches by one statistic; of more, the random data sets are dealt to the tasks.
TASK_POINTS = 20_000


def _case_by_trials(spark: SparkSession, points: DataFrame, side: int, r_max: int, floor: int) -> DataFrame:
    """The same study with all tasks in each search; the statistics have the same points and random data sets, so their first rounds are one search."""
    runs = [(name, direction) for direction in ("high", "low") for name in METHODS if name != "mnss" or direction == "high"]
    specs = [METHODS[name].with_(direction=direction, r_max=r_max, min_size=floor) for name, direction in runs]
    got = dict(zip(runs, detect.detect_together(spark, sig.point_arrays(points), candidates.grid_centers(spark, side), specs, 32)))
    out = []
    for (name, direction), (patterns, found) in got.items():
        a, b = ({int(p) for part in x for p in part} for x in (found, got["index simpson", direction][1]))
        for round_, cid, _, _, _, size, score, _, p, _, ok, simpson, held in patterns:
            out.append((name, direction, round_, cid, size, score, p, ok, simpson, len(held), len(a & b) / len(a | b) if a | b else 1.0))
    return spark.createDataFrame(out, CASE)


def type1_rate(spark: SparkSession, sf_dir: str, n_null: int = 200, side: int = 5) -> DataFrame:
    """n_null, n_reject: data sets with shuffled labels in which the first candidate is taken for significant, each tested with its own M."""
    points = src.events(spark, sf_dir)
    arrays = sig.point_arrays(points)
    first, each = SPEC.m + 1, SPEC.M + 1
    if side * side * SPEC.cap(len(arrays[0])) * 4 > sig.SPANS_FROM:
        centers = candidates.grid_centers(spark, side).orderBy("cid").collect()
        best = spans.null_scores(spark, centers, arrays, SPEC, list(range(first, first + n_null * each)))
        scores = np.array([best[first + i] for i in range(n_null * each)]).reshape(n_null, each)
        b = (scores[:, 1:] >= scores[:, :1]).sum(axis=1)
        return spark.createDataFrame([(n_null, int(((1 + b) / each <= SPEC.alpha).sum()))], "n_null int, n_reject int")
    held = sig.Sorted(candidates.grid_centers(spark, side), arrays, SPEC, SPEC.cap(len(arrays[0])))
    levels = sig.array_levels(held, SPEC)
    got = sig.array_scan(held, SPEC, list(range(first, first + n_null * each)), levels, tasks=64).withColumn("set", F.expr(f"(trial - {first}) div {each}"))
    tested = got.withColumn("own", (F.col("trial") - first) % each == 0)
    per = tested.groupBy("set").agg(F.max(F.when(F.col("own"), F.col("score"))).alias("seen"), F.collect_list(F.when(~F.col("own"), F.col("score"))).alias("null"))
    b = F.size(F.filter("null", lambda s: s >= F.col("seen")))
    return per.agg(F.count("*").cast("int").alias("n_null"), F.count(F.when((1 + b) / each <= SPEC.alpha, 1)).cast("int").alias("n_reject"))


QUERIES = {
    "compare_methods": compare_methods, "algorithm_work": algorithm_work, "heuristic_shares": heuristic_shares, "type1_rate": type1_rate,
    "case_documents": case_study, "case_orders_nation": partial(case_study, fixture="orders_nation"),
    "quality_over_n": partial(quality_table, "n"), "quality_over_area": partial(quality_table, "radius"),
    "quality_over_density": partial(quality_table, "density"), "quality_over_t": partial(quality_table, "side", seeds=1),
    "times_over_n": times_over_n, "times_over_t": times_over_t, "times_over_lambda": times_over_lambda, "times_over_gamma": times_over_gamma,
}
