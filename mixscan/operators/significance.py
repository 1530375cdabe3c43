"""Significance: the best score of each of M random data sets (data-level Monte Carlo), and p-values."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mixscan.config import MixtureSpec
from mixscan.functions.measures import e6
from mixscan.operators import kernels
from mixscan.operators.candidates import build_sequences
from mixscan.operators.randomize import redistributed, shuffle_labels, with_trials
from mixscan.operators.reduce import score_reduced
from mixscan.operators.score import best_candidate, indexed, score_full, scored


def null_maxima(seq: DataFrame, points: DataFrame, reference: DataFrame | None, spec: MixtureSpec, types: list[str], first: int, n: int, totals: list[int] | None = None, centers: DataFrame | None = None) -> DataFrame:
    """trial, cid, size and score of the best candidate in trials first to first + n - 1; a row per trial leaves the window."""
    if spec.null_model == "locations":
        moved = redistributed(points, first, n, spec.seed)
        parts = [build_sequences(moved.filter(F.col("trial") == t).drop("trial"), centers, spec.cap(points.count()), spec.ties, spec.metric).withColumn("trial", F.lit(t)) for t in range(first, first + n)]
        trials = parts[0]
        for p in parts[1:]:
            trials = trials.unionByName(p)
    else:
        trials = with_trials(seq, shuffle_labels(points, first, n, spec.seed))
    return observed_best(trials, reference, spec, types, totals, ["trial"])


def observed_best(seq: DataFrame, reference: DataFrame | None, spec: MixtureSpec, types: list[str], totals: list[int] | None = None, by: list[str] | None = None) -> DataFrame:
    """cid, size, score of the best candidate (per ``by``)."""
    if spec.statistic == "mnss":
        scores = score_full(seq, types, totals=totals).filter(F.col("size") >= spec.min_size)
        return best_candidate(scores.withColumnRenamed("f", "score"), "score", "high", by or [])
    if not spec.normalised:
        scores = scored(seq, spec.raw_measure, spec.algorithm, types, spec.min_size)
        return best_candidate(scores.withColumnRenamed("f", "score"), "score", spec.direction, by or [])
    if spec.algorithm == "reduced":
        cap = seq.agg(F.max("pos")).first()[0] or 0
        top, _ = score_reduced(seq, reference, cap, spec.measure, spec.direction, spec.lam, spec.gamma, spec.min_size, spec.zero_reference)
        top = top.withColumnRenamed("index", "score")
        return top if by else top.drop("trial")
    scores = indexed(scored(seq, spec.measure, spec.algorithm, types, spec.min_size), reference, spec.zero_reference)
    return best_candidate(scores.select(*(by or []), "cid", "size", F.col("index").alias("score")), "score", spec.direction, by or [])


def p_values(observed: DataFrame, maxima: DataFrame, direction: str = "high") -> DataFrame:
    """b, m, p_value = (1 + b) / (m + 1) and p_raw = b / m: b random data sets reach the observed score (to six places)."""
    seen = observed.select(e6(F.col("score")).alias("seen"))
    reach = F.col("s") >= F.col("seen") if direction == "high" else F.col("s") <= F.col("seen")
    met = maxima.select(e6(F.col("score")).alias("s")).crossJoin(F.broadcast(seen))
    return met.agg(F.count(F.when(reach, 1)).alias("b"), F.count("*").alias("m")).select("b", "m", ((1 + F.col("b")) / (1 + F.col("m"))).alias("p_value"), (F.col("b") / F.col("m")).alias("p_raw"))


def point_arrays(points: DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[str], np.ndarray]:
    """x, y, type codes in pid order, type names, pids: for the array and span tiers, whose size is checked."""
    n = points.limit(kernels.MOST_POINTS + 1).count()
    if n > kernels.MOST_POINTS:
        raise ValueError("too many points for the array tier; use the blocked or cell tier")
    names = sorted(r["type"] for r in points.select("type").distinct().collect())
    number = {t: i for i, t in enumerate(names)}
    small = np.int16 if len(names) > 127 else np.int8

    def kernel(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            yield pd.DataFrame({"pid": [f["pid"].to_numpy(np.int64).tobytes()], "x": [f["x"].to_numpy(np.int64).astype(np.int32).tobytes()], "y": [f["y"].to_numpy(np.int64).astype(np.int32).tobytes()], "code": [f["type"].map(number).to_numpy(small).tobytes()]})

    # numbers of a few bytes, an array for each batch: the driver holds no rows
    parts = points.select("pid", F.col("x").cast("long"), F.col("y").cast("long"), "type").mapInPandas(kernel, "pid binary, x binary, y binary, code binary")
    held = [(np.frombuffer(r["pid"], np.int64), np.frombuffer(r["x"], np.int32), np.frombuffer(r["y"], np.int32), np.frombuffer(r["code"], small)) for r in parts.collect()]
    pids, x, y, codes = (np.concatenate([h[i] for h in held]) if held else np.empty(0, kind) for i, kind in enumerate((np.int64, np.int32, np.int32, small)))
    del held
    order = np.argsort(pids, kind="stable")
    return x[order], y[order], codes[order], names, pids[order]


#: Sequences that are broadcast to the tasks, in bytes; from SPANS_FROM on, none are where the span tier computes the same.
MOST_SEQUENCE_BYTES, SPANS_FROM = 1 << 29, 1 << 26


class Sorted:
    """The sequences of a set of centres over fixed points, sorted once by the cluster and broadcast: every trial only deals types anew."""

    def __init__(self, centers: DataFrame, arrays: tuple, spec: MixtureSpec, cap: int, tasks: int = 16) -> None:
        x, y, self.codes, self.names, _ = arrays
        if spec.null_model == "locations":
            raise NotImplementedError("the array tier draws no places anew; use the window tier")
        rows = centers.orderBy("cid").collect()
        self.cap, self.cid = cap, np.array([r["cid"] for r in rows])
        if cap * len(rows) * (5 if spec.ties == "closed" else 4) > MOST_SEQUENCE_BYTES:
            raise ValueError("too many sequences for the array tier; use the blocked or cell tier")
        self.spark = centers.sparkSession
        sc = self.spark.sparkContext
        points = sc.broadcast((x, y))
        metric, ties = spec.metric, spec.ties

        def kernel(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            x, y = points.value
            for f in frames:
                for cid, cx, cy in zip(f["cid"], f["cx"], f["cy"]):
                    order, rims = kernels.sorted_points(x, y, [cx], [cy], cap, metric, ties)
                    yield pd.DataFrame({"cid": [cid], "points": [order.tobytes()], "rims": [rims.tobytes() if rims is not None else b""]})

        got = {r["cid"]: r for r in centers.repartition(tasks, "cid").mapInPandas(kernel, "cid int, points binary, rims binary").collect()}
        order = np.ascontiguousarray(np.stack([np.frombuffer(got[c]["points"], np.int32) for c in self.cid], axis=1))
        rims = np.ascontiguousarray(np.stack([np.frombuffer(got[c]["rims"], bool) for c in self.cid], axis=1)) if ties == "closed" else None
        self.shared = sc.broadcast((order, rims, self.codes))
        points.unpersist()

    def scan(self, spec: MixtureSpec, levels: np.ndarray | None) -> kernels.Scan:
        totals = np.bincount(self.codes, minlength=len(self.names)) if spec.statistic == "mnss" else None
        direction = "high" if spec.statistic == "mnss" else spec.direction
        return kernels.Scan(self.cap, len(self.names), spec.raw_measure, np.ones(self.cap) if levels is None else levels, totals, direction, spec.min_size, spec.zero_reference)

    def close(self) -> None:
        self.shared.destroy()


def array_scan(held: Sorted, spec: MixtureSpec, trials: list[int], levels: np.ndarray | None, labels: dict[int, np.ndarray] | None = None, tasks: int = 16) -> DataFrame:
    """trial, cid, size, score, n_scored, work: the best candidate of each trial. A task has whole trials, so results do not depend on their number."""
    scan, shared, cid, seed = held.scan(spec, levels), held.shared, held.cid, spec.seed
    algorithm, lam, gamma = spec.algorithm, spec.lam, spec.gamma
    if algorithm not in kernels.ALGORITHMS:
        raise NotImplementedError(f"the array tier has no {algorithm} detection")
    at_once = max(1, kernels.LANES // len(cid))

    def kernel(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        order, rims, codes = shared.value
        for f in frames:
            own = f["trial"].tolist()
            for first in range(0, len(own), at_once):
                part = own[first : first + at_once]
                dealt = np.stack([labels[t] if labels else kernels.permuted(codes, seed, t) for t in part])
                found = kernels.best_of(scan, order, dealt, algorithm, lam, gamma, rims)
                rows = [(t, int(cid[s]) if s >= 0 else -1, n, v, c, w) for t, (s, n, v, c, w) in zip(part, found)]
                yield pd.DataFrame(rows, columns=["trial", "cid", "size", "score", "n_scored", "work"])

    frame = held.spark.createDataFrame([(t,) for t in trials], "trial int")
    return frame.repartition(min(tasks, len(trials))).mapInPandas(kernel, "trial int, cid int, size long, score double, n_scored long, work long")


def array_levels(held: Sorted, spec: MixtureSpec, tasks: int = 16) -> np.ndarray:
    """The reference level by size from trials 1 to m: pooled scores travel as columns of sizes, so each task ranks whole sizes."""
    cap, shared, seed, m, rank_of = held.cap, held.shared, spec.seed, spec.m, spec.quantile_permille
    parts = max(1, min(tasks, cap // 64))
    edges = np.linspace(0, cap, parts + 1).astype(int)
    scan = kernels.Scan(cap, len(held.names), spec.raw_measure, np.ones(cap))
    width = max(1, kernels.CELLS // len(held.cid))

    def kernel(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        order, _, codes = shared.value
        for f in frames:
            for t in f["trial"]:
                lanes = kernels.Lanes(scan, order, kernels.permuted(codes, seed, int(t))[None, :], False)
                for k, (a, b) in enumerate(zip(edges, edges[1:])):
                    got = [lanes.advance(min(width, b - at)) for at in range(a, b, width)]
                    yield pd.DataFrame({"part": [k], "f": [np.concatenate(got).tobytes()]})

    def ranked(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        a, b = edges[key[0]], edges[key[0] + 1]
        pool = np.concatenate([np.frombuffer(v).reshape(b - a, -1) for v in rows["f"]], axis=1)
        rank = max(1, -(-rank_of * pool.shape[1] // 1000))
        return pd.DataFrame({"size": np.arange(a + 1, b + 1), "r": np.partition(pool, rank - 1, axis=1)[:, rank - 1]})

    trials = held.spark.createDataFrame([(t,) for t in range(1, m + 1)], "trial int").repartition(m)
    found = trials.mapInPandas(kernel, "part int, f binary").groupBy("part").applyInPandas(ranked, "size long, r double").toPandas()
    levels = found.sort_values("size")["r"].to_numpy()
    return kernels.floored(levels, spec.raw_measure) if spec.zero_reference == "floor" else levels
