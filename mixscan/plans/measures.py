"""Accuracy and cost measures of detections."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mixscan.config import MixtureSpec


def point_f1(detected: DataFrame, truth: DataFrame) -> DataFrame:
    """tp, fp, fn, f1 over points (pid)."""
    met = detected.select("pid", F.lit(1).alias("d")).distinct().join(truth.select("pid", F.lit(1).alias("t")).distinct(), "pid", "full_outer")
    sums = met.agg(*(F.count(F.when(c, 1)).alias(k) for k, c in {"tp": F.col("d").isNotNull() & F.col("t").isNotNull(), "fp": F.col("t").isNull(), "fn": F.col("d").isNull()}.items()))
    total = 2 * F.col("tp") + F.col("fp") + F.col("fn")
    return sums.withColumn("f1", F.when(total > 0, 2.0 * F.col("tp") / total).otherwise(1.0))


def space_share(lam: int, gamma: float) -> float:
    """Share of all candidates that lam stages score when each keeps a share gamma of the sequences."""
    return sum(gamma**i for i in range(lam)) / lam


def cost_model(k: int, T: int, N: int, m: int, M: int, lam: int = 10, gamma: float = 0.5) -> dict[str, float]:
    """Type counts touched by a round of each algorithm, with sequences sorted once; sorts apart."""
    sort, pools = T * N * math.log2(max(N, 2)), N * m * T * math.log2(max(m * T, 2))
    return {
        "sort": sort, "pools": pools,
        "baseline": (M + m + 1) * k * T * N,
        "exact": (M + m + 1) * T * N,
        "reduced": m * T * N + (M + 1) * T * N * space_share(lam, gamma),
        "reduced_sorts": (M + 1) * sum(T * gamma**i * math.log2(max(T * gamma**i, 2)) for i in range(lam - 1)),
    }


def choose_tier(n_points: int, n_centers: int, n_trials: int) -> str:
    """windows, arrays, blocked or cells, by the work they can hold."""
    if n_points * n_centers * n_trials <= 100_000_000:
        return "windows"
    if n_points <= 10_000_000:
        return "arrays"
    return "blocked" if n_points <= 1_000_000_000 else "cells"


def explain_tier(n_points: int, n_types: int, n_centers: int, spec: MixtureSpec) -> str:
    tier, cost = choose_tier(n_points, n_centers, spec.m + spec.M + 1), cost_model(n_types, n_centers, spec.cap(n_points), spec.m, spec.M, spec.lam, spec.gamma)
    return f"{tier} tier; {cost.get(spec.algorithm, cost['exact']):.3g} count updates, {cost['sort']:.3g} for sorting"


def composition_spread(counts: DataFrame) -> DataFrame:
    """size, type, n_seq and the least, largest and standard deviation of the type's share over sequences. counts: cid, pos, type, n."""
    share = F.col("n") / F.col("pos")
    return counts.withColumn("share", share).groupBy(F.col("pos").alias("size"), "type").agg(F.min("share").alias("min_share"), F.max("share").alias("max_share"), F.stddev_pop("share").alias("sd_share"), F.count("*").alias("n_seq"))


def compare_runs(a: DataFrame, b: DataFrame) -> DataFrame:
    """jaccard of two sets of detected pids."""
    met = a.select("pid", F.lit(1).alias("a")).distinct().join(b.select("pid", F.lit(1).alias("b")).distinct(), "pid", "full_outer")
    return met.agg((F.count(F.when(F.col("a").isNotNull() & F.col("b").isNotNull(), 1)) / F.greatest(F.count("*"), F.lit(1))).alias("jaccard"))


def timed(run: Callable) -> tuple[float, object]:
    began = time.time()
    out = run()
    return time.time() - began, out
