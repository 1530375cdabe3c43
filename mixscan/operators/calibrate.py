"""Reference levels: the quantile of a measure over all random candidates of a size (candidate-level Monte Carlo)."""

from __future__ import annotations

import math
from itertools import combinations_with_replacement

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from mixscan.config import MixtureSpec
from mixscan.operators.randomize import shuffle_labels, with_trials
from mixscan.operators.score import scored


def quantile_levels(scores: DataFrame, permille: int) -> DataFrame:
    """size, n_scores, r: the order statistic of rank ceil(permille * n / 1000) among the scores of a size."""
    by = Window.partitionBy("size")
    ranked = scores.select("size", "f", F.row_number().over(by.orderBy("f")).alias("k"), F.count("*").over(by).alias("n_scores"))
    rank = F.greatest(F.expr(f"({permille} * n_scores + 999) div 1000"), F.lit(1))
    return ranked.filter(F.col("k") == rank).select("size", "n_scores", F.col("f").alias("r"))


def approximate_levels(scores: DataFrame, permille: int, accuracy: int = 10_000) -> DataFrame:
    """The same from a mergeable sketch, for pools too large to rank."""
    return scores.groupBy("size").agg(F.count("*").alias("n_scores"), F.percentile_approx("f", permille / 1000, accuracy).alias("r"))


def reference_levels(seq: DataFrame, points: DataFrame, spec: MixtureSpec, types: list[str] | None = None) -> DataFrame:
    """size, n_scores, r over trials 1 to m and all prefixes. Computed once, before any test."""
    seq = seq.drop("rim")
    labels = shuffle_labels(points, 1, spec.m, spec.seed)
    pool = scored(with_trials(seq, labels), spec.raw_measure, "baseline" if spec.algorithm == "baseline" else "exact", types, spec.min_size)
    return zero_handled(quantile_levels(pool, spec.quantile_permille), spec)


def zero_handled(reference: DataFrame, spec: MixtureSpec) -> DataFrame:
    """What a level of 0 means: skipped sizes, or the smallest positive value that the measure can take (floor)."""
    if spec.zero_reference != "floor":
        return reference
    n = F.col("size").cast("double")
    least = {"simpson": 2 / n, "entropy": F.log(n) - (n - 1) / n * F.log(n - 1)}.get(spec.raw_measure, F.lit(1.0))
    return reference.withColumn("r", F.when(F.col("r") > 0, F.col("r")).otherwise(least))


def exact_level(totals: list[int], n: int, permille: int, measure: str = "simpson") -> float:
    """The level from the exact law of a fixed n-point candidate's composition (multivariate hypergeometric). For few types and small n."""
    k = len(totals)
    law: dict[float, int] = {}
    for cut in combinations_with_replacement(range(n + 1), k - 1):
        edges = (0, *cut, n)
        counts = [edges[i + 1] - edges[i] for i in range(k)]
        ways = math.prod(math.comb(t, c) for t, c in zip(totals, counts))
        if ways:
            f = plain_measure(counts, measure)
            law[f] = law.get(f, 0) + ways
    need, seen = permille * math.comb(sum(totals), n), 0
    for f in sorted(law):
        seen += law[f]
        if 1000 * seen >= need:
            return f
    raise ValueError("no candidate of this size")


def plain_measure(counts: list[int], measure: str) -> float:
    n = sum(counts)
    if measure == "simpson":
        return 1 - sum(c * (c - 1) for c in counts) / (n * (n - 1)) if n > 1 else 1.0
    if measure == "entropy":
        return math.log(n) - sum(c * math.log(c) for c in counts if c) / n
    return float(sum(c > 0 for c in counts))
