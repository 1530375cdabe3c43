"""Sequence reduction: sizes are scored in stages, and after each only the most promising sequences go on."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from mixscan.functions.measures import MEASURES
from mixscan.operators.score import best_candidate, indexed, ranking
from mixscan.operators.store import checkpointed


def stage_bounds(cap: int, lam: int) -> list[tuple[int, int]]:
    """(first size - 1, last size) of each stage: consecutive, of ceil(cap / lam) sizes."""
    step = math.ceil(cap / lam)
    return [(s, min(s + step, cap)) for s in range(0, cap, step)]


def _best_per_sequence(scores: DataFrame, direction: str) -> DataFrame:
    top = scores.groupBy("trial", "cid").agg(F.max_by(F.struct("size", "index"), ranking(F.col("index"), direction)).alias("top"))
    return top.select("trial", "cid", "top.*")


def score_reduced(seq: DataFrame, reference: DataFrame, cap: int, measure: str = "simpson", direction: str = "high", lam: int = 10, gamma: float = 0.5, min_size: int = 2, zero: str = "skip") -> tuple[DataFrame, list[DataFrame]]:
    """The best candidate per data set, and the sequences that survive each stage (trial, cid, best).

    A stage reads only its own positions of the sequences that are left: the counts by type and theta at its start are
    carried from stage to stage, and so are the best scores. The best of all counts even if its sequence is dropped
    later; sequences without a valid size so far are kept until they have one. All data sets go through a stage together.
    """
    if "trial" not in seq.columns:
        seq = seq.withColumn("trial", F.lit(0))
    seq, reference = checkpointed(seq), checkpointed(reference)
    m, by = MEASURES[measure], ["trial", "cid"]
    active = seq.select(*by).distinct().withColumn("theta0", F.lit(0.0 if measure == "entropy" else 0).cast("double"))
    counts, tops, history, best = None, [], [], None
    stages = stage_bounds(cap, lam)
    for i, (low, high) in enumerate(stages):
        here = seq.filter((F.col("pos") > low) & (F.col("pos") <= high)).join(active.select(*by, "theta0"), by)
        here = here.withColumn("n0", F.lit(0).cast("long")) if counts is None else here.join(counts, [*by, "type"], "left").withColumn("n0", F.coalesce("n0", F.lit(0)))
        own = Window.partitionBy(*by, "type").orderBy("pos")
        run = Window.partitionBy(*by).orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
        stepped = here.withColumn("add", m.step((F.row_number().over(own) - 1 + F.col("n0")).cast("long")).cast("double"))
        theta = checkpointed(stepped.withColumn("theta", F.col("theta0") + F.sum("add").over(run)).select(*by, "pos", "type", "theta", *(["rim"] if "rim" in seq.columns else [])))
        scores = theta.filter(F.col("pos") >= min_size)
        scores = (scores.filter("rim") if "rim" in scores.columns else scores).select(*by, F.col("pos").alias("size"), m.value(F.col("theta"), F.col("pos")).alias("f"))
        tops.append(checkpointed(_best_per_sequence(indexed(scores, reference, zero), direction)))
        if i + 1 == len(stages):
            break
        best = _best_per_sequence(tops[-1] if best is None else best.unionByName(tops[-1]), direction)
        order = ranking(F.col("index"), direction)
        place = Window.partitionBy("trial").orderBy(F.col("index").isNotNull(), order.desc())
        ends = theta.groupBy(*by).agg(F.max_by("theta", "pos").alias("theta0"))
        ranked = active.select(*by).join(best, by, "left").withColumn("place", F.row_number().over(place)).withColumn("n", F.count("*").over(Window.partitionBy("trial")))
        # gamma as per mille: rounding up is done in whole numbers
        keep = F.expr(f"({round(gamma * 1000)} * n + 999) div 1000")
        active = checkpointed(ranked.filter((F.col("place") <= keep) | F.col("index").isNull()).select(*by, "index").join(ends, by))
        new = theta.groupBy(*by, "type").agg(F.count("*").alias("n0"))
        sums = new if counts is None else counts.unionByName(new).groupBy(*by, "type").agg(F.sum("n0").alias("n0"))
        counts = checkpointed(sums.join(active.select(*by), by, "left_semi"))
        history.append(active.select(*by, "index"))
    every = tops[0]
    for t in tops[1:]:
        every = every.unionByName(t)
    return best_candidate(every, "index", direction, ["trial"]), history
