"""Scores of all prefixes: the full recount, the constant-time running update, and a block-parallel form of it.

Sequences (cid, pos, type, and trial if there are several labellings) come from ``candidates``. All windows of a
scorer share the exchange on the sequence.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from mixscan.functions.measures import MEASURES, e6, mnss_llr, normalised_index
from mixscan.operators.candidates import cross_centers


def _by(seq: DataFrame) -> list[str]:
    return ["trial", "cid"] if "trial" in seq.columns else ["cid"]


def _disks(seq: DataFrame) -> DataFrame:
    """With closed ties, only positions that end a full disk are candidates."""
    return seq.filter("rim") if "rim" in seq.columns else seq


def prefix_counts(seq: DataFrame, types: list[str]) -> DataFrame:
    """Adds n_<type> for each type: running sums along the sequence."""
    run = Window.partitionBy(*_by(seq)).orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    return seq.withColumns({f"n_{t}": F.sum((F.col("type") == t).cast("long")).over(run) for t in types})


def counts_array(types: list[str]) -> Column:
    return F.array(*(F.col(f"n_{t}") for t in types))


def score_full(seq: DataFrame, types: list[str], measure: str = "simpson", totals: list[int] | None = None) -> DataFrame:
    """Baseline: f from all k counts at every prefix. With ``totals`` the multinomial log-likelihood ratio."""
    counts = prefix_counts(seq, types)
    if totals is not None:
        value = mnss_llr(counts_array(types), F.array(*(F.lit(t).cast("long") for t in totals)))
    else:
        value = MEASURES[measure].full(counts_array(types))
    return _disks(counts).select(*_by(seq), F.col("pos").alias("size"), value.alias("f"))


def score_incremental(seq: DataFrame, measure: str = "simpson", min_size: int = 2) -> DataFrame:
    """Exact acceleration: a point adds to theta by the number of earlier points of its own type only."""
    by, m = _by(seq), MEASURES[measure]
    own = Window.partitionBy(*by, "type").orderBy("pos")
    run = Window.partitionBy(*by).orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    stepped = seq.withColumn("_add", m.step((F.row_number().over(own) - 1).cast("long")))
    theta = stepped.withColumn("theta", F.sum("_add").over(run)).filter(F.col("pos") >= min_size)
    return _disks(theta).select(*by, F.col("pos").alias("size"), "theta", m.value(F.col("theta"), F.col("pos")).alias("f"))


def scored(seq: DataFrame, measure: str, algorithm: str, types: list[str] | None = None, min_size: int = 2) -> DataFrame:
    """Scores of the prefixes, or with closed ties (a column rim) of the full disks."""
    if algorithm not in ("baseline", "exact", "reduced"):
        raise NotImplementedError(f"the window tier has no {algorithm} detection")
    if algorithm == "baseline" or MEASURES[measure].step is None:
        return score_full(seq, types, measure).filter(F.col("size") >= min_size)
    return score_incremental(seq, measure, min_size).drop("theta")


def score_blocked(points: DataFrame, centers: DataFrame, cap: int, measure: str = "simpson", ring: int = 500, min_size: int = 2) -> DataFrame:
    """The exact scores, but a centre's points are cut into distance rings that are scanned side by side.

    Type counts per ring add up, so what lies inside a ring's inner edge (counts, and theta from them) starts its scan.
    d2 and pid are those of the candidate's last point.
    """
    m = MEASURES[measure]
    if m.step is None or measure not in ("simpson", "entropy", "richness"):
        raise NotImplementedError(f"blocks have no measure {measure}")
    near = cross_centers(points, centers).withColumn("ring", F.floor(F.sqrt("d2") / ring).cast("int"))
    per = near.groupBy("cid", "ring", "type").agg(F.count("*").alias("n"))
    types = F.array_sort(F.collect_set(F.struct("type", "n")))
    rings = per.groupBy("cid", "ring").agg(types.alias("held"), F.sum("n").alias("n"))
    before = Window.partitionBy("cid").orderBy("ring").rowsBetween(Window.unboundedPreceding, -1)
    every = rings.select("cid", "ring", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("start"))
    # counts before each ring for every type of the centre, also those that the ring has not
    kinds = per.select("cid", "type").distinct()
    grid = rings.select("cid", "ring").join(kinds, "cid").join(per, ["cid", "ring", "type"], "left")
    typed = Window.partitionBy("cid", "type").orderBy("ring").rowsBetween(Window.unboundedPreceding, -1)
    carried = grid.select("cid", "ring", "type", F.coalesce(F.sum("n").over(typed), F.lit(0)).alias("carry"))
    if measure == "simpson":
        part = F.sum(F.col("carry") * (F.col("carry") - 1))
    elif measure == "entropy":
        part = F.sum(F.when(F.col("carry") > 0, -F.col("carry") * F.log(F.col("carry").cast("double"))).otherwise(0.0))
    else:
        part = F.sum((F.col("carry") > 0).cast("long"))
    theta0 = carried.groupBy("cid", "ring").agg(part.alias("theta0"))
    open_rings = every.filter(F.col("start") < cap).join(theta0, ["cid", "ring"])
    rows = near.join(open_rings, ["cid", "ring"]).join(carried, ["cid", "ring", "type"])
    own = Window.partitionBy("cid", "ring", "type").orderBy("d2", "pid")
    run = Window.partitionBy("cid", "ring").orderBy("d2", "pid").rowsBetween(Window.unboundedPreceding, 0)
    rows = rows.withColumn("_add", m.step((F.row_number().over(own) - 1 + F.col("carry")).cast("long")))
    rows = rows.withColumn("size", F.row_number().over(run) + F.col("start")).withColumn("theta", F.col("theta0") + F.sum("_add").over(run))
    rows = rows.filter((F.col("size") <= cap) & (F.col("size") >= min_size))
    return rows.select("cid", "size", "theta", m.value(F.col("theta"), F.col("size")).alias("f"), "d2", "pid")


#: Levels that may be broadcast, of 16 bytes each.
BROADCAST_LEVELS = 1_000_000


def indexed(scores: DataFrame, reference: DataFrame, zero: str = "skip") -> DataFrame:
    """Adds r and index; sizes with reference level 0 are ranked as ``zero`` says. The reference has a row per size up to the cap."""
    levels = reference.select("size", "r")
    small = levels.limit(BROADCAST_LEVELS + 1).count() <= BROADCAST_LEVELS
    met = scores.join(F.broadcast(levels) if small else levels, "size")
    return met.withColumn("index", normalised_index(F.col("f"), F.col("r"), zero)).filter("index is not null")


def ranking(score: Column, direction: str) -> Column:
    """Orders candidates: the score to six places, then larger size, then smaller centre number; the best is the largest."""
    whole = e6(score)
    return F.struct((whole if direction == "high" else -whole).alias("s"), F.col("size").alias("size"), (-F.col("cid")).alias("c"))


def best_candidate(scores: DataFrame, score: str = "index", direction: str = "high", by: list[str] | None = None) -> DataFrame:
    """The best candidate of all (or per ``by``): cid, size and its score."""
    by = by or (["trial"] if "trial" in scores.columns else [])
    more = [c for c in ("d2", "pid") if c in scores.columns]
    top = scores.groupBy(*by).agg(F.max_by(F.struct("cid", "size", F.col(score).alias(score), *more), ranking(F.col(score), direction)).alias("top"))
    return top.filter("top is not null").select(*by, "top.*")
