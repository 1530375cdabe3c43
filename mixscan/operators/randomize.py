"""Random data sets: types dealt anew over fixed places (or places drawn anew)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mixscan.sources.points import numbered

SIDE = 10_000


def trial_frame(spark: SparkSession, first: int, n: int) -> DataFrame:
    return spark.range(first, first + n).select(F.col("id").cast("int").alias("trial"))


def shuffle_labels(points: DataFrame, first: int, n: int, seed: int = 42) -> DataFrame:
    """trial, pid, type: in each trial the points in hash order take the types of the points in pid order.

    Both orders come from range sorts, so no task holds a trial: all trials are sorted at once, and as each has all
    points, a point's rank in its trial is what is left of its rank over all trials.
    """
    base = points.select("pid", "type")
    total = base.count()
    if not total:
        return base.select(F.lit(first).alias("trial"), "pid", "type")
    ordinal = numbered(base, [F.col("pid")], "r").select("r", "type")
    each = base.select("pid").crossJoin(F.broadcast(trial_frame(points.sparkSession, first, n)))
    each = each.withColumn("h", F.md5(F.concat_ws("|", F.lit(seed), F.col("trial"), F.col("pid")).cast("binary")))
    dealt = numbered(each, [F.col("trial"), F.col("h"), F.col("pid")], "g").select("trial", "pid", (F.col("g") % total).alias("r"))
    return dealt.join(ordinal, "r").select("trial", "pid", "type")


def with_trials(seq: DataFrame, labels: DataFrame) -> DataFrame:
    """The sequences under each labelling: sorting happened once, only labels change."""
    return seq.drop("type").join(labels, "pid")


def redistributed(points: DataFrame, first: int, n: int, seed: int = 42, extent: int = SIDE) -> DataFrame:
    """trial, pid, x, y, type: types stay, places are drawn anew from hashes. For problems in which places are not given."""
    spark = points.sparkSession
    each = points.select("pid", "type").crossJoin(F.broadcast(trial_frame(spark, first, n)))
    h = F.md5(F.concat_ws("|", F.lit("place"), F.lit(seed), F.col("trial"), F.col("pid")).cast("binary"))
    at = lambda k: F.shiftright(F.conv(F.substring(h, 8 * k + 1, 8), 16, 10).cast("long") * extent, 32)
    return each.select("trial", "pid", at(0).alias("x"), at(1).alias("y"), "type")
