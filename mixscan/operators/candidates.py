"""Centres and candidates: every prefix of the points sorted by distance to a centre is a disk."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Centres are broadcast; more are refused rather than sent.
MOST_CENTERS = 100_000
SIDE = 10_000


def grid_centers(spark: SparkSession, side: int, extent: int = SIDE) -> DataFrame:
    """cid, cx, cy: the corner lattice of side * side centres."""
    i, j = F.expr(f"id div {side}"), F.col("id") % side
    step = extent // side
    return spark.range(side * side).select(F.col("id").cast("int").alias("cid"), (i * step).alias("cx"), (j * step).alias("cy"))


def fitted_centers(points: DataFrame, side: int) -> DataFrame:
    """The same lattice over the extent of the points (x, y): from the least coordinates on, in whole steps of the range."""
    span = points.agg(*(f(c).alias(f"{k}_{c}") for c in "xy" for k, f in (("low", F.min), ("high", F.max)))).filter("low_x is not null")
    # one row of extents
    at = points.sparkSession.range(side * side).crossJoin(F.broadcast(span))
    place = lambda c, k: (F.col(f"low_{c}") + k * F.expr(f"(high_{c} - low_{c} + 1) div {side}")).cast("long").alias(f"c{c}")
    return at.select(F.col("id").cast("int").alias("cid"), place("x", F.expr(f"id div {side}")), place("y", F.col("id") % side))


def sampled_centers(points: DataFrame, n: int, seed: int = 42) -> DataFrame:
    """n points as centres, those with the smallest hashes: the same ones on every run."""
    h = F.md5(F.concat_ws("|", F.lit(seed), F.col("pid").cast("string")).cast("binary"))
    chosen = points.select("x", "y", "pid", h.alias("h")).orderBy("h", "pid").limit(n)
    return chosen.select((F.row_number().over(Window.orderBy("h", "pid")) - 1).cast("int").alias("cid"), F.col("x").alias("cx"), F.col("y").alias("cy"))


def random_centers(spark: SparkSession, n: int, seed: int = 42, extent: int = SIDE) -> DataFrame:
    """n centres spread at random over the study area, from hashes."""
    h = F.md5(F.concat_ws("|", F.lit(seed), F.col("id").cast("string")).cast("binary"))
    at = lambda k: F.shiftright(F.conv(F.substring(h, 8 * k + 1, 8), 16, 10).cast("long") * extent, 32)
    return spark.range(n).select(F.col("id").cast("int").alias("cid"), at(0).alias("cx"), at(1).alias("cy"))


def distance(metric: str) -> Column:
    """Squared distance for circles; Chebyshev distance gives squares, Manhattan distance diamonds."""
    dx, dy = F.abs(F.col("x") - F.col("cx")), F.abs(F.col("y") - F.col("cy"))
    return {"euclidean": dx * dx + dy * dy, "chebyshev": F.greatest(dx, dy), "manhattan": dx + dy}[metric]


def cross_centers(points: DataFrame, centers: DataFrame, metric: str = "euclidean") -> DataFrame:
    """Each point with each centre and their distance d2. The centres are few by contract, and that is checked."""
    n = centers.limit(MOST_CENTERS + 1).count()
    if n > MOST_CENTERS:
        raise ValueError(f"more than {MOST_CENTERS} centres")
    return points.crossJoin(F.broadcast(centers)).withColumn("d2", distance(metric)).drop("cx", "cy")


def build_sequences(points: DataFrame, centers: DataFrame, cap: int | None = None, ties: str = "sequential", metric: str = "euclidean") -> DataFrame:
    """cid, pos, pid, d2 and the points' other columns: each centre's points from near to far, up to ``cap``.

    With closed ties, ``rim`` tells the positions that end a full disk.
    """
    order = Window.partitionBy("cid").orderBy("d2", "pid")
    near = cross_centers(points, centers, metric).drop("x", "y")
    seq = near.withColumn("pos", F.row_number().over(order).cast("long"))
    if ties == "closed":
        after = F.lead("d2").over(order)
        seq = seq.withColumn("rim", after.isNull() | (after > F.col("d2")))
    return seq if cap is None else seq.filter(F.col("pos") <= cap)


def enumerate_by_range(points: DataFrame, centers: DataFrame, metric: str = "euclidean") -> DataFrame:
    """cid, size, type, n by a range query per candidate, without sorting: the plain way that prefixes replace. For small data."""
    near = cross_centers(points, centers, metric).select("cid", "pid", "type", "d2")
    rims = near.select(F.col("cid").alias("c"), F.col("d2").alias("rim")).distinct()
    inside = rims.join(near, (F.col("c") == F.col("cid")) & (F.col("d2") <= F.col("rim")))
    counts = inside.groupBy("cid", "rim", "type").agg(F.count("*").alias("n"))
    size = F.sum("n").over(Window.partitionBy("cid", "rim"))
    return counts.select("cid", size.alias("size"), "type", "n")


def ring_candidates(counts: DataFrame, inner: list[int], types: list[str]) -> DataFrame:
    """cid, inner, outer and counts of rings: differences of two prefixes of a centre. counts: cid, pos, n_<type>."""
    spark = counts.sparkSession
    cuts = spark.createDataFrame([(k,) for k in inner], "cut long")
    small = counts.join(F.broadcast(cuts), counts["pos"] == cuts["cut"]).select("cid", F.col("pos").alias("inner"), *(F.col(f"n_{t}").alias(f"in_{t}") for t in types))
    # as many inner rows as centres times cuts
    met = counts.join(F.broadcast(small), "cid").filter(F.col("pos") > F.col("inner"))
    return met.select("cid", "inner", F.col("pos").alias("outer"), *((F.col(f"n_{t}") - F.col(f"in_{t}")).alias(f"n_{t}") for t in types))
