"""Relational operations that users of a mixture scan need around it."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def filter_box(points: DataFrame, x0: int, y0: int, x1: int, y1: int) -> DataFrame:
    return points.filter(F.col("x").between(x0, x1) & F.col("y").between(y0, y1))


def filter_types(points: DataFrame, include: list[str] | None = None, exclude: list[str] | None = None) -> DataFrame:
    if include is not None:
        points = points.filter(F.col("type").isin(include))
    return points if exclude is None else points.filter(~F.col("type").isin(exclude))


def join_dimension(fact: DataFrame, dim: DataFrame, on: Column | str, how: str = "inner", most: int = 100_000) -> DataFrame:
    """The dimension is broadcast if it has at most ``most`` rows."""
    return fact.join(F.broadcast(dim) if dim.limit(most + 1).count() <= most else dim, on, how)


def interval_join(left: DataFrame, right: DataFrame, key: str | None, left_ts: str, right_ts: str, low: int, high: int, bucket: int) -> DataFrame:
    """Pairs with low <= right_ts - left_ts <= high (whole seconds), by equal time buckets and then the exact bounds.

    Each left row is listed under the buckets that its interval touches, so the join is an equi-join.
    """
    b = lambda c: F.expr(f"cast({c} as bigint) div {bucket}")
    span = F.sequence(F.expr(f"cast({left_ts} + {low} as bigint) div {bucket}"), F.expr(f"cast({left_ts} + {high} as bigint) div {bucket}"))
    met = left.withColumn("_b", F.explode(span)).join(right.withColumn("_b", b(right_ts)), ["_b", *([key] if key else [])])
    gap = F.col(right_ts) - F.col(left_ts)
    return met.filter((gap >= low) & (gap <= high)).drop("_b")


def asof_join(left: DataFrame, right: DataFrame, key: str, left_ts: str, right_ts: str, value: str, tie: str) -> DataFrame:
    """Adds the ``value`` of the right row that is latest at or before left_ts, per key; of equal times the largest tie counts."""
    l_cols = left.columns
    both = left.select(*l_cols, F.col(left_ts).alias("_t"), F.lit(None).cast(dict(right.dtypes)[value]).alias("_v"), F.lit(1).alias("_side"), F.lit(None).cast(dict(right.dtypes)[tie]).alias("_tie"))
    other = right.select(*(F.col(key) if c == key else F.lit(None).cast(dict(left.dtypes)[c]).alias(c) for c in l_cols), F.col(right_ts).alias("_t"), F.col(value).alias("_v"), F.lit(0).alias("_side"), F.col(tie).alias("_tie"))
    order = Window.partitionBy(key).orderBy("_t", "_side", "_tie").rowsBetween(Window.unboundedPreceding, 0)
    return both.unionByName(other).withColumn(value, F.last("_v", ignorenulls=True).over(order)).filter("_side = 1").select(*l_cols, value)


def semi_members(points: DataFrame, chosen: DataFrame) -> DataFrame:
    return points.join(chosen, "pid", "left_semi")


def anti_members(points: DataFrame, chosen: DataFrame) -> DataFrame:
    return points.join(chosen, "pid", "left_anti")


def count_types(points: DataFrame, by: list[str]) -> DataFrame:
    return points.groupBy(*by, "type").agg(F.count("*").alias("n"))


def rollup_types(df: DataFrame, cols: list[str]) -> DataFrame:
    return df.rollup(*cols).agg(F.count("*").alias("n"), F.grouping_id().alias("gid"))


def cube_types(df: DataFrame, cols: list[str]) -> DataFrame:
    return df.cube(*cols).agg(F.count("*").alias("n"), F.grouping_id().alias("gid"))


def grouping_sets_types(df: DataFrame, cols: list[str], sets: list[list[str]]) -> DataFrame:
    return df.groupingSets([[F.col(c) for c in s] for s in sets], *(F.col(c) for c in cols)).agg(F.count("*").alias("n"), F.grouping_id().alias("gid"))


def pivot_types(df: DataFrame, key: str, types: list[str]) -> DataFrame:
    return df.groupBy(key).pivot("type", types).agg(F.count(F.lit(1))).fillna(0, types)


def unpivot_types(wide: DataFrame, ids: list[str], types: list[str]) -> DataFrame:
    return wide.unpivot(ids, types, "type", "n")


def rank_in(df: DataFrame, part: list[str], order: list, kind: str = "row_number", name: str = "place") -> DataFrame:
    ranks = {"row_number": F.row_number, "rank": F.rank, "dense_rank": F.dense_rank, "percent_rank": F.percent_rank, "cume_dist": F.cume_dist}
    return df.withColumn(name, ranks[kind]().over(Window.partitionBy(*part).orderBy(*order)))


def running(df: DataFrame, part: list[str], order: list, aggs: dict[str, Column]) -> DataFrame:
    run = Window.partitionBy(*part).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return df.withColumns({k: c.over(run) for k, c in aggs.items()})


def top_k(df: DataFrame, part: list[str], order: list, k: int) -> DataFrame:
    return rank_in(df, part, order, name="_place").filter(F.col("_place") <= k).drop("_place")


def overlap(a: DataFrame, b: DataFrame) -> DataFrame:
    """n_both, n_only_a, n_only_b of two sets of pids."""
    met = a.select("pid", F.lit(1).alias("a")).distinct().join(b.select("pid", F.lit(1).alias("b")).distinct(), "pid", "full_outer")
    return met.agg(F.count(F.when(F.col("a").isNotNull() & F.col("b").isNotNull(), 1)).alias("n_both"), F.count(F.when(F.col("b").isNull(), 1)).alias("n_only_a"), F.count(F.when(F.col("a").isNull(), 1)).alias("n_only_b"))
