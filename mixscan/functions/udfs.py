"""Functions for SQL users: measures over arrays of counts, a grouped aggregate, and table functions."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType, IntegerType, LongType, StructType

_TOTAL = "aggregate(c, 0L, (s, n) -> s + n)"
_XLOGX = "aggregate({0}, 0.0D, (s, n) -> s + if(n > 0, n * ln(n), 0.0D))"


@pandas_udf(DoubleType())
def mixture_of(types: pd.Series) -> float:
    """Simpson mixture of a group's types; for small groups."""
    n = types.value_counts()
    total = int(n.sum())
    return 1.0 - float((n * (n - 1)).sum()) / (total * (total - 1)) if total > 1 else 1.0


def ordered_llr(counts: list[int], totals: list[int]) -> float:
    """Log-likelihood ratio that the higher of ordered classes are the more frequent inside: a candidate's ``counts`` against all of ``totals``.

    Under the alternative, the share of a class that lies inside does not fall from class to class; neighbours that
    break this are pooled until none does.
    """
    blocks: list[list[float]] = []
    for c, t in zip(counts, totals):
        blocks.append([c, t])
        while len(blocks) > 1 and blocks[-2][0] * blocks[-1][1] > blocks[-1][0] * blocks[-2][1]:
            c1, t1 = blocks.pop()
            blocks[-1][0] += c1
            blocks[-1][1] += t1
    part = lambda a, b: a * math.log(a / b) if a > 0 else 0.0
    c0, t0 = sum(counts), sum(totals)
    free = sum(part(c, t) + part(t - c, t) for c, t in blocks)
    return max(0.0, free - part(c0, t0) - part(t0 - c0, t0))


@pandas_udf(DoubleType())
def ordered_scan(counts: pd.Series, totals: pd.Series) -> pd.Series:
    """``ordered_llr`` of arrays of counts, in batches."""
    return pd.Series([ordered_llr(list(map(int, c)), list(map(int, t))) for c, t in zip(counts, totals)])


@udtf(returnType=StructType().add("cid", IntegerType()).add("cx", LongType()).add("cy", LongType()))
class GridCenters:
    def eval(self, side: int):
        for i in range(side):
            for j in range(side):
                yield i * side + j, i * (10_000 // side), j * (10_000 // side)


@udtf(returnType=StructType().add("size", LongType()).add("r", DoubleType()))
class ExactLevels:
    """Exact reference levels for sizes 2 to n of given type totals."""

    def eval(self, totals: list, n: int, permille: int):
        from mixscan.operators.calibrate import exact_level

        for size in range(2, n + 1):
            yield size, exact_level(list(totals), size, permille)


@udtf(returnType=StructType().add("size", LongType()).add("theta", LongType()).add("simpson", DoubleType()))
class EnumeratePrefixes:
    """Simpson mixture of every prefix of a table of types in order; partition the table by centre and order it by distance."""

    def __init__(self) -> None:
        self.held: dict[str, int] = {}
        self.n = self.theta = 0

    def eval(self, row):
        kind = row["type"]
        before = self.held.get(kind, 0)
        self.held[kind], self.n, self.theta = before + 1, self.n + 1, self.theta + 2 * before
        yield self.n, self.theta, 1.0 - self.theta / (self.n * (self.n - 1)) if self.n > 1 else 1.0


def register(spark: SparkSession) -> None:
    """simpson, entropy and mnss_llr as SQL functions over counts, and the Python ones above."""
    n = _XLOGX.format
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION simpson(c ARRAY<BIGINT>) RETURNS DOUBLE RETURN if({_TOTAL} > 1, 1 - aggregate(c, 0L, (s, n) -> s + n * (n - 1)) / ({_TOTAL} * ({_TOTAL} - 1)), 1.0D)")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION entropy(c ARRAY<BIGINT>) RETURNS DOUBLE RETURN if({_TOTAL} > 0, ln({_TOTAL}) - {n('c')} / {_TOTAL}, 0.0D)")
    outside, t = "zip_with(t, c, (x, y) -> x - y)", _TOTAL.replace("(c,", "({0},").format
    part = lambda a: f"({n(a)} - if({t(a)} > 0, {t(a)} * ln({t(a)}), 0.0D))"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION mnss_llr(c ARRAY<BIGINT>, t ARRAY<BIGINT>) RETURNS DOUBLE RETURN {part('c')} + {part(outside)} - {part('t')}")
    spark.udf.register("mixture_of", mixture_of)
    spark.udf.register("ordered_scan", ordered_scan)
    spark.udtf.register("grid_centers", GridCenters)
    spark.udtf.register("exact_levels", ExactLevels)
    spark.udtf.register("enumerate_prefixes", EnumeratePrefixes)
