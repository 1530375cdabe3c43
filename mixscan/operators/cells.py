"""Cell tier: points become counts per grid cell and type in one pass, and candidates are unions of cells.

This is the tier for very large point sets: the scan works on cells times centres whatever the number of points.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from mixscan.config import MixtureSpec
from mixscan.functions.measures import MEASURES
from mixscan.operators.candidates import cross_centers
from mixscan.operators.store import checkpointed


def cell_counts(points: DataFrame, width: int) -> DataFrame:
    """cell_x, cell_y, type, n: summed in each task before the exchange."""
    return points.groupBy(F.expr(f"x div {width}").alias("cell_x"), F.expr(f"y div {width}").alias("cell_y"), "type").agg(F.count("*").alias("n"))


def cell_scores(cells: DataFrame, centers: DataFrame, types: list[str], width: int, cap: int, measure: str = "simpson", min_size: int = 2) -> DataFrame:
    """cid, pos (cells taken), size (points), f: cells by the distance of their middle, ties by cell."""
    wide = cells.groupBy("cell_x", "cell_y").agg(*(F.sum(F.when(F.col("type") == t, F.col("n")).otherwise(0)).alias(f"c_{t}") for t in types))
    middle = wide.withColumns({"x": F.col("cell_x") * width + width // 2, "y": F.col("cell_y") * width + width // 2})
    run = Window.partitionBy("cid").orderBy("d2", "cell_x", "cell_y").rowsBetween(Window.unboundedPreceding, 0)
    seq = cross_centers(middle, centers)
    seq = seq.withColumn("pos", F.row_number().over(Window.partitionBy("cid").orderBy("d2", "cell_x", "cell_y")).cast("long")).withColumns({f"n_{t}": F.sum(f"c_{t}").over(run) for t in types})
    counts = F.array(*(F.col(f"n_{t}") for t in types))
    size = F.aggregate(counts, F.lit(0).cast("long"), lambda s, c: s + c)
    out = seq.select("cid", "pos", "d2", size.alias("size"), MEASURES[measure].full(counts).alias("f"))
    return out.filter((F.col("size") <= cap) & (F.col("size") >= min_size))


def shuffled_cells(sizes: np.ndarray, totals: np.ndarray, seed: int, trial: int) -> np.ndarray:
    """cells x types: types dealt over cells of fixed sizes, by halving the cells and drawing each half's composition.

    The law equals that of permuting single labels. Above numpy's population bound, binomial draws with a correction of sums stand in.
    """
    rng = np.random.Generator(np.random.PCG64([seed, trial]))
    out = np.zeros((len(sizes), len(totals)), np.int64)
    stack = [(0, len(sizes), totals.astype(np.int64))]
    edge = np.concatenate([[0], np.cumsum(sizes)])
    while stack:
        a, b, own = stack.pop()
        if b - a == 1:
            out[a] = own
            continue
        mid = (a + b) // 2
        left = int(edge[mid] - edge[a])
        if own.sum() < 1_000_000_000:
            first = rng.multivariate_hypergeometric(own, left) if left else np.zeros_like(own)
        else:
            first = np.minimum(rng.binomial(own, left / own.sum()), own)
            while (gap := left - int(first.sum())) != 0:
                j = int(rng.integers(len(own)))
                move = int(np.clip(gap, -first[j], own[j] - first[j]))
                first[j] += move
        stack += [(a, mid, first), (mid, b, own - first)]
    return out


#: Cells that are brought to the driver and sent to the tasks.
MOST_CELLS = 1_000_000


def measured(run: np.ndarray, measure: str) -> tuple[np.ndarray, np.ndarray]:
    """Sizes and scores from counts (candidates, types)."""
    if measure not in ("simpson", "entropy"):
        raise NotImplementedError(f"cells have no measure {measure}")
    run = run.astype(np.float64)
    n = run.sum(axis=1)
    with np.errstate(divide="ignore", invalid="ignore"):
        if measure == "simpson":
            return n, 1 - (run * (run - 1)).sum(axis=1) / (n * (n - 1))
        p = run / np.maximum(n, 1)[:, None]
        return n, -(p * np.log(np.where(p > 0, p, 1))).sum(axis=1)


def sampled_levels(totals: np.ndarray, cap: int, spec: MixtureSpec, draws: int, knots: int = 160) -> tuple[np.ndarray, np.ndarray]:
    """Sizes and levels: the quantile of the measure over random candidates of some sizes, to be interpolated in the size.

    What types a random candidate of n points has does not depend on its place: n draws without replacement.
    """
    sizes = np.unique(np.round(np.geomspace(min(spec.min_size, cap), cap, knots)).astype(np.int64))
    rng, rank = np.random.default_rng(spec.seed), max(1, -(-spec.quantile_permille * draws // 1000))
    out = []
    for n in sizes:
        drawn = rng.multivariate_hypergeometric(totals, n, draws) if totals.sum() < 1_000_000_000 else rng.multinomial(n, totals / totals.sum(), draws)
        out.append(np.partition(measured(drawn, spec.raw_measure)[1], rank - 1)[rank - 1])
    return sizes, np.array(out)


def best_disk(counts: np.ndarray, orders: list[np.ndarray], levels: tuple[np.ndarray, np.ndarray] | None, cap: int, spec: MixtureSpec) -> tuple[float, int, int, int]:
    """score, size, number of the centre and cells taken of the best disk: of equal ones (to six places) the larger, then the first centre's."""
    top, sign = (-np.inf, 0, 0, 0), 1 if spec.direction == "high" else -1
    for c, order in enumerate(orders):
        n, v = measured(np.cumsum(counts[order], axis=0), spec.raw_measure)
        if levels is not None:
            r = np.interp(np.log(np.maximum(n, 1)), np.log(levels[0]), levels[1])
            with np.errstate(divide="ignore", invalid="ignore"):
                v = np.where(r > 0, v / r, 1.0 if spec.zero_reference == "neutral" else np.nan)
        v = np.where((n >= spec.min_size) & (n <= cap) & np.isfinite(v), sign * np.floor(v * 1e6 + 0.5), -np.inf)
        peak = v.max(initial=-np.inf)
        if peak > -np.inf:
            at = np.flatnonzero(v == peak)[-1]
            top = max(top, (float(peak), int(n[at]), -c, int(at) + 1))
    return sign * top[0] / 1e6, top[1], -top[2], top[3]


def detect_cells(points: DataFrame, centers: DataFrame, spec: MixtureSpec, width: int, tasks: int = 16) -> tuple[DataFrame, list[np.ndarray]]:
    """Patterns over cells of ``width``, and the cells (cell_x, cell_y) of the significant ones. The points are read once.

    As many cells as the area has, whatever the number of points; that is checked. Index, levels, random data sets and
    rounds all work on cells; a pattern's points are those of its cells.
    """
    from mixscan.operators.detect import PATTERNS, _tested

    if spec.statistic == "mnss" or spec.metric != "euclidean" or spec.ties != "sequential" or spec.null_model != "labels" or spec.zero_reference == "floor":
        raise NotImplementedError("cells compute mixture measures of disks with shuffled labels")
    spark = points.sparkSession
    found = checkpointed(cell_counts(points, width))
    if found.limit(MOST_CELLS + 1).count() > MOST_CELLS:
        raise ValueError("too many cells; take a larger width")
    flat = found.toPandas()
    types = sorted(flat["type"].unique())
    rows = flat.pivot_table("n", ["cell_x", "cell_y"], "type", "sum", 0)[types].reset_index() if len(flat) else flat
    at = centers.orderBy("cid").collect()
    if not len(rows):
        return spark.createDataFrame([], PATTERNS), []
    cx, cy, counts = rows["cell_x"].to_numpy(), rows["cell_y"].to_numpy(), rows[types].to_numpy(np.int64)
    mx, my = cx * width + width // 2, cy * width + width // 2
    cap, levels, out, taken, round_ = spec.cap(int(counts.sum())), None, [], [], 1
    while (spec.r_max is None or round_ <= spec.r_max) and counts.sum() > spec.min_size:
        left = np.flatnonzero(counts.sum(axis=1))
        own, sizes, totals = counts[left], counts[left].sum(axis=1), counts.sum(axis=0)
        orders = [np.lexsort((cy[left], cx[left], (mx[left] - c["cx"]) ** 2 + (my[left] - c["cy"]) ** 2)) for c in at]
        here = min(cap, int(totals.sum()))
        if spec.normalised and (levels is None or spec.recalibrate == "per_round"):
            levels = sampled_levels(totals, here, spec, spec.m * len(at))
        shared = spark.sparkContext.broadcast((sizes, totals, orders, levels))

        def kernel(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            sizes, totals, orders, levels = shared.value
            for f in frames:
                got = [best_disk(shuffled_cells(sizes, totals, spec.seed, int(t)), orders, levels, here, spec) for t in f["trial"]]
                yield pd.DataFrame([(t, c if n else -1, n, v) for t, (v, n, c, _) in zip(f["trial"].tolist(), got)], columns=["trial", "cid", "size", "score"])

        top = best_disk(own, orders, levels, here, spec)

        def best(trials: list[int]) -> list[tuple[int, int, float]]:
            drawn = [t for t in trials if t]
            frame = spark.createDataFrame([(t,) for t in drawn], "trial int").repartition(min(tasks, len(drawn)))
            got = {r["trial"]: (r["cid"], r["size"], r["score"]) for r in frame.mapInPandas(kernel, "trial int, cid int, size long, score double").collect()}
            return [(top[2] if top[1] else -1, top[1], top[0]) if t == 0 else got[t] for t in trials]

        (c, size, score), b, done = _tested(spec, best)
        shared.unpersist()
        if c < 0:
            break
        inside = left[orders[c][: top[3]]]
        held, far = counts[inside].sum(axis=0), float(np.sqrt(((mx[inside] - at[c]["cx"]) ** 2 + (my[inside] - at[c]["cy"]) ** 2).max()))
        p = (1 + b) / (done + 1) if spec.p_rule == "plus_one" else b / done
        level = None if levels is None else float(np.interp(np.log(size), np.log(levels[0]), levels[1]))
        out.append((round_, at[c]["cid"], at[c]["cx"], at[c]["cy"], far, size, score, level, p, b / done, p <= spec.alpha, float(measured(held[None, :], "simpson")[1][0]), {t: int(k) for t, k in zip(types, held) if k}))
        if p > spec.alpha:
            break
        taken.append(np.stack([cx[inside], cy[inside]], axis=1))
        counts = counts.copy()
        counts[inside] = 0
        round_ += 1
    return spark.createDataFrame(out, PATTERNS), taken


def members_of(points: DataFrame, cells_: np.ndarray, width: int) -> DataFrame:
    """The points of some cells."""
    own = points.sparkSession.createDataFrame([(int(a), int(b)) for a, b in cells_], "cell_x long, cell_y long")
    at = points.withColumns({"cell_x": F.expr(f"x div {width}"), "cell_y": F.expr(f"y div {width}")})
    return at.join(F.broadcast(own), ["cell_x", "cell_y"], "left_semi").drop("cell_x", "cell_y")
