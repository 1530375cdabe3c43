"""The registered queries of the scan engine: one per method, variant, baseline, measure and workload."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from mixscan.config import MixtureSpec
from mixscan.functions.measures import e6, entropy, mnss_llr, simpson, simpson_from_theta
from mixscan.functions import udfs
from mixscan.operators import calibrate, candidates, cells, detect, randomize, reduce, relational, score, significance
from mixscan.operators.store import checkpointed
from mixscan.plans import measures, workloads
from mixscan.sources import points as src
from mixscan.streaming import mixtures

GRID = 5
#: Settings of the queries that have SQL: few trials, as SQL carries each in rows.
SPEC = MixtureSpec(beta_permille=900, alpha=0.1, min_size=30, m=3, M=9)
LAM, GAMMA = 3, 0.5
CELL = 500

# The worked example's candidates, as counts of three types, and the type totals.
EXAMPLE = {"C1": (6, 5, 5), "C2": (1, 1, 1), "C3": (1, 15, 0), "C4": (0, 0, 16), "C5": (16, 0, 0)}
EXAMPLE_TOTALS = (78, 21, 21)


class Docs:
    """Documents as points, their sequences, and what most queries need of them."""

    def __init__(self, spark: SparkSession, sf_dir: str, name: str = "documents", grid: int = GRID) -> None:
        self.spark = spark
        self.points = checkpointed(src.FIXTURES[name](spark, sf_dir))
        self.n = self.points.count()
        self.cap = SPEC.cap(self.n)
        self.centers = candidates.grid_centers(spark, grid)

    def seq(self, cap: bool = True, **kw) -> DataFrame:
        return candidates.build_sequences(self.points, self.centers, self.cap if cap else None, **kw)

    def types(self) -> list[str]:
        return sorted(r["type"] for r in self.points.select("type").distinct().collect())

    def totals(self) -> list[int]:
        return [r["n"] for r in self.points.groupBy("type").agg(F.count("*").alias("n")).orderBy("type").collect()]

    def reference(self, spec: MixtureSpec = SPEC) -> DataFrame:
        return calibrate.reference_levels(self.seq(), self.points, spec)

    def best(self, spec: MixtureSpec = SPEC) -> DataFrame:
        return significance.observed_best(self.seq(), self.reference(spec) if spec.normalised else None, spec, self.types(), self.totals())

    def maxima(self, spec: MixtureSpec = SPEC) -> DataFrame:
        return significance.null_maxima(self.seq(), self.points, self.reference(spec) if spec.normalised else None, spec, self.types(), spec.m + 1, spec.M, self.totals())


def point_set(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return src.FIXTURES[name](spark, sf_dir)


def type_domain(spark: SparkSession, sf_dir: str) -> DataFrame:
    return src.type_domain(src.orders(spark, sf_dir))


def centers_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The lattice of centres over the orders' own extent (customer and day numbers)."""
    at = F.expr("cast(floor(unix_seconds(cast(o_orderdate as timestamp)) / 86400) as bigint)")
    p = src.load(spark, sf_dir, "orders").select(F.col("o_custkey").alias("x"), at.alias("y"))
    return candidates.fitted_centers(p, GRID)


def seq_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Docs(spark, sf_dir).seq().select("cid", "pos", "pid", "d2")


def seq_chebyshev(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Docs(spark, sf_dir, "part").seq(metric="chebyshev").select("cid", "pos", "pid", F.col("d2").alias("d"))


def seq_closed_ties(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Docs(spark, sf_dir, "part").seq(ties="closed").filter("rim").select("cid", F.col("pos").alias("size"), "d2")


def range_enumeration_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The plain range query over all suppliers: N is small by nature."""
    s, n, r = (src.load(spark, sf_dir, t) for t in ("supplier", "nation", "region"))
    p = s.join(F.broadcast(n), s["s_nationkey"] == n["n_nationkey"]).join(F.broadcast(r), F.col("n_regionkey") == r["r_regionkey"])
    p = src._ranked_points(p, F.col("s_suppkey"), F.col("r_name"), F.col("s_acctbal"), F.col("s_nationkey") * 400 + 200, ("y",))
    return candidates.enumerate_by_range(p, candidates.grid_centers(spark, GRID))


def prefix_counts_wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = Docs(spark, sf_dir)
    return score.prefix_counts(d.seq(), ["de", "en", "es", "fr"]).select("cid", "pos", "n_de", "n_en", "n_es", "n_fr")


def prefix_counts_long(spark: SparkSession, sf_dir: str) -> DataFrame:
    wide = prefix_counts_wide(spark, sf_dir)
    return relational.unpivot_types(wide, ["cid", "pos"], ["n_de", "n_en", "n_es", "n_fr"])


def table1_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The orders of each priority as a candidate, scored by their statuses against those of all orders."""
    held = src.load(spark, sf_dir, "orders").groupBy(F.col("o_orderpriority").alias("cand"), F.col("o_orderstatus").alias("type")).agg(F.count("*").alias("n"))
    per = held.groupBy("cand").pivot("type", ["F", "O", "P"]).agg(F.sum("n")).na.fill(0)
    totals = per.agg(*(F.sum(t).alias(f"all_{t}") for t in "FOP"))
    # one row of totals
    rows = per.crossJoin(F.broadcast(totals)).select("cand", F.array(*"FOP").alias("counts"), F.array(*(f"all_{t}" for t in "FOP")).alias("totals"))
    return example_scores(rows, F.col("totals"))


def example_scores(rows: DataFrame, totals: Column) -> DataFrame:
    return rows.select("cand", e6(mnss_llr(F.col("counts"), totals)).alias("mnss_e6"), e6(simpson(F.col("counts"))).alias("si_e6"), e6(entropy(F.col("counts"))).alias("se_e6"))


def measure_full(measure: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    d = Docs(spark, sf_dir)
    full = score.score_full(d.seq(), d.types(), measure).filter(F.col("size") >= 2)
    return full.select("cid", "size", F.col("f").cast("long").alias("n_types") if measure == "richness" else e6(F.col("f")).alias("f_e6"))


def mnss_full(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = Docs(spark, sf_dir)
    return score.score_full(d.seq(), d.types(), totals=d.totals()).select("cid", "size", e6(F.col("f")).alias("llr_e6"))


def simpson_incremental(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score.score_incremental(Docs(spark, sf_dir).seq(), "simpson").select("cid", "size", "theta")


def entropy_incremental(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score.score_incremental(Docs(spark, sf_dir).seq(), "entropy").select("cid", "size", e6(F.col("f")).alias("f_e6"))


def simpson_blocked(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = Docs(spark, sf_dir)
    return score.score_blocked(d.points, d.centers, d.cap).select("cid", "size", "theta")


def full_vs_incremental_diff(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = Docs(spark, sf_dir)
    seq = d.seq()
    a = score.score_full(seq, d.types()).filter("size >= 2").select("cid", "size", e6(F.col("f")).alias("a"))
    b = score.score_incremental(seq).select("cid", "size", e6(F.col("f")).alias("b"))
    met = a.join(b, ["cid", "size"], "full_outer")
    return met.agg(F.count("*").alias("n_rows"), F.count(F.when(~F.col("a").eqNullSafe(F.col("b")), 1)).alias("n_diff"), F.sum("a").alias("sum_full"), F.sum("b").alias("sum_incremental"))


def label_shuffle(spark: SparkSession, sf_dir: str) -> DataFrame:
    return randomize.shuffle_labels(src.documents(spark, sf_dir), 1, SPEC.m, SPEC.seed)


def label_shuffle_totals(spark: SparkSession, sf_dir: str) -> DataFrame:
    return label_shuffle(spark, sf_dir).groupBy("trial", "type").agg(F.count("*").alias("n"))


def reference(direction: str, measure: str, rule: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    spec = SPEC.with_(direction=direction, measure=measure, quantile_rule=rule, beta_permille=905 if rule == "whole_percent" else 900)
    return Docs(spark, sf_dir).reference(spec).select("size", "n_scores", e6(F.col("r")).alias("r_e6"))


def index_scores(direction: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    d, spec = Docs(spark, sf_dir), SPEC.with_(direction=direction)
    got = score.indexed(score.score_incremental(d.seq(), "simpson", spec.min_size), d.reference(spec))
    return got.select("cid", "size", e6(F.col("index")).alias("index_e6"))


def best(direction: str, statistic: str, name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    got = Docs(spark, sf_dir).best(SPEC.with_(direction=direction, statistic=statistic))
    return got.select("cid", "size", e6(F.col("score")).alias(name))


def null_maxima(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Docs(spark, sf_dir).maxima().select("trial", e6(F.col("score")).alias("index_e6"))


def p_value(direction: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    d, spec = Docs(spark, sf_dir), SPEC.with_(direction=direction)
    return significance.p_values(d.best(spec), d.maxima(spec), direction).select("b", "m", e6(F.col("p_value")).alias("p_value_e6"), e6(F.col("p_raw")).alias("p_raw_e6"))


def _reduced(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, list[DataFrame]]:
    d = Docs(spark, sf_dir)
    return reduce.score_reduced(d.seq(), d.reference(), d.cap, lam=LAM, gamma=GAMMA, min_size=SPEC.min_size)


def heuristic_stage1_survivors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _reduced(spark, sf_dir)[1][0].select("cid", e6(F.col("index")).alias("best_e6"))


def heuristic_best(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _reduced(spark, sf_dir)[0].select("cid", "size", e6(F.col("index")).alias("index_e6"))


def space_share(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of all candidates that the reduction scores on the orders of each nation: whole sequences and positions, as it takes them."""
    o, c = src.load(spark, sf_dir, "orders").select("o_custkey"), src.load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    sizes = o.join(c, o["o_custkey"] == c["c_custkey"]).groupBy(F.col("c_nationkey").cast("long").alias("nation")).agg(F.expr("count(*) div 2").alias("cap")).filter("cap > 0")
    grid = spark.createDataFrame([(lam, g) for lam in (10, 20) for g in (50, 75)], "lam int, gamma_percent int")
    left = F.expr(f"aggregate(sequence(1, lam), struct({GRID * GRID}L AS n, 0L AS seen), (s, k) -> struct((s.n * gamma_percent + 99) div 100 AS n, s.seen + s.n * greatest(least(step, cap - (k - 1) * step), 0L) AS seen), s -> s.seen)")
    return sizes.crossJoin(F.broadcast(grid)).withColumn("step", F.expr("(cap + lam - 1) div lam")).select("nation", "cap", "lam", "gamma_percent", e6(left / (F.col("cap") * (GRID * GRID))).alias("share_e6"))


def detect_rounds(n: int, spark: SparkSession, sf_dir: str) -> DataFrame:
    """The best candidate of round n, with the points of earlier rounds' best candidates gone and the first reference."""
    d = Docs(spark, sf_dir)
    ref, rest = d.reference(), d.points
    for k in range(1, n + 1):
        seq = candidates.build_sequences(rest, d.centers, d.cap)
        top = significance.observed_best(seq, ref, SPEC, d.types())
        if k < n:
            at = top.select(F.col("cid").alias("c"), F.col("size").alias("s"))
            gone = seq.join(F.broadcast(at), (F.col("cid") == F.col("c")) & (F.col("pos") <= F.col("s"))).select("pid")
            rest = detect.remove_members(rest, gone)
    return top.select(F.lit(n).alias("round"), "cid", "size", e6(F.col("score")).alias("index_e6"))


def _members(direction: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    d = Docs(spark, sf_dir)
    top = F.broadcast(d.best(SPEC.with_(direction=direction)).select(F.col("cid").alias("c"), "size"))
    return d.seq().join(top, (F.col("cid") == F.col("c")) & (F.col("pos") <= F.col("size"))).select("pid")


def pattern_members(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _members("low", spark, sf_dir)


def pattern_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.overlap(_members("high", spark, sf_dir), _members("low", spark, sf_dir))


PLANTED = MixtureSpec(beta_permille=900, alpha=0.05, min_size=30, m=5, M=39)


def detect_planted(spark: SparkSession, sf_dir: str) -> DataFrame:
    got, _, _ = detect.detect_arrays(spark, src.planted_orders(spark, sf_dir), candidates.grid_centers(spark, 10), PLANTED)
    return got


def f1_planted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Accuracy of the detection on the planted orders: its points against both targets'."""
    p = checkpointed(src.planted_orders(spark, sf_dir))
    _, found, _ = detect.detect_arrays(spark, p.drop("region"), candidates.grid_centers(spark, 10), PLANTED)
    hit = spark.createDataFrame(pa.table({"pid": np.concatenate([np.empty(0, np.int64), *found])}))
    return measures.point_f1(hit, p.filter("region < 2").select("pid")).select("tp", "fp", "fn", e6(F.col("f1")).alias("f1_e6"))


def f1_of_a_disk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The measure itself, on a disk of 1500 about the first target's centre."""
    p = src.planted_orders(spark, sf_dir)
    near = p.filter((F.col("x") - 2000) * (F.col("x") - 2000) + (F.col("y") - 8000) * (F.col("y") - 8000) <= 1500 * 1500)
    return measures.point_f1(near.select("pid"), p.filter("region < 2").select("pid")).select("tp", "fp", "fn", e6(F.col("f1")).alias("f1_e6"))


def detect_tier(algorithm: str, spark: SparkSession, sf_dir: str, spec: MixtureSpec | None = None, side: int | None = None) -> DataFrame:
    """The planted orders by the tiers for large point sets. Blocks without settings are a trial of one round; the registered query has all that detect_planted has."""
    p = src.planted_orders(spark, sf_dir).drop("region")
    spec = spec or (PLANTED.with_(M=19) if algorithm == "cells" else PLANTED.with_(M=4, m=2, alpha=0.2, r_max=1))
    return detect.detect(p, candidates.grid_centers(spark, side or (10 if algorithm == "cells" else 4)), spec.with_(algorithm=algorithm), 250)


def ordered_best(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The candidate in which the higher of the customers' ordered classes (balance quarters) are most over-represented."""
    p = src.customers(spark, sf_dir)
    quarter = p.withColumn("type", F.least(F.floor(F.col("x") / 2500), F.lit(3)).cast("string"))
    moved = checkpointed(quarter.withColumn("x", F.pmod(F.xxhash64("pid"), F.lit(10_000))))
    totals = {r["type"]: r["n"] for r in moved.groupBy("type").agg(F.count("*").alias("n")).collect()}
    types = sorted(totals)
    seq = candidates.build_sequences(moved, candidates.grid_centers(spark, GRID), SPEC.cap(moved.count()))
    counts = score.prefix_counts(seq, types).filter(F.col("pos") >= SPEC.min_size)
    value = udfs.ordered_scan(score.counts_array(types), F.array(*(F.lit(totals[t]).cast("long") for t in types)))
    return score.best_candidate(counts.select("cid", F.col("pos").alias("size"), value.alias("llr")), "llr").select("cid", "size", e6(F.col("llr")).alias("llr_e6"))


def sql_surface(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The measures as SQL functions, in a query that is SQL text."""
    udfs.register(spark)
    return spark.sql(
        """
        SELECT user_id, cast(sum(n) AS BIGINT) AS n, cast(floor(simpson(collect_list(n)) * 1000000 + 0.5) AS BIGINT) AS simpson_e6
        FROM (SELECT user_id, event_type, count(*) AS n FROM {events} GROUP BY user_id, event_type) GROUP BY user_id
        """,
        events=src.load(spark, sf_dir, "events"),
    )


def squeeze_spread(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = Docs(spark, sf_dir, "part")
    types = d.types()
    counts = score.prefix_counts(d.seq(cap=False), types).select("cid", "pos", *(F.col(f"n_{t}").alias(t) for t in types))
    got = measures.composition_spread(relational.unpivot_types(counts, ["cid", "pos"], types))
    return got.select("size", "type", e6(F.col("min_share")).alias("min_e6"), e6(F.col("max_share")).alias("max_e6"), F.col("n_seq").alias("n"))


def composition_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.pivot_types(_segments(spark, sf_dir).withColumn("type", F.col("segment")), "region", workloads.SEGMENTS)


def _segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    c, n, r = (src.load(spark, sf_dir, t) for t in ("customer", "nation", "region"))
    return relational.join_dimension(relational.join_dimension(c, n, c["c_nationkey"] == n["n_nationkey"]), r, F.col("n_regionkey") == r["r_regionkey"]).select(F.col("r_name").alias("region"), F.col("n_name").alias("nation"), F.col("c_mktsegment").alias("segment"))


def composition(kind: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    d = _segments(spark, sf_dir)
    if kind == "rollup":
        return relational.rollup_types(d, ["region", "nation", "segment"])
    if kind == "cube":
        return relational.cube_types(d, ["region", "segment"])
    return relational.grouping_sets_types(d, ["region", "segment"], [["region", "segment"], ["segment"], []])


def cells_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cells.cell_counts(src.line_items(spark, sf_dir), CELL)


def cells_best(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = src.line_items(spark, sf_dir)
    got = cells.cell_scores(cells.cell_counts(p, CELL), candidates.grid_centers(spark, GRID), ["A", "N", "R"], CELL, SPEC.cap(p.count()), min_size=SPEC.min_size)
    return score.best_candidate(got, "f", "high").select("cid", "size", e6(F.col("f")).alias("f_e6"))


def ring_candidates(spark: SparkSession, sf_dir: str) -> DataFrame:
    types = ["de", "en", "es", "fr"]
    rings = candidates.ring_candidates(prefix_counts_wide(spark, sf_dir), [50, 100], types)
    n = F.col("outer") - F.col("inner")
    theta = sum((F.col(f"n_{t}") * (F.col(f"n_{t}") - 1) for t in types), F.lit(0))
    return rings.filter(n >= SPEC.min_size).select("cid", "inner", "outer", e6(simpson_from_theta(theta, n)).alias("f_e6"))


def _seconds(ts: str) -> Column:
    return F.unix_seconds(F.col(ts).cast("timestamp"))


def asof_label(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The status of a customer's latest order at each event: users are taken for customers, orders for the event's year."""
    e = src.load(spark, sf_dir, "events").select("event_id", F.col("user_id").alias("key"), _seconds("ts").alias("ts"))
    o = src.load(spark, sf_dir, "orders").select(F.col("o_custkey").alias("key"), (_seconds("o_orderdate") % 2_592_000 + workloads.EPOCH).alias("at"), F.col("o_orderstatus").alias("type"), "o_orderkey")
    return relational.asof_join(e, o, "key", "ts", "at", "type", "o_orderkey").select("event_id", "type")


def interval_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of a user's events within an hour, by their types."""
    e = src.load(spark, sf_dir, "events").select("user_id", _seconds("ts").alias("ts"), "event_type", "event_id")
    a, b = e.select("user_id", F.col("ts").alias("ta"), F.col("event_type").alias("first"), F.col("event_id").alias("ia")), e.select("user_id", F.col("ts").alias("tb"), F.col("event_type").alias("second"), F.col("event_id").alias("ib"))
    met = relational.interval_join(a, b, "user_id", "ta", "tb", 0, 3600, 3600).filter("ia <> ib")
    return met.groupBy("first", "second").agg(F.count("*").alias("n_pairs"))


def mixture_by_hour(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixtures.folded(mixtures.counted(src.load(spark, sf_dir, "events"), mixtures.tumbling()))


def mixture_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixtures.folded(mixtures.counted(src.load(spark, sf_dir, "events"), mixtures.sliding()))


def mixture_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixtures.sessions(src.load(spark, sf_dir, "events"))


def stream_equals_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    stream = mixtures.event_stream(spark, f"{sf_dir}/events.parquet")
    return mixtures.as_batch(mixtures.drained(mixtures.counted(stream, mixtures.tumbling(), late="10 minutes")))


def embedding_ball_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Number of labels among the nearest half of the vectors to each of the first vectors, by size."""
    e = src.load(spark, sf_dir, "embeddings")
    n, origins = e.count(), e.filter(F.col("vec_id") < GRID).select(F.col("vec_id").cast("int").alias("cid"), F.col("embedding").alias("at"))
    gap = F.aggregate(F.zip_with("embedding", "at", lambda a, b: (a.cast("double") - b.cast("double")) * (a.cast("double") - b.cast("double"))), F.lit(0.0), lambda s, d: s + d)
    near = e.crossJoin(F.broadcast(origins)).select("cid", F.col("vec_id").alias("pid"), F.col("label").cast("string").alias("type"), F.round(gap, 6).alias("d2"))
    seq = near.withColumn("pos", F.row_number().over(Window.partitionBy("cid").orderBy("d2", "pid")).cast("long")).filter(F.col("pos") <= n // 2)
    return score.score_incremental(seq, "richness", 1).select("cid", "size", F.col("theta").cast("long").alias("n_types"))


def _grouped_simpson(df: DataFrame, key: str, type_: str) -> DataFrame:
    per = df.groupBy(key, type_).agg(F.count("*").alias("c"))
    by = per.groupBy(key).agg(F.sum("c").alias("n"), F.sum(F.col("c") * (F.col("c") - 1)).alias("theta"))
    return by.select(key, "n", e6(F.when(F.col("n") > 1, simpson_from_theta(F.col("theta"), F.col("n"))).otherwise(1.0)).alias("simpson_e6"))


def json_type_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = src.load(spark, sf_dir, "events").withColumn("k", F.get_json_object("props", "$.k"))
    return _grouped_simpson(e, "k", "event_type")


def url_host_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    return src.load(spark, sf_dir, "pages").groupBy(F.regexp_extract("url", "^([a-z]+)://", 1).alias("scheme")).agg(F.count("*").alias("n"))


def conversation_role_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    return src.load(spark, sf_dir, "conversations").groupBy("role", "turn").agg(F.count("*").alias("n"))


def label_pair_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    d, lab = src.load(spark, sf_dir, "documents").select("doc_id", "lang"), src.load(spark, sf_dir, "labels")
    return _grouped_simpson(d.join(lab, "doc_id").withColumn("pair", F.concat(F.col("quality").cast("string"), F.col("toxic").cast("string"))), "lang", "pair")


def supplier_region_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    s, n, r = (src.load(spark, sf_dir, t) for t in ("supplier", "nation", "region"))
    return s.join(F.broadcast(n), s["s_nationkey"] == n["n_nationkey"]).join(F.broadcast(r), F.col("n_regionkey") == r["r_regionkey"]).groupBy("r_name").agg(F.count("*").alias("n"))


def benchmark_length_buckets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quarters of the items by length: the rank is dealt out evenly, the first quarters taking what is over."""
    b = src.load(spark, sf_dir, "benchmark").select("item_id", F.length("text").alias("len"))
    n = b.count()
    each, over = divmod(n, 4)
    r = src.global_rank(b, F.col("len"), F.col("item_id"), "rank")
    bucket = F.when(F.col("rank") < over * (each + 1), F.expr(f"rank div {each + 1}")).otherwise(F.expr(f"(rank - {over * (each + 1)}) div {max(each, 1)} + {over}"))
    return r.groupBy((bucket + 1).alias("bucket")).agg(F.count("*").alias("n"), F.min("len").cast("long").alias("min_len"), F.max("len").cast("long").alias("max_len"))


def sampled_centers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return candidates.sampled_centers(src.documents(spark, sf_dir), 25)


def exact_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact reference levels of small candidates among all lines, by their return flags."""
    totals = [r["n"] for r in src.load(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.count("*").alias("n")).orderBy("l_returnflag").collect()]
    rows = [(n, calibrate.exact_level(totals, n, 900, m), m) for n in (3, 16) if n <= sum(totals) for m in ("simpson", "entropy")]
    return spark.createDataFrame(rows, "size int, r double, measure string").select("size", "measure", e6(F.col("r")).alias("r_e6"))


REGISTRY: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "points_documents": partial(point_set, "documents"), "points_customer": partial(point_set, "customer"), "points_part": partial(point_set, "part"),
    "points_orders_nation": partial(point_set, "orders_nation"), "points_events": partial(point_set, "events"), "points_planted": partial(point_set, "planted"),
    "type_domain": type_domain, "centers_grid": centers_grid, "sampled_centers": sampled_centers, "seq_documents": seq_documents, "seq_chebyshev": seq_chebyshev,
    "seq_closed_ties": seq_closed_ties, "range_enumeration_small": range_enumeration_small, "prefix_counts_wide": prefix_counts_wide,
    "prefix_counts_long": prefix_counts_long, "table1_scores": table1_scores, "simpson_full": partial(measure_full, "simpson"),
    "entropy_full": partial(measure_full, "entropy"), "richness_prefix": partial(measure_full, "richness"), "mnss_full": mnss_full,
    "simpson_incremental": simpson_incremental, "entropy_incremental": entropy_incremental, "simpson_blocked": simpson_blocked,
    "full_vs_incremental_diff": full_vs_incremental_diff, "label_shuffle": label_shuffle, "label_shuffle_totals": label_shuffle_totals,
    "reference_high_simpson": partial(reference, "high", "simpson", "rank"), "reference_low_simpson": partial(reference, "low", "simpson", "rank"),
    "reference_high_entropy": partial(reference, "high", "entropy", "rank"), "reference_low_entropy": partial(reference, "low", "entropy", "rank"),
    "reference_whole_percent": partial(reference, "high", "simpson", "whole_percent"), "exact_levels": exact_levels,
    "index_high": partial(index_scores, "high"), "index_low": partial(index_scores, "low"),
    "best_candidate_high": partial(best, "high", "index", "index_e6"), "best_candidate_low": partial(best, "low", "index", "index_e6"),
    "mnss_best": partial(best, "high", "mnss", "score_e6"), "raw_simpson_best": partial(best, "high", "simpson", "score_e6"),
    "raw_entropy_best": partial(best, "high", "entropy", "score_e6"), "null_maxima": null_maxima,
    "p_value_high": partial(p_value, "high"), "p_value_low": partial(p_value, "low"),
    "heuristic_stage1_survivors": heuristic_stage1_survivors, "heuristic_best": heuristic_best, "space_share": space_share,
    "detect_round1": partial(detect_rounds, 1), "detect_round2": partial(detect_rounds, 2), "pattern_members": pattern_members, "pattern_overlap": pattern_overlap,
    "detect_planted": detect_planted, "f1_planted": f1_planted, "f1_of_a_disk": f1_of_a_disk, "detect_cells": partial(detect_tier, "cells"), "detect_blocked": partial(detect_tier, "blocked", spec=PLANTED, side=10),
    "ordered_best": ordered_best, "sql_surface": sql_surface, "squeeze_spread": squeeze_spread,
    "composition_pivot": composition_pivot, "composition_rollup": partial(composition, "rollup"), "composition_cube": partial(composition, "cube"),
    "composition_grouping_sets": partial(composition, "sets"), "cells_counts": cells_counts, "cells_best": cells_best, "ring_candidates": ring_candidates,
    "asof_label": asof_label, "interval_pairs": interval_pairs, "mixture_by_hour": mixture_by_hour, "mixture_sliding": mixture_sliding,
    "mixture_session": mixture_session, "stream_equals_batch": stream_equals_batch, "embedding_ball_mixture": embedding_ball_mixture,
    "json_type_mixture": json_type_mixture, "url_host_mixture": url_host_mixture, "conversation_role_mixture": conversation_role_mixture,
    "label_pair_mixture": label_pair_mixture, "supplier_region_mixture": supplier_region_mixture, "benchmark_length_buckets": benchmark_length_buckets,
    **workloads.QUERIES,
}
