"""Point sets: pid, x, y (whole numbers from 0 to 9999) and type."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from mixscan.operators.store import checkpointed

SIDE = 10_000


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_any(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """Parquet, ORC, JSON or CSV files; text formats need a schema."""
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def write_sequences(seq: DataFrame, path: str, by: tuple[str, ...] = ("cid",)) -> None:
    """Sorted sequences, so that later trials read them without sorting again."""
    seq.repartition(*by).sortWithinPartitions(*by, "pos").write.partitionBy(*by).parquet(path)


def write_bucketed(df: DataFrame, name: str, key: str, buckets: int) -> None:
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(name)


def drain(df: DataFrame) -> None:
    """Evaluates everything and keeps nothing."""
    df.write.format("noop").mode("overwrite").save()


def numbered(df: DataFrame, order: list[Column], name: str) -> DataFrame:
    """Adds the rank from 0 in ``order``, which must leave no ties: one range sort, written once, and an offset for each task.

    As many parts as the session shuffles to; a frequent value is dealt over several by what follows it in ``order``.
    """
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    place = F.monotonically_increasing_id()
    rows = checkpointed(df.repartitionByRange(parts, *order).sortWithinPartitions(*order).withColumn("_place", place))
    part = F.shiftright("_place", 33)
    counts = rows.groupBy(part.alias("_part")).agg(F.count("*").alias("_n"))
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    shift = counts.select("_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_shift"))
    inside = F.col("_place").bitwiseAND(F.lit((1 << 33) - 1))
    # as many rows as parts
    return rows.withColumn("_part", part).join(F.broadcast(shift), "_part").withColumn(name, inside + F.col("_shift")).drop("_place", "_part", "_shift")


def global_rank(df: DataFrame, value: Column, tie: Column, name: str) -> DataFrame:
    """Adds the rank (from 0) by value and tie."""
    return numbered(df, [value, tie], name)


def ranked_to(df: DataFrame, value: Column, tie: Column, name: str, n: int) -> DataFrame:
    """Adds a rank coordinate from 0 to 9999."""
    return global_rank(df, value, tie, "_rank").withColumn(name, F.expr(f"_rank * {SIDE} div {max(n, 1)}")).drop("_rank")


def project_points(df: DataFrame, id_expr: str, x_expr: str, y_expr: str, type_expr: str) -> DataFrame:
    """Point set from expressions; rows without a coordinate or type are left out (see quality_report)."""
    out = df.select(F.expr(id_expr).alias("pid"), F.expr(x_expr).cast("long").alias("x"), F.expr(y_expr).cast("long").alias("y"), F.expr(type_expr).cast("string").alias("type"))
    return out.dropna(subset=["x", "y", "type"])


def quality_report(df: DataFrame, x_expr: str, y_expr: str, type_expr: str) -> DataFrame:
    """n_rows and n_left_out of a projection."""
    bad = F.expr(x_expr).isNull() | F.expr(y_expr).isNull() | F.expr(type_expr).isNull()
    return df.agg(F.count("*").alias("n_rows"), F.count(F.when(bad, 1)).alias("n_left_out"))


def _ranked_points(df: DataFrame, pid: Column, type_: Column, x: Column | int, y: Column | int, exact: tuple[str, ...] = ()) -> DataFrame:
    """x and y are ranked by value unless named in ``exact``."""
    base = df.select(pid.cast("long").alias("pid"), type_.alias("type"), x.alias("_x"), y.alias("_y"))
    n = base.count()
    for name in ("x", "y"):
        base = base.withColumn(name, F.col(f"_{name}").cast("long")) if name in exact else ranked_to(base, F.col(f"_{name}"), F.col("pid"), name, n)
    return base.select("pid", F.col("x").cast("long").alias("x"), F.col("y").cast("long").alias("y"), "type")


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = load(spark, sf_dir, "documents").select("doc_id", "text", "lang", "n_chars")
    spaces = F.length("text") - F.length(F.replace("text", F.lit(" "), F.lit("")))
    share = F.coalesce(F.floor(spaces * 100000 / F.nullif(F.col("n_chars"), F.lit(0))), F.lit(0))
    return _ranked_points(d, F.col("doc_id"), F.col("lang"), F.col("n_chars"), share)


def customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = load(spark, sf_dir, "customer")
    return _ranked_points(d, F.col("c_custkey"), F.col("c_mktsegment"), F.col("c_acctbal"), F.col("c_nationkey") * 400 + 200, ("y",))


def parts(spark: SparkSession, sf_dir: str, by: str = "p_type") -> DataFrame:
    d = load(spark, sf_dir, "part")
    return _ranked_points(d, F.col("p_partkey"), F.col(by), F.col("p_retailprice"), F.col("p_size") * 199, ("y",))


def orders(spark: SparkSession, sf_dir: str, by: str = "n_name") -> DataFrame:
    o = load(spark, sf_dir, "orders")
    if by == "n_name":
        c, n = load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey"), load(spark, sf_dir, "nation").select("n_nationkey", "n_name")
        o = o.join(c, o["o_custkey"] == c["c_custkey"]).join(F.broadcast(n), F.col("c_nationkey") == n["n_nationkey"])
    return _ranked_points(o, F.col("o_orderkey"), F.col(by), F.col("o_totalprice"), F.unix_micros(F.col("o_orderdate").cast("timestamp")))


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events")
    return _ranked_points(e, F.col("event_id"), F.col("event_type"), F.unix_micros(F.col("ts").cast("timestamp")), F.col("value"))


def line_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order and line number repeat, so whole rows are numbered."""
    d = load(spark, sf_dir, "lineitem")
    d = numbered(d, [F.col("l_orderkey"), *(F.col(c) for c in d.columns if c != "l_orderkey")], "pid")
    return _ranked_points(d, F.col("pid"), F.col("l_returnflag"), F.col("l_extendedprice"), F.unix_micros(F.col("l_shipdate").cast("timestamp")))


# The planted scenarios' share cut points (per mille) by region; region 5 is the background.
SCENARIOS = {
    "kept": {0: (333, 666), 1: (333, 666), 2: (950, 975), 3: (750, 950), 4: (750, 800), 5: (850, 950)},
    "even_distractors": {0: (333, 666), 1: (333, 666), 2: (800, 900), 3: (100, 900), 4: (100, 200), 5: (700, 900)},
    "pure_distractors": {0: (333, 666), 1: (333, 666), 2: (900, 950), 3: (50, 950), 4: (50, 100), 5: (850, 950)},
    "very_pure": {0: (333, 666), 1: (333, 666), 2: (980, 990), 3: (10, 990), 4: (600, 980), 5: (900, 950)},
    "mixed_background": {0: (333, 666), 1: (333, 666), 2: (900, 950), 3: (100, 950), 4: (700, 950), 5: (800, 950)},
}
DISKS = {0: (2000, 8000), 1: (8000, 2000), 2: (2000, 2000), 3: (8000, 8000), 4: (5000, 5000)}
DISTRACTOR_RADIUS = 1500
#: Share of foreground and background rows kept (per mille) for the point density ratios.
DENSITY = {"30/70": (785, 1000), "35/65": (1000, 1000), "45/55": (1000, 667)}


def planted(ids: DataFrame, id_col: str, seed: int | str = 1, radius: int = 1500, density: str = "35/65", scenario: str = "kept", n: int | None = None) -> DataFrame:
    """pid, x, y, type and region: two evenly mixed target disks (regions 0 and 1), three others, and a background.

    seed: a number, or the name of a column of seeds, which is kept; then n counts for each of them.
    """
    several = isinstance(seed, str)
    own = [seed] if several else []
    h = F.md5(F.concat_ws("|", F.col(seed).cast("string") if several else F.lit(seed), F.col(id_col).cast("string")).cast("binary"))
    u = [F.conv(F.substring(h, 8 * i + 1, 8), 16, 10).cast("long") for i in range(4)]
    cell = lambda c, k: F.shiftright(c * k, 32)
    p = ids.select(*own, F.col(id_col).cast("long").alias("pid"), cell(u[0], SIDE).alias("x"), cell(u[1], SIDE).alias("y"), cell(u[2], 1000).alias("v"), cell(u[3], 1000).alias("w"))
    inside = lambda k, r: (F.col("x") - DISKS[k][0]) * (F.col("x") - DISKS[k][0]) + (F.col("y") - DISKS[k][1]) * (F.col("y") - DISKS[k][1]) <= r * r
    region = F.lit(5)
    for k in (4, 3, 2, 1, 0):
        region = F.when(inside(k, radius if k < 2 else DISTRACTOR_RADIUS), k).otherwise(region)
    p = p.withColumn("region", region)
    first, second = F.lit(0), F.lit(0)
    for k, (a, b) in SCENARIOS[scenario].items():
        first, second = F.when(F.col("region") == k, a).otherwise(first), F.when(F.col("region") == k, b).otherwise(second)
    fore, back = DENSITY[density]
    p = p.filter(F.col("w") < F.when(F.col("region") < 5, fore).otherwise(back))
    p = p.select(*own, "pid", "x", "y", F.when(F.col("v") < first, "a").when(F.col("v") < second, "b").otherwise("c").alias("type"), "region")
    if n is None:
        return p
    if several:
        return p.withColumn("_k", F.row_number().over(Window.partitionBy(seed).orderBy("pid"))).filter(F.col("_k") <= n).drop("_k")
    return p.orderBy("pid").limit(n)


def planted_orders(spark: SparkSession, sf_dir: str, **options) -> DataFrame:
    return planted(load(spark, sf_dir, "orders").select("o_orderkey"), "o_orderkey", **options)


def planted_lines(spark: SparkSession, sf_dir: str, n: int, **options) -> DataFrame:
    """The first n kept rows over the row numbers of lineitem."""
    return planted(spark.range(load(spark, sf_dir, "lineitem").count()), "id", n=n, **options)


def type_domain(points: DataFrame) -> DataFrame:
    """type, type_id (by name, from 0), n_total. As many rows as there are types."""
    counts = points.groupBy("type").agg(F.count("*").alias("n_total"))
    return counts.select("type", (F.dense_rank().over(Window.orderBy("type")) - 1).cast("int").alias("type_id"), "n_total")


FIXTURES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "documents": documents, "customer": customers, "part": parts, "orders_nation": orders, "events": events, "lineitem": line_items,
    "planted": lambda spark, sf_dir: planted_orders(spark, sf_dir).drop("region"),
}
