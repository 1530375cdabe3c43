import pytest
from pyspark.sql import functions as F

import __spark_entry__
from mixscan.functions import udfs
from mixscan.operators import candidates
from mixscan.sources import points as src
from mixscan.streaming import mixtures


def test_every_oracle_has_a_query():
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_entry(spark):
    assert __spark_entry__.entry(spark).count() == 1


def test_global_rank_is_exact(spark):
    rows = [(i, float(i * 7919 % 101)) for i in range(500)]
    df = spark.createDataFrame(rows, "id long, v double")
    got = {r["id"]: r["rank"] for r in src.global_rank(df, F.col("v"), F.col("id"), "rank").collect()}
    want = {i: k for k, (v, i) in enumerate(sorted((v, i) for i, v in rows))}
    assert got == want


def test_sql_functions(spark):
    udfs.register(spark)
    row = spark.sql("SELECT simpson(array(6L, 5L, 5L)) s, entropy(array(6L, 5L, 5L)) e, mnss_llr(array(0L, 0L, 16L), array(78L, 21L, 21L)) m").first()
    assert row["s"] == pytest.approx(0.7083, abs=1e-4) and row["e"] == pytest.approx(1.0948, abs=1e-4) and row["m"] == pytest.approx(35.59, abs=0.01)
    assert spark.sql("SELECT * FROM grid_centers(3)").count() == 9
    spark.createDataFrame([("a",), ("a",), ("b",)], "type string").createOrReplaceTempView("kinds")
    assert spark.sql("SELECT mixture_of(type) m FROM kinds").first()["m"] == pytest.approx(2 / 3)
    assert spark.sql("SELECT * FROM enumerate_prefixes(TABLE(kinds) WITH SINGLE PARTITION)").count() == 3


def test_stream_equals_batch(spark, tmp_path, sf_dir):
    events = src.load(spark, sf_dir, "events")
    events.repartition(3).write.parquet(str(tmp_path / "e"))
    stream = mixtures.event_stream(spark, str(tmp_path / "e"))
    got = mixtures.as_batch(mixtures.drained(mixtures.counted(stream, mixtures.tumbling(), late="40 days")))
    want = mixtures.counted(events, mixtures.tumbling())
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_running_state(spark, tmp_path, sf_dir):
    events = src.load(spark, sf_dir, "events")
    events.repartition(2).write.parquet(str(tmp_path / "e"))
    last = {}

    def each(batch, _):
        for r in batch.collect():
            last[r["user_id"]] = (r["n"], r["theta"])

    mixtures.drained(mixtures.running_mixture(mixtures.event_stream(spark, str(tmp_path / "e"))), "update", each)
    per = events.groupBy("user_id", "event_type").agg(F.count("*").alias("c")).groupBy("user_id").agg(F.sum("c").alias("n"), F.sum(F.col("c") * (F.col("c") - 1)).alias("t"))
    assert last == {r["user_id"]: (r["n"], r["t"]) for r in per.collect()}


def test_projection_reports_what_it_leaves_out(spark):
    df = spark.createDataFrame([(1, 1, 2, "a"), (2, None, 2, "a"), (3, 1, 1, None)], "i long, a long, b long, t string")
    assert src.project_points(df, "i", "a", "b", "t").count() == 1
    assert src.quality_report(df, "a", "b", "t").first()["n_left_out"] == 2


def test_sequences_use_one_exchange(spark, sf_dir):
    p = src.documents(spark, sf_dir)
    from mixscan.operators.score import score_incremental

    plan = score_incremental(candidates.build_sequences(p, candidates.grid_centers(spark, 2), 50))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("hashpartitioning(cid") == 1
