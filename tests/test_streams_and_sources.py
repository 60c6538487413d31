import pytest
from pyspark.sql import functions as F

from dpcorpus.sources import tables as tb
from dpcorpus.streaming import windows as wi

SF = "/root/testdata/sf0.001"


def run(stream, name, mode="complete"):
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return q


@pytest.fixture(scope="module")
def replay(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("events"))
    spark.read.parquet(f"{SF}/events.parquet").repartition(3, "user_id").write.mode("overwrite").parquet(path)
    return path


@pytest.mark.parametrize("name,f", [("tumbling", lambda e: wi.tumbling_counts(e, "1 hour")), ("sliding", lambda e: wi.sliding_counts(e, "1 hour", "15 minutes"))])
def test_streams_equal_batches(spark, replay, name, f):
    run(f(wi.read_events(spark, replay)), name)
    assert sorted(map(tuple, spark.table(name).collect())) == sorted(map(tuple, f(spark.read.schema(wi.EVENTS).parquet(replay)).collect()))


def test_user_cap(spark, replay):
    run(wi.user_capped(wi.read_events(spark, replay), 3), "capped", "append")
    got = {r["user_id"]: r["count"] for r in spark.table("capped").groupBy("user_id").count().collect()}
    want = {r["user_id"]: min(3, r["count"]) for r in spark.read.parquet(replay).groupBy("user_id").count().collect()}
    assert got == want


def test_late_rows_are_dropped(spark, tmp_path):
    rows = [[(1, "2024-01-01 00:10:00")], [(2, "2024-01-01 05:00:00")], [(3, "2024-01-01 00:20:00"), (4, "2024-01-01 05:10:00")]]
    for k, part in enumerate(rows):
        df = spark.createDataFrame([(i, t, 1, "x", 0.0, "{}") for i, t in part], "event_id bigint, ts string, user_id bigint, event_type string, value double, props string")
        df.withColumn("ts", F.col("ts").cast("timestamp")).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        run_ = wi.tumbling_counts(wi.read_events(spark, str(tmp_path / "in")), "1 hour", "30 minutes")
        q = run_.writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "cp")).outputMode("append").trigger(availableNow=True).start()
        q.awaitTermination(120)
    out = spark.read.parquet(str(tmp_path / "out")).collect()
    assert sum(r["n"] for r in out if r["start"].hour == 0) == 1


def test_released_windows_and_counter(spark):
    e = spark.read.parquet(f"{SF}/events.parquet")
    out = wi.released_windows(wi.tumbling_counts(e, "30 days"), 2, 1.0, 50.0, "k", "r")
    assert out.count() > 0 and out.where("noisy < 50").count() == 0
    c = wi.ContinualCounter(1000, 5.0, "seed")
    last = [c.add(1) for _ in range(1000)][-1]
    assert abs(last - 1000) < 60


@pytest.mark.parametrize("fmt", ["parquet", "orc", "json", "csv"])
def test_round_trips(spark, tmp_path, fmt):
    df = spark.read.parquet(f"{SF}/documents.parquet")
    tb.write_corpus(df, str(tmp_path / fmt), fmt)
    back = tb.read_corpus(spark, str(tmp_path / fmt), fmt)
    assert back.count() == df.count() and back.select("doc_id", "text").exceptAll(df.select("doc_id", "text")).count() == 0


def test_text_files_and_bad_schemas(spark, tmp_path):
    (tmp_path / "a.txt").write_text("one\ntwo\n")
    assert tb.read_corpus(spark, str(tmp_path / "a.txt"), "text").count() == 2
    spark.createDataFrame([("x", "t")], "doc_id string, text string").write.parquet(str(tmp_path / "bad"))
    with pytest.raises(ValueError):
        tb.read_corpus(spark, str(tmp_path / "bad"))


def test_partitioned_writes_prune(spark, tmp_path):
    df = spark.read.parquet(f"{SF}/documents.parquet")
    tb.write_corpus(df, str(tmp_path / "p"), partition_by="lang")
    plan = spark.read.parquet(str(tmp_path / "p")).where("lang = 'en'").select("doc_id")._jdf.queryExecution().toString()
    assert "PartitionFilters: [isnotnull(lang" in plan


def test_canary_feed(spark):
    from dpcorpus.sources import feeds

    feeds.register(spark)
    read = lambda n: spark.read.format("canary_feed").option("rows", 50).option("partitions", n).load()
    assert read(4).count() == 50 and read(4).exceptAll(read(3)).count() == 0


def test_stream_joins_equal_batches(spark, replay):
    users = spark.read.schema(wi.EVENTS).parquet(replay).select("user_id").distinct().withColumn("kind", F.col("user_id") % 3)
    run(wi.with_static(wi.read_events(spark, replay), users).select("event_id", "kind"), "with_static", "append")
    batch = spark.read.schema(wi.EVENTS).parquet(replay)
    assert sorted(map(tuple, spark.table("with_static").collect())) == sorted(map(tuple, wi.with_static(batch, users).select("event_id", "kind").collect()))
    of = lambda e: wi.followed(e.where("event_type = 'click'"), e.where("event_type = 'purchase'"), "1 HOUR", "400 days")
    run(of(wi.read_events(spark, replay, 10)), "followed", "append")
    assert sorted(map(tuple, spark.table("followed").collect())) == sorted(map(tuple, of(batch).collect()))


def test_passes_accumulate_over_micro_batches(spark, replay, tmp_path):
    import numpy as np

    vector = lambda df: np.array([df.count(), df.agg(F.sum("value")).first()[0] or 0.0])
    got = []
    wi.accumulated(wi.read_events(spark, replay), 3, str(tmp_path), vector, got.append).awaitTermination(120)
    n = len([p for p in __import__("os").listdir(replay) if p.endswith(".parquet")])
    assert len(got) == n // 3 and np.allclose(got[0] * 3, vector(spark.read.schema(wi.EVENTS).parquet(replay)))


def test_repeats_are_dropped_within_the_watermark(spark, tmp_path):
    rows = [(1, "2024-01-01 00:10:00"), (1, "2024-01-01 00:10:00"), (2, "2024-01-01 00:11:00")]
    df = spark.createDataFrame([(i, t, 1, "x", 0.0, "{}") for i, t in rows], "event_id bigint, ts string, user_id bigint, event_type string, value double, props string")
    df.withColumn("ts", F.col("ts").cast("timestamp")).write.parquet(str(tmp_path / "in"))
    run(wi.without_repeats(wi.read_events(spark, str(tmp_path / "in")), "1 hour").select("event_id"), "once", "append")
    assert sorted(r["event_id"] for r in spark.table("once").collect()) == [1, 2]


def test_rate_source(spark):
    q = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", 20).load().selectExpr("value % 3 AS k").writeStream.format("memory").queryName("rates").outputMode("append").start()
    try:
        __import__("time").sleep(5)
    finally:
        q.stop()
    assert spark.table("rates").count() % 20 == 0 < spark.table("rates").count()


def test_bucketed_tables_join_without_a_shuffle(spark):
    for name in ("bucket_a", "bucket_b"):
        tb.write_bucketed(spark.range(1000).withColumnRenamed("id", "k"), name, "k", 4)
    joined = spark.table("bucket_a").hint("merge").join(spark.table("bucket_b"), "k")
    assert "Exchange" not in joined._jdf.queryExecution().executedPlan().toString() and joined.count() == 1000
    for name in ("bucket_a", "bucket_b"):
        spark.sql(f"DROP TABLE {name}")


def test_vocabulary_files(spark, tmp_path):
    from dpcorpus.operators import vocab as vo

    v = vo.Vocabulary(("a", "##b", "long piece"))
    for fmt in ("json", "csv", "parquet"):
        vo.write_vocabulary(spark, v, str(tmp_path / fmt), fmt)
        assert vo.read_vocabulary(spark, str(tmp_path / fmt), fmt) == v
