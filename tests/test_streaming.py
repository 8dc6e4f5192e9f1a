import pytest
from pyspark.sql import functions as F

from plantrace.operators.steps import fold_repeats
from plantrace.sources.tables import steps as batch_steps
from plantrace.streaming import steps as S

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("steps"))
    events = spark.read.parquet(f"{SF}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    for i in range(4):  # in order of time
        events.where(f"event_id between {250 * i} and {250 * i + 249}" if i < 3 else "event_id >= 750").coalesce(1).write.mode("append").parquet(path)
    return path


def run(df, spark, tmp_path, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def test_rates_and_bursts_equal_batch(spark, folder, tmp_path):
    got = run(S.rates(S.read_steps(spark, folder, 4, "60 days")), spark, tmp_path, "rates", "complete")
    want = batch_steps(spark, SF).groupBy(F.date_trunc("day", "ts").alias("d"), "name").count()
    assert sorted((str(r.start), r.name, r.n) for r in got.collect()) == sorted((str(r.d), r.name, r["count"]) for r in want.collect())
    sliding = run(S.rates(S.read_steps(spark, folder, 4), "2 days", "1 day"), spark, tmp_path, "sliding", "complete")
    assert sliding.agg(F.sum("n")).first()[0] == 2 * 1000
    assert run(S.bursts(S.read_steps(spark, folder, 4)), spark, tmp_path, "bursts", "complete").agg(F.sum("n")).first()[0] == 1000


def test_alarms_equal_folded_runs(spark, folder, tmp_path):
    got = run(S.loop_alarms(S.read_steps(spark, folder), 2), spark, tmp_path, "alarms")
    folded = fold_repeats(batch_steps(spark, SF))
    last = folded.groupBy("trace").agg(F.max("island").alias("island"))
    want = folded.where("n >= 2").join(last, ["trace", "island"], "left_anti")  # a trace's last run is still open
    closed = {(r.trace, r.name, r.n, r.first, r.last) for r in got.collect()}
    assert closed >= {(r.trace, r.name, r.n, r["first"], r["last"]) for r in want.collect()} and len(closed) <= folded.where("n >= 2").count()


def test_once(spark, folder, tmp_path):
    twice = S.read_steps(spark, folder).unionByName(S.read_steps(spark, folder))
    assert run(S.delivered_once(twice), spark, tmp_path, "once").count() == 1000
    kinds = spark.createDataFrame([("error", 1)], "name string, bad int")
    assert run(S.with_kinds(S.read_steps(spark, folder), kinds), spark, tmp_path, "kinds").where("bad = 1").count() == batch_steps(spark, SF).where("name = 'error'").count()


def test_sink_and_spans(spark, folder, tmp_path):
    for _ in range(2):
        q = S.read_steps(spark, folder).writeStream.foreachBatch(S.append_once(str(tmp_path / "out"))).option("checkpointLocation", str(tmp_path / f"c{_}")).trigger(availableNow=True).start()
        q.awaitTermination()
    assert spark.read.parquet(str(tmp_path / "out")).count() == 1000
    s = S.read_steps(spark, folder, 4)
    a = s.select("trace", F.col("event_id").alias("step"), F.col("ts").alias("entered"))
    b = s.select("trace", F.col("event_id").alias("step"), (F.col("ts") + F.expr("interval 5 minutes")).alias("left"))
    assert run(S.spans(a, b), spark, tmp_path, "spans").count() == 1000
