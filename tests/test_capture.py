from pyspark.sql import functions as F

from plantrace.plans.ir import to_sql
from plantrace.sources import capture
from plantrace.workloads import star

SF = "/root/testdata/sf0.001"


def views(spark):
    for t in ("lineitem", "orders", "part", "supplier", "customer", "nation", "region"):
        spark.read.parquet(f"{SF}/{t}.parquet").createOrReplaceTempView(t)


def test_replay_ends_like_spark(spark, tmp_path):
    views(spark)
    for name in ("star_1_1", "star_4_1", "issue_self_anti", "issue_union_prune", "ok_subquery"):
        steps, same = capture.replay(spark, to_sql(star.PLANS[name]))
        assert same and sum(s.effective and s.level == 3 for s in steps) >= 2, name
    rows, nodes = capture.trace_rows(spark, "t", steps)
    assert rows.count() == len(steps) and nodes.where("parent_id is null").count() == nodes.select("plan_sig").distinct().count()
    below = nodes.alias("a").join(nodes.alias("b"), F.expr("a.plan_sig = b.plan_sig and b.node_id > a.node_id and b.node_id <= a.subtree_hi")).count()
    assert below == nodes.agg(F.sum("depth")).first()[0]
    capture.write_store(rows, nodes, str(tmp_path))
    assert spark.read.parquet(f"{tmp_path}/step").count() == len(steps)
    log = [x for line in capture.change_log(steps) for x in (line, "26/01/01 INFO something else") if x]
    lines = spark.createDataFrame([("t", i, x) for i, x in enumerate(log)], "trace string, n int, line string")
    got = capture.parse_change_log(lines).orderBy("ord").collect()
    assert [(r.name, r.effective) for r in got] == [(s.name, s.effective) for s in steps if s.level == 3]


def test_phases_and_adaptive(spark):
    views(spark)
    sql = to_sql(star.PLANS["star_2_1"])
    phases = capture.capture_phases(spark, sql)
    assert list(phases) == ["parsed", "analyzed", "optimized", "planned", "executed"] and "Filter" in phases["optimized"]
    assert "isFinalPlan=true" in capture.capture_adaptive(spark, sql)["final"]
    assert len(capture.capture_planning(spark)["batches"]) > 20


def test_json_and_path(spark, tmp_path):
    rows = spark.createDataFrame([("t", 0, None, 1, 0, "a", 1, 2, True, 5)], capture.STEP)
    rows.write.mode("overwrite").json(str(tmp_path / "j"))
    with open(tmp_path / "j" / "bad.json", "w") as f:
        f.write("{not json\n")
    got = capture.read_trace_json(spark, str(tmp_path / "j")).cache()
    assert got.count() == 2 and got.where("_corrupt is null").first().name == "a"
    memo = spark.createDataFrame([(1, None, False), (2, 1, False), (3, 1, False), (4, 3, True)], "plan int, produced_by int, goal boolean")
    assert [(r.plan, r.back) for r in capture.best_path(spark, memo).orderBy("back").collect()] == [(4, 0), (3, 1), (1, 2)]


def test_own_log_tells_the_same_steps(spark, tmp_path):
    views(spark)
    sql = to_sql(star.PLANS["ok_hint"])
    got = capture.parse_change_log(capture.capture_log(spark, sql, str(tmp_path / "log"))).where("effective")
    steps, _ = capture.replay(spark, sql)
    want = [s.name for s in steps if s.level == 3 and s.effective]
    names = [r.name for r in got.orderBy("ord").collect()]
    assert names[-len(want) :] == want and all(r.n_lines > 2 for r in got.collect())
