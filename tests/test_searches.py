from plantrace.operators import steps as S
from plantrace.plans.ir import encode
from plantrace.workloads import faults, searches

SF = "/root/testdata/sf0.001"


def test_searches(spark):
    rows = searches.rules_explained(spark, SF).collect()
    by = {}
    for r in rows:
        assert r.status == "FOUND"
        by.setdefault((r.from_sig, r.to_sig), {})[r.bound] = r
    for r in by.values():
        assert len({x.length for x in r.values()}) == 1 and r["group_sum"].n_expanded <= r["zero"].n_expanded
    assert all(r.found == r.pairs for r in searches.search_stats(spark, SF).collect())
    assert all(r.violations == 0 for r in searches.bound_audit(spark, SF).collect())
    assert all(r.observed <= r.declared for r in searches.rule_influence(spark, SF).collect())
    assert {r.trace for r in searches.result_checks(spark, SF).where("not equal").collect()} == {"f1_self_anti", "f3_union_prune"}


def test_results_of_long_traces_are_checked(spark, monkeypatch):
    plan = faults.ISSUES["issue_union_prune"]
    wrong = faults.lose_branch(plan)
    rows = [("long", i, "same" if i < 60 else "lose", 0, encode(plan), encode(plan if i < 60 else wrong)) for i in range(61)]
    df = spark.createDataFrame(rows, "trace string, ord int, step string, loop int, in_plan string, out_plan string")
    monkeypatch.setattr(faults, "traces", lambda _: df)
    assert [tuple(r) for r in searches.result_checks(spark, SF).collect()] == [("long", False, "lose")]


def test_hierarchy_and_plans_of_steps(spark):
    marks = [(1, 1, "batch"), (2, 1, "iteration"), (3, 1, "rule"), (4, -1, "rule"), (5, 1, "rule2"), (6, -1, "rule2"), (7, -1, "iteration"), (8, -1, "batch"), (9, 1, "batch2"), (10, -1, "batch2")]
    df = spark.createDataFrame([("t", *m) for m in marks], "trace string, ord long, mark int, name string")
    got = {r.name: (r.level, r.lo, r.hi, r.parent, r.height) for r in S.hierarchy(df).collect()}
    assert got == {"batch": (1, 1, 8, None, 3), "iteration": (2, 2, 7, 1, 2), "rule": (3, 3, 4, 2, 0), "rule2": (3, 5, 6, 2, 0), "batch2": (1, 9, 10, None, 0)}
    steps = spark.createDataFrame([("t", 5), ("t", 1)], "trace string, at int")
    plans = spark.createDataFrame([("t", 2, 20), ("t", 5, 50), ("u", 0, 1)], "trace string, at int, plan int")
    assert {r.at: r.in_plan for r in S.attach_plans(steps, plans).collect()} == {5: 50, 1: None}
