import pytest

from plantrace.operators import diagnose
from plantrace.workloads import faults

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def steps(spark):
    return faults.traces(spark).cache()


def test_faults_are_found_and_clean_twins_are_not(spark, steps):
    got = {}
    for r in diagnose.all_findings(steps).collect():
        if r.detector not in ("noop", "near_revisit"):
            of = got.setdefault(r.trace, {})
            of[r.detector] = min(r, of.get(r.detector, r), key=lambda x: x.ord)
    assert {t for t in got if t[0] == "n"} == set(), {t: list(v) for t, v in got.items() if t[0] == "n"}
    assert {"self_predicate", "unexplained", "lost_subtree"} <= set(got["f1_self_anti"])
    assert {"loop", "cap", "undo"} <= set(got["f2_prune_loop"]) and got["f2_prune_loop"]["loop"].evidence == "100"
    assert got["f2_prune_loop"]["undo"].evidence.startswith("prune_columns / remove_noop")
    assert {"lost_subtree", "unexplained"} <= set(got["f3_union_prune"])
    assert {"growth", "unfinished"} <= set(got["f4_pred_growth"])
    assert got["f3_union_prune"]["lost_subtree"].symptom == "wrong rows" and got["f4_pred_growth"]["growth"].symptom == "crash"


@pytest.mark.parametrize("trace", ["f1_self_anti", "f3_union_prune", "n1_self_anti", "n3_union_prune"])
def test_results_and_the_first_bad_step(spark, steps, trace):
    rows = steps.where(f"trace = '{trace}'").orderBy("ord").collect()
    plans = [rows[0].in_plan, *[r.out_plan for r in rows]]
    bad = diagnose.locate_bad_step(spark, SF, plans)
    if trace[0] == "n":
        assert bad is None
    else:
        assert rows[bad - 1].step in ("push_anti_join", "filter_pushdown")


def test_searches_that_ran_out_are_undecided(spark, steps):
    f1 = steps.where("trace = 'f1_self_anti'")
    got = {r.evidence.split()[-1]: r.symptom for r in diagnose.classify(diagnose.unexplained(f1, diagnose.searched(f1, seconds=0))).collect()}
    assert got["BUDGET"] == "undecided" and got.get("UNREACHABLE", "wrong rows") == "wrong rows"
    proven = spark.createDataFrame([("t", "transformation", "unexplained", 1, "push UNREACHABLE")], "trace string, family string, detector string, ord int, evidence string")
    assert diagnose.classify(proven).first().symptom == "wrong rows"


def test_lawful_steps_lose_no_subtree(spark):
    """Relations that a false filter, an unread outer join or a join with nothing takes away are no finding; a lost branch is."""
    from plantrace.plans.ir import encode
    from plantrace.plans.rules import CORE
    from plantrace.workloads import worked

    rows = []
    for r in ("R19", "R20", "R21"):
        p = worked.EXAMPLES[r][0]
        q = next(after for rule, _, after in CORE.neighbours(p) if rule == r)
        rows.append((r, 0, r, 0, encode(p), encode(q)))
    rows.append(("bad", 0, "lose", 0, *map(encode, worked.PAIRS["lost_branch"])))
    df = spark.createDataFrame(rows, "trace string, ord int, step string, loop int, in_plan string, out_plan string")
    got = {(r.trace, r.detector, r.symptom) for r in diagnose.all_findings(df).collect()}
    assert got == {("bad", "lost_subtree", "wrong rows"), ("bad", "unexplained", "wrong rows")}


def test_far_revisits_and_slow_plans(spark):
    """A plan that comes back nine steps later, but for one operator's arguments."""
    from plantrace.plans.ir import encode, filter_, project, relation

    part = relation("part", ["p_partkey", "p_size"], ["p_partkey"])
    at = lambda n: filter_([("=", "p_size", ("lit", n))], part)
    plans = [at(1), *[project([("x", ("+", "p_size", ("lit", i)))], at(1)) for i in range(8)], at(2)]
    rows = [("t", i, f"s{i}", 0, encode(p), encode(q)) for i, (p, q) in enumerate(zip(plans, plans[1:], strict=False))]
    df = spark.createDataFrame(rows, "trace string, ord int, step string, loop int, in_plan string, out_plan string")
    near = {r.evidence for r in diagnose.near_revisit(diagnose.with_facts(df)).collect()}
    assert "s8" in near and "s0" not in near
    times = spark.createDataFrame([("t", i, f"s{i}", s) for i, s in enumerate([1.0, 1.1, 2.5, 0.9, 1.9])], "trace string, ord int, step string, seconds double")
    assert sorted(r.ord for r in diagnose.slow_plan(times).collect()) == [2, 4]
