import random

from plantrace.operators import views
from plantrace.plans import lineage, search
from plantrace.plans.ir import at, count_vector, filter_, join, preorder, project, relation
from plantrace.plans.rules import CORE
from plantrace.plans.search import Bound, SignedBound
from plantrace.workloads import star, worked

part = relation("part", ["p_partkey", "p_size", "p_type"], ["p_partkey"])


def argument(p, place):
    return lineage.arguments(at(p, place[0]))[place[1]]


def test_links_are_places_of_both_plans():
    """For every rule: links lead from places to places, and what stands outside the site keeps its place."""
    for plan, _ in worked.EXAMPLES.values():
        for r, site, after in CORE.neighbours(plan):
            step = lineage.step_links(plan, r, site, after)
            there, here = dict(preorder(after)), dict(preorder(plan))
            assert all(x in here and y in there for x, y in step.nodes)
            assert all(k < len(lineage.arguments(here[x])) and l < len(lineage.arguments(there[y])) for (x, k), (y, l) in step.arguments)
            kept = {p for p in here if p[: len(site)] != site}
            assert {(p, p) for p in kept} <= step.nodes
            # relations that are still there go on
            if r not in ("R19", "R20", "R21"):
                assert {at(plan, x).args for x, _ in step.nodes if at(plan, x).kind == "Relation"} == {n.args for n in here.values() if n.kind == "Relation"}


def test_an_argument_is_followed_through_renaming_and_splitting():
    p = filter_([("=", "s", ("lit", 1)), ("=", "t", ("lit", "PROMO"))], project([("s", "p_size"), ("t", "p_type")], part))
    q = project([("s", "p_size"), ("t", "p_type")], filter_([("=", "p_size", ("lit", 1))], filter_([("=", "p_type", ("lit", "PROMO"))], part)))
    found = search.explain(p, q)
    assert sorted(r for r, _ in found.steps) == ["R01", "R06"] or len(found.steps) >= 2
    between = [lineage.step_links(a, r, s, b) for (r, s), a, b in zip(found.steps, found.plans[:-1], found.plans[1:], strict=True)]
    for k, want in ((0, ("=", "p_size", ("lit", 1))), (1, ("=", "p_type", ("lit", "PROMO")))):
        places = lineage.follow({((), k)}, between)
        assert [argument(q, x) for x in places[-1]] == [want]
        assert lineage.follow(places[-1], between[::-1], back=True)[-1] == {((), k)}
    whole = lineage.links(p, q, found)
    assert {(x, y) for x, y in whole.arguments if x[0] == ()} == {(((), k), y) for k in (0, 1) for y in lineage.follow({((), k)}, between)[-1]}


def test_inferred_and_merged_arguments():
    orders, customer = worked.orders, worked.customer
    p = join("inner", [worked.mine], customer, filter_([("<", "o_custkey", ("lit", 50))], orders))
    r, site, q = next(x for x in CORE.neighbours(p) if x[0] == "R10" and any(n.kind == "Filter" and n.args == (("<", "c_custkey", ("lit", 50)),) for _, n in preorder(x[2])))
    step = lineage.step_links(p, r, site, q)
    came = {argument(p, x) for x, y in step.arguments if argument(q, y) == ("<", "c_custkey", ("lit", 50))}
    assert ("<", "o_custkey", ("lit", 50)) in came and worked.mine in came
    p = project([("t", "s")], project([("s", "p_size"), "p_type"], part))
    r, site, q = next(x for x in CORE.neighbours(p) if x[0] == "R12")
    step = lineage.step_links(p, r, site, q)
    assert {argument(p, x) for x, y in step.arguments if argument(q, y) == ("t", "p_size")} == {("t", "s"), ("s", "p_size")}


def test_loose_links_follow_what_grows():
    a = ("=", "p_size", ("lit", 1))
    p, q = filter_([a], part), filter_([("or", a, a)], part)
    assert (((), 0), ((), 0)) in lineage.loose_links(p, q).arguments


def test_signed_bound_is_at_least_as_tight_and_still_lower():
    rng = random.Random(6)
    signed = SignedBound()
    for p in [*star.ISSUES.values(), *[x for x, _ in worked.EXAMPLES.values()]]:
        q, walked = p, 0
        for _ in range(3):
            near = [after for *_, after in CORE.neighbours(q)]
            assert all(signed.between(count_vector(after))(count_vector(q)) <= 1 for after in near)
            if near:
                q, walked = rng.choice(near), walked + 1
        h = signed.between(count_vector(q))(count_vector(p))
        assert Bound("group_sum").between(count_vector(q))(count_vector(p)) <= h <= walked
    p, q = worked.PAIRS["push"]
    assert len(search.explain(p, q, "signed_group_sum").steps) == 3
    assert search.explain(worked.PAIRS["wrong_empty"][1], worked.PAIRS["wrong_empty"][0], "signed_group_sum").status == "UNREACHABLE"  # no rule makes a relation


def test_detail_positions_and_tooltips(spark):
    from plantrace.plans import batch

    nodes = spark.createDataFrame([(1, 0, "Filter", "x = 1"), (1, 1, "Relation", "part")], "plan_sig int, node_id int, kind string, label string")
    opened = spark.createDataFrame([(1, 0)], "plan_sig int, node_id int")
    assert {r.node_id: r.text for r in views.detail(nodes, opened).collect()} == {0: "σ x = 1", 1: "Relation"}
    pairs = batch.pair_rows(spark, [worked.PAIRS["split"], worked.PAIRS["lost_branch"]])
    links = views.links(batch.explain_pairs(pairs, seconds=float("inf"), most_expanded=50), pairs).cache()
    assert links.where("changed").count() > 0 and links.select("from_sig").distinct().count() == 2
    tips = {tuple(r.rules) for r in views.tooltip(links).collect()}
    assert ("R01",) in tips and () in tips
    one = links.where("from_arg is null").select("from_node", "to_node", "changed")
    before = spark.createDataFrame([(i, float(10 + i), i) for i in range(4)], "node_id int, x double, y int")
    after = spark.createDataFrame([(i, 0.0, i) for i in range(5)], "node_id int, x double, y int")
    moved = views.align_layout(before, after, one.limit(0))
    assert moved.where("x <> 0").count() == 0 and views.align_layout(before, after, one.where("not changed")).where("x >= 10").count() > 0


def test_phases_replay(spark):
    from plantrace.sources import capture

    spark.range(20).selectExpr("id as a", "id % 3 as b").createOrReplaceTempView("ab")
    sql = "select b, count(*) n from ab where a > 2 and 1 = 1 group by b order by b"
    for phase in ("analysis", "optimization"):
        steps, same = capture.replay(spark, sql, phase)
        assert same and {s.level for s in steps} == {1, 2, 3} and any(s.effective for s in steps)
    steps, same = capture.replay_planning(spark, sql)
    assert same and steps[0].name == "planning" and "EnsureRequirements" in [s.name for s in steps if s.effective]
