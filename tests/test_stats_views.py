import itertools
import random

from pyspark.sql import functions as F

from plantrace.functions import register, stats
from plantrace.operators import views
from plantrace.plans.ir import encode, preorder
from plantrace.workloads import faults, star


def test_shapiro_wilk_published_values():
    w, p = stats.shapiro_wilk([148, 154, 158, 160, 161, 162, 166, 170, 182, 195, 236])
    assert abs(w - 0.7888) < 5e-4 and abs(p - 0.0067) < 5e-4


def test_wilcoxon_exact_equals_all_sign_patterns():
    rng = random.Random(2)
    for n in range(1, 9):
        x, y = [rng.randint(0, 6) for _ in range(n)], [rng.randint(0, 6) for _ in range(n)]
        w, p = stats.wilcoxon(x, y)
        d = [abs(a - b) for a, b in zip(x, y) if a != b]
        if not d:
            assert p == 1
            continue
        rank = {v: sum(u < v for u in d) + (d.count(v) + 1) / 2 for v in d}
        sums = [sum(rank[v] for v, s in zip(d, signs) if s) for signs in itertools.product((0, 1), repeat=len(d))]
        assert abs(p - sum(s >= w for s in sums) / len(sums)) < 1e-12


def test_signed_rank_rows_equal_local(spark):
    rng = random.Random(3)
    rows = [(rng.randint(0, 20), rng.randint(0, 20)) for _ in range(200)]
    r = stats.signed_rank(spark.createDataFrame(rows, "a int, b int"), "a", "b").first()
    w, p = stats.wilcoxon(*zip(*rows))
    assert r.w_plus == w and r.w_plus + r.w_minus == r.n * (r.n + 1) / 2 and 0 < p < 1


def test_latin_square_is_balanced(spark):
    rows = stats.latin_assign(spark, 24, 8, 6, ["a", "b", "c"]).collect()
    for k, n in (("method", 48), ("case_id", 18)):
        assert {sum(getattr(r, k) == v for r in rows) for v in {getattr(r, k) for r in rows}} == {n}
    assert all(len({r.case_id for r in rows if r.participant == i}) == 6 for i in range(24))


def test_functions_in_sql(spark):
    register.register_all(spark)
    p = star.PLANS["ok_hint"]
    q = next(after for r, _, after in register.CORE.neighbours(p) if r == "R03")
    spark.createDataFrame([(encode(p), encode(q)), (None, None)], "p string, q string").createOrReplaceTempView("two")
    r = spark.sql("select plan_sig(p) s, plan_kinds(p)['Join'] j, argument_len(p) l from two where p is not null").first()
    assert r.j == 1 and r.l > 10 and spark.sql("select count(plan_sig(p)) from two").first()[0] == 1
    nodes = spark.sql("select n.* from two, lateral plan_nodes(p) n")
    assert nodes.count() == len(list(preorder(p)))
    found = spark.sql("select t.* from two, lateral explain_transform(p, q, 'group_sum', 10.0D) t where p is not null").collect()
    assert [(f.status, f.rule) for f in found] == [("FOUND", "R03")]
    assert spark.sql("select count(*) from two, lateral neighbours(p) t").first()[0] == len(list(register.CORE.neighbours(p)))


def test_layout_links_and_page(spark):
    p = star.PLANS["issue_pred_growth"]
    q = faults.first_hit(p, "R01")
    ids = {path: i for i, (path, _) in enumerate(preorder(p))}
    rows = [(1, i, len(path), max(j for o, j in ids.items() if o[: len(path)] == path)) for path, i in ids.items()]
    laid = {r.node_id: r for r in views.layout(spark.createDataFrame(rows, "plan_sig int, node_id int, depth int, subtree_hi int")).collect()}
    leaves = [r.x for r in laid.values() if r.subtree_hi == r.node_id]
    assert sorted(leaves) == list(range(1, len(leaves) + 1)) and laid[0].x == (1 + len(leaves)) / 2
    links = views.link_nodes(p, q)
    assert sum(c for *_, c in links) == 2 and len([x for x in links if not x[2]]) == len(rows) - 1
    term = next(n for _, n in preorder(p) if n.kind == "Filter").args[0]
    assert [k for *_, k in views.trace_argument([p, q], term)] == ["Filter", "Filter"] and any(c for *_, c in views.link_arguments(p, q))
    cross = spark.createDataFrame([(1, 1.0, 2.0), (1, 2.0, 1.0), (1, 3.0, 3.0)], "pair int, from_x double, to_x double")
    assert views.crossings(cross).first().n == 1
    steps = [(s, a, b) for _, s, _, a, b in faults.run(*faults.FAULTS["f4_pred_growth"])]
    text = views.page("growth", [steps[0]] * 3 + steps)
    assert "(4)" in text and "&#9888;" in text and views.page("growth", steps, links=False).count("<li") == 0
    marks = spark.createDataFrame([("t", 0, True), ("t", 1, False), ("t", 2, True)], "trace string, ord int, effective boolean")
    assert [r.next_change for r in views.next_change(marks).orderBy("ord").collect()] == [2, 2, None]
    e = views.effort(steps, len(steps) - 1)
    assert e["plainlog"] >= e["nolinks"] >= e["full"]


def test_overview_and_expansion(spark):
    steps = spark.createDataFrame([("t", 0, None, 1, 2, "a"), ("t", 1, 0, 2, 1, "b"), ("t", 2, 0, 2, 2, "c"), ("t", 3, None, 1, 3, "b")], "trace string, step_id int, parent int, level int, hi int, name string")
    assert [(r.step_id, r.height, r.colour) for r in views.overview(steps).orderBy("step_id").collect()] == [(0, 2, 1), (3, 0, 2)]
    opened = spark.createDataFrame([("t", 0)], "trace string, step_id int")
    assert views.visible_steps(steps, opened).count() == 4 and views.visible_steps(steps, opened.limit(0)).count() == 2
    assert F is not None
