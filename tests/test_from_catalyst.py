from collections import Counter

from plantrace.plans.from_catalyst import Importer
from plantrace.plans.ir import counts, to_sql
from plantrace.sources.capture import seq
from plantrace.workloads import searches, star

SF = "/root/testdata/sf0.001"
KIND = {"LogicalRelation": "Relation", "LocalRelation": "Empty", "GlobalLimit": "Limit"}


def test_operators_are_all_there(spark):
    rows = searches.spark_steps_explained(spark, SF).collect()
    for name in star.PLANS:
        q = spark.sql(to_sql(star.PLANS[name]))._jdf.queryExecution()
        for plan in (q.analyzed(), q.optimizedPlan()):
            have = Counter()

            def walk(p):
                kind = p.getClass().getSimpleName()
                if kind == "Union":
                    have[kind] += seq(p.children()).__len__() - 1
                elif kind not in ("SubqueryAlias", "View", "LocalLimit"):
                    have[KIND.get(kind, kind)] += 1
                for c in seq(p.children()):
                    walk(c)

            walk(plan)
            got = counts(Importer().plan(plan.toJSON()))
            assert {k: v for k, v in got.items() if k != "Opaque"} == {k: v for k, v in have.items() if k in got}, name
    assert {r.status for r in rows} <= {"FOUND", "UNREACHABLE", "BUDGET"}
    found = [r for r in rows if r.status == "FOUND" and r.rules]
    print(Counter((r.name, r.status, r.rules) for r in rows))
    assert len(found) >= 8 and {"R01", "R03"} & {x for r in found for x in r.rules.split(",")}


def imported(spark, *sqls):
    importer = Importer()
    return [importer.plan(spark.sql(q)._jdf.queryExecution().analyzed().toJSON()) for q in sqls]


def test_what_differs_stays_different(spark):
    """Opaque operators by content, sort orders, limits; unions of two inputs; columns of leaves without a table."""
    from plantrace.plans.ir import columns, preorder
    from plantrace.plans.rules import CORE

    a, b, c = imported(spark, "select * from range(10)", "select * from range(99)", "select id + 1 as j from range(10) where id > 3")
    assert a != b and len(columns(a)) == 1 and [n.kind for _, n in preorder(c)][-1] == "Opaque" and list(CORE.neighbours(c))
    spark.read.parquet(f"{SF}/part.parquet").createOrReplaceTempView("part")
    up, down, last = imported(spark, *[f"select p_size from part order by p_size {x}" for x in ("", "desc", "asc nulls last")])
    assert [next(n for _, n in preorder(p) if n.kind == "Sort").args[0][1] for p in (up, down, last)] == [True, False, "asc_nulls_last"]
    (u,) = imported(spark, " union all ".join(["select p_size from part"] * 5))
    unions = [n for _, n in preorder(u) if n.kind == "Union"]
    assert len(unions) == 4 and all(len(n.children) == 2 for n in unions)
    (limit,) = imported(spark, "select p_size from part limit 7")
    assert [n.args for _, n in preorder(limit) if n.kind == "Limit"] == [(7,)] and "Opaque" not in counts(limit)


def test_bounds_hold_on_imported_plans(spark):
    """Every neighbour of an imported plan is at most one away by every bound; random expressions stay where they are."""
    import random

    from plantrace.plans.ir import count_vector
    from plantrace.plans.rules import CORE
    from plantrace.plans.search import BOUNDS, Bound

    spark.read.parquet(f"{SF}/part.parquet").createOrReplaceTempView("part")
    plans = imported(spark, "select * from (" + " union all ".join(["select p_size, p_type from part"] * 5) + ") where p_size = 1 and p_type = 'PROMO'", "select * from (select id as k from range(9)) where k > 2 and k < 7", "select k from (select p_size k, rand(3) r from part) where r < 0.5 and k = 1", "select p_size from (select * from part order by p_size desc limit 9) where p_size > 3")
    assert not list(CORE.neighbours(next(n for n in [plans[2]]))) or all("R06" != r for r, *_ in CORE.neighbours(plans[2]))
    rng = random.Random(3)
    for p in plans:
        q, walked = p, 0
        for _ in range(4):
            near = [after for *_, after in CORE.neighbours(q)]
            for after in near:
                assert all(Bound(b).between(count_vector(after))(count_vector(q)) <= 1 for b in BOUNDS)
            if near:
                q, walked = rng.choice(near), walked + 1
        assert all(Bound(b).between(count_vector(q))(count_vector(p)) <= walked for b in BOUNDS)
