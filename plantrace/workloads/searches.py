"""Searches over pairs of plans and detection over planted faults, as queries."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from plantrace.operators import diagnose, views
from plantrace.operators.distance import largest, max_influence
from plantrace.plans import batch
from plantrace.plans.ir import KINDS, count_vector, decode, encode, preorder, signature
from plantrace.plans.rules import CORE
from plantrace.plans.search import BOUNDS, Bound
from plantrace.sources.capture import best_path as _best_path
from plantrace.sources.capture import replay, replay_planning
from plantrace.sources.tables import plans
from plantrace.workloads import faults, star, worked



def walked(spark: SparkSession, per_length: int = 4, longest: int = 4) -> DataFrame:
    """Pairs from the star and issue plans, walked 1 to `longest` rules apart."""
    rows = [(name, n, signature(p), signature(q), encode(p), encode(q)) for name, n, p, q in batch.walked_pairs(star.PLANS, per_length, longest)]
    return spark.createDataFrame(rows, "query string, walked int, from_sig bigint, to_sig bigint, from_plan string, to_plan string")


def by_bound(pairs: DataFrame, bounds=BOUNDS, most_expanded: int = 3000) -> DataFrame:
    out = None
    for b in bounds:
        r = batch.explain_pairs(pairs.select("from_sig", "to_sig", "from_plan", "to_plan"), b, seconds=float("inf"), most_stored=None, most_expanded=most_expanded)
        r = r.select("from_sig", "to_sig", "bound", "status", "length", "n_expanded", "n_stored", F.array_join("rules", ",").alias("rules"))
        out = r if out is None else out.unionByName(r)
    return out


def rules_explained(spark: SparkSession, d: str) -> DataFrame:
    """Status and length of the shortest sequence for every pair, by bound."""
    return by_bound(walked(spark, 3, 3), most_expanded=20_000)


def search_stats(spark: SparkSession, d: str) -> DataFrame:
    """By bound and length: pairs, those found, and states expanded and stored. Length is that of the bound that found one."""
    r = rules_explained(spark, d)
    true = F.max("length").over(Window.partitionBy("from_sig", "to_sig"))
    return r.withColumn("length", true).groupBy("bound", "length").agg(F.count("*").alias("pairs"), F.sum((F.col("status") == "FOUND").cast("int")).alias("found"), F.avg("n_expanded").alias("expanded"), F.avg("n_stored").alias("stored"))


def trace_pairs(per_length: int, longest: int) -> list[tuple[str, int, object, object]]:
    """(query, steps apart, p, q) from traces of the model optimizer on the query plans, one rule a step: plans of
    one trace up to `longest` steps apart, `per_length` for each distance, taken from all queries in turn."""
    goal = [faults.rule(r) for r in ("R01", "R03", "R05", "R06", "R11", "R09", "R12", "R14", "R13", "R15", "R04", "R02")]
    made: dict[str, list] = {}
    for name, plan in sorted(star.PLANS.items()):
        plans = [plan]
        for _, _, _, _, after in faults.run(plan, [(goal[:4], 8), (goal[4:8], 3), (goal[8:10], 2), (goal[10:], 2)]):
            if after is not None and after not in plans:
                plans.append(after)
        made[name] = plans
    out = []
    for n in range(1, longest + 1):
        ways = [(k, i) for i in range(40) for k in made if i + n < len(made[k])]
        out += [(k, n, made[k][i], made[k][i + n]) for k, i in ways[:: max(1, len(ways) // per_length)][:per_length]]
    return out


def study_pairs(spark: SparkSession, d: str, per_length: int = 2, longest: int = 6, most_expanded: int = 500) -> DataFrame:
    """Pairs from traces: (query, apart, bound, status, length, n_expanded, n_stored, hard). The true length, which any
    admissible bound finds, is that of whichever finished; hard pairs are those whose counts tell nothing at first."""
    rows = [(k, n, signature(p), signature(q), encode(p), encode(q), Bound("group_sum").between(count_vector(q))(count_vector(p)) == 0) for k, n, p, q in trace_pairs(per_length, longest)]
    pairs = spark.createDataFrame(rows, "query string, apart int, from_sig bigint, to_sig bigint, from_plan string, to_plan string, hard boolean")
    found = by_bound(pairs, ["group_sum", "max_kind", "zero"], most_expanded)
    found = found.withColumn("true_length", F.max("length").over(Window.partitionBy("from_sig", "to_sig")))
    return pairs.select("query", "apart", "hard", "from_sig", "to_sig").join(found.drop("rules"), ["from_sig", "to_sig"])


def study_cut(spark: SparkSession, d: str) -> DataFrame:
    """By bound: pairs, those finished, the length up to which at least 75 % of the pairs of each length finish, and states
    stored for the pairs that all bounds finish."""
    r = study_pairs(spark, d).withColumn("all_found", F.min((F.col("status") == "FOUND").cast("int")).over(Window.partitionBy("from_sig", "to_sig", "query", "apart")))
    sizes = r.groupBy("bound", "apart").agg(F.avg((F.col("status") == "FOUND").cast("int")).alias("share"))
    cut = sizes.groupBy("bound").agg(F.coalesce(F.min(F.when(F.col("share") < 0.75, F.col("apart"))) - 1, F.max("apart")).alias("cut"))
    total = r.groupBy("bound").agg(F.count("*").alias("pairs"), F.sum((F.col("status") == "FOUND").cast("int")).alias("found"), F.sum(F.when(F.col("all_found") == 1, F.col("n_stored"))).alias("stored_of_common"), F.sum(F.when(F.col("all_found") == 1, F.col("n_expanded"))).alias("expanded_of_common"))
    return total.join(cut, "bound")


NEAR = f"about string, query string, rule string, {', '.join(f'd_{k} int' for k in KINDS)}, from_sig bigint, to_sig bigint"


def neighbours(spark: SparkSession, d: str) -> DataFrame:
    """One row for every rule application to a query plan about what faults.asked() finds in the table: the change of each kind's count."""

    def run(frames):
        for f in frames:
            rows = []
            for r in f.itertuples():
                p = faults.about(star.PLANS[r.query], r.customer, r.year)
                a, sig = count_vector(p), signature(p)
                rows += [(r.about, r.query, rule, *(y - x for x, y in zip(a, count_vector(q), strict=True)), sig, signature(q)) for rule, _, q in CORE.neighbours(p)]
            yield pd.DataFrame(rows, columns=[c.split()[0] for c in NEAR.split(", ")])

    each = faults.asked(spark, d).select("*", F.explode(F.array(*map(F.lit, sorted(star.PLANS)))).alias("query"))
    return each.repartition(len(star.PLANS), "query").mapInPandas(run, NEAR)


def estimate(name: str):
    """A bound as a column over the differences d_<kind>."""
    table = CORE.influence()
    most, kinds = max_influence(table), [k for k in KINDS if max_influence(table).get(k)]
    need = lambda k: F.ceil(F.abs(F.col(f"d_{k}")) / most[k])
    sets = Bound(name).sets
    h = F.lit(0) if not sets else largest([sum((need(k) for k in s if k in kinds), F.lit(0)) for s in sets])
    wrong = [F.col(f"d_{k}") != 0 for k in KINDS if k not in kinds] if sets else []
    bad = F.lit(False)
    for w in wrong:
        bad = bad | w
    return F.when(bad, F.lit(1 << 30)).otherwise(h)


def bound_audit(spark: SparkSession, d: str) -> DataFrame:
    """By bound, over all neighbours of all query plans: violations of consistency (always 0) and mean estimate."""
    near, out = neighbours(spark, d), None
    for b in BOUNDS:
        rows = near.withColumn("h", estimate(b)).groupBy("about", "query").agg(F.lit(b).alias("bound"), F.count("*").cast("int").alias("neighbours"), F.sum((F.col("h") > 1).cast("int")).cast("int").alias("violations"), F.sum("h").cast("double").alias("estimates"))
        out = rows if out is None else out.unionByName(rows)
    return out.select("bound", "about", "query", "neighbours", "violations", "estimates")


def consistency(spark: SparkSession, d: str) -> DataFrame:
    """Violations by bound over everything that bound_audit sees about each row of asked()."""
    return bound_audit(spark, d).groupBy("bound", "about").agg(F.sum("violations").alias("violations"), (F.min("neighbours") > 0).alias("seen"))


def observed(spark: SparkSession, d: str) -> DataFrame:
    """(about, rule, kind, observed): the greatest change of counts over the query plans' neighbours."""
    each = neighbours(spark, d).select("about", "rule", F.explode(F.array(*[F.struct(F.lit(k).alias("kind"), F.abs(F.col(f"d_{k}")).alias("n")) for k in KINDS])).alias("x")).select("about", "rule", "x.*").where("n > 0")
    return each.groupBy("about", "rule", "kind").agg(F.max("n").cast("int").alias("observed"))


def rule_influence(spark: SparkSession, d: str) -> DataFrame:
    """Declared and greatest observed change of counts by rule and kind, over the query plans' neighbours."""
    seen = observed(spark, d).groupBy("rule", "kind").agg(F.max("observed").alias("observed"))
    declared = spark.createDataFrame(CORE.influence(), "rule string, kind string, declared int")
    return declared.join(seen, ["rule", "kind"], "full").select("rule", "kind", F.coalesce("declared", F.lit(0)).alias("declared"), F.coalesce("observed", F.lit(0)).alias("observed"))


def influence_kept(spark: SparkSession, d: str) -> DataFrame:
    """The table of declared influence, and whether any application in the query plans about each row of asked() changes more."""
    declared = faults.asked(spark, d).select("about", F.explode(F.array(*[F.struct(F.lit(r).alias("rule"), F.lit(k).alias("kind"), F.lit(n).alias("declared")) for r, k, n in CORE.influence()])).alias("x")).select("about", "x.*")
    both = declared.join(observed(spark, d), ["about", "rule", "kind"], "full")
    zero = lambda c: F.coalesce(c, F.lit(0))
    return both.select("about", "rule", "kind", zero("declared").alias("declared"), (zero("observed") <= zero("declared")).alias("kept"))


def fault_steps(spark: SparkSession, d: str) -> DataFrame:
    return faults.table_traces(spark, d)


def fault_findings(spark: SparkSession, d: str) -> DataFrame:
    return diagnose.all_findings(faults.kept(faults.table_traces(spark, d)))


def fault_symptoms(spark: SparkSession, d: str) -> DataFrame:
    """What is wrong with each trace; steps without effect, near revisits and undecided searches are left out."""
    return fault_findings(spark, d).where("detector not in ('noop', 'near_revisit') and symptom <> 'undecided'").select("trace", "family", "detector", "symptom").distinct()


def blamed_steps(spark: SparkSession, d: str) -> DataFrame:
    """The steps that interact in each trace that stops for a grown argument."""
    s = faults.kept(faults.table_traces(spark, d))
    stopped = s.where("out_plan is null").select("trace")
    found = views.blame(s.join(stopped, "trace", "left_semi"))
    return found.select("trace", F.array_join("steps", ",").alias("steps"), (F.col("last_length") > 2 * F.col("first_length")).alias("grown"))


def argument_links(spark: SparkSession, d: str) -> DataFrame:
    """Links of worked pairs about the given parts, composed along the rules found: (id, from_node, from_arg, to_node, to_arg, rules)."""
    rows = worked.linked_pairs(spark, d)
    found = batch.explain_pairs(rows.drop("id"), seconds=float("inf"), most_expanded=3000)
    linked = views.links(found, rows.drop("id")).where("to_arg is not null")
    return linked.join(rows.select("id", "from_sig", "to_sig"), ["from_sig", "to_sig"]).select("id", "from_node", "from_arg", "to_node", "to_arg", F.array_join(F.array_sort("rules"), ",").alias("rules"))


def result_checks(spark: SparkSession, d: str) -> DataFrame:
    """Whether each trace's last plan gives the rows of its first, and the first step where it does not (null: no
    plan was made). The driver sees two plans a trace, and those that halving asks for."""
    steps = faults.traces(spark)
    made = steps.where("out_plan is not null")
    ends = steps.groupBy("trace").agg(F.min_by("in_plan", "ord").alias("first")).join(made.groupBy("trace").agg(F.max_by("out_plan", "ord").alias("last"), F.max("ord").alias("n")), "trace", "left")
    rows = []
    for r in ends.orderBy("trace").toLocalIterator():
        plan = lambda i, t=r.trace: made.where((F.col("trace") == t) & (F.col("ord") == i)).select("out_plan", "step").first()
        if r.last is None:
            rows.append((r.trace, None, None))
        elif not diagnose.result_differs(spark, d, r.first, r.last):
            rows.append((r.trace, True, None))
        else:
            good, bad = -1, r.n
            while bad - good > 1:
                middle = (good + bad) // 2
                if diagnose.result_differs(spark, d, r.first, plan(middle).out_plan):
                    bad = middle
                else:
                    good = middle
            rows.append((r.trace, False, plan(bad).step))
    return spark.createDataFrame(rows, "trace string, equal boolean, first_bad string")


def plan_operators(spark: SparkSession, d: str) -> DataFrame:
    """Operators of every query plan in preorder."""
    rows = [(name, i, len(path), n.kind, signature(n)) for name, p in sorted(star.PLANS.items()) for i, (path, n) in enumerate(preorder(p))]
    return spark.createDataFrame(rows, "query string, node_id int, depth int, kind string, sig bigint")


def phase_steps(spark: SparkSession, d: str) -> DataFrame:
    """(phase, replayed, changes): each phase of a query, replayed rule by rule, ends where Spark's own does."""
    spark.read.parquet(f"{d}/orders.parquet").createOrReplaceTempView("orders")
    query = "SELECT o_custkey, count(*) AS n FROM orders WHERE o_totalprice > 1000 AND 1 = 1 GROUP BY o_custkey"
    rows = []
    for phase, (steps, same) in (("analysis", replay(spark, query, "analysis")), ("optimization", replay(spark, query)), ("planning", replay_planning(spark, query))):
        rows.append((phase, same, any(s.effective for s in steps)))
    return spark.createDataFrame(rows, "phase string, replayed boolean, changes boolean")


def best_path(spark: SparkSession, d: str) -> DataFrame:
    """Back from the last plan of each trace to the first, along what produced each plan."""
    w = Window.partitionBy("trace").orderBy("ord")
    p = plans(spark, d).withColumn("produced_by", F.lag("plan").over(w)).withColumn("goal", F.lead("plan").over(w).isNull())
    return _best_path(spark, p.select("plan", "produced_by", "goal"))


QUERIES = {
    f.__name__: f
    for f in (rules_explained, search_stats, study_pairs, study_cut, bound_audit, consistency, rule_influence, influence_kept, fault_steps, fault_findings, fault_symptoms, blamed_steps, argument_links, result_checks, plan_operators, phase_steps, best_path)
}
#: what the faults were planted for, the declared influence of the rules and the worked links, by hand
ORACLES = {
    "fault_symptoms": "SELECT trace || '/' || about AS trace, family, detector, symptom FROM (VALUES ('f1_self_anti', 'transformation', 'self_predicate', 'wrong rows'), ('f2_prune_loop', 'workflow', 'loop', 'sub-optimal'), ('f2_prune_loop', 'workflow', 'cap', 'sub-optimal'), ('f2_prune_loop', 'workflow', 'undo', 'sub-optimal'), ('f3_union_prune', 'transformation', 'lost_subtree', 'wrong rows'), ('f3_union_prune', 'transformation', 'unexplained', 'wrong rows'), ('f4_pred_growth', 'workflow', 'growth', 'crash'), ('f4_pred_growth', 'workflow', 'unfinished', 'crash'), ('f5_five_steps', 'workflow', 'loop', 'sub-optimal'), ('f5_five_steps', 'workflow', 'undo', 'sub-optimal'), ('f5_five_steps', 'workflow', 'growth', 'crash'), ('f5_five_steps', 'workflow', 'unfinished', 'crash')) t(trace, family, detector, symptom), " + faults.ASKED,
    "result_checks": "SELECT * FROM (VALUES ('f1_self_anti', false, 'push_anti_join'), ('f2_prune_loop', true, NULL), ('f3_union_prune', false, 'filter_pushdown'), ('f4_pred_growth', true, NULL), ('f5_five_steps', true, NULL), ('n1_self_anti', true, NULL), ('n2_prune_loop', true, NULL), ('n3_union_prune', true, NULL), ('n4_pred_growth', true, NULL), ('n5_five_steps', true, NULL)) t(trace, equal, first_bad)",
    "blamed_steps": "SELECT trace || '/' || about AS trace, steps, grown FROM (VALUES ('f4_pred_growth', 'push_transitive', true), ('f5_five_steps', 'infer_predicate,merge_predicates,pull_condition,push_predicate,split_predicate', true)) t(trace, steps, grown), " + faults.ASKED,
    "consistency": "SELECT bound, about, 0::BIGINT AS violations, true AS seen FROM (VALUES ('zero'), ('max_kind'), ('group_sum_partition'), ('group_sum')) t(bound), " + faults.ASKED,
    "influence_kept": "SELECT about, rule, kind, 1 AS declared, true AS kept FROM (VALUES ('R01', 'Filter'), ('R02', 'Filter'), ('R03', 'Filter'), ('R04', 'Filter'), ('R08', 'Filter'), ('R09', 'Filter'), ('R10', 'Filter'), ('R12', 'Project'), ('R13', 'Project'), ('R14', 'Project'), ('R19', 'Join'), ('R19', 'Relation'), ('R20', 'Filter'), ('R20', 'Relation'), ('R20', 'Empty'), ('R21', 'Join'), ('R21', 'Relation'), ('R22', 'Distinct'), ('R22', 'Aggregate'), ('R23', 'Intersect'), ('R23', 'Join'), ('R23', 'Distinct'), ('R24', 'Except'), ('R24', 'Join'), ('R24', 'Distinct'), ('R25', 'Sort')) t(rule, kind), " + faults.ASKED,
    "argument_links": "SELECT id || '/' || about AS id, f::INT AS from_node, fa::INT AS from_arg, t::INT AS to_node, ta::INT AS to_arg, rules FROM (VALUES ('push', 0, 0, 1, 0, 'R01'), ('push', 0, 1, 0, 0, 'R01,R03'), ('push', 2, 0, 2, 0, ''), ('push', 3, 0, 3, 0, ''), ('split', 0, 0, 0, 0, 'R01'), ('split', 0, 1, 1, 0, 'R01'), ('split', 1, 0, 2, 0, ''), ('unused_join', 0, 0, 0, 0, ''), ('unused_join', 2, 0, 1, 0, '')) x(id, f, fa, t, ta, rules), " + worked.ASKED_PARTS,
    "phase_steps": "SELECT * FROM (VALUES ('analysis', true, true), ('optimization', true, true), ('planning', true, true)) t(phase, replayed, changes)",
    "best_path": "WITH RECURSIVE p AS (SELECT o_orderkey AS plan, lag(o_orderkey) OVER w AS produced_by, lead(o_orderkey) OVER w IS NULL AS goal FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)), way(goal, plan, back) AS (SELECT plan, plan, 0 FROM p WHERE goal UNION ALL SELECT way.goal, p.produced_by, way.back + 1 FROM way JOIN p ON way.plan = p.plan WHERE p.produced_by IS NOT NULL) SELECT * FROM way",
}


def spark_pairs(spark: SparkSession, sqls: dict[str, str]) -> DataFrame:
    """(query, step, name, from_sig, to_sig, from_plan, to_plan) of every step of Spark's optimizer that changes a query's plan."""
    from plantrace.plans.from_catalyst import Importer
    from plantrace.sources.capture import replay

    rows = []
    for query, sql in sqls.items():
        steps, _ = replay(spark, sql)
        importer = Importer()
        for s in steps:
            if s.level == 3 and s.effective:
                p, q = importer.plan(s.before.toJSON()), importer.plan(s.after.toJSON())
                rows.append((query, s.step_id, s.name, signature(p), signature(q), encode(p), encode(q)))
    return spark.createDataFrame(rows, f"query string, step int, name string, {batch.PAIRS}")


def spark_steps_explained(spark: SparkSession, d: str) -> DataFrame:
    """Spark's own optimization of the issue queries and two star queries, explained step by step."""
    from plantrace.plans.ir import to_sql

    for t in ("lineitem", "orders", "part", "supplier", "customer", "nation", "region"):
        spark.read.parquet(f"{d}/{t}.parquet").createOrReplaceTempView(t)
    pairs = spark_pairs(spark, {name: to_sql(star.PLANS[name]) for name in (*sorted(star.ISSUES), "star_1_1", "star_2_1")})
    found = batch.explain_pairs(pairs.select("from_sig", "to_sig", "from_plan", "to_plan"), seconds=float("inf"), most_stored=None, most_expanded=400)
    return pairs.join(found, ["from_sig", "to_sig"]).select("query", "step", "name", "status", F.array_join("rules", ",").alias("rules"), "n_expanded")


QUERIES["spark_steps_explained"] = spark_steps_explained
