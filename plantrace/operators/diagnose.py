"""Detectors over traces of plans: rows (trace, ord, step, loop, in_plan, out_plan).

Relational parts are windows by trace; searching and walking plans happens in
Arrow batches, once for each distinct pair or plan. A finding is (trace, family,
detector, ord, evidence); all_findings counts equal ones.
"""

from __future__ import annotations

import pandas as pd
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from plantrace.plans.batch import PAIRS, explain_pairs
from plantrace.plans.ir import counts, decode, preorder, refs, signature, to_df

PLAN = "plan string, sig bigint, n_relations int, longest int, self_terms int, invalid int, subtrees array<bigint>, shape bigint, operators array<bigint>"


def by_trace():
    return Window.partitionBy("trace").orderBy("ord")


def finding(rows: DataFrame, family: str, detector: str, evidence) -> DataFrame:
    return rows.select("trace", F.lit(family).alias("family"), F.lit(detector).alias("detector"), "ord", evidence.cast("string").alias("evidence"))


def plan_facts(steps: DataFrame) -> DataFrame:
    """Facts of every distinct plan: signature, relations, longest argument, terms on one column of
    both sides, operators that read what nothing below gives, subtree signatures."""
    from plantrace.plans.ir import columns

    def self_term(t):
        return not isinstance(t, str) and t[0] == "=" and not isinstance(t[1], str) and t[1][0] == "+" and refs(t[1]) == refs(t[2]) and len(refs(t)) == 1

    def digest(x):
        return xxhash.xxh64_intdigest(repr(x)) - (1 << 63)

    def missing(n):
        given = frozenset().union(*[columns(c) for c in n.children])
        used = {"Filter": lambda: refs(("and", *n.args)), "Project": lambda: refs(("and", *[e for _, e in n.args])), "Join": lambda: refs(("and", *n.args[1])), "Aggregate": lambda: frozenset(n.args[0]) | refs(("and", *[e for *_, e in n.args[1]]))}.get(n.kind)
        return bool(used and used() - given)

    def run(frames):
        for f in frames:
            rows = []
            for text in f["plan"]:
                p = decode(text)
                all_ = [n for _, n in preorder(p)]
                rows.append((text, signature(p), counts(p)["Relation"], max(len(repr(n.args)) for n in all_), sum(self_term(t) for n in all_ if n.kind == "Filter" for t in n.args), sum(map(missing, all_)), [signature(n) for n in all_], digest([(len(path), n.kind) for path, n in preorder(p)]), [digest((n.kind, n.args)) for n in all_]))
            yield pd.DataFrame(rows, columns=[c.split()[0] for c in PLAN.split(", ")])

    plans = steps.select(F.col("in_plan").alias("plan")).union(steps.select("out_plan")).where("plan is not null").distinct()
    return plans.mapInPandas(run, PLAN)


def with_facts(steps: DataFrame) -> DataFrame:
    facts = plan_facts(steps)
    a = facts.select(F.col("plan").alias("in_plan"), *[F.col(c).alias(f"in_{c}") for c in facts.columns[1:]])
    b = facts.select(F.col("plan").alias("out_plan"), *[F.col(c).alias(f"out_{c}") for c in facts.columns[1:]])
    return steps.join(a, "in_plan", "left").join(b, "out_plan", "left")


def noop(s: DataFrame) -> DataFrame:
    return finding(s.where("in_sig = out_sig"), "workflow", "noop", F.col("step"))


def loops(s: DataFrame, least: int = 3) -> DataFrame:
    """Plans that a trace leaves and comes back to, at least so often."""
    moved = s.where("in_sig <> out_sig")
    again = moved.groupBy("trace", F.col("out_sig").alias("sig")).agg(F.count("*").alias("n"), F.min("ord").alias("ord")).where(F.col("n") >= least)
    return finding(again, "workflow", "loop", F.col("n"))


def cap_hit(s: DataFrame, cap: int = 100) -> DataFrame:
    return finding(s.groupBy("trace").agg(F.max("ord").alias("ord"), (F.max("loop") + 1).alias("n")).where(F.col("n") >= cap), "workflow", "cap", F.col("n"))


def undo(s: DataFrame, within: int = 4) -> DataFrame:
    """Pairs of steps of which the second removes the subtrees that the first has made and leads back to its plan."""
    came = F.array_except("out_subtrees", "in_subtrees")
    went = F.array_except("in_subtrees", "out_subtrees")
    e = s.select("trace", "ord", "step", "in_sig", "out_sig", F.size(came).alias("n_came"), F.hash(F.sort_array(came)).alias("came"), F.hash(F.sort_array(went)).alias("went"))
    out = None
    for i in range(1, within + 1):
        hit = e.withColumn("_w", F.lead("went", i).over(by_trace())).withColumn("_later", F.lead("step", i).over(by_trace())).withColumn("_back", F.lead("out_sig", i).over(by_trace()))
        hit = hit.where("n_came > 0 and came = _w and in_sig = _back and step <> _later")
        out = hit if out is None else out.unionByName(hit)
    pairs = out.groupBy("trace", "step", "_later").agg(F.min("ord").alias("ord"), F.count("*").alias("n"))
    return finding(pairs, "workflow", "undo", F.concat_ws(" / ", "step", "_later", "n"))


def growth(s: DataFrame, least: int = 9_999) -> DataFrame:
    """Arguments that grow step by step beyond so many characters."""
    rising = s.withColumn("_rises", F.coalesce(F.col("out_longest") > F.col("in_longest"), F.lit(False)))
    found = rising.where("_rises").groupBy("trace").agg(F.min("ord").alias("ord"), F.max("out_longest").alias("n"), F.count("*").alias("steps")).where((F.col("n") > least) & (F.col("steps") > 2))
    return finding(found, "workflow", "growth", F.col("n"))


def unfinished(s: DataFrame) -> DataFrame:
    return finding(s.where("out_plan is null"), "workflow", "unfinished", F.col("step"))


def lost_subtree(s: DataFrame, statuses: DataFrame) -> DataFrame:
    """Relations that vanish by a step that no sequence of rules explains: outer joins that nobody reads,
    false filters and joins with nothing may take them away. A search out of budget is told apart."""
    fewer = s.where("out_n_relations < in_n_relations").join(statuses, ["in_plan", "out_plan"]).where("status <> 'FOUND'")
    return finding(fewer, "transformation", "lost_subtree", F.when(F.col("status") == "BUDGET", F.concat_ws(" ", "step", "status")).otherwise(F.col("step")))


def self_predicate(s: DataFrame) -> DataFrame:
    return finding(s.where("out_self_terms > in_self_terms"), "transformation", "self_predicate", F.col("step"))


def invalid(s: DataFrame) -> DataFrame:
    return finding(s.where("out_invalid > in_invalid"), "transformation", "invalid", F.col("step"))


def near_revisit(s: DataFrame, most: int = 2) -> DataFrame:
    """Plans that equal an earlier plan of their trace but for one operator's arguments: in kinds and shape
    the two are the same, and they differ in at most `most` operators. However far apart the two are, each plan
    is compared with the first of its shape and the last before it, not with all."""
    moved = s.where("in_sig <> out_sig")
    seen = moved.select("trace", "ord", "step", F.col("out_shape").alias("shape"), F.col("out_sig").alias("sig"), F.col("out_operators").alias("ops"))
    begun = moved.withColumn("_n", F.row_number().over(by_trace())).where("_n = 1").select("trace", (F.col("ord") - 1).alias("ord"), F.lit(None).cast("string").alias("step"), F.col("in_shape").alias("shape"), F.col("in_sig").alias("sig"), F.col("in_operators").alias("ops"))
    w = Window.partitionBy("trace", "shape").orderBy("ord")
    old = seen.unionByName(begun).withColumns({f"{k}_{c}": f(c).over(w) for c in ("sig", "ops") for k, f in (("first", F.first), ("last", F.lag))})
    # operators as (kind, arguments) digests in preorder; equal shapes have as many
    apart = lambda other: F.aggregate(F.zip_with("ops", other, lambda a, b: (a != b).cast("int")), F.lit(0), lambda x, y: x + y)
    near = lambda k: F.col(f"{k}_sig").isNotNull() & (F.col(f"{k}_sig") != F.col("sig")) & (apart(f"{k}_ops") <= most)
    return finding(old.where("step is not null").where(near("first") | near("last")), "workflow", "near_revisit", F.col("step"))


def slow_plan(times: DataFrame, factor: float = 2.0) -> DataFrame:
    """times (trace, ord, step, seconds): plans that take `factor` times as long as the best before them."""
    best = F.min("seconds").over(by_trace().rowsBetween(Window.unboundedPreceding, -1))
    return finding(times.withColumn("_best", best).where(F.col("seconds") > factor * F.col("_best")), "transformation", "slow_plan", F.col("step"))


def searched(steps: DataFrame, seconds: float = float("inf"), most_expanded: int | None = 300) -> DataFrame:
    """(in_plan, out_plan, status) of each distinct transition that changes the plan."""
    pairs = steps.where("out_plan is not null and in_plan <> out_plan").select(F.col("in_plan").alias("from_plan"), F.col("out_plan").alias("to_plan")).distinct()
    keyed = pairs.select(F.xxhash64("from_plan").alias("from_sig"), F.xxhash64("to_plan").alias("to_sig"), "from_plan", "to_plan")
    assert [f.name for f in keyed.schema] == [c.split()[0] for c in PAIRS.split(", ")]
    keys = explain_pairs(keyed, seconds=seconds, most_stored=None, most_expanded=most_expanded).select("from_sig", "to_sig", "status")
    return keyed.join(keys, ["from_sig", "to_sig"]).select(F.col("from_plan").alias("in_plan"), F.col("to_plan").alias("out_plan"), "status")


def unexplained(steps: DataFrame, statuses: DataFrame) -> DataFrame:
    """Transitions for which no rule sequence exists; those whose search ran out of budget are told apart."""
    hit = steps.join(statuses.where("status <> 'FOUND'"), ["in_plan", "out_plan"])
    return finding(hit, "transformation", "unexplained", F.concat_ws(" ", "step", "status"))


def result_differs(spark: SparkSession, sf_dir: str, p: str, q: str) -> bool:
    """Whether two plans give different bags of rows; runs both and compares sums of row hashes."""

    def bag(text):
        df = to_df(decode(text), spark, sf_dir)
        return df.select(F.xxhash64(*sorted(df.columns)).cast("decimal(38,0)").alias("h")).agg(F.count("*"), F.sum("h")).first()

    a, b = (to_df(decode(x), spark, sf_dir) for x in (p, q))
    if sorted(a.columns) != sorted(b.columns):
        return True
    return bag(p) != bag(q)


def locate_bad_step(spark: SparkSession, sf_dir: str, plans: list[str]) -> int | None:
    """The number of the first plan whose result is not the first plan's, by halving; None if the last agrees."""
    if not result_differs(spark, sf_dir, plans[0], plans[-1]):
        return None
    good, bad = 0, len(plans) - 1
    while bad - good > 1:
        middle = (good + bad) // 2
        if result_differs(spark, sf_dir, plans[0], plans[middle]):
            bad = middle
        else:
            good = middle
    return bad


def classify(findings: DataFrame) -> DataFrame:
    """Findings with their symptom."""
    d = F.col("detector")
    undecided = d.isin("unexplained", "lost_subtree") & F.col("evidence").endswith(" BUDGET")  # out of budget is no proof
    symptom = F.when(undecided, "undecided").when(d.isin("invalid"), "invalid plan").when(d.isin("unexplained", "lost_subtree", "self_predicate"), "wrong rows").when(d.isin("unfinished", "growth"), "crash").when(d.isin("noop"), "redundant").when(d.isin("slow_plan"), "slow plan").otherwise("sub-optimal")
    return findings.withColumn("symptom", symptom)


def all_findings(steps: DataFrame, seconds: float = float("inf"), most_expanded: int | None = 300, times: DataFrame | None = None) -> DataFrame:
    """Findings of one trace, detector and evidence once, with their number n and the first ord."""
    s = with_facts(steps)
    statuses = searched(steps, seconds, most_expanded)
    parts = [noop(s), loops(s), cap_hit(s), undo(s), growth(s), unfinished(s), lost_subtree(s, statuses), self_predicate(s), invalid(s), near_revisit(s), unexplained(steps, statuses)]
    out = parts[0]
    for p in parts[1:] + ([slow_plan(times)] if times is not None else []):
        out = out.unionByName(p)
    once = out.groupBy("trace", "family", "detector", "evidence").agg(F.min("ord").alias("ord"), F.count("*").alias("n"))
    return classify(once)
