"""Study statistics on the given tables: customers are participants, priorities are
methods, order totals stand for times. For formulas only; no human results."""

from __future__ import annotations

from pyspark.sql import functions as F

from plantrace.functions import stats
from plantrace.sources.tables import table
from plantrace.workloads.encoded import query as _query
from plantrace.workloads.faults import ASKED

METHODS = ["full", "nolinks", "plainlog"]
TIMES = "SELECT o_orderpriority AS method, round(o_totalprice, 2)::DECIMAL(18,2)::DOUBLE AS t FROM orders"
PAIRS = "SELECT o_custkey AS p, avg(o_totalprice) FILTER (o_orderpriority LIKE '1%') AS a, avg(o_totalprice) FILTER (o_orderpriority LIKE '5%') AS b FROM orders GROUP BY 1"


def times(spark, d):
    return table(spark, d, "orders").select(F.col("o_orderpriority").alias("method"), F.col("o_totalprice").cast("decimal(18,2)").cast("double").alias("t"))


@_query("SELECT participant::INT AS participant, task::INT AS task, ((participant + task) % 8)::INT AS case_id, ['full', 'nolinks', 'plainlog'][1 + (participant + task + participant // 3) % 3] AS method FROM range(24) a(participant), range(6) b(task)")
def latin_assign(spark, d):
    return stats.latin_assign(spark, 24, 8, 6, METHODS)


def _numbers(sql: str) -> str:
    return f"SELECT method, round(least, 2) AS least, round(q1, 2) AS q1, round(median, 2) AS median, round(q3, 2) AS q3, round(most, 2) AS most, n FROM ({sql})"


@_query(_numbers(f"SELECT method, min(t) AS least, quantile_cont(t, 0.25) AS q1, quantile_cont(t, 0.5) AS median, quantile_cont(t, 0.75) AS q3, max(t) AS most, count(*) AS n FROM ({TIMES}) GROUP BY method"))
def boxplot5(spark, d):
    s = stats.summaries(times(spark, d), "method", "t")
    return s.select("method", *[F.round(c, 2).alias(c) for c in ("least", "q1", "median", "q3", "most")], "n")


@_query(f"SELECT method, round(quantile_cont(t, 0.5), 2) AS median FROM ({TIMES}) GROUP BY method")
def median_by_group(spark, d):
    return stats.summaries(times(spark, d), "method", "t").select("method", F.round("median", 2).alias("median"))


@_query("SELECT lang, count(*) AS n, sum(1 - quality)::BIGINT AS wrong, round(avg(1 - quality), 6) AS rate FROM labels JOIN documents USING (doc_id) GROUP BY lang")
def error_rates(spark, d):
    rows = table(spark, d, "labels").join(table(spark, d, "documents").select("doc_id", "lang"), "doc_id")
    return rows.groupBy("lang").agg(F.count("*").alias("n"), F.sum(1 - F.col("quality")).alias("wrong"), F.round(F.avg(1 - F.col("quality")), 6).alias("rate"))


@_query(f"WITH x AS ({PAIRS}), d AS (SELECT round(a, 2)::DECIMAL(18,2) - round(b, 2)::DECIMAL(18,2) AS d FROM x WHERE a IS NOT NULL AND b IS NOT NULL), r AS (SELECT d, (rank() OVER (ORDER BY abs(d)) + (count(*) OVER (PARTITION BY abs(d)) - 1) / 2.0)::DOUBLE AS r FROM d WHERE d <> 0) SELECT coalesce(sum(r) FILTER (d > 0), 0)::DOUBLE AS w_plus, coalesce(sum(r) FILTER (d < 0), 0)::DOUBLE AS w_minus, count(*) AS n FROM r")
def wilcoxon_w(spark, d):
    o = table(spark, d, "orders")
    side = lambda like: F.round(F.avg(F.when(F.col("o_orderpriority").like(like), F.col("o_totalprice"))), 2).cast("decimal(18,2)")
    x = o.groupBy("o_custkey").agg(side("1%").alias("a"), side("5%").alias("b")).where("a is not null and b is not null")
    return stats.signed_rank(x, "a", "b").select(F.col("w_plus").cast("double").alias("w_plus"), F.col("w_minus").cast("double").alias("w_minus"), "n")


@_query(f"WITH m AS (SELECT method, avg(t) AS mean FROM ({TIMES}) GROUP BY method) SELECT method, round(1 - mean / (SELECT mean FROM m WHERE method LIKE '5%'), 6) AS saved FROM m")
def savings(spark, d):
    t = times(spark, d)
    base = t.where("method like '5%'").select("method").limit(1).first()[0]
    return stats.savings(t, "method", "t", base).select("method", F.round("saved", 6).alias("saved"))


@_query("SELECT o_orderpriority AS method, count(*) AS answers, round(avg(CASE o_orderstatus WHEN 'F' THEN 5 WHEN 'O' THEN 3 WHEN 'P' THEN 1 END), 4) AS confidence FROM orders GROUP BY o_orderpriority")
def confidence_means(spark, d):
    """Mean of answers on an ordered scale of 1 to 5, given as words: order states stand for them."""
    scale = F.create_map(*[F.lit(x) for kv in {"F": 5, "O": 3, "P": 1}.items() for x in kv])
    return table(spark, d, "orders").groupBy(F.col("o_orderpriority").alias("method")).agg(F.count("*").alias("answers"), F.round(F.avg(scale[F.col("o_orderstatus")]), 4).alias("confidence"))


SIDES = {"full before plainlog": ("1%", "5%"), "nolinks before plainlog": ("3%", "5%"), "full before nolinks": ("1%", "3%")}


def _hypothesis(name: str, a: str, b: str) -> str:
    x = f"SELECT round(avg(o_totalprice) FILTER (o_orderpriority LIKE '{a}'), 2)::DECIMAL(18,2) - round(avg(o_totalprice) FILTER (o_orderpriority LIKE '{b}'), 2)::DECIMAL(18,2) AS d FROM orders GROUP BY o_custkey"
    r = f"SELECT d, (rank() OVER (ORDER BY abs(d)) + (count(*) OVER (PARTITION BY abs(d)) - 1) / 2.0)::DOUBLE AS r FROM ({x}) WHERE d <> 0"
    return f"SELECT '{name}' AS hypothesis, coalesce(sum(r) FILTER (d > 0), 0)::DOUBLE AS w_plus, coalesce(sum(r) FILTER (d < 0), 0)::DOUBLE AS w_minus, coalesce(sum(r) FILTER (d > 0), 0) < coalesce(sum(r) FILTER (d < 0), 0) AS in_favour FROM ({r})"


@_query(" UNION ALL ".join(_hypothesis(k, a, b) for k, (a, b) in SIDES.items()))
def hypotheses(spark, d):
    """The order of methods by time, pair by pair: signed ranks of each participant's mean differences (stand-ins)."""
    o, out = table(spark, d, "orders"), None
    side = lambda like: F.round(F.avg(F.when(F.col("o_orderpriority").like(like), F.col("o_totalprice"))), 2).cast("decimal(18,2)")
    for name, (a, b) in SIDES.items():
        x = o.groupBy("o_custkey").agg(side(a).alias("a"), side(b).alias("b")).where("a is not null and b is not null")
        w = stats.signed_rank(x, "a", "b").select(F.lit(name).alias("hypothesis"), F.col("w_plus").cast("double").alias("w_plus"), F.col("w_minus").cast("double").alias("w_minus"))
        out = w if out is None else out.unionByName(w)
    return out.withColumn("in_favour", F.col("w_plus") < F.col("w_minus"))


@_query("SELECT case_id || '/' || about AS case_id, joins, has_issue FROM (VALUES ('f1_self_anti', 1, true), ('f2_prune_loop', 1, true), ('f3_union_prune', 0, true), ('f4_pred_growth', 2, true), ('f5_five_steps', 2, true), ('n1_self_anti', 1, false), ('n2_prune_loop', 1, false), ('n4_pred_growth', 2, false)) t(case_id, joins, has_issue), " + ASKED)
def eight_cases(spark, d):
    """The cases that tasks are set on: eight traces of each question, their joins, and whether the detectors find an issue."""
    from plantrace.operators import diagnose
    from plantrace.plans.ir import counts, decode
    from plantrace.workloads import faults

    names = ["f1_self_anti", "f2_prune_loop", "f3_union_prune", "f4_pred_growth", "f5_five_steps", "n1_self_anti", "n2_prune_loop", "n4_pred_growth"]
    steps = faults.kept(faults.table_traces(spark, d, names))
    joins = F.udf(lambda p: counts(decode(p))["Join"], "int")
    first = steps.groupBy(F.col("trace").alias("case_id")).agg(F.min_by("in_plan", "ord").alias("p")).select("case_id", joins("p").alias("joins"))
    found = diagnose.all_findings(steps).where("symptom not in ('undecided', 'redundant') and detector <> 'near_revisit'").select(F.col("trace").alias("case_id"), F.lit(True).alias("_hit")).distinct()
    return first.join(found, "case_id", "left").select("case_id", "joins", F.coalesce("_hit", F.lit(False)).alias("has_issue"))


@_query("SELECT * FROM (VALUES ('plan', 'topology'), ('plan', 'hierarchy'), ('plan', 'relationship'), ('step', 'topology'), ('step', 'hierarchy'), ('step', 'relationship'), ('transformation', 'topology'), ('transformation', 'hierarchy'), ('transformation', 'relationship')) t(what, how)")
def task_coverage(spark, d):
    """Every task that has a function among the views."""
    from plantrace.operators import views

    return spark.createDataFrame([(a, b) for a, b, f in views.TASKS if callable(getattr(views, f, None))], "what string, how string")
