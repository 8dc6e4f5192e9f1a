"""Traces of Spark's own optimizer, and of foreign systems' logs.

Spark's rules are replayed one by one on the driver through the session's JVM
(classic sessions only): a query costs a few hundred calls, whatever its data.
Everything after that works on rows.
"""

from __future__ import annotations

import json
import re
from typing import NamedTuple

import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from plantrace.sources.tables import ensure_checkpoint_dir

NODE = "plan_sig bigint, node_id int, parent_id int, child_ord int, depth int, subtree_hi int, kind string, label string, subtree_sig bigint"
STEP = "trace_id string, step_id int, parent_step_id int, level int, ord int, name string, in_sig bigint, out_sig bigint, effective boolean, t_us bigint"


class Step(NamedTuple):
    step_id: int
    parent: int | None
    level: int
    name: str
    before: object
    after: object
    effective: bool


def seq(x) -> list:
    return [x.apply(i) for i in range(x.size())]


def canonical(text: str) -> str:
    """A plan's text with attribute numbers in order of first appearance."""
    seen: dict[str, int] = {}
    return re.sub(r"#(\d+)L?", lambda m: f"#{seen.setdefault(m[1], len(seen))}", text)


def capture_phases(spark: SparkSession, sql: str) -> dict[str, str]:
    """A query's plan after parsing, analysis, optimization, planning and preparation."""
    q = spark.sql(sql)._jdf.queryExecution()
    named = {"parsed": q.logical(), "analyzed": q.analyzed(), "optimized": q.optimizedPlan(), "planned": q.sparkPlan(), "executed": q.executedPlan()}
    return {k: canonical(p.toString()) for k, p in named.items()}


def capture_adaptive(spark: SparkSession, sql: str) -> dict[str, str]:
    """The adaptive plan before and after the query has run; runs it."""
    df = spark.sql(sql)
    plan = df._jdf.queryExecution().executedPlan()
    first = plan.toString()
    df.collect()
    return {"initial": canonical(first), "final": canonical(df._jdf.queryExecution().executedPlan().toString())}


def capture_planning(spark: SparkSession) -> dict[str, list[str]]:
    """The names of the planner's strategies and of the optimizer's batches."""
    state = spark._jsparkSession.sessionState()
    return {"strategies": [s.getClass().getSimpleName() for s in seq(state.planner().strategies())], "batches": [b.name() for b in seq(state.optimizer().batches())]}


def replay(spark: SparkSession, sql: str, phase: str = "optimization") -> tuple[list[Step], bool]:
    """Every rule run of a phase (analysis or optimization) as a step within its iteration
    within its batch, and whether the last plan has the result of Spark's own."""
    q = spark.sql(sql)._jdf.queryExecution()
    state = spark._jsparkSession.sessionState()
    if phase == "analysis":
        plan, batches, own = state.sqlParser().parsePlan(sql), state.analyzer().batches(), q.analyzed()
    else:
        plan, batches, own = q.withCachedData(), state.optimizer().batches(), q.optimizedPlan()
    steps: list[Step] = []

    def add(parent, level, name, before):
        steps.append(Step(len(steps), parent, level, name, before, None, False))
        return len(steps) - 1

    def close(i, after):
        steps[i] = steps[i]._replace(after=after, effective=not after.fastEquals(steps[i].before))

    for batch in seq(batches):
        outer = add(None, 1, batch.name(), plan)
        for n in range(batch.strategy().maxIterations()):
            start = plan
            inner = add(outer, 2, f"{batch.name()} #{n + 1}", plan)
            for rule in seq(batch.rules()):
                i = add(inner, 3, rule.ruleName().rsplit(".", 1)[-1], plan)
                plan = rule.apply(plan)
                close(i, plan)
            close(inner, plan)
            if plan.fastEquals(start):
                break
        close(outer, plan)
    return steps, plan.sameResult(own)


def replay_planning(spark: SparkSession, sql: str, adaptive: bool = False) -> tuple[list[Step], bool]:
    """The steps from the optimized plan to the executed one: the planner, then each rule of the
    preparation; and whether Spark's own executed plan reads the same. Without adaptive execution,
    which else takes the later rules into the running query."""
    conf, before = "spark.sql.adaptive.enabled", spark.conf.get("spark.sql.adaptive.enabled")
    spark.conf.set(conf, str(adaptive).lower())
    try:
        q = spark.sql(sql)._jdf.queryExecution()
        plan = q.sparkPlan()
        steps = [Step(0, None, 1, "planning", q.optimizedPlan(), plan, True), Step(1, None, 1, "preparation", plan, None, False)]
        for rule in seq(q.preparations()):
            after = rule.apply(plan)
            steps.append(Step(len(steps), 1, 2, rule.ruleName().rsplit(".", 1)[-1], plan, after, not after.fastEquals(plan)))
            plan = after
        steps[1] = steps[1]._replace(after=plan, effective=not plan.fastEquals(steps[1].before))
        text = lambda x: re.sub(r"plan_id=\d+", "plan_id", canonical(x.toString()))
        return steps, text(plan) == text(q.executedPlan())
    finally:
        spark.conf.set(conf, before)


def shred(plan) -> list[tuple]:
    """A JVM plan's operators in preorder: (id, parent, place, depth, last id below, kind, label, signature)."""
    rows: list[list] = []

    def walk(p, parent, place, depth):
        me = len(rows)
        label = canonical(p.simpleString(10_000))
        rows.append([me, parent, place, depth, me, p.nodeName(), label, 0])
        sigs = [walk(c, me, i, depth + 1) for i, c in enumerate(seq(p.children()))]
        rows[me][4] = len(rows) - 1
        rows[me][7] = xxhash.xxh64_intdigest(json.dumps([label, sigs])) - (1 << 63)
        return rows[me][7]

    walk(plan, None, 0, 0)
    return [tuple(r) for r in rows]


def trace_rows(spark: SparkSession, trace_id: str, steps: list[Step]) -> tuple[DataFrame, DataFrame]:
    """(steps, plan nodes): plans are stored by signature, so equal plans once."""
    known: dict[str, int] = {}
    nodes: list[tuple] = []

    def sig(plan):
        if plan is None:
            return None
        text = canonical(plan.toString())
        if text not in known:
            known[text] = xxhash.xxh64_intdigest(text) - (1 << 63)
            nodes.extend((known[text], *r) for r in shred(plan))
        return known[text]

    rows = [(trace_id, s.step_id, s.parent, s.level, s.step_id, s.name, sig(s.before), sig(s.after), s.effective, 0) for s in steps]
    return spark.createDataFrame(rows, STEP), spark.createDataFrame(nodes, NODE)


def change_log(steps: list[Step]) -> list[str]:
    """Leaf steps and batches as the lines that a plan change log has."""
    out = []
    for s in steps:
        if s.level == 3:
            out += [f"=== Applying Rule {s.name} ===", *[f" {x}" for x in s.after.toString().split("\n")]] if s.effective else [f"Rule {s.name} has no effect."]
    return out


def parse_change_log(lines: DataFrame) -> DataFrame:
    """(trace, ord, name, effective, n_lines) from log lines (trace, n, line) that other lines may stand between."""
    w = Window.partitionBy("trace").orderBy("n")
    applied = F.regexp_extract("line", r"=== Applying Rule (?:[\w.$]*\.)?([\w$]+) ===", 1)
    idle = F.regexp_extract("line", r"Rule (?:[\w.$]*\.)?([\w$]+) has no effect", 1)
    marked = lines.withColumn("_name", F.when(applied != "", applied).when(idle != "", idle)).withColumn("_step", F.count("_name").over(w))
    return marked.where("_step > 0").groupBy("trace", "_step").agg(F.min_by("_name", "n").alias("name"), F.min_by(F.col("line").contains("=== Applying"), "n").alias("effective"), (F.count("*") - 1).alias("n_lines")).select("trace", F.col("_step").alias("ord"), "name", "effective", "n_lines")


def read_trace_json(spark: SparkSession, path: str) -> DataFrame:
    """Before and after records of another system, one JSON object a line; what cannot be read goes to _corrupt."""
    return spark.read.schema(f"{STEP}, _corrupt string").option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt").json(path)


def write_store(steps: DataFrame, nodes: DataFrame, path: str, buckets: int = 16) -> None:
    """Steps by bucket of their trace, plan nodes by bucket of their signature."""
    steps.withColumn("trace_bucket", F.pmod(F.xxhash64("trace_id"), F.lit(buckets)).cast("int")).write.mode("append").partitionBy("trace_bucket").parquet(f"{path}/step")
    nodes.withColumn("plan_bucket", F.pmod(F.xxhash64("plan_sig"), F.lit(buckets)).cast("int")).write.mode("append").partitionBy("plan_bucket").parquet(f"{path}/plan_node")


def best_path(spark: SparkSession, explored: DataFrame, most_rounds: int = 64) -> DataFrame:
    """(goal, plan, back): the chain from each goal to the plan that nothing produced.
    explored: (plan, produced_by, goal). Ways double in each round: what is known up to n
    plans back leads on to what its end knows, so a chain of n plans takes log2(n) joins."""
    ensure_checkpoint_dir(spark)
    up = explored.where("produced_by is not null").select("plan", F.col("produced_by").alias("far"), F.lit(1).alias("hops"))
    way = explored.where("goal").select(F.col("plan").alias("goal"), "plan", F.lit(0).alias("back"))
    for _ in range(most_rounds):
        up = up.checkpoint()
        if up.isEmpty():
            return way
        # whoever is known gets the plan `hops` further back; then the hops double
        way = way.unionByName(way.join(up, "plan").select("goal", F.col("far").alias("plan"), (F.col("back") + F.col("hops")).cast("int").alias("back"))).checkpoint()
        ahead = up.select(F.col("plan").alias("far"), F.col("far").alias("_next"), F.col("hops").alias("_more"))
        up = up.join(ahead, "far").select("plan", F.col("_next").alias("far"), (F.col("hops") + F.col("_more")).alias("hops"))
    raise RecursionError("the chain is longer than two to the number of rounds")


def capture_log(spark: SparkSession, sql: str, path: str) -> DataFrame:
    """(trace, n, line): what Spark itself logs while it optimizes a query, written to a file of the driver."""
    log = spark._jvm.org.apache.logging.log4j
    level = log.Level.WARN
    context = log.LogManager.getContext(False)
    conf = context.getConfiguration()
    layout = log.core.layout.PatternLayout.newBuilder().withPattern("%m%n").build()
    appender = log.core.appender.FileAppender.newBuilder().setName("plan-changes").withFileName(path).setLayout(layout).setConfiguration(conf).build()
    appender.start()
    name = "org.apache.spark.sql.catalyst.rules.PlanChangeLogger"
    logger = log.core.config.LoggerConfig(name, level, False)
    logger.addAppender(appender, level, None)
    conf.addLogger(name, logger)
    context.updateLoggers()
    before = spark.conf.get("spark.sql.planChangeLog.level", None)
    spark.conf.set("spark.sql.planChangeLog.level", "WARN")
    try:
        spark.sql(sql)._jdf.queryExecution().optimizedPlan()
    finally:
        if before is None:
            spark.conf.unset("spark.sql.planChangeLog.level")
        else:
            spark.conf.set("spark.sql.planChangeLog.level", before)
        conf.removeLogger(name)
        context.updateLoggers()
        appender.stop()
    with open(path, encoding="utf-8") as f:
        return spark.createDataFrame([("log", i, x.rstrip("\n")) for i, x in enumerate(f)], "trace string, n int, line string")
