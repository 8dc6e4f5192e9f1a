"""Steps of traces: hierarchy, repetition, loops, growth. All windows are by trace."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def fold_repeats(steps: DataFrame, by: str = "name", trace: str = "trace", order: tuple[str, ...] = ("ts", "event_id")) -> DataFrame:
    """(trace, by, island, first, last, n): runs of consecutive equal steps."""
    w = Window.partitionBy(trace).orderBy(*order)
    marked = steps.withColumn("_new", F.when(F.col(by).eqNullSafe(F.lag(by).over(w)) & (F.row_number().over(w) > 1), 0).otherwise(1)).withColumn("island", F.sum("_new").over(w).cast("long"))
    return marked.groupBy(trace, by, "island").agg(F.min(order[-1]).alias("first"), F.max(order[-1]).alias("last"), F.count("*").alias("n"))


def repeat_blocks(steps: DataFrame, periods: tuple[int, ...] = (2, 3, 4), by: str = "name", trace: str = "trace", order: tuple[str, ...] = ("ts", "event_id")) -> DataFrame:
    """(trace, event, period, run): where a block of `period` steps ends that repeats the block before it."""
    w = Window.partitionBy(trace).orderBy(*order)
    out = None
    for p in periods:
        same = steps.withColumn("_same", F.coalesce(F.col(by) == F.lag(by, p).over(w), F.lit(False))).withColumn("_breaks", F.sum(F.when(F.col("_same"), 0).otherwise(1)).over(w))
        run = F.sum(F.when(F.col("_same"), 1).otherwise(0)).over(Window.partitionBy(trace, "_breaks").orderBy(*order))
        found = same.withColumn("run", run).where(F.col("_same") & (F.col("run") % p == 0)).select(trace, F.col(order[-1]).alias("at"), F.lit(p).alias("period"), F.col("run").cast("long"))
        out = found if out is None else out.unionByName(found)
    return out


def undo_pairs(steps: DataFrame, makes: str, unmakes: str, within: int = 4, by: str = "name", trace: str = "trace", order: tuple[str, ...] = ("ts", "event_id")) -> DataFrame:
    """(trace, made, unmade): a step that inserts and the next that removes, at most `within` steps later."""
    w = Window.partitionBy(trace).orderBy(*order)
    ahead = steps
    for i in range(1, within + 1):
        ahead = ahead.withColumn(f"_n{i}", F.lead(by, i).over(w)).withColumn(f"_i{i}", F.lead(order[-1], i).over(w))
    first = F.coalesce(*[F.when(F.col(f"_n{i}") == unmakes, F.col(f"_i{i}")) for i in range(1, within + 1)])
    return ahead.where(F.col(by) == makes).select(trace, F.col(order[-1]).alias("made"), first.alias("unmade")).where("unmade is not null")


def revisits(counts: DataFrame, signature: list[str]) -> DataFrame:
    """(trace, plan, ord, next_plan, gap): the next plan of the trace with the same signature."""
    w = Window.partitionBy("trace", *signature).orderBy("ord")
    found = counts.select("trace", "plan", "ord", F.lead("plan").over(w).alias("next_plan"), (F.lead("ord").over(w) - F.col("ord")).cast("int").alias("gap"))
    return found.where("next_plan is not null")


def argument_growth(rows: DataFrame) -> DataFrame:
    """rows (trace, ord, len): previous length, running maximum and the run of growth that a row belongs to."""
    w = Window.partitionBy("trace").orderBy("ord")
    grown = rows.withColumn("prev_len", F.lag("len").over(w)).withColumn("max_len", F.max("len").over(w))
    grows = F.coalesce(F.col("len") > F.col("prev_len"), F.lit(False))
    return grown.withColumn("grows", grows).withColumn("run", F.sum(F.when(F.col("grows"), 0).otherwise(1)).over(w).cast("long"))


def hierarchy(marks: DataFrame, trace: str = "trace", order: str = "ord") -> DataFrame:
    """Nested steps from enter (+1) and exit (-1) marks (trace, ord, mark, name): level,
    interval lo..hi, parent (the last step entered one level above)."""
    w = Window.partitionBy(trace).orderBy(order)
    level = marks.withColumn("level", F.sum("mark").over(w) + F.when(F.col("mark") < 0, 1).otherwise(0))
    same = Window.partitionBy(trace, "level").orderBy(order)
    entered = level.withColumn("hi", F.lead(order).over(same)).withColumn("nth", F.sum(F.when(F.col("mark") > 0, 1).otherwise(0)).over(w))
    spans = entered.where("mark > 0").select(trace, "name", "level", F.col(order).alias("lo"), "hi", "nth")
    # a step's parent: of all steps entered before, the last at the level above; levels are few
    up = Window.partitionBy(trace).orderBy("lo").rowsBetween(Window.unboundedPreceding, -1)
    deepest = spans.agg(F.max("level")).first()[0] or 0
    for n in range(1, deepest + 1):
        spans = spans.withColumn(f"_l{n}", F.max(F.when(F.col("level") == n, F.col("lo"))).over(up))
    parent = F.coalesce(*[F.when(F.col("level") == n + 1, F.col(f"_l{n}")) for n in range(1, deepest)]) if deepest > 1 else F.lit(None)
    return spans.select(trace, "name", "level", "lo", "hi", parent.cast("long").alias("parent"), ((F.col("hi") - F.col("lo") - 1) / 2).cast("long").alias("height"))


def attach_plans(steps: DataFrame, plans: DataFrame) -> DataFrame:
    """steps (trace, at) with in_plan, the last plan (trace, at, plan) at or before them: one sort by trace, no pairs. Steps without a trace get none."""
    plans = plans.where("trace is not null")
    both = steps.select("*", F.lit(1).alias("_step"), F.lit(None).cast(plans.schema["plan"].dataType).alias("plan")).unionByName(plans.select("trace", "at", "plan").withColumn("_step", F.lit(0)), allowMissingColumns=True)
    w = Window.partitionBy("trace").orderBy("at", "_step").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("in_plan", F.last("plan", ignorenulls=True).over(w)).where("_step = 1").drop("_step", "plan")
