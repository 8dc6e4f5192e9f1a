"""Many pairs of plans at once, and one hard pair over many tasks."""

from __future__ import annotations

import random

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from plantrace.plans import search
from plantrace.plans.ir import Node, counts, decode, encode, signature
from plantrace.plans.rules import CORE, RuleSet
from plantrace.sources.tables import ensure_checkpoint_dir

PAIRS = "from_sig bigint, to_sig bigint, from_plan string, to_plan string"
RESULT = "from_sig bigint, to_sig bigint, bound string, status string, length int, rules array<string>, plans array<string>, n_expanded bigint, n_stored bigint, elapsed_us bigint"


def pair_rows(spark: SparkSession, pairs: list[tuple[Node, Node]]) -> DataFrame:
    return spark.createDataFrame([(signature(p), signature(q), encode(p), encode(q)) for p, q in pairs], PAIRS)


def explain_pairs(pairs: DataFrame, bound: str = "group_sum", seconds: float = 1800, most_stored: int | None = 2_000_000, rules: RuleSet = CORE, most_expanded: int | None = None) -> DataFrame:
    """A search for every distinct pair; length, rules and plans are null for what is not FOUND. Pairs spread over tasks by a hash of both
    signatures, one task's pairs run one after another with bounded memory each;
    what ends with BUDGET is for explain_frontier()."""

    def run(frames):
        for frame in frames:
            rows = []
            for r in frame.itertuples():
                f = search.explain(decode(r.from_plan), decode(r.to_plan), bound, rules, seconds, most_stored, most_expanded)
                way = (len(f.steps), [x for x, _ in f.steps], [encode(p) for p in f.plans]) if f.status == "FOUND" else (None, None, None)
                rows.append((r.from_sig, r.to_sig, bound, f.status, *way, f.expanded, f.stored, int(f.seconds * 1e6)))
            yield pd.DataFrame(rows, columns=["from_sig", "to_sig", "bound", "status", "length", "rules", "plans", "n_expanded", "n_stored", "elapsed_us"])

    once = pairs.dropDuplicates(["from_sig", "to_sig"])
    spark = pairs.sparkSession
    # rows are few and their searches long: a fixed number of tasks, which Spark doesn't join by size
    tasks = max(4 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    return once.repartition(tasks, F.xxhash64("from_sig", "to_sig")).mapInPandas(run, RESULT)


def missing(pairs: DataFrame, known: DataFrame) -> DataFrame:
    """The pairs that a store of results does not have yet."""
    return pairs.join(known.select("from_sig", "to_sig"), ["from_sig", "to_sig"], "left_anti")


def explain_frontier(spark: SparkSession, p: Node, q: Node, bound: str = "group_sum", most_levels: int = 40, rules: RuleSet = CORE) -> search.Found:
    """Best-first search whose states are rows: each round expands all open states
    of the least estimate at once. States are deduplicated by an exchange on their
    signature; every round is checkpointed and the driver sees counts and the one path."""
    ensure_checkpoint_dir(spark)
    h, want = search.Bound(bound, rules), counts(q)
    schema = "sig bigint, plan string, g int, f int, parent bigint, rule string, site array<int>, open boolean"
    first = h(counts(p), want)
    if first == float("inf"):
        return search.Found("UNREACHABLE", (), (), 0, 0, 0.0)
    goal = signature(q)
    states = spark.createDataFrame([(signature(p), encode(p), 0, int(first), None, None, None, True)], schema)
    expanded = 0

    def grow(frames):
        for frame in frames:
            rows = []
            for r in frame.itertuples():
                for rule, site, after in rules.neighbours(decode(r.plan)):
                    rest = h(counts(after), want)
                    if rest < float("inf"):
                        rows.append((signature(after), encode(after), r.g + 1, r.g + 1 + int(rest), r.sig, rule, list(site), True))
            yield pd.DataFrame(rows, columns=["sig", "plan", "g", "f", "parent", "rule", "site", "open"])

    for _ in range(most_levels):
        least = states.where("open").agg(F.min("f").alias("f"), F.min(F.when(F.col("sig") == goal, F.col("f"))).alias("goal")).first()
        if least.f is None:
            return search.Found("UNREACHABLE", (), (), expanded, states.count(), 0.0)
        if least.goal is not None and least.goal <= least.f:
            break
        now = states.where(F.col("open") & (F.col("f") == least.f))
        expanded += now.count()
        grown = now.repartition("sig").mapInPandas(grow, schema)
        closed = states.withColumn("open", F.col("open") & (F.col("f") != least.f))
        # of the rows of one state: a closed one first (estimates are consistent), else the shortest way
        best = F.min_by(F.struct("plan", "g", "f", "parent", "rule", "site", "open"), F.struct("open", "g", F.coalesce("parent", F.lit(-(1 << 62))), "rule", "site"))
        states = closed.unionByName(grown).groupBy("sig").agg(best.alias("s")).select("sig", "s.*").checkpoint()
    else:
        return search.Found("BUDGET", (), (), expanded, states.count(), 0.0)
    steps, plans, at = [], [q], goal
    while at is not None:
        row = states.where(F.col("sig") == at).select("plan", "parent", "rule", "site").first()
        if row.parent is not None:
            steps.append((row.rule, tuple(row.site)))
        plans.append(decode(row.plan))
        at = row.parent
    return search.Found("FOUND", tuple(reversed(steps)), tuple(reversed(plans[1:])), expanded, states.count(), 0.0)


def walked_pairs(plans: dict[str, Node], per_length: int, longest: int, seed: int = 7, rules: RuleSet = CORE) -> list[tuple[str, int, Node, Node]]:
    """(query, steps walked, p, q): random walks that never come back to a plan, `per_length` for each length."""
    rng = random.Random(seed)
    names, out = sorted(plans), []
    for length in range(1, longest + 1):
        made = tries = 0
        while made < per_length and tries < 50 * per_length:
            tries += 1
            name = rng.choice(names)
            p = q = plans[name]
            seen = {p}
            for _ in range(length):
                ahead = [after for *_, after in rules.neighbours(q) if after not in seen]
                if not ahead:
                    break
                q = rng.choice(ahead)
                seen.add(q)
            if len(seen) == length + 1:
                out.append((name, length, p, q))
                made += 1
    return out
