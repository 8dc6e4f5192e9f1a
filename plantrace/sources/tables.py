"""The given tables, read as traces, plans, nodes and steps."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

KINDS = ["AF", "AO", "NF", "NO", "RF", "RO"]
#: rule, kind, amount: the greatest change of the kind's count by one application
INFLUENCE = [("e1", "AF", 1), ("e2", "AO", 1), ("e3", "NF", 2), ("e4", "NO", 1), ("e5", "RF", 1), ("e6", "RO", 2), ("e7", "AF", 1), ("e7", "AO", 1), ("e8", "NF", 1), ("e8", "RF", 1)]


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """Leaves the session's checkpoint folder as it is; sets a temporary one only where it has none."""
    if not spark.conf.get("spark.checkpoint.dir", None) and not spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="plantrace-"))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def plans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(trace, plan, ord): every order is a plan, a customer's orders are a trace."""
    order = Window.partitionBy("trace").orderBy("o_orderdate", "plan")
    rows = table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("trace"), F.col("o_orderkey").alias("plan"), "o_orderdate")
    return rows.withColumn("ord", F.row_number().over(order).cast("long")).select("trace", "plan", "ord")


def nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(plan, kind, qty, part): every line of an order is an operator."""
    rows = table(spark, sf_dir, "lineitem")
    return rows.select(F.col("l_orderkey").alias("plan"), F.concat("l_returnflag", "l_linestatus").alias("kind"), F.col("l_quantity").cast("int").alias("qty"), F.col("l_partkey").alias("part"))


def steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(trace, event_id, ts, name, cost, k): every event is a step of its user's trace."""
    rows = table(spark, sf_dir, "events")
    return rows.select(F.col("user_id").alias("trace"), "event_id", "ts", F.col("event_type").alias("name"), F.col("value").cast("decimal(18,4)").alias("cost"), F.get_json_object("props", "$.k").cast("int").alias("k"))


#: The same views in SQL.
VIEWS = {
    "p": "p AS (SELECT o_custkey AS trace, o_orderkey AS plan, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS ord FROM orders)",
    "k": "k AS (SELECT l_orderkey AS plan, l_returnflag || l_linestatus AS kind, l_quantity::INT AS qty, l_partkey AS part FROM lineitem)",
    "c": "c AS (SELECT p.trace, p.plan, p.ord, " + ", ".join(f"count(*) FILTER (kind = '{x}') AS n_{x}" for x in KINDS) + " FROM p LEFT JOIN k USING (plan) GROUP BY ALL)",
    "pair": "pair AS (SELECT trace, plan, ord, prev_plan, " + ", ".join(f"abs(n_{x} - l_{x}) AS d_{x}" for x in KINDS) + " FROM (SELECT *, lag(plan) OVER w AS prev_plan, " + ", ".join(f"lag(n_{x}) OVER w AS l_{x}" for x in KINDS) + " FROM c WINDOW w AS (PARTITION BY trace ORDER BY ord)) WHERE prev_plan IS NOT NULL)",
    "s": "s AS (SELECT user_id AS trace, event_id, ts, event_type AS name, value::DECIMAL(18,4) AS cost, (props->>'$.k')::INT AS k FROM events)",
    "infl": "infl AS (SELECT pair.trace, o_orderpriority AS rule, kind, max(d) AS amount FROM (UNPIVOT (SELECT trace, plan, " + ", ".join(f"d_{x} AS {x}" for x in KINDS) + " FROM pair) ON " + ", ".join(KINDS) + " INTO NAME kind VALUE d) AS pair JOIN orders ON plan = o_orderkey WHERE d > 0 GROUP BY ALL)",
}


def sql(*views: str) -> str:
    """WITH clause of the named views."""
    return "WITH " + ", ".join(VIEWS[v] for v in views) + " "
