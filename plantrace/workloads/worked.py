"""Worked examples over the given tables: every rule once, and pairs whose shortest sequences are known.

Expected rows are written by hand as SQL, without the plans.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from plantrace.plans import batch, search
from plantrace.plans.ir import FALSE, Node, aggregate, columns, decode, encode, filter_, join, node, project, relation, signature, to_df
from plantrace.plans.rules import CORE

part = relation("part", ["p_partkey", "p_size", "p_type"], ["p_partkey"])
customer = relation("customer", ["c_custkey", "c_acctbal", "c_nationkey"], ["c_custkey"])
orders = relation("orders", ["o_orderkey", "o_custkey"], ["o_orderkey"])
nation = relation("nation", ["n_nationkey", "n_regionkey"], ["n_nationkey"])
lineitem = relation("lineitem", ["l_orderkey", "l_quantity"], [])


def lit(v):
    return ("lit", v)


small, promo = ("=", "p_size", lit(1)), ("=", "p_type", lit("PROMO"))
rich, mine = (">", "c_acctbal", lit(5000.0)), ("=", "c_custkey", "o_custkey")
home, away = project([("a", "n_nationkey")], nation), project([("b", "n_regionkey")], nation)
left_orders = join("left", [("=", "o_custkey", "c_custkey")], orders, customer)

#: rule -> (a plan that it rewrites, the same rows in SQL)
EXAMPLES: dict[str, tuple[Node, str]] = {
    "R01": (filter_([small, promo], part), "SELECT p_partkey, p_size, p_type FROM part WHERE p_size = 1 AND p_type = 'PROMO'"),
    "R02": (filter_([small], filter_([promo], part)), "SELECT p_partkey, p_size, p_type FROM part WHERE p_type = 'PROMO' AND p_size = 1"),
    "R03": (filter_([mine], join("inner", [], customer, orders)), "SELECT c_custkey, c_acctbal, c_nationkey, o_orderkey, o_custkey FROM customer, orders WHERE c_custkey = o_custkey"),
    "R04": (join("inner", [mine, rich], customer, orders), "SELECT c_custkey, c_acctbal, c_nationkey, o_orderkey, o_custkey FROM customer, orders WHERE c_custkey = o_custkey AND c_acctbal > 5000"),
    "R05": (filter_([rich], join("inner", [mine], customer, orders)), "SELECT c_custkey, c_acctbal, c_nationkey, o_orderkey, o_custkey FROM customer, orders WHERE c_custkey = o_custkey AND c_acctbal > 5000"),
    "R06": (filter_([("=", "s", lit(1))], project([("s", "p_size"), "p_partkey"], part)), "SELECT p_size AS s, p_partkey FROM part WHERE p_size = 1"),
    "R07": (filter_([("<", "o_custkey", lit(50))], aggregate(["o_custkey"], [("n", "count", "o_orderkey")], orders)), "SELECT o_custkey, count(o_orderkey) AS n FROM orders WHERE o_custkey < 50 GROUP BY o_custkey"),
    "R08": (filter_([("<", "a", lit(4))], node("Union", home, away)), "SELECT n_nationkey AS a FROM nation WHERE n_nationkey < 4 UNION ALL SELECT n_regionkey FROM nation WHERE n_regionkey < 4"),
    "R09": (filter_([small], filter_([small], part)), "SELECT p_partkey, p_size, p_type FROM part WHERE p_size = 1"),
    "R10": (join("inner", [mine], customer, filter_([("<", "o_custkey", lit(50))], orders)), "SELECT c_custkey, c_acctbal, c_nationkey, o_orderkey, o_custkey FROM customer, orders WHERE c_custkey = o_custkey AND o_custkey < 50"),
    "R11": (filter_([("=", lit(1), lit(1)), small], part), "SELECT p_partkey, p_size, p_type FROM part WHERE p_size = 1"),
    "R12": (project([("t", "s")], project([("s", "p_size"), "p_type"], part)), "SELECT p_size AS t FROM part"),
    "R13": (project(["p_size"], filter_([small], part)), "SELECT p_size FROM part WHERE p_size = 1"),
    "R14": (project(columns(part), part), "SELECT p_partkey, p_size, p_type FROM part"),
    "R15": (project(["p_size", "p_type"], filter_([small, promo], part)), "SELECT p_size, p_type FROM part WHERE p_size = 1 AND p_type = 'PROMO'"),
    "R16": (join("full", [("=", "n_nationkey", "c_nationkey")], nation, customer), "SELECT n_nationkey, n_regionkey, c_custkey, c_acctbal, c_nationkey FROM nation FULL JOIN customer ON n_nationkey = c_nationkey"),
    "R17": (join("inner", [("=", "c_nationkey", "n_nationkey")], join("inner", [mine], orders, customer), nation), "SELECT o_orderkey, o_custkey, c_custkey, c_acctbal, c_nationkey, n_nationkey, n_regionkey FROM orders, customer, nation WHERE c_custkey = o_custkey AND c_nationkey = n_nationkey"),
    "R18": (filter_([("=", "c_nationkey", lit(3))], left_orders), "SELECT o_orderkey, o_custkey, c_custkey, c_acctbal, c_nationkey FROM orders LEFT JOIN customer ON o_custkey = c_custkey WHERE c_nationkey = 3"),
    "R19": (project(["o_orderkey"], left_orders), "SELECT o_orderkey FROM orders"),
    "R20": (filter_([FALSE], nation), "SELECT n_nationkey, n_regionkey FROM nation WHERE false"),
    "R21": (join("inner", [("=", "n_nationkey", "c_nationkey")], Node("Empty", columns(nation), ()), customer), "SELECT n_nationkey, n_regionkey, c_custkey, c_acctbal, c_nationkey FROM nation, customer WHERE false"),
    "R22": (node("Distinct", project(["n_regionkey"], nation)), "SELECT DISTINCT n_regionkey FROM nation"),
    "R23": (node("Intersect", home, away), "SELECT n_nationkey AS a FROM nation INTERSECT SELECT n_regionkey FROM nation"),
    "R24": (node("Except", home, away), "SELECT n_nationkey AS a FROM nation EXCEPT SELECT n_regionkey FROM nation"),
    "R25": (aggregate(["o_custkey"], [("n", "count", "l_quantity")], node("Sort", join("inner", [("=", "o_orderkey", "l_orderkey")], orders, lineitem), args=[("o_orderkey", True)])), "SELECT o_custkey, count(l_quantity) AS n FROM orders, lineitem WHERE o_orderkey = l_orderkey GROUP BY o_custkey"),
}


def summary(df: DataFrame, rule: str) -> DataFrame:
    """One row: how many rows, and a sum over all numbers that shows what they hold."""
    numbers = [c for c, t in df.dtypes if t != "string"]
    total = sum((F.coalesce(F.col(c).cast("decimal(18,2)"), F.lit(0)) * (i + 1) for i, c in enumerate(sorted(numbers))), F.lit(0).cast("decimal(18,2)"))
    return df.agg(F.lit(rule).alias("rule"), F.count("*").alias("n"), F.coalesce(F.sum(total.cast("decimal(30,2)")), F.lit(0)).cast("decimal(38,2)").alias("total"))


def rule_results(spark: SparkSession, d: str) -> DataFrame:
    """For every rule: the rows of a plan after it, which must be those before it."""
    out = None
    for r, (plan, _) in EXAMPLES.items():
        after = next(q for rule, _, q in CORE.neighbours(plan) if rule == r)
        row = summary(to_df(after, spark, d), r)
        out = row if out is None else out.unionByName(row)
    return out


def summary_sql(rule: str, plan: Node, sql: str) -> str:
    numbers = sorted(c for c in columns(plan) if c not in ("p_type",))
    total = " + ".join(f"coalesce({c}::DECIMAL(18,2), 0) * {i + 1}" for i, c in enumerate(numbers))
    return f"SELECT '{rule}' AS rule, count(*) AS n, coalesce(sum(({total})::DECIMAL(30,2)), 0)::DECIMAL(38,2) AS total FROM ({sql}) AS t"


RULE_SQL = " UNION ALL ".join(summary_sql(r, p, sql) for r, (p, sql) in EXAMPLES.items())

equal_key = ("=", "c_custkey", "o_custkey")
balance = ("=", "c_acctbal", lit(1.0))
distinct_customers = lambda name: node("Distinct", project([(name, "o_custkey")], orders))
#: id -> (plan, plan)
PAIRS: dict[str, tuple[Node, Node]] = {
    "split": (filter_([small, promo], part), filter_([small], filter_([promo], part))),
    "push": (filter_([balance, equal_key], join("inner", [], customer, orders)), join("inner", [equal_key], filter_([balance], customer), orders)),
    "merge_and_split": (project(["p_size"], project(["p_size", "p_type"], filter_([small, promo], part))), project(["p_size"], filter_([small], filter_([promo], part)))),
    "unused_join": (project(["o_orderkey"], left_orders), project(["o_orderkey"], orders)),
    "nothing": (part, part),
    "union_gone": (node("Union", nation, nation), nation),
    "wrong_empty": (join("anti", [("=", ("+", "k", lit(1)), "j")], distinct_customers("k"), distinct_customers("j")), Node("Empty", ("k",), ())),
    "lost_branch": (node("Distinct", node("Union", project([("k", "n_regionkey")], nation), filter_([FALSE], project([("k", "c_nationkey")], customer)))), project([("k", "n_regionkey")], nation)),
    "other_filter": (filter_([small], part), filter_([promo], part)),
}


LINKED = ["split", "push", "unused_join"]
#: what asked_parts() calls each row's question, in SQL
ASKED_PARTS = "(SELECT flag || '/' || p_type || '/' || p_size || '/' || p_partkey AS about FROM part JOIN (SELECT l_returnflag AS flag, max_by(l_partkey, (l_extendedprice, l_partkey)) AS dear FROM lineitem WHERE l_extendedprice IS NOT NULL AND l_partkey IS NOT NULL GROUP BY l_returnflag) ON p_partkey = dear WHERE flag IS NOT NULL AND p_type IS NOT NULL AND p_size IS NOT NULL) asked"


def asked_parts(spark: SparkSession, d: str) -> DataFrame:
    """(about, type, size, price) of the part of the dearest line of each return flag."""
    lines = spark.read.parquet(f"{d}/lineitem.parquet").where("l_extendedprice is not null and l_partkey is not null and l_returnflag is not null")
    dear = lines.groupBy("l_returnflag").agg(F.max(F.struct("l_extendedprice", "l_partkey")).alias("x")).select("l_returnflag", F.col("x.l_extendedprice").alias("price"), F.col("x.l_partkey").alias("p_partkey"))
    rows = spark.read.parquet(f"{d}/part.parquet").where("p_type is not null and p_size is not null").join(F.broadcast(dear), "p_partkey")  # a row for each flag
    name = F.concat_ws("/", "l_returnflag", "p_type", F.col("p_size").cast("string"), F.col("p_partkey").cast("string"))
    return rows.select(name.alias("about"), F.col("p_type").alias("type"), F.col("p_size").alias("size"), "price")


def pair_about(name: str, kind: str, size: int, price: float) -> tuple[Node, Node]:
    """A worked pair of LINKED that asks about a part's type and size, and about customers with its line's price as balance."""
    small, promo, balance = ("=", "p_size", lit(size)), ("=", "p_type", lit(kind)), ("=", "c_acctbal", lit(price))
    if name == "split":
        return filter_([small, promo], part), filter_([small], filter_([promo], part))
    if name == "push":
        return filter_([balance, equal_key], join("inner", [], customer, orders)), join("inner", [equal_key], filter_([balance], customer), orders)
    return PAIRS[name]


def linked_pairs(spark: SparkSession, d: str) -> DataFrame:
    """(id, pair) of the pairs of LINKED, each about every row of asked_parts()."""

    def run(frames):
        for f in frames:
            pairs = [(f"{k}/{r.about}", *pair_about(k, r.type, r.size, r.price)) for r in f.itertuples() for k in LINKED]
            yield pd.DataFrame([(k, signature(p), signature(q), encode(p), encode(q)) for k, p, q in pairs], columns=["id", *[c.split()[0] for c in batch.PAIRS.split(", ")]])

    return asked_parts(spark, d).mapInPandas(run, f"id string, {batch.PAIRS}")


def worked_pairs(spark: SparkSession, d: str) -> DataFrame:
    """(id, bound, status, length) of the worked pairs, by every bound."""
    rows = spark.createDataFrame([(k, signature(p), signature(q), encode(p), encode(q)) for k, (p, q) in PAIRS.items()], f"id string, {batch.PAIRS}")
    out = None
    for b in search.BOUNDS:
        found = batch.explain_pairs(rows.drop("id"), b, seconds=float("inf"), most_stored=None, most_expanded=300).select("from_sig", "to_sig", "bound", "status", "length")
        out = found if out is None else out.unionByName(found)
    return rows.select("id", "from_sig", "to_sig").join(out, ["from_sig", "to_sig"]).select("id", "bound", "status", "length")


#: what needs kinds that no rule makes is refused at once; without a bound, and where the counts could be met, the search runs out
WORKED_SQL = (
    "SELECT id, bound, CASE WHEN id = 'wrong_empty' OR bound = 'zero' AND id = 'lost_branch' THEN 'BUDGET' ELSE status END AS status, length::INT AS length FROM (VALUES ('split', 'FOUND', 1), ('push', 'FOUND', 3), "
    "('merge_and_split', 'FOUND', 2), ('unused_join', 'FOUND', 1), ('nothing', 'FOUND', 0), ('union_gone', 'UNREACHABLE', NULL), ('wrong_empty', 'BUDGET', NULL), ('lost_branch', 'UNREACHABLE', NULL), "
    "('other_filter', 'UNREACHABLE', NULL)) t(id, status, length), (VALUES " + ", ".join(f"('{b}')" for b in search.BOUNDS) + ") b(bound)"
)


def worked_bounds(spark: SparkSession, d: str) -> DataFrame:
    """(id, bound, estimate) at the start of the search; null where a kind differs that no rule changes."""
    rows = spark.createDataFrame([(k, encode(p), encode(q)) for k, (p, q) in PAIRS.items()], "id string, p string, q string")

    def run(frames):
        for f in frames:
            out = []
            for r in f.itertuples():
                a, b = search.count_vector(decode(r.p)), search.count_vector(decode(r.q))
                for name in [*search.BOUNDS, "sum_all"]:
                    h = search.Bound(name).between(b)(a)
                    out.append((r.id, name, None if h == float("inf") else int(h)))
            yield pd.DataFrame(out, columns=["id", "bound", "estimate"])

    return rows.mapInPandas(run, "id string, bound string, estimate int")


#: by hand: differences of counts, and which kinds may be added
BOUND_ROWS = {
    "split": (0, 1, 1, 1, 1),
    "push": (0, 0, 0, 0, 0),
    "merge_and_split": (0, 1, 2, 2, 2),
    "unused_join": (0, 1, 1, 1, 2),
    "nothing": (0, 0, 0, 0, 0),
    "union_gone": (0, None, None, None, None),
    "wrong_empty": (0, 2, 4, 6, 8),
    "lost_branch": (0, None, None, None, None),
    "other_filter": (0, 0, 0, 0, 0),
}
BOUND_SQL = "SELECT id, bound, estimate::INT AS estimate FROM (VALUES " + ", ".join(f"('{k}', '{b}', {'NULL' if v is None else v})" for k, row in BOUND_ROWS.items() for b, v in zip([*search.BOUNDS, "sum_all"], row, strict=True)) + ") t(id, bound, estimate)"

QUERIES = {f.__name__: f for f in (rule_results, worked_pairs, worked_bounds)}
ORACLES = {"rule_results": RULE_SQL, "worked_pairs": WORKED_SQL, "worked_bounds": BOUND_SQL}
