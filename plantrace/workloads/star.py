"""Thirteen star queries in four flights and six queries after reported issues.

Each is a plan before optimisation: relations, a cross product chain, one filter,
one aggregation. They run as DataFrames and, independently, as SQL.
"""

from __future__ import annotations

from plantrace.plans.ir import Node, aggregate, filter_, join, node, project, relation, to_df

lineitem = relation("lineitem", ["l_orderkey", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount"])
orders = relation("orders", ["o_orderkey", "o_custkey", "o_orderdate"], ["o_orderkey"])
part = relation("part", ["p_partkey", "p_type", "p_brand", "p_size", "p_retailprice"], ["p_partkey"])
supplier = relation("supplier", ["s_suppkey", "s_nationkey"], ["s_suppkey"])
customer = relation("customer", ["c_custkey", "c_nationkey", "c_mktsegment"], ["c_custkey"])


def place(side: str) -> Node:
    """Nation and region of one side, under names of its own."""
    nation = project([(f"{side}_nk", "n_nationkey"), (f"{side}_nation", "n_name"), (f"{side}_rk", "n_regionkey")], relation("nation", ["n_nationkey", "n_name", "n_regionkey"], ["n_nationkey"]))
    region = project([(f"{side}_rrk", "r_regionkey"), (f"{side}_region", "r_name")], relation("region", ["r_regionkey", "r_name"], ["r_regionkey"]))
    return join("inner", [("=", f"{side}_rk", f"{side}_rrk")], nation, region)


def lit(v):
    return ("lit", v)


def eq(a, b):
    return ("=", a, b)


def between(e, low, high):
    return [(">=", e, lit(low)), ("<=", e, lit(high))]


YEAR, MONTH, WEEK = ("long", ("year", "o_orderdate")), ("month", "o_orderdate"), ("weekofyear", "o_orderdate")
PRICE = ("decimal", "l_extendedprice")
REVENUE, SAVED = PRICE, ("*", PRICE, ("decimal", "l_discount"))
PROFIT = ("-", PRICE, ("decimal", ("*", ("*", "p_retailprice", "l_quantity"), ("lit", 0.5))))
DIMENSIONS = {
    "orders": (orders, eq("l_orderkey", "o_orderkey")),
    "part": (part, eq("l_partkey", "p_partkey")),
    "supplier": (supplier, eq("l_suppkey", "s_suppkey")),
    "customer": (customer, eq("o_custkey", "c_custkey")),
    "s": (place("s"), eq("s_nationkey", "s_nk")),
    "c": (place("c"), eq("c_nationkey", "c_nk")),
}


def star(tables: list[str], where: list, keys: dict, measure, name: str = "revenue") -> Node:
    plan, terms = lineitem, list(where)
    for t in tables:
        dimension, on = DIMENSIONS[t]
        plan = join("inner", [], plan, dimension)
        terms.append(on)
    plan = filter_(terms, plan)
    if keys:
        plan = project([*keys.items(), ("_measure", measure)], plan)
        return project([*keys, (name, ("decimal", name))], aggregate(list(keys), [(name, "sum", "_measure")], plan))
    return project([(name, ("decimal", name))], aggregate([], [(name, "sum", measure)], plan))


def within(column, values):
    return ("in", column, *map(lit, values))


ALL = ["orders", "part", "supplier", "customer", "s", "c"]
STAR: dict[str, Node] = {
    "star_1_1": star(["orders"], [eq(YEAR, lit(1996)), *between("l_discount", 0.01, 0.03), ("<", "l_quantity", lit(25))], {}, SAVED),
    "star_1_2": star(["orders"], [eq(YEAR, lit(1997)), eq(MONTH, lit(1)), *between("l_discount", 0.04, 0.06), *between("l_quantity", 26, 35)], {}, SAVED),
    "star_1_3": star(["orders"], [eq(YEAR, lit(1997)), eq(WEEK, lit(6)), *between("l_discount", 0.05, 0.07), *between("l_quantity", 26, 35)], {}, SAVED),
    "star_2_1": star(["orders", "part", "supplier", "s"], [eq("p_type", lit("PROMO")), eq("s_region", lit("AMERICA"))], {"yr": YEAR, "brand": "p_brand"}, REVENUE),
    "star_2_2": star(["orders", "part", "supplier", "s"], [*between("p_brand", "Brand#12", "Brand#19"), eq("s_region", lit("ASIA"))], {"yr": YEAR, "brand": "p_brand"}, REVENUE),
    "star_2_3": star(["orders", "part", "supplier", "s"], [eq("p_brand", lit("Brand#22")), eq("s_region", lit("EUROPE"))], {"yr": YEAR, "brand": "p_brand"}, REVENUE),
    "star_3_1": star(["orders", "supplier", "customer", "s", "c"], [eq("c_region", lit("ASIA")), eq("s_region", lit("ASIA")), *between(YEAR, 1996, 1999)], {"c_place": "c_nation", "s_place": "s_nation", "yr": YEAR}, REVENUE),
    "star_3_2": star(["orders", "supplier", "customer", "s", "c"], [eq("c_nation", lit("NATION_3")), eq("s_nation", lit("NATION_3")), *between(YEAR, 1996, 1999)], {"c_place": "c_mktsegment", "s_place": "s_nation", "yr": YEAR}, REVENUE),
    "star_3_3": star(["orders", "supplier", "customer", "s", "c"], [within("c_nation", ["NATION_1", "NATION_5"]), within("s_nation", ["NATION_1", "NATION_5"]), *between(YEAR, 1996, 1999)], {"c_place": "c_nation", "s_place": "s_nation", "yr": YEAR}, REVENUE),
    "star_3_4": star(["orders", "supplier", "customer", "s", "c"], [within("c_nation", ["NATION_1", "NATION_5"]), within("s_nation", ["NATION_1", "NATION_5"]), eq(YEAR, lit(1998)), eq(MONTH, lit(12))], {"c_place": "c_nation", "s_place": "s_nation", "yr": YEAR}, REVENUE),
    "star_4_1": star(ALL, [eq("c_region", lit("AMERICA")), eq("s_region", lit("AMERICA")), between("p_size", 1, 20)[1]], {"yr": YEAR, "place": "c_nation"}, PROFIT, "profit"),
    "star_4_2": star(ALL, [eq("c_region", lit("AMERICA")), eq("s_region", lit("AMERICA")), within(YEAR, [1998, 1999]), between("p_size", 1, 20)[1]], {"yr": YEAR, "place": "s_nation", "category": "p_type"}, PROFIT, "profit"),
    "star_4_3": star(ALL, [eq("c_region", lit("AMERICA")), eq("s_nation", lit("NATION_6")), within(YEAR, [1998, 1999]), eq("p_type", lit("STANDARD"))], {"yr": YEAR, "place": "s_nation", "brand": "p_brand"}, PROFIT, "profit"),
}
thin_orders = relation("orders", ["o_orderkey", "o_custkey"], ["o_orderkey"])
ISSUES: dict[str, Node] = {
    "issue_self_anti": join("anti", [eq(("+", "k", lit(1)), "j")], node("Distinct", project([("k", "o_custkey")], thin_orders)), node("Distinct", project([("j", "o_custkey")], thin_orders))),
    "issue_prune_loop": project([("ok", "o_orderkey"), "l_quantity"], project(["o_orderkey", "l_quantity", "o_custkey"], filter_([eq("l_orderkey", "o_orderkey"), (">", "l_quantity", lit(45))], join("inner", [], relation("lineitem", ["l_orderkey", "l_quantity"]), thin_orders)))),
    "issue_union_prune": node("Distinct", node("Union", project([("k", "n_regionkey")], relation("nation", ["n_regionkey"])), filter_([eq(lit(1), lit(2))], project([("k", "c_nationkey")], relation("customer", ["c_nationkey"]))))),
    "issue_pred_growth": aggregate(["c_custkey"], [("n", "count", "l_orderkey")], filter_([eq("c_custkey", "o_custkey"), eq("o_orderkey", "l_orderkey"), ("or", eq("c_custkey", lit(7)), eq("o_custkey", lit(9)), eq("c_custkey", lit(11)))], join("inner", [], join("inner", [], relation("customer", ["c_custkey"], ["c_custkey"]), thin_orders), relation("lineitem", ["l_orderkey"])))),
    "ok_subquery": project(["p_partkey", "l_quantity"], filter_([("<", "l_quantity", ("*", lit(0.5), "mean"))], join("inner", [eq("p_partkey", "l_partkey")], relation("part", ["p_partkey"], ["p_partkey"]), join("inner", [eq("l_partkey", "mk")], relation("lineitem", ["l_partkey", "l_quantity"]), project([("mk", "l_partkey"), "mean"], aggregate(["l_partkey"], [("mean", "avg", "l_quantity")], relation("lineitem", ["l_partkey", "l_quantity"]))))))),
    "ok_hint": aggregate(["n_name"], [("n", "count", "s_suppkey")], filter_([eq("s_nationkey", "n_nationkey")], join("inner", [], supplier, relation("nation", ["n_nationkey", "n_name"], ["n_nationkey"])))),
}
PLANS = STAR | ISSUES
QUERIES = {name: (lambda spark, d, p=p: to_df(p, spark, d)) for name, p in PLANS.items()}

# The same questions as SQL over the tables, written without the plans.
YEARS = "year(o_orderdate)::BIGINT"
MONEY, OFF = "l_extendedprice::DECIMAL(18,4)", "l_discount::DECIMAL(18,4)"
GAIN = f"{MONEY} - (p_retailprice * l_quantity * 0.5)::DECIMAL(18,4)"
SALES = "lineitem JOIN orders ON l_orderkey = o_orderkey"
MAKER = " JOIN supplier ON l_suppkey = s_suppkey JOIN (SELECT n_nationkey AS s_nk, n_name AS s_place, r_name AS s_region FROM nation JOIN region ON n_regionkey = r_regionkey) ON s_nationkey = s_nk"
BUYER = " JOIN customer ON o_custkey = c_custkey JOIN (SELECT n_nationkey AS c_nk, n_name AS c_place, r_name AS c_region FROM nation JOIN region ON n_regionkey = r_regionkey) ON c_nationkey = c_nk"
ITEM = " JOIN part ON l_partkey = p_partkey"


def flight1(where: str) -> str:
    return f"SELECT sum({MONEY} * {OFF})::DECIMAL(18,4) AS revenue FROM {SALES} WHERE {where}"


def flight2(where: str) -> str:
    return f"SELECT {YEARS} AS yr, p_brand AS brand, sum({MONEY})::DECIMAL(18,4) AS revenue FROM {SALES}{ITEM}{MAKER} WHERE {where} GROUP BY ALL"


def flight3(buyer: str, where: str) -> str:
    return f"SELECT {buyer} AS c_place, s_place, {YEARS} AS yr, sum({MONEY})::DECIMAL(18,4) AS revenue FROM {SALES}{MAKER}{BUYER} WHERE {where} GROUP BY {buyer}, s_place, {YEARS}"


def flight4(keys: str, where: str) -> str:
    return f"SELECT {YEARS} AS yr, {keys}, sum({GAIN})::DECIMAL(18,4) AS profit FROM {SALES}{ITEM}{MAKER}{BUYER} WHERE {where} GROUP BY ALL"


ORACLES = {
    "star_1_1": flight1("year(o_orderdate) = 1996 AND l_discount BETWEEN 0.01::DOUBLE AND 0.03::DOUBLE AND l_quantity < 25"),
    "star_1_2": flight1("year(o_orderdate) = 1997 AND month(o_orderdate) = 1 AND l_discount BETWEEN 0.04::DOUBLE AND 0.06::DOUBLE AND l_quantity BETWEEN 26 AND 35"),
    "star_1_3": flight1("year(o_orderdate) = 1997 AND weekofyear(o_orderdate) = 6 AND l_discount BETWEEN 0.05::DOUBLE AND 0.07::DOUBLE AND l_quantity BETWEEN 26 AND 35"),
    "star_2_1": flight2("p_type = 'PROMO' AND s_region = 'AMERICA'"),
    "star_2_2": flight2("p_brand BETWEEN 'Brand#12' AND 'Brand#19' AND s_region = 'ASIA'"),
    "star_2_3": flight2("p_brand = 'Brand#22' AND s_region = 'EUROPE'"),
    "star_3_1": flight3("c_place", "c_region = 'ASIA' AND s_region = 'ASIA' AND year(o_orderdate) BETWEEN 1996 AND 1999"),
    "star_3_2": flight3("c_mktsegment", "c_place = 'NATION_3' AND s_place = 'NATION_3' AND year(o_orderdate) BETWEEN 1996 AND 1999"),
    "star_3_3": flight3("c_place", "c_place IN ('NATION_1', 'NATION_5') AND s_place IN ('NATION_1', 'NATION_5') AND year(o_orderdate) BETWEEN 1996 AND 1999"),
    "star_3_4": flight3("c_place", "c_place IN ('NATION_1', 'NATION_5') AND s_place IN ('NATION_1', 'NATION_5') AND year(o_orderdate) = 1998 AND month(o_orderdate) = 12"),
    "star_4_1": flight4("c_place AS place", "c_region = 'AMERICA' AND s_region = 'AMERICA' AND p_size <= 20"),
    "star_4_2": flight4("s_place AS place, p_type AS category", "c_region = 'AMERICA' AND s_region = 'AMERICA' AND year(o_orderdate) IN (1998, 1999) AND p_size <= 20"),
    "star_4_3": flight4("s_place AS place, p_brand AS brand", "c_region = 'AMERICA' AND s_place = 'NATION_6' AND year(o_orderdate) IN (1998, 1999) AND p_type = 'STANDARD'"),
    "issue_self_anti": "SELECT DISTINCT o_custkey AS k FROM orders WHERE o_custkey + 1 NOT IN (SELECT o_custkey FROM orders)",
    "issue_prune_loop": "SELECT o_orderkey AS ok, l_quantity FROM orders, lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 45",
    "issue_union_prune": "SELECT DISTINCT n_regionkey AS k FROM nation",
    "issue_pred_growth": "SELECT c_custkey, count(l_orderkey) AS n FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey WHERE c_custkey IN (7, 11) OR o_custkey = 9 GROUP BY c_custkey",
    "ok_subquery": "SELECT p_partkey, l_quantity FROM part, lineitem AS l WHERE p_partkey = l_partkey AND l_quantity < 0.5 * (SELECT avg(m.l_quantity) FROM lineitem AS m WHERE m.l_partkey = l.l_partkey)",
    "ok_hint": "SELECT n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name",
}
