"""The methods on the given tables read as traces, each with the same in SQL."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from plantrace.operators import distance as D
from plantrace.operators import steps as S
from plantrace.sources.tables import INFLUENCE, KINDS, nodes, plans, sql, steps, table

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
MOST = D.max_influence(INFLUENCE)
PARTITION, MAXIMAL = D.groups(INFLUENCE, KINDS, "partition"), D.groups(INFLUENCE, KINDS, "maximal")
WIDE = ", ".join(f"n_{k}" for k in KINDS)


def query(oracle: str):
    """Registers a query under its function's name, with its SQL."""

    def put(f):
        QUERIES[f.__name__] = f
        ORACLES[f.__name__] = oracle
        return f

    return put


def counts(spark: SparkSession, d: str) -> DataFrame:
    return D.kind_counts(plans(spark, d), nodes(spark, d), KINDS)


def pairs(spark: SparkSession, d: str) -> DataFrame:
    return D.pair_differences(counts(spark, d), KINDS)


def each(kind: str) -> str:
    m = MOST.get(kind, 0)
    return f"ceil(d_{kind} / {m}.0)::BIGINT"


def grouped(sets) -> str:
    return "greatest(" + ", ".join(" + ".join(map(each, g)) for g in sets) + ")"


MAX_SQL = "greatest(" + ", ".join(map(each, KINDS)) + ")"


# ---- counts and differences


@query(sql("p", "k", "c") + f"SELECT trace, plan, ord, {WIDE} FROM c")
def kind_pivot(spark, d):
    return counts(spark, d)


@query(sql("p", "k", "c") + "SELECT plan, kind, n FROM (UNPIVOT (SELECT plan, " + ", ".join(f"n_{k} AS {k}" for k in KINDS) + " FROM c) ON " + ", ".join(KINDS) + " INTO NAME kind VALUE n)")
def kind_counts(spark, d):
    return counts(spark, d).select("plan", F.explode(F.array(*[F.struct(F.lit(k).alias("kind"), F.col(f"n_{k}").alias("n")) for k in KINDS])).alias("x")).select("plan", "x.*")


@query(sql("p", "k", "c", "pair") + "SELECT plan, prev_plan, kind, odiff FROM (UNPIVOT (SELECT plan, prev_plan, " + ", ".join(f"d_{k} AS {k}" for k in KINDS) + " FROM pair) ON " + ", ".join(KINDS) + " INTO NAME kind VALUE odiff)")
def odiff_pairs(spark, d):
    return pairs(spark, d).select("plan", "prev_plan", F.explode(F.array(*[F.struct(F.lit(k).alias("kind"), F.col(f"d_{k}").alias("odiff")) for k in KINDS])).alias("x")).select("plan", "prev_plan", "x.*")


@query(sql("p", "k", "c") + "SELECT trace, count(*) AS triples, (" + " + ".join(f"coalesce(sum((abs(n_{k} - a_{k}) > abs(n_{k} - b_{k}) + abs(b_{k} - a_{k}))::INT), 0)" for k in KINDS) + ")::BIGINT AS violations FROM (SELECT *, lag(plan, 2) OVER w AS first, " + ", ".join(f"lag(n_{k}, 2) OVER w AS a_{k}, lag(n_{k}) OVER w AS b_{k}" for k in KINDS) + " FROM c WINDOW w AS (PARTITION BY trace ORDER BY ord)) WHERE first IS NOT NULL GROUP BY trace")
def odiff_triangle(spark, d):
    w = Window.partitionBy("trace").orderBy("ord")
    three = counts(spark, d).withColumn("first", F.lag("plan", 2).over(w)).withColumns({f"{n}_{k}": F.lag(f"n_{k}", i).over(w) for k in KINDS for n, i in (("a", 2), ("b", 1))}).where("first is not null")
    bad = sum((F.expr(f"int(abs(n_{k} - a_{k}) > abs(n_{k} - b_{k}) + abs(b_{k} - a_{k}))") for k in KINDS), F.lit(0))
    return three.groupBy("trace").agg(F.count("*").alias("triples"), F.sum(bad).cast("long").alias("violations"))


def influence(spark: SparkSession, d: str) -> DataFrame:
    """(trace, rule, a_<kind>): the greatest change of each kind's count by a rule in a trace. What makes a plan of the
    plan before it is the application of a rule; the order's priority names the rule."""
    rules = table(spark, d, "orders").select(F.col("o_orderkey").alias("plan"), F.col("o_orderpriority").alias("rule"))
    return pairs(spark, d).join(rules, "plan").groupBy("trace", "rule").agg(*[F.max(f"d_{k}").alias(f"a_{k}") for k in KINDS])


@query(sql("p", "k", "c", "pair", "infl") + "SELECT trace, kind, max(amount) AS amount FROM infl GROUP BY trace, kind")
def influence_max(spark, d):
    most = influence(spark, d).groupBy("trace").agg(*[F.max(f"a_{k}").alias(k) for k in KINDS])
    return most.select("trace", F.explode(F.array(*[F.struct(F.lit(k).alias("kind"), F.col(k).alias("amount")) for k in KINDS])).alias("x")).select("trace", "x.*").where("amount > 0")


@query(sql("p", "k", "c", "pair", "infl") + "SELECT trace, a.kind AS a, b.kind AS b FROM (SELECT DISTINCT trace, kind FROM infl) a JOIN (SELECT DISTINCT trace, kind FROM infl) b USING (trace) WHERE a.kind < b.kind AND NOT EXISTS (SELECT 1 FROM infl x JOIN infl y USING (trace, rule) WHERE trace = a.trace AND x.kind = a.kind AND y.kind = b.kind)")
def independent_kinds(spark, d):
    """Pairs of kinds that the rules of a trace change, but none both: one row of flags by trace, no pairs of rules."""
    two = [tuple(sorted(x)) for x in combinations(KINDS, 2)]
    any_ = lambda of: F.max(of.cast("int")) == 1
    changed = influence(spark, d).groupBy("trace").agg(*[any_(F.col(f"a_{k}") > 0).alias(k) for k in KINDS], *[any_((F.col(f"a_{a}") > 0) & (F.col(f"a_{b}") > 0)).alias(f"{a}_{b}") for a, b in two])
    alone = [F.when(F.col(a) & F.col(b) & ~F.col(f"{a}_{b}"), F.struct(F.lit(a).alias("a"), F.lit(b).alias("b"))) for a, b in two]
    return changed.select("trace", F.explode(F.array_compact(F.array(*alone))).alias("x")).select("trace", "x.*")


# ---- bounds


@query(sql("p", "k", "c", "pair") + "SELECT plan, prev_plan, " + ", ".join(f"{each(k)} AS h_{k}" for k in KINDS) + " FROM pair")
def bound_one_kind(spark, d):
    return pairs(spark, d).select("plan", "prev_plan", *[D.kind_bound(k, MOST).alias(f"h_{k}") for k in KINDS])


@query(sql("p", "k", "c", "pair") + f"SELECT plan, prev_plan, {MAX_SQL} AS h FROM pair")
def bound_max_kind(spark, d):
    return pairs(spark, d).select("plan", "prev_plan", D.max_kind_bound(KINDS, MOST).alias("h"))


@query(sql("p", "k", "c", "pair") + f"SELECT plan, prev_plan, {grouped(PARTITION)} AS h FROM pair")
def bound_group_sum_partition(spark, d):
    return pairs(spark, d).select("plan", "prev_plan", D.group_sum_bound(PARTITION, MOST).alias("h"))


@query(sql("p", "k", "c", "pair") + f"SELECT plan, prev_plan, {grouped(MAXIMAL)} AS h FROM pair")
def bound_group_sum_maximal(spark, d):
    return pairs(spark, d).select("plan", "prev_plan", D.group_sum_bound(MAXIMAL, MOST).alias("h"))


ALL_BOUNDS = f"{MAX_SQL} AS m, {grouped(PARTITION)} AS g, {grouped(MAXIMAL)} AS x, {' + '.join(map(each, KINDS))} AS a"


@query(sql("p", "k", "c", "pair") + f"SELECT trace, count(*) AS pairs, sum(m)::BIGINT AS max_kind, sum(g)::BIGINT AS grouped, sum(x)::BIGINT AS maximal, sum(a)::BIGINT AS sum_all, sum((m > g OR g > x OR x > a)::INT)::BIGINT AS violations FROM (SELECT trace, {ALL_BOUNDS} FROM pair) GROUP BY trace")
def bound_dominance(spark, d):
    b = pairs(spark, d).select("trace", D.max_kind_bound(KINDS, MOST).alias("m"), D.group_sum_bound(PARTITION, MOST).alias("g"), D.group_sum_bound(MAXIMAL, MOST).alias("x"), D.sum_all(KINDS, MOST).alias("a"))
    return b.groupBy("trace").agg(F.count("*").alias("pairs"), F.sum("m").alias("max_kind"), F.sum("g").alias("grouped"), F.sum("x").alias("maximal"), F.sum("a").alias("sum_all"), F.sum(F.expr("int(m > g or g > x or x > a)")).cast("long").alias("violations"))


@query(sql("p", "k", "c", "pair") + f"SELECT trace % 10 AS bucket, {grouped(MAXIMAL)} AS h, count(*) AS n FROM pair GROUP BY ALL")
def bound_hist(spark, d):
    return pairs(spark, d).select((F.col("trace") % 10).alias("bucket"), D.group_sum_bound(MAXIMAL, MOST).alias("h")).groupBy("bucket", "h").agg(F.count("*").alias("n"))


@query(sql("p", "k", "c", "pair") + f", s AS (SELECT {' + '.join('n_' + k for k in KINDS)} AS size, {grouped(MAXIMAL)} AS h FROM pair JOIN c USING (plan)), by_size AS (SELECT size, count(*) AS n, sum((h >= 6)::INT)::BIGINT AS late FROM s GROUP BY size) SELECT size, n, late, min(CASE WHEN late > 0.25 * n THEN size END) OVER () AS cut FROM by_size")
def cut_lengths(spark, d):
    size = counts(spark, d).select("plan", sum((F.col(f"n_{k}") for k in KINDS[1:]), F.col(f"n_{KINDS[0]}")).alias("size"))
    by = pairs(spark, d).select("plan", D.group_sum_bound(MAXIMAL, MOST).alias("h")).join(size, "plan").groupBy("size").agg(F.count("*").alias("n"), F.sum(F.expr("int(h >= 6)")).cast("long").alias("late"))
    cut = by.agg(F.min(F.when(F.col("late") > 0.25 * F.col("n"), F.col("size"))).alias("cut"))
    return by.crossJoin(F.broadcast(cut))  # one row


# ---- plans and nodes


@query(sql("p", "k") + "SELECT DISTINCT trace, plan FROM p WHERE plan IN (SELECT plan FROM k WHERE kind = 'RO')")
def plans_with_kind(spark, d):
    return plans(spark, d).select("trace", "plan").join(nodes(spark, d).where("kind = 'RO'"), "plan", "left_semi").select("trace", "plan")


@query(sql("p", "k") + "SELECT trace, plan FROM p WHERE plan NOT IN (SELECT plan FROM k)")
def plans_without_nodes(spark, d):
    return plans(spark, d).join(nodes(spark, d), "plan", "left_anti").select("trace", "plan")


BAGS = sql("p", "k") + ", q AS (SELECT plan, lead(plan) OVER (PARTITION BY trace ORDER BY ord) AS next_plan, lag(plan) OVER (PARTITION BY trace ORDER BY ord) AS prev_plan FROM p), cur AS (SELECT k.plan, kind, qty FROM k JOIN q USING (plan) WHERE prev_plan IS NOT NULL), old AS (SELECT next_plan AS plan, kind, qty FROM k JOIN q USING (plan) WHERE next_plan IS NOT NULL) "


def bags(spark, d):
    w = Window.partitionBy("trace").orderBy("ord")
    q = plans(spark, d).select("plan", F.lead("plan").over(w).alias("next_plan"), F.lag("plan").over(w).alias("prev_plan"))
    k = nodes(spark, d).select("plan", "kind", "qty").join(q, "plan")
    return k.where("prev_plan is not null").select("plan", "kind", "qty"), k.where("next_plan is not null").select(F.col("next_plan").alias("plan"), "kind", "qty")


@query(BAGS + "SELECT * FROM cur EXCEPT ALL SELECT * FROM old")
def nodes_added(spark, d):
    now, old = bags(spark, d)
    return now.exceptAll(old)


@query(BAGS + "SELECT * FROM old EXCEPT ALL SELECT * FROM cur")
def nodes_removed(spark, d):
    now, old = bags(spark, d)
    return old.exceptAll(now)


@query(BAGS + "SELECT * FROM cur INTERSECT ALL SELECT * FROM old")
def nodes_kept(spark, d):
    now, old = bags(spark, d)
    return now.intersectAll(old)


@query(sql("p", "k", "c") + "SELECT trace, plan, kind FROM (SELECT trace, plan, unnest([" + ", ".join(f"CASE WHEN n_{k} = 0 AND l_{k} > 0 THEN '{k}' END" for k in KINDS) + "]) AS kind FROM (SELECT *, " + ", ".join(f"lag(n_{k}) OVER w AS l_{k}" for k in KINDS) + " FROM c WINDOW w AS (PARTITION BY trace ORDER BY ord))) WHERE kind IS NOT NULL")
def lost_kind(spark, d):
    w = Window.partitionBy("trace").orderBy("ord")
    lost = [F.when((F.col(f"n_{k}") == 0) & (F.lag(f"n_{k}").over(w) > 0), k) for k in KINDS]
    return counts(spark, d).withColumn("_lost", F.array(*lost)).select("trace", "plan", F.explode("_lost").alias("kind")).where("kind is not null")


@query(sql("p", "k", "c") + f"SELECT trace, plan, ord, next_plan, gap FROM (SELECT trace, plan, ord, lead(plan) OVER w AS next_plan, (lead(ord) OVER w - ord)::INT AS gap FROM c WINDOW w AS (PARTITION BY trace, {WIDE} ORDER BY ord)) WHERE next_plan IS NOT NULL")
def plan_revisits(spark, d):
    return S.revisits(counts(spark, d), [f"n_{k}" for k in KINDS])


@query(sql("p", "k", "c", "pair") + "SELECT trace, plan, prev_plan FROM pair WHERE " + " AND ".join(f"d_{k} = 0" for k in KINDS))
def noop_steps(spark, d):
    return pairs(spark, d).where(" and ".join(f"d_{k} = 0" for k in KINDS)).select("trace", "plan", "prev_plan")


# ---- steps

ISLANDS = ", i AS (SELECT *, sum(new) OVER (PARTITION BY trace ORDER BY ts, event_id) AS island FROM (SELECT *, CASE WHEN name = lag(name) OVER (PARTITION BY trace ORDER BY ts, event_id) THEN 0 ELSE 1 END AS new FROM s)), f AS (SELECT trace, name, island::BIGINT AS island, min(event_id) AS first, max(event_id) AS last, count(*) AS n FROM i GROUP BY ALL) "


@query(sql("s") + ISLANDS + "SELECT * FROM f")
def fold_repeats(spark, d):
    return S.fold_repeats(steps(spark, d))


@query(sql("s") + ISLANDS + "SELECT * FROM f WHERE n >= 5")
def cap_hit(spark, d):
    return S.fold_repeats(steps(spark, d)).where("n >= 5")


@query(sql("s") + ISLANDS + "SELECT f.* FROM f JOIN (SELECT name, quantile_cont(n, 0.95) AS p95 FROM f GROUP BY name) USING (name) WHERE n > p95")
def step_outliers(spark, d):
    folded = S.fold_repeats(steps(spark, d))
    usual = folded.groupBy("name").agg(F.percentile("n", F.lit(0.95)).alias("p95"))
    return folded.join(F.broadcast(usual), "name").where("n > p95").select("trace", "name", "island", "first", "last", "n")


@query(sql("s") + " UNION ALL ".join(f"SELECT trace, event_id AS at, {p} AS period, run FROM (SELECT *, sum(same) OVER (PARTITION BY trace, breaks ORDER BY ts, event_id)::BIGINT AS run FROM (SELECT *, sum(1 - same) OVER (PARTITION BY trace ORDER BY ts, event_id) AS breaks FROM (SELECT *, coalesce(name = lag(name, {p}) OVER (PARTITION BY trace ORDER BY ts, event_id), false)::INT AS same FROM s))) WHERE same = 1 AND run % {p} = 0" for p in (2, 3, 4)))
def repeat_blocks(spark, d):
    return S.repeat_blocks(steps(spark, d))


@query(sql("s") + "SELECT trace, made, unmade FROM (SELECT trace, event_id AS made, name, coalesce(" + ", ".join(f"CASE WHEN lead(name, {i}) OVER w = 'error' THEN lead(event_id, {i}) OVER w END" for i in (1, 2, 3, 4)) + ") AS unmade FROM s WINDOW w AS (PARTITION BY trace ORDER BY ts, event_id)) WHERE name = 'purchase' AND unmade IS NOT NULL")
def undo_pairs(spark, d):
    return S.undo_pairs(steps(spark, d), "purchase", "error")


@query("SELECT trace, ord, len, prev_len, max_len, grows, sum(1 - grows::INT) OVER (PARTITION BY trace ORDER BY ord)::BIGINT AS run FROM (SELECT *, coalesce(len > prev_len, false) AS grows FROM (SELECT conv_id AS trace, turn AS ord, length(text)::INT AS len, lag(length(text)::INT) OVER w AS prev_len, max(length(text)::INT) OVER w AS max_len FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)))")
def argument_growth(spark, d):
    return S.argument_growth(table(spark, d, "conversations").select(F.col("conv_id").alias("trace"), F.col("turn").alias("ord"), F.length("text").alias("len")))


LEVELS = "n AS (SELECT n_regionkey AS r, n_nationkey AS n, c_custkey AS c, o_orderkey AS o, l_linenumber AS l FROM nation LEFT JOIN customer ON c_nationkey = n_nationkey LEFT JOIN orders ON o_custkey = c_custkey LEFT JOIN lineitem ON l_orderkey = o_orderkey)"


@query(f"WITH {LEVELS} SELECT 'region' AS level, r::BIGINT AS node, (count(DISTINCT n) + count(DISTINCT c) + count(DISTINCT o) + count(l))::BIGINT AS height FROM n GROUP BY r UNION ALL SELECT 'nation', n::BIGINT, (count(DISTINCT c) + count(DISTINCT o) + count(l))::BIGINT FROM n GROUP BY n UNION ALL SELECT 'customer', c, (count(DISTINCT o) + count(l))::BIGINT FROM n WHERE c IS NOT NULL GROUP BY c UNION ALL SELECT 'order', o, count(l)::BIGINT FROM n WHERE o IS NOT NULL GROUP BY o")
def step_heights(spark, d):
    """Number of steps below each step, summed level by level: every level is aggregated once, from the one below."""
    line = table(spark, d, "lineitem").groupBy(F.col("l_orderkey").alias("o")).agg(F.count("l_linenumber").alias("h"))
    order = table(spark, d, "orders").select(F.col("o_orderkey").alias("o"), F.col("o_custkey").alias("c")).join(line, "o", "left").select("o", "c", F.coalesce("h", F.lit(0)).alias("h"))
    up = lambda rows, key: rows.groupBy(key).agg((F.sum("h") + F.count("*")).cast("long").alias("h"))
    customer = table(spark, d, "customer").select(F.col("c_custkey").alias("c"), F.col("c_nationkey").alias("n")).join(up(order, "c"), "c", "left").select("c", "n", F.coalesce("h", F.lit(0)).alias("h"))
    nation = table(spark, d, "nation").select(F.col("n_nationkey").alias("n"), F.col("n_regionkey").alias("r")).join(up(customer, "n"), "n", "left").select("n", "r", F.coalesce("h", F.lit(0)).alias("h"))
    region = up(nation, "r")
    name = lambda rows, level, key: rows.select(F.lit(level).alias("level"), F.col(key).cast("long").alias("node"), F.col("h").alias("height"))
    return name(region, "region", "r").unionByName(name(nation, "nation", "n")).unionByName(name(customer, "customer", "c")).unionByName(name(order, "order", "o"))


@query("SELECT 'region' AS level, r_name AS name FROM region UNION ALL SELECT 'nation', n_name FROM nation WHERE n_regionkey IN (0, 2) UNION ALL SELECT 'customer', c_name FROM customer JOIN nation ON c_nationkey = n_nationkey WHERE n_regionkey IN (0, 2) AND n_nationkey < 5")
def visible_steps(spark, d):
    """Top steps, the children of two expanded ones, and of some of those."""
    nation = table(spark, d, "nation").where(F.col("n_regionkey").isin(0, 2))
    customer = table(spark, d, "customer").join(F.broadcast(nation.where("n_nationkey < 5")), F.col("c_nationkey") == F.col("n_nationkey"), "left_semi")
    row = lambda rows, level, c: rows.select(F.lit(level).alias("level"), F.col(c).alias("name"))
    return row(table(spark, d, "region"), "region", "r_name").unionByName(row(nation, "nation", "n_name")).unionByName(row(customer, "customer", "c_name"))


@query("SELECT e.event_id, (SELECT max_by(o_orderkey, (o_orderdate, o_orderkey)) FROM orders o WHERE o.o_custkey = e.user_id AND o.o_orderdate + INTERVAL 27 YEAR <= e.ts) AS in_plan FROM events e")
def step_asof_plan(spark, d):
    """Orders moved 27 years on, so that they mix with the events; keys break ties of dates. The last two days of a
    February become one when they are moved, so orders keep the order of their own dates."""
    at = lambda *of: F.struct(*[c.alias(n) for n, c in zip(("ts", "date", "id"), of, strict=True)]).alias("at")
    e = table(spark, d, "events").select(F.col("user_id").alias("trace"), at(F.col("ts"), F.col("ts"), F.lit(1 << 62)), "event_id")
    o = table(spark, d, "orders").where("o_orderdate is not null")
    o = o.select(F.col("o_custkey").alias("trace"), at(F.col("o_orderdate") + F.expr("interval 27 years"), F.col("o_orderdate"), F.col("o_orderkey")), F.col("o_orderkey").alias("plan"))
    return S.attach_plans(e, o).select("event_id", "in_plan")


@query(sql("s") + "SELECT trace, count(*) AS steps, count(DISTINCT name) AS names, min(event_id) AS first, max(event_id) AS last, sum(cost)::DECIMAL(38,4) AS cost FROM s GROUP BY trace")
def trace_profile(spark, d):
    return steps(spark, d).groupBy("trace").agg(F.count("*").alias("steps"), F.countDistinct("name").alias("names"), F.min("event_id").alias("first"), F.max("event_id").alias("last"), F.sum("cost").cast("decimal(38,4)").alias("cost"))


@query(sql("s") + "SELECT trace, event_id, name, cost, nth FROM (SELECT *, row_number() OVER (PARTITION BY trace ORDER BY cost DESC, event_id) AS nth FROM s) WHERE nth <= 3")
def topk_steps_per_trace(spark, d):
    w = Window.partitionBy("trace").orderBy(F.desc("cost"), "event_id")
    return steps(spark, d).withColumn("nth", F.row_number().over(w).cast("long")).where("nth <= 3").select("trace", "event_id", "name", "cost", "nth")


@query(sql("s") + "SELECT trace % 10 AS bucket, name, count(*) AS n, sum(cost)::DECIMAL(38,4) AS cost FROM s GROUP BY ROLLUP (bucket, name)")
def steps_rollup(spark, d):
    return steps(spark, d).withColumn("bucket", F.col("trace") % 10).rollup("bucket", "name").agg(F.count("*").alias("n"), F.sum("cost").cast("decimal(38,4)").alias("cost"))


@query(sql("s") + "SELECT a.event_id, b.event_id AS inner_id FROM s a JOIN s b ON a.trace = b.trace AND b.event_id > a.event_id AND b.ts <= a.ts + INTERVAL 1 HOUR AND b.ts > a.ts")
def steps_in_interval(spark, d):
    a, b = steps(spark, d).alias("a"), steps(spark, d).alias("b")
    return a.join(b, F.expr("a.trace = b.trace and b.event_id > a.event_id and b.ts <= a.ts + interval 1 hour and b.ts > a.ts")).select("a.event_id", F.col("b.event_id").alias("inner_id"))


@query(sql("s") + "SELECT date_trunc('day', ts) AS day, name, count(*) AS n FROM s GROUP BY ALL")
def step_rates(spark, d):
    return steps(spark, d).groupBy(F.date_trunc("day", "ts").cast("timestamp_ntz").alias("day"), "name").agg(F.count("*").alias("n"))


# ---- trees, logs and passages

TAGS = ["div", "p", "a", "span", "li", "ul", "h1", "h2", "td", "tr"]


def tags(spark, d):
    html = F.lower("html")
    return table(spark, d, "pages").select("page_id", *[F.regexp_count(html, F.lit(f"<{t}[ >]")).alias(f"n_{t}") for t in TAGS])


TAG_SQL = "t AS (SELECT page_id, " + ", ".join(f"len(regexp_extract_all(lower(html), '<{t}[ >]'))::INT AS n_{t}" for t in TAGS) + " FROM pages)"


@query(f"WITH {TAG_SQL} SELECT * FROM t")
def tag_counts(spark, d):
    return tags(spark, d)


@query(f"WITH {TAG_SQL} SELECT a.page_id, " + " + ".join(f"abs(a.n_{t} - b.n_{t})" for t in TAGS) + " AS odiff FROM t a JOIN t b ON a.page_id = b.page_id + 1")
def tag_odiff(spark, d):
    a, b = tags(spark, d), tags(spark, d).select((F.col("page_id") + 1).alias("page_id"), *[F.col(f"n_{t}").alias(f"m_{t}") for t in TAGS])
    return a.join(b, "page_id").select("page_id", sum((F.abs(F.col(f"n_{t}") - F.col(f"m_{t}")) for t in TAGS), F.lit(0)).alias("odiff"))


LINES = "l AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, unnest(range(len(string_split(text, chr(10))))) AS n FROM documents)"


def lines(spark, d):
    return table(spark, d, "documents").select("doc_id", F.posexplode(F.split("text", "\n")).alias("n", "line"))


@query(f"WITH {LINES} SELECT doc_id, count(*) AS lines, sum(length(line))::BIGINT AS chars FROM l GROUP BY doc_id")
def log_lines(spark, d):
    return lines(spark, d).groupBy("doc_id").agg(F.count("*").alias("lines"), F.sum(F.length("line")).alias("chars"))


@query(f"WITH {LINES} SELECT a.doc_id, a.n::INT AS n FROM l a JOIN l b ON a.doc_id = b.doc_id AND a.n = b.n + 1 AND a.line = b.line")
def log_repeats(spark, d):
    w = Window.partitionBy("doc_id").orderBy("n")
    return lines(spark, d).withColumn("_same", F.col("line") == F.lag("line").over(w)).where("_same").select("doc_id", "n")


@query(f"WITH {LINES} SELECT doc_id, n::INT AS n FROM l WHERE contains(lower(line), 'license')")
def log_search(spark, d):
    """The baseline: keyword search in plain logs."""
    return lines(spark, d).where(F.lower("line").contains("license")).select("doc_id", "n")


@query("SELECT min(doc_id) AS first, count(*) AS n FROM documents GROUP BY text HAVING count(*) > 1")
def dup_plans(spark, d):
    t = table(spark, d, "documents")
    return t.groupBy(F.sha2("text", 256).alias("sig")).agg(F.min("doc_id").alias("first"), F.count("*").alias("n")).where("n > 1").select("first", "n")


@query("SELECT a.vec_id, round(list_sum(list_transform(list_zip(a.embedding, b.embedding), lambda x: abs(x[1]::DOUBLE - x[2]::DOUBLE))), 3)::DECIMAL(18,3) AS l1 FROM embeddings a JOIN embeddings b ON a.vec_id = b.vec_id + 1")
def vector_difference(spark, d):
    e = table(spark, d, "embeddings")
    before = e.select((F.col("vec_id") + 1).alias("vec_id"), F.col("embedding").alias("other"))
    l1 = F.aggregate(F.zip_with("embedding", "other", lambda x, y: F.abs(x.cast("double") - y.cast("double"))), F.lit(0.0), lambda a, x: a + x)
    return e.join(before, "vec_id").select("vec_id", F.round(l1, 3).cast("decimal(18,3)").alias("l1"))


# ---- findings

FOUND = (
    sql("p", "k", "c", "pair", "s")
    + ISLANDS
    + f", found AS (SELECT trace, 'revisit' AS detector FROM (SELECT trace, lead(plan) OVER (PARTITION BY trace, {WIDE} ORDER BY ord) AS n FROM c) WHERE n IS NOT NULL UNION ALL SELECT trace, 'noop' FROM pair WHERE {' AND '.join(f'd_{k} = 0' for k in KINDS)} UNION ALL SELECT trace, 'cap' FROM f WHERE n >= 5), classed AS (SELECT trace, detector, CASE WHEN detector = 'noop' THEN 'redundant' WHEN detector = 'cap' THEN 'iteration cap' ELSE 'loop' END AS symptom, 'workflow' AS family FROM found) "
)


def found(spark, d):
    row = lambda rows, name: rows.select("trace", F.lit(name).alias("detector"))
    all_ = row(plan_revisits(spark, d), "revisit").unionByName(row(noop_steps(spark, d), "noop")).unionByName(row(cap_hit(spark, d), "cap"))
    return all_.withColumn("symptom", F.when(F.col("detector") == "noop", "redundant").when(F.col("detector") == "cap", "iteration cap").otherwise("loop")).withColumn("family", F.lit("workflow"))


@query(FOUND + "SELECT * FROM classed")
def classify_findings(spark, d):
    return found(spark, d)


@query(FOUND + "SELECT family, detector, symptom, count(*) AS n FROM classed GROUP BY CUBE (family, detector, symptom)")
def findings_cube(spark, d):
    return found(spark, d).cube("family", "detector", "symptom").agg(F.count("*").alias("n"))


@query("SELECT p_type, p_size, p_name FROM part WHERE p_size BETWEEN 5 AND 20 AND p_type IN ('PROMO', 'ECONOMY') AND p_name IS NOT NULL AND p_brand LIKE 'Brand%'")
def plan_filter(spark, d):
    return table(spark, d, "part").where(F.col("p_size").between(5, 20) & F.col("p_type").isin("PROMO", "ECONOMY") & F.col("p_name").isNotNull() & F.col("p_brand").like("Brand%")).select("p_type", "p_size", "p_name")
