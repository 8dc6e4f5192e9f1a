"""Data behind the views: step overview, tree layout, links between plans, and a static page."""

from __future__ import annotations

import html
from collections import Counter

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from plantrace.plans import lineage
from plantrace.plans.ir import Node, decode, preorder
from plantrace.plans.rules import CORE

#: which function serves which task: what one looks at, and how
TASKS = [
    ("plan", "topology", "layout"), ("plan", "hierarchy", "detail"), ("plan", "relationship", "align_layout"),
    ("step", "topology", "overview"), ("step", "hierarchy", "visible_steps"), ("step", "relationship", "next_change"),
    ("transformation", "topology", "links"), ("transformation", "hierarchy", "tooltip"), ("transformation", "relationship", "blame"),
]
SYMBOLS = {"Project": "π", "Filter": "σ", "Join": "⋈", "Aggregate": "γ", "Distinct": "δ", "Union": "∪", "Intersect": "∩", "Except": "−", "Sort": "τ", "Limit": "λ", "Empty": "∅"}


def overview(steps: DataFrame) -> DataFrame:
    """Top-level steps (trace, step_id, name, hi) with height, colour number and weight of their line."""
    top = steps.where("level = 1").withColumn("height", (F.col("hi") - F.col("step_id")).cast("long"))
    return top.withColumn("colour", F.dense_rank().over(Window.partitionBy("trace").orderBy("name"))).withColumn("weight", F.log2(F.col("height") + 1))


def visible_steps(steps: DataFrame, expanded: DataFrame) -> DataFrame:
    """Steps (trace, step_id, parent) whose ancestors' chain ends in expanded ones (trace, step_id): tops, and children of what is open and visible."""
    opened = steps.join(expanded.select("trace", F.col("step_id").alias("parent")), ["trace", "parent"], "left_semi")
    return steps.where("parent is null").unionByName(opened.select(*steps.columns))


def layout(nodes: DataFrame) -> DataFrame:
    """nodes (plan_sig, node_id, depth, subtree_hi) with x, the middle of the leaves below, and y."""
    w = Window.partitionBy("plan_sig").orderBy("node_id")
    leaf = F.when(F.col("subtree_hi") == F.col("node_id"), 1).otherwise(0)
    ranked = nodes.withColumn("_upto", F.sum(leaf).over(w)).withColumn("_leaf", leaf)
    ends = ranked.select("plan_sig", F.col("node_id").alias("subtree_hi"), F.col("_upto").alias("_last"))
    both = ranked.join(ends, ["plan_sig", "subtree_hi"])
    return both.withColumn("x", ((F.col("_upto") - F.col("_leaf") + 1 + F.col("_last")) / 2)).withColumn("y", F.col("depth")).drop("_upto", "_leaf", "_last")


def link_nodes(p: Node, q: Node) -> list[tuple[int, int, bool]]:
    """(node of p, node of q, changed): operators that are equal in kind and arguments, in order;
    then operators of one kind that share an argument."""
    a, b = [n for _, n in preorder(p)], [n for _, n in preorder(q)]
    out, free = [], {}
    for j, n in enumerate(b):
        free.setdefault((n.kind, n.args), []).append(j)
    rest = []
    for i, n in enumerate(a):
        if free.get((n.kind, n.args)):
            out.append((i, free[n.kind, n.args].pop(0), False))
        else:
            rest.append(i)
    taken = {j for _, j, _ in out}
    for i in rest:
        terms = set(flat(a[i]))
        for j, n in enumerate(b):
            if j not in taken and terms & set(flat(n)):
                out.append((i, j, True))
    return out


def flat(n: Node) -> tuple:
    """An operator's arguments one by one."""
    return n.args[1] if n.kind == "Join" else n.args


def link_arguments(p: Node, q: Node) -> list[tuple[int, int, int, int, bool]]:
    """(node, argument of p, node, argument of q, changed): equal arguments; changed where their operator is another."""
    where = {}
    for j, (_, n) in enumerate(preorder(q)):
        for l, t in enumerate(flat(n)):
            where.setdefault(repr(t), []).append((j, l, n))
    out = []
    for i, (_, n) in enumerate(preorder(p)):
        for k, t in enumerate(flat(n)):
            for j, l, m in where.get(repr(t), []):
                out.append((i, k, j, l, (m.kind, m.args) != (n.kind, n.args)))
    return out


def trace_argument(plans: list[Node], argument) -> list[tuple[int, int, str]]:
    """(plan, node, kind) of every operator that has the argument, all through a sequence of plans."""
    return [(o, i, n.kind) for o, p in enumerate(plans) for i, (_, n) in enumerate(preorder(p)) if argument in flat(n)]


def detail(nodes: DataFrame, expanded: DataFrame) -> DataFrame:
    """nodes (plan_sig, node_id, kind, label) with text: the kind's symbol, and the label of those in expanded (plan_sig, node_id)."""
    symbol = F.coalesce(F.create_map(*[F.lit(x) for kv in SYMBOLS.items() for x in kv])[F.col("kind")], F.col("kind"))
    open_ = expanded.select("plan_sig", "node_id", F.lit(True).alias("_open")).distinct()
    return nodes.join(open_, ["plan_sig", "node_id"], "left").withColumn("text", F.when(F.col("_open"), F.concat_ws(" ", symbol, "label")).otherwise(symbol)).drop("_open")


def align_layout(before: DataFrame, after: DataFrame, links_: DataFrame) -> DataFrame:
    """after (node_id, x, y) with the x of the operator before that it goes on from unchanged: links_ (from_node, to_node, changed)."""
    kept = links_.where("not changed").groupBy(F.col("to_node").alias("node_id")).agg(F.min("from_node").alias("_from"))
    old = before.select(F.col("node_id").alias("_from"), F.col("x").alias("_x"))
    return after.join(kept, "node_id", "left").join(old, "_from", "left").withColumn("x", F.coalesce("_x", "x")).drop("_from", "_x")


def steps_between(p: Node, q: Node, rules, plans) -> list[tuple[str, lineage.Links]]:
    """(rule, links) of each step of a found sequence; one loose step, without a rule, where there is none."""
    if rules is None:
        return [(None, lineage.loose_links(p, q))]
    out = []
    for r, a, b in zip(rules, plans[:-1], plans[1:], strict=True):
        site = next(s for rule, s, after in CORE.neighbours(a) if rule == r and after == b)
        out.append((r, lineage.step_links(a, r, site, b)))
    return out


LINK = "from_sig bigint, to_sig bigint, from_node int, from_arg int, to_node int, to_arg int, changed boolean, rules array<string>, length int"


def links(found: DataFrame, pairs: DataFrame) -> DataFrame:
    """Links between the two plans of every pair, composed along the rules that explain_pairs() found: operators
    (from_arg is null) and arguments, with the rules that the argument has come through and its length."""

    def run(frames):
        for frame in frames:
            rows = []
            for f in frame.itertuples():
                p, q = decode(f.from_plan), decode(f.to_plan)
                plans = None if f.rules is None else list(map(decode, f.plans))
                way = steps_between(p, q, None if f.rules is None else list(f.rules), plans)
                plans = plans or [p, q]
                ids, ends = ({path: i for i, (path, _) in enumerate(preorder(x))} for x in (p, q))
                whole = lineage.same(p)
                touched: dict = {a: {a: ()} for a, _ in whole.arguments}  # place at first -> place now -> rules so far
                for (r, step), a, b in zip(way, plans[:-1], plans[1:], strict=True):
                    whole = whole.then(step)
                    ahead: dict = {}
                    for x, y in step.arguments:
                        ahead.setdefault(x, []).append((y, lineage.changed(a, b, (x, y))))
                    touched = {o: {y: had + ((r,) if c and r else ()) for x, had in sorted(at.items()) for y, c in ahead.get(x, ())} for o, at in touched.items()}
                nodes = {(x, y): lineage.at(p, x) for x, y in whole.nodes}
                for (x, y), n in sorted(nodes.items()):
                    m = lineage.at(q, y)
                    rows.append((f.from_sig, f.to_sig, ids[x], None, ends[y], None, (n.kind, n.args) != (m.kind, m.args), None, len(repr(m.args))))
                for o, at in sorted(touched.items()):
                    for y, had in sorted(at.items()):
                        rows.append((f.from_sig, f.to_sig, ids[o[0]], o[1], ends[y[0]], y[1], lineage.changed(p, q, (o, y)), list(dict.fromkeys(had)), len(repr(lineage.arguments(lineage.at(q, y[0]))[y[1]]))))
            yield pd.DataFrame(rows, columns=[c.split()[0] for c in LINK.split(", ")]).astype({"from_arg": "Int32", "to_arg": "Int32"})

    plans = pairs.select("from_sig", "to_sig", "from_plan", "to_plan").dropDuplicates(["from_sig", "to_sig"])
    return plans.join(found.select("from_sig", "to_sig", "rules", "plans"), ["from_sig", "to_sig"]).mapInPandas(run, LINK)


def tooltip(links_: DataFrame) -> DataFrame:
    """(from_sig, to_sig, to_node, to_arg, rules, length): the rules that have made each argument what it is, and its length."""
    return links_.where("to_arg is not null").groupBy("from_sig", "to_sig", "to_node", "to_arg").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("rules")))).alias("rules"), F.max("length").alias("length"))


BLAME = "trace string, steps array<string>, touches int, first_length int, last_length int"


def between(p: Node, q: Node) -> lineage.Links:
    """Links of one step: of the one rule that makes it, else loose ones."""
    for r, site, after in CORE.neighbours(p):
        if after == q:
            return lineage.step_links(p, r, site, after)
    return lineage.loose_links(p, q)


def blame(steps: DataFrame) -> DataFrame:
    """By trace, the steps that have touched what has become the longest argument of its last plan, found by
    following it back through all plans. A trace is one task, as its steps depend on each other."""

    def run(frame):
        frame = frame[frame.out_plan.notna() & (frame.in_plan != frame.out_plan)].sort_values("ord")
        if not len(frame):
            return pd.DataFrame([], columns=[c.split()[0] for c in BLAME.split(", ")])
        plans = [decode(frame.in_plan.iloc[0]), *map(decode, frame.out_plan)]
        size = lambda p, x: len(repr(lineage.arguments(lineage.at(p, x[0]))[x[1]]))
        places = [((path, k)) for path, n in preorder(plans[-1]) for k in range(len(lineage.arguments(n)))]
        here = {max(places, key=lambda x: size(plans[-1], x))} if places else set()
        last, names, touches = max((size(plans[-1], x) for x in here), default=0), [], 0
        for i in range(len(frame) - 1, -1, -1):
            a, b = plans[i], plans[i + 1]
            back = [(x, y) for x, y in between(a, b).arguments if y in here]
            if not back or any(lineage.changed(a, b, pair) for pair in back):
                names.append(frame.step.iloc[i])
                touches += 1
            if not back:
                break
            # of what flows together, the part that is longest
            most = max(size(a, x) for x, _ in back)
            here = {x for x, _ in back if size(a, x) == most}
        first = max((size(plans[i] if back else plans[i + 1], x) for x in here), default=0)
        return pd.DataFrame([(frame.trace.iloc[0], sorted(set(names)), touches, first, last)], columns=[c.split()[0] for c in BLAME.split(", ")])

    return steps.select("trace", "ord", "step", "in_plan", "out_plan").groupBy("trace").applyInPandas(run, BLAME)


def next_change(steps: DataFrame) -> DataFrame:
    """steps (trace, ord, effective) with the next step that changes the plan."""
    w = Window.partitionBy("trace").orderBy("ord").rowsBetween(1, Window.unboundedFollowing)
    return steps.withColumn("next_change", F.min(F.when(F.col("effective"), F.col("ord"))).over(w))


def crossings(links: DataFrame) -> DataFrame:
    """(pair, n): links (pair, from_x, to_x) that cross. A pair has as many links as two plans have operators."""
    a, b = links.alias("a"), links.alias("b")
    return a.join(b, F.expr("a.pair = b.pair and a.from_x < b.from_x and a.to_x > b.to_x")).groupBy("a.pair").agg(F.count("*").alias("n"))


def page(title: str, steps: list[tuple[str, Node, Node | None]], links: bool = True) -> str:
    """A static page: steps with repeats folded, plans as indented trees, and what changes in each."""
    parts, i = [f"<!doctype html><meta charset=utf-8><title>{html.escape(title)}</title><h1>{html.escape(title)}</h1>"], 0
    while i < len(steps):
        name, p, q = steps[i]
        n = 1
        while i + n < len(steps) and steps[i + n] == steps[i]:
            n += 1
        badge = f" ({n})" if n > 1 else ""
        warn = " &#9888;" if q is None else ""
        parts.append(f"<details><summary>{html.escape(name)}{badge}{warn}</summary>")
        for x in filter(None, (p, q)):
            rows = [f"{'&nbsp;' * 4 * len(path)}{n_.kind} {html.escape(repr(n_.args))[:300]}" for path, n_ in preorder(x)]
            parts.append("<pre>" + "\n".join(rows) + "</pre>")
        if links and q is not None:
            parts.append("<ul>" + "".join(f"<li class={'changed' if c else 'same'}>{a} &rarr; {b}</li>" for a, b, c in link_nodes(p, q)) + "</ul>")
        parts.append("</details>")
        i += n
    return "".join(parts)


def effort(steps: list[tuple[str, Node, Node | None]], bad: int) -> dict[str, int]:
    """Items to look at until step `bad`: log lines, visible steps and operators, linked changes. A proxy, not a time."""
    upto = steps[: bad + 1]
    lines = sum(2 + len(list(preorder(p))) + (len(list(preorder(q))) if q is not None else 0) for _, p, q in upto)
    shown = sum(1 + (len(list(preorder(q))) if q is not None and q != p else 0) for _, p, q in upto)
    linked = sum(1 + (sum((Counter(n for _, n in preorder(q)) - Counter(n for _, n in preorder(p))).values()) if q is not None else 0) for _, p, q in upto if q != p)
    return {"plainlog": lines, "nolinks": shown, "full": linked}
