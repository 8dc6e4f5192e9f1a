"""Operator counts, their differences, influence and lower bounds, as columns.

All work is per trace: one exchange by plan for the counts, one by trace for the
pairs; bounds are column expressions inside generated code. A table of influence
and of groups has as many rows as there are rules and kinds, so it becomes
literals of the plan.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def kind_counts(plans: DataFrame, nodes: DataFrame, kinds: list[str]) -> DataFrame:
    """Wide: the columns of plans and n_<kind>, zero where a plan has none."""
    counted = nodes.groupBy("plan").agg(*[F.count(F.when(F.col("kind") == k, 1)).alias(f"n_{k}") for k in kinds])
    return plans.join(counted, "plan", "left").select(*plans.columns, *[F.coalesce(f"n_{k}", F.lit(0)).alias(f"n_{k}") for k in kinds])


def pair_differences(counts: DataFrame, kinds: list[str]) -> DataFrame:
    """For adjacent plans of a trace: d_<kind>, the absolute differences of the counts."""
    w = Window.partitionBy("trace").orderBy("ord")
    both = counts.withColumn("prev_plan", F.lag("plan").over(w)).withColumns({f"_p_{k}": F.lag(f"n_{k}").over(w) for k in kinds})
    return both.where("prev_plan is not null").select("trace", "plan", "ord", "prev_plan", *[F.abs(F.col(f"n_{k}") - F.col(f"_p_{k}")).alias(f"d_{k}") for k in kinds])


def max_influence(influence: list[tuple[str, str, int]]) -> dict[str, int]:
    out: dict[str, int] = {}
    for _, kind, amount in influence:
        out[kind] = max(out.get(kind, 0), amount)
    return out


def independent(influence: list[tuple[str, str, int]], a: str, b: str) -> bool:
    """Whether no rule changes both kinds."""
    touched: dict[str, set[str]] = {}
    for rule, kind, amount in influence:
        if amount:
            touched.setdefault(rule, set()).add(kind)
    return not any({a, b} <= t for t in touched.values())


def groups(influence: list[tuple[str, str, int]], kinds: list[str], how: str = "maximal") -> list[tuple[str, ...]]:
    """Sets of pairwise independent kinds: a greedy partition in the order of kinds, or all maximal sets."""
    ok = {frozenset(p) for p in combinations(kinds, 2) if independent(influence, *p)}
    if how == "partition":
        out: list[list[str]] = []
        for k in kinds:
            home = next((g for g in out if all(frozenset((k, o)) in ok for o in g)), None)
            if home is None:
                out.append([k])
            else:
                home.append(k)
        return [tuple(g) for g in out]
    found: list[tuple[str, ...]] = []

    def grow(chosen: list[str], open_: list[str], closed: list[str]) -> None:
        if not open_ and not closed:
            found.append(tuple(sorted(chosen, key=kinds.index)))
        pivot = max(open_ + closed, key=lambda v: sum(frozenset((v, o)) in ok for o in open_), default=None)
        for v in [v for v in open_ if v == pivot or frozenset((v, pivot)) not in ok]:
            near = lambda xs: [x for x in xs if frozenset((v, x)) in ok]  # noqa: B023, E731
            grow([*chosen, v], near(open_), near(closed))
            open_, closed = [x for x in open_ if x != v], [*closed, v]

    grow([], list(kinds), [])
    return sorted(found)


UNREACHABLE = 1 << 30  # stands for infinity where a kind differs that no rule changes


def kind_bound(kind: str, most: dict[str, int]) -> Column:
    """Rules needed at least to make up for one kind's difference."""
    d = F.col(f"d_{kind}")
    if not most.get(kind):
        return F.when(d > 0, UNREACHABLE).otherwise(0).cast("long")
    return F.ceil(d / most[kind]).cast("long")


def largest(columns: list[Column]) -> Column:
    return F.greatest(*columns) if len(columns) > 1 else columns[0]


def max_kind_bound(kinds: list[str], most: dict[str, int]) -> Column:
    return largest([kind_bound(k, most) for k in kinds])


def group_sum_bound(sets: list[tuple[str, ...]], most: dict[str, int]) -> Column:
    return largest([sum((kind_bound(k, most) for k in g[1:]), kind_bound(g[0], most)) for g in sets])


def sum_all(kinds: list[str], most: dict[str, int]) -> Column:
    """Not a lower bound: the control that shows why groups need independence."""
    return sum((kind_bound(k, most) for k in kinds[1:]), kind_bound(kinds[0], most))
