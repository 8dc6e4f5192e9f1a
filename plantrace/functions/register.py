"""Functions that SQL can call on encoded plans."""

from __future__ import annotations

import json

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from plantrace.plans import search
from plantrace.plans.ir import counts, decode, encode, preorder, signature
from plantrace.plans.rules import CORE


def plan_sig(plans: pd.Series) -> pd.Series:
    """Signature of an encoded plan; null for null."""
    return plans.map(lambda p: None if p is None else signature(decode(p))).astype("Int64")


def argument_len(plans: pd.Series) -> pd.Series:
    """Length of the longest argument list of a plan."""
    return plans.map(lambda p: None if p is None else max(len(repr(n.args)) for _, n in preorder(decode(p)))).astype("Int32")


def plan_kinds(plans: pd.Series) -> pd.Series:
    """Operators by kind."""
    return plans.map(lambda p: None if p is None else dict(counts(decode(p))))


class PlanNodes:
    """Operators of a plan in preorder."""

    def eval(self, plan: str):
        if plan is not None:
            place = {}
            for i, (path, n) in enumerate(preorder(decode(plan))):
                place[path] = i
                yield i, place.get(path[:-1]) if path else None, len(path), n.kind, json.dumps(n.args), signature(n)


class Neighbours:
    """Plans that one rule away."""

    def eval(self, plan: str):
        if plan is not None:
            for r, site, after in CORE.neighbours(decode(plan)):
                yield r, "/".join(map(str, site)), encode(after)


class ExplainTransform:
    """The steps of a shortest rule sequence between two plans; one row without a rule where there is none."""

    def eval(self, p: str, q: str, bound: str, seconds: float):
        if p is None or q is None:
            return
        f = search.explain(decode(p), decode(q), bound, seconds=seconds)
        if not f.steps:
            yield f.status, 0, None, None, None
        for i, ((r, site), after) in enumerate(zip(f.steps, f.plans[1:], strict=True), 1):
            yield f.status, i, r, "/".join(map(str, site)), encode(after)


TYPES = {
    "PlanNodes": "node_id int, parent_id int, depth int, kind string, args string, sig bigint",
    "Neighbours": "rule string, site string, plan string",
    "ExplainTransform": "status string, seq int, rule string, site string, plan string",
    "plan_sig": "bigint",
    "argument_len": "int",
    "plan_kinds": "map<string,int>",
}


def register_all(spark: SparkSession) -> None:
    for f in (plan_sig, argument_len, plan_kinds):
        spark.udf.register(f.__name__, F.pandas_udf(f, TYPES[f.__name__]))
    for name, t in {"plan_nodes": PlanNodes, "neighbours": Neighbours, "explain_transform": ExplainTransform}.items():
        spark.udtf.register(name, F.udtf(t, returnType=TYPES[t.__name__]))
