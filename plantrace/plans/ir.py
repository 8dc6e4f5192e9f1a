"""Plans as immutable trees, comparable and hashable as they are.

An expression is a column name (str) or a tuple (operator, operands...); a
literal is ("lit", value). Columns have the same name all through a plan, so a
name is an attribute's identity; two uses of a table are told apart by renaming
projections. Conjunctions are sorted tuples without repeats, projections are
sorted by name: what remains different is a different plan. The order of a
join's inputs counts.
"""

from __future__ import annotations

import json
from collections import Counter
from functools import lru_cache

import xxhash

TRUE, FALSE = ("lit", True), ("lit", False)
KINDS = ["Project", "Filter", "Join", "Relation", "Empty", "Aggregate", "Distinct", "Intersect", "Except", "Sort", "Union", "Limit", "Opaque"]
PLACE = {k: i for i, k in enumerate(KINDS)}


class Node:
    """An operator: kind, arguments and children. It never changes; its hash is computed once."""

    __slots__ = ("kind", "args", "children", "_hash")

    def __init__(self, kind: str, args: tuple, children: tuple):
        self.kind, self.args, self.children = kind, args, children
        self._hash = hash((kind, args, children))

    def __hash__(self):
        return self._hash

    def __eq__(self, other):
        return self is other or (isinstance(other, Node) and self._hash == other._hash and self.kind == other.kind and self.args == other.args and self.children == other.children)

    def __reduce__(self):
        return Node, (self.kind, self.args, self.children)

    def __repr__(self):
        return f"{self.kind}{list(self.args)}({', '.join(map(repr, self.children))})"

    def _replace(self, args: tuple | None = None, children: tuple | None = None) -> Node:
        return Node(self.kind, self.args if args is None else args, self.children if children is None else children)


def conj(*terms) -> tuple:
    """Flattened, sorted conjunction."""
    out = set()
    for t in terms:
        out |= set(conj(*t[1:])) if isinstance(t, tuple) and t[0] == "and" else {t}
    return tuple(sorted(out, key=repr))


def relation(name: str, columns, keys=()) -> Node:
    return Node("Relation", (name, tuple(columns), tuple(keys)), ())


def project(items, child: Node) -> Node:
    """items: column names or (name, expression) pairs."""
    pairs = [(i, i) if isinstance(i, str) else tuple(i) for i in items]
    return Node("Project", tuple(sorted(pairs)), (child,))


def filter_(terms, child: Node) -> Node:
    return Node("Filter", conj(*terms), (child,))


def join(how: str, terms, left: Node, right: Node) -> Node:
    return Node("Join", (how, conj(*terms)), (left, right))


def aggregate(keys, measures, child: Node) -> Node:
    """measures: (name, function, expression)."""
    return Node("Aggregate", (tuple(sorted(keys)), tuple(sorted(measures))), (child,))


def node(kind: str, *children: Node, args=()) -> Node:
    return Node(kind, tuple(args), children)


def columns(n: Node) -> tuple:
    """The names that a plan gives out."""
    match n.kind:
        case "Relation":
            return n.args[1]
        case "Project":
            return tuple(name for name, _ in n.args)
        case "Join":
            left = columns(n.children[0])
            return left if n.args[0] in ("semi", "anti") else left + columns(n.children[1])
        case "Aggregate":
            return n.args[0] + tuple(m[0] for m in n.args[1])
        case "Empty":
            return n.args
        case "Opaque":  # (what it is, digest of its content, columns it gives out or None for its inputs')
            own = n.args[2] if len(n.args) > 2 else None
            return own if own is not None else tuple(x for c in n.children for x in columns(c))
        case _:
            return columns(n.children[0])


def refs(e) -> frozenset:
    """Columns that an expression reads."""
    if isinstance(e, str):
        return frozenset([e])
    if e[0] == "lit":
        return frozenset()
    return frozenset().union(*map(refs, e[1:]))


RANDOM = {"rand", "randn", "randstr", "uniform", "uuid", "shuffle", "monotonically_increasing_id", "monotonicallyincreasingid", "spark_partition_id", "sparkpartitionid", "input_file_name", "inputfilename", "pythonudf", "scalaudf"}


@lru_cache(maxsize=1 << 16)
def deterministic(e) -> bool:
    """Whether an expression gives the same for the same row wherever it stands."""
    if not isinstance(e, tuple) or e and e[0] == "lit":
        return True
    return not (e and isinstance(e[0], str) and e[0].split(":")[0].lower() in RANDOM) and all(map(deterministic, e))


def replace(e, by: dict):
    """e with columns replaced by expressions."""
    if isinstance(e, str):
        return by.get(e, e)
    return e if e[0] == "lit" else (e[0], *[replace(x, by) for x in e[1:]])


def counts(n: Node) -> Counter:
    """Operators by kind."""
    out = Counter([n.kind])
    for c in n.children:
        out.update(counts(c))
    return out


@lru_cache(maxsize=1 << 18)
def count_vector(n: Node) -> tuple:
    """Operators by kind in the order of KINDS; subtrees that plans share are counted once."""
    own = [0] * len(KINDS)
    own[PLACE[n.kind]] = 1
    for c in n.children:
        for i, x in enumerate(count_vector(c)):
            own[i] += x
    return tuple(own)


def at(n: Node, path: tuple) -> Node:
    for i in path:
        n = n.children[i]
    return n


def put(n: Node, path: tuple, new: Node) -> Node:
    if not path:
        return new
    i = path[0]
    return n._replace(children=n.children[:i] + (put(n.children[i], path[1:], new),) + n.children[i + 1 :])


def encode(n: Node) -> str:
    def lists(x: Node) -> list:
        return [x.kind, x.args, [lists(c) for c in x.children]]

    return json.dumps(lists(n), separators=(",", ":"), ensure_ascii=False)


def decode(text: str) -> Node:
    def tuples(x):
        return tuple(map(tuples, x)) if isinstance(x, list) else x

    def tree(x) -> Node:
        return Node(x[0], tuples(x[1]), tuple(map(tree, x[2])))

    return tree(json.loads(text))


def signature(n: Node) -> int:
    return xxhash.xxh64_intdigest(encode(n)) - (1 << 63)


def preorder(n: Node, path: tuple = ()):
    """(path, node) from the root, children in order."""
    yield path, n
    for i, c in enumerate(n.children):
        yield from preorder(c, (*path, i))


BINARY = {"=": "=", "<": "<", "<=": "<=", ">": ">", ">=": ">=", "<>": "<>", "+": "+", "-": "-", "*": "*", "/": "/", "or": "OR", "and": "AND"}


def expression_sql(e) -> str:
    """SQL that Spark and DuckDB both read."""
    if isinstance(e, str):
        return e
    op, *rest = e
    if op == "lit":
        v = rest[0]
        return str(v).upper() if isinstance(v, bool) else "NULL" if v is None else str(v) if isinstance(v, (int, float)) else "'" + str(v).replace("'", "''") + "'"
    parts = [expression_sql(x) for x in rest]
    if op in BINARY:
        return "(" + f" {BINARY[op]} ".join(parts) + ")"
    match op:
        case "not":
            return f"(NOT {parts[0]})"
        case "notnull":
            return f"({parts[0]} IS NOT NULL)"
        case "<=>":
            return f"({parts[0]} IS NOT DISTINCT FROM {parts[1]})"
        case "in":
            return f"({parts[0]} IN ({', '.join(parts[1:])}))"
        case "long":
            return f"CAST({parts[0]} AS BIGINT)"
        case "decimal":
            return f"CAST({parts[0]} AS DECIMAL(18,4))"
        case _:
            return f"{op}({', '.join(parts)})"


def order_sql(e, up) -> str:
    """up: True, False, or asc_nulls_last and the like where nulls do not come as usual."""
    return expression_sql(e) + ("" if up is True else " DESC" if up is False else " " + up.replace("_", " ").upper())


def terms_sql(terms) -> str:
    return " AND ".join(map(expression_sql, terms)) or "TRUE"


def to_sql(n: Node) -> str:
    """The plan as nested SQL."""
    below = [f"({to_sql(c)})" for c in n.children]
    match n.kind:
        case "Relation":
            return f"SELECT {', '.join(n.args[1])} FROM {n.args[0]}"
        case "Project":
            return f"SELECT {', '.join(f'{expression_sql(e)} AS {name}' for name, e in n.args)} FROM {below[0]} AS t"
        case "Filter":
            return f"SELECT * FROM {below[0]} AS t WHERE {terms_sql(n.args)}"
        case "Join":
            how, terms = n.args
            word = {"inner": "INNER JOIN", "left": "LEFT JOIN", "full": "FULL JOIN", "semi": "LEFT SEMI JOIN", "anti": "LEFT ANTI JOIN"}[how]
            if how in ("semi", "anti"):
                return f"SELECT * FROM {below[0]} AS t WHERE {'NOT ' * (how == 'anti')}EXISTS (SELECT 1 FROM {below[1]} AS u WHERE {terms_sql(terms)})"
            return f"SELECT * FROM {below[0]} AS t {word} {below[1]} AS u ON {terms_sql(terms)}"
        case "Aggregate":
            keys, measures = n.args
            items = [*keys, *[f"{f}({expression_sql(e)}) AS {name}" for name, f, e in measures]]
            return f"SELECT {', '.join(items)} FROM {below[0]} AS t" + (f" GROUP BY {', '.join(keys)}" if keys else "")
        case "Distinct":
            return f"SELECT DISTINCT * FROM {below[0]} AS t"
        case "Union" | "Intersect" | "Except":
            word = {"Union": "UNION ALL", "Intersect": "INTERSECT", "Except": "EXCEPT"}[n.kind]
            left, right = (columns(c) for c in n.children)
            same = ", ".join(f"{b} AS {a}" for a, b in zip(left, right, strict=True))
            return f"SELECT {', '.join(left)} FROM {below[0]} AS t {word} SELECT {same} FROM {below[1]} AS u"
        case "Sort":
            return f"SELECT * FROM {below[0]} AS t ORDER BY {', '.join(order_sql(c, up) for c, up in n.args)}"
        case "Limit":
            return f"SELECT * FROM {below[0]} AS t LIMIT {n.args[0]}"
        case "Empty":
            return "SELECT * FROM (SELECT " + ", ".join(f"NULL AS {c}" for c in n.args) + ") AS t WHERE FALSE"
    raise ValueError(f"{n.kind} has no SQL")


def to_df(n: Node, spark, sf_dir: str):
    """The plan as a DataFrame over the given tables."""
    from pyspark.sql import functions as F

    below = [to_df(c, spark, sf_dir) for c in n.children]
    on = lambda terms: F.expr(terms_sql(terms))
    match n.kind:
        case "Relation":
            return spark.read.parquet(f"{sf_dir}/{n.args[0]}.parquet").select(*n.args[1])
        case "Project":
            return below[0].select(*[F.expr(expression_sql(e)).alias(name) for name, e in n.args])
        case "Filter":
            return below[0].where(on(n.args))
        case "Join":
            how = {"semi": "left_semi", "anti": "left_anti"}.get(n.args[0], n.args[0])
            return below[0].join(below[1], on(n.args[1]), how)
        case "Aggregate":
            keys, measures = n.args
            named = [F.expr(f"{f}({expression_sql(e)})").alias(name) for name, f, e in measures]
            return below[0].groupBy(*keys).agg(*named) if named else below[0].select(*keys).distinct()
        case "Distinct":
            return below[0].distinct()
        case "Union" | "Intersect" | "Except":
            return {"Union": below[0].union, "Intersect": below[0].intersect, "Except": below[0].subtract}[n.kind](below[1])
        case "Sort":
            return below[0].orderBy(*[F.expr(expression_sql(c)).asc() if up is True else F.expr(expression_sql(c)).desc() if up is False else getattr(F.expr(expression_sql(c)), up)() for c, up in n.args])
        case "Limit":
            return below[0].limit(n.args[0])
        case "Empty":
            return spark.sql(to_sql(n))
    raise ValueError(f"{n.kind} has no DataFrame")
