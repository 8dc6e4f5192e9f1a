"""Where operators and arguments go: links of one rule application, composed along a sequence.

A place is (path of the operator, number of the argument). What a rule leaves alone
keeps its place, or moves as a whole subtree. Of what it rewrites, every argument
goes to all places where the rule writes it, renamed, folded or merged as the rule
does; so an argument can be followed after it has been split, pushed, renamed or
merged, and a sequence of rules gives links by composing those of its steps.

A step that no rule explains gets links by what stays equal and by containment: an
argument goes on in those that have it inside (or are inside it).
"""

from __future__ import annotations

from collections.abc import Iterable
from typing import NamedTuple

from plantrace.plans.ir import Node, at, columns, preorder, refs, replace
from plantrace.plans.rules import folded

Place = tuple[tuple, int]


class Links(NamedTuple):
    nodes: frozenset  # (path before, path after)
    arguments: frozenset  # (place before, place after)

    def then(self, more: Links) -> Links:
        return Links(joined(self.nodes, more.nodes), joined(self.arguments, more.arguments))


def joined(a: Iterable, b: Iterable) -> frozenset:
    ahead: dict = {}
    for x, y in b:
        ahead.setdefault(x, []).append(y)
    return frozenset((x, z) for x, y in a for z in ahead.get(y, ()))


def arguments(n: Node) -> tuple:
    """An operator's arguments one by one."""
    match n.kind:
        case "Join":
            return n.args[1]
        case "Aggregate":
            return (*n.args[0], *n.args[1])
        case "Relation":
            return n.args[:1]
        case "Empty" | "Opaque":
            return ()
    return n.args


def same(n: Node) -> Links:
    """A plan that stays as it is."""
    rows = list(preorder(n))
    return Links(frozenset((p, p) for p, _ in rows), frozenset(((p, k), (p, k)) for p, x in rows for k in range(len(arguments(x)))))


def forms(rule: str, old: Node, path: tuple, n: Node, k: int) -> set:
    """What the argument k of the operator n at `path` in the rewritten subtree `old` may be afterwards."""
    a = arguments(n)[k]
    out = {a}
    top, low = old, old.children[0] if old.children else None
    if rule == "R06" and path == ():
        out = {replace(a, dict(low.args))}
    elif rule == "R08" and path == ():
        names = columns(low.children[0])
        out = {replace(a, dict(zip(names, columns(c), strict=True))) for c in low.children}
    elif rule == "R11" and path == ():
        new = folded(a)
        out = {new, *(new[1:] if isinstance(new, tuple) and new[0] == "and" else ())}
    elif rule == "R12" and path == ():
        out = {(a[0], replace(a[1], dict(low.args)))}
    elif rule == "R12" and path == (0,):
        below = dict(low.args)
        out = {(name, replace(e, below)) for name, e in top.args if a[0] in refs(e)}
    elif rule == "R10" and old.kind == "Join":
        # what is inferred comes from the other side's term and from the equality
        for t in arguments(old):
            if isinstance(t, tuple) and t[0] == "=" and all(isinstance(x, str) for x in t[1:]):
                pairs = ((t[1], t[2]), (t[2], t[1]))
                if a == t:
                    terms = [k for _, m in preorder(old) if m.kind in ("Filter", "Join") for k in arguments(m)]
                    out |= {("notnull", x) for x in t[1:]} | {replace(k, {x: y}) for x, y in pairs for k in terms if refs(k) == {x}}
                elif n.kind in ("Filter", "Join"):
                    out |= {replace(a, {x: y}) for x, y in pairs if refs(a) == {x}}
    elif rule in ("R22",) and path == ():
        out = set(columns(old))
    return out


def step_links(before: Node, rule: str, site: tuple, after: Node) -> Links:
    """The links of one application of a rule at `site`."""
    old, new = at(before, site), at(after, site)
    outside = [p for p, _ in preorder(before) if p[: len(site)] != site]
    nodes = {(p, p) for p in outside}
    args = {((p, k), (p, k)) for p in outside for k in range(len(arguments(at(before, p))))}
    # whole subtrees that are still there, the largest first, in order
    free: dict[Node, list] = {}
    for p, n in preorder(new):
        free.setdefault(n, []).append(p)
    moved: list[tuple] = []

    def covered(p, side):
        return any(p[: len(m[side])] == m[side] for m in moved)

    for p, n in preorder(old):
        if p == () and n != new or covered(p, 0):
            continue
        there = [q for q in free.get(n, []) if not covered(q, 1)]
        if there and (p != () or old == new):
            moved.append((p, there[0]))
    for p, q in moved:
        for rest, n in preorder(at(old, p)):
            nodes.add((site + p + rest, site + q + rest))
            args |= {((site + p + rest, k), (site + q + rest, k)) for k in range(len(arguments(n)))}
    left = [(p, n) for p, n in preorder(old) if not covered(p, 0)]
    right = [(q, m) for q, m in preorder(new) if not covered(q, 1)]
    for p, n in left:
        met = set()
        for k in range(len(arguments(n))):
            may = forms(rule, old, p, n, k)
            for q, m in right:
                for l, b in enumerate(arguments(m)):
                    if b in may:
                        args.add(((site + p, k), (site + q, l)))
                        met.add(q)
        # an operator goes on where its arguments do, or else as the next of its kind
        met = {q for q in met if at(new, q).kind == n.kind} or met or {q for q, m in right if m.kind == n.kind}
        if not met and p == ():
            met = {()}
        nodes |= {(site + p, site + q) for q in met if not covered(q, 1)}
    # a derived term may also come from below, from a subtree that has moved as a whole
    if rule == "R10":
        for p, n in preorder(old):
            for k in range(len(arguments(n))):
                for q, m in right:
                    for l, b in enumerate(arguments(m)):
                        if b in forms(rule, old, p, n, k):
                            args.add(((site + p, k), (site + q, l)))
    return Links(frozenset(nodes), frozenset(args))


def sequence_links(plans: list[Node] | tuple, steps: list[tuple[str, tuple]] | tuple) -> Links:
    """Links from the first plan to the last, along the rules between them."""
    out = same(plans[0])
    for before, (rule, site), after in zip(plans[:-1], steps, plans[1:], strict=True):
        out = out.then(step_links(before, rule, site, after))
    return out


def inside(a, b) -> bool:
    """Whether expression a stands somewhere in b."""
    return a == b or isinstance(b, tuple) and any(inside(a, x) for x in b)


def loose_links(p: Node, q: Node) -> Links:
    """Links without rules: equal arguments of the same kind of operator, else equal ones, else those that contain each other."""
    from_, to = ([(path, n, k, a) for path, n in preorder(x) for k, a in enumerate(arguments(n))] for x in (p, q))
    args, nodes = set(), set()
    for path, n, k, a in from_:
        equal = [(o, m, l) for o, m, l, b in to if a == b]
        close = [(o, m, l) for o, m, l in equal if m.kind == n.kind] or equal
        if not close and not isinstance(a, str):
            close = [(o, m, l) for o, m, l, b in to if not isinstance(b, str) and (inside(a, b) or inside(b, a))]
        args |= {((path, k), (o, l)) for o, _, l in close}
        nodes |= {(path, o) for o, m, _ in close if m.kind == n.kind}
    met = {y for _, y in args}
    for o, m, l, b in to:  # what is new comes from the longest that it has inside
        parts = [(path, k, a) for path, _, k, a in from_ if not isinstance(a, str) and inside(a, b)] if (o, l) not in met else []
        most = max((len(repr(a)) for *_, a in parts), default=0)
        args |= {((path, k), (o, l)) for path, k, a in parts if len(repr(a)) == most}
    return Links(frozenset(nodes), frozenset(args))


def links(p: Node, q: Node, found=None) -> Links:
    """Links between two plans: along the rules that a search has found, or loosely where there are none."""
    if p == q:
        return same(p)
    return sequence_links(found.plans, found.steps) if found is not None and found.status == "FOUND" else loose_links(p, q)


def follow(start: set[Place], between: list[Links], back: bool = False) -> list[set[Place]]:
    """The places of what is at `start`, plan after plan (before plan, with back)."""
    out = [set(start)]
    for step in between:
        pairs = [(y, x) for x, y in step.arguments] if back else step.arguments
        out.append({y for x, y in pairs if x in out[-1]})
    return out


def changed(p: Node, q: Node, link: tuple[Place, Place]) -> bool:
    """Whether a linked argument is written differently, or the operator that has it is another one or has other arguments."""
    (a, k), (b, l) = link
    n, m = at(p, a), at(q, b)
    return arguments(n)[k] != arguments(m)[l] or (n.kind, n.args) != (m.kind, m.args)
