"""View mappings: which subgoals of a view can be which of a query."""

from __future__ import annotations

from collections import defaultdict
from itertools import permutations, product

from ..model import CitationView, ConjunctiveQuery, Predicate, Var, ViewMapping


def equality_classes(preds: tuple[Predicate, ...]) -> dict[Var, frozenset[Var]]:
    classes: dict[Var, set[Var]] = {}
    for p in preds:
        if p.op == "=" and not p.opaque and isinstance(p.right, Var):
            joined = classes.get(p.left, {p.left}) | classes.get(p.right, {p.right})
            for v in joined:
                classes[v] = joined
    return {v: frozenset(c) for v, c in classes.items()}


def extend(q: ConjunctiveQuery, columns) -> ConjunctiveQuery:
    """The query without projection: its head is all body variables."""
    from dataclasses import replace

    return replace(q, head=tuple(Var(a.alias, c) for a in q.atoms for c in columns(a.relation)))


def _injections(mine: list[str], theirs: list[str]) -> list[tuple[tuple[str, str], ...]]:
    """All ways to pair as many as possible, one to one."""
    if len(mine) <= len(theirs):
        return [tuple(zip(mine, p)) for p in permutations(theirs, len(mine))]
    return [tuple(zip(p, theirs)) for p in permutations(mine, len(theirs))]


def enumerate_mappings(view: CitationView, q: ConjunctiveQuery) -> list[ViewMapping]:
    """Every mapping that can't be extended."""
    mine, theirs = defaultdict(list), defaultdict(list)
    for a in view.query.atoms:
        mine[a.relation].append(a.alias)
    for a in q.atoms:
        theirs[a.relation].append(a.alias)
    shared = sorted(set(mine) & set(theirs))
    if not shared:
        return []
    all_ = {tuple(sorted(sum(p, ()))) for p in product(*[_injections(mine[r], theirs[r]) for r in shared])}
    return [ViewMapping(view.name if len(all_) == 1 else f"{view.name}#{k + 1}", view, h) for k, h in enumerate(sorted(all_))]


def schema_valid(m: ViewMapping, q: ConjunctiveQuery) -> bool:
    """Something of the view is visible in the query, and its parameters are mapped."""
    return any(m.phi(v) in q.head for v in m.view.query.head) and all(m.phi(v) is not None for v in m.view.params)


def coverage(m: ViewMapping, q: ConjunctiveQuery, mode: str = "visible", closure: bool = False) -> int:
    """Bits of the covered elements: head variables of the query, then its subgoals."""
    source = [Var(a, v.column) for a, _ in m.h for v in q.head] if mode == "body" else m.view.query.head
    seen = {m.phi(v) for v in source} - {None}
    if closure:
        classes = equality_classes(q.where)
        seen |= {w for v in seen for w in classes.get(v, ())}
    bits = sum(1 << i for i, v in enumerate(q.head) if v in seen)
    if mode == "visible+subgoals":
        bits |= sum(1 << (len(q.head) + i) for i, a in enumerate(q.atoms) if a.alias in dict((y, x) for x, y in m.h))
    return bits


def possible_mappings(views, q: ConjunctiveQuery) -> list[ViewMapping]:
    """Mappings of all views that the schema allows, each with a bit of its own."""
    from dataclasses import replace

    found = [m for v in sorted(views, key=lambda v: v.name) for m in enumerate_mappings(v, q) if schema_valid(m, q)]
    return [replace(m, bit=i) for i, m in enumerate(found)]
