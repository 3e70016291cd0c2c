"""Do views leave a choice? Each column in one view at most means they don't."""

from __future__ import annotations

from collections import defaultdict
from itertools import combinations

from ..model import ConjunctiveQuery, Predicate, Var
from .implication import Conditions
from .mapping import possible_mappings


def shared_columns(views, use_predicates: bool = False) -> dict[tuple[str, str], list[str]]:
    """Columns that several views show, with those views.

    With ``use_predicates``, views of one subgoal whose local conditions can't
    hold together don't count against each other.
    """
    shows = defaultdict(list)
    for v in views:
        for x in dict.fromkeys(v.query.head):
            shows[v.query.relation(x.atom), x.column].append((v, x.atom))
    out = {}
    for key, places in shows.items():
        clash = {n for (a, x), (b, y) in combinations(places, 2) if not (use_predicates and _disjoint(a, x, b, y)) for n in (a.name, b.name)}
        if clash:
            out[key] = sorted(clash)
    return out


def _disjoint(a, x: str, b, y: str) -> bool:
    here = lambda p: Predicate(Var("_", p.left.column), p.op, p.right)
    local = [here(p) for v, at in ((a, x), (b, y)) for p in v.query.local if not p.opaque and p.left.atom == at]
    return Conditions(local).false


def check_partitioning(views, use_predicates: bool = False) -> bool:
    return not shared_columns(views, use_predicates)


def ambiguity(q: ConjunctiveQuery, views) -> list[tuple[str, list[str]]]:
    """Head variables of a query that several views show."""
    maps = possible_mappings(views, q)
    out = []
    for v in q.head:
        names = sorted({m.view.name for m in maps if v in {m.phi(x) for x in m.view.query.head}})
        if len(names) > 1:
            out.append((str(v), names))
    return out
