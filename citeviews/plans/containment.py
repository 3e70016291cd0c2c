"""Containment of queries, and rewritings of a query with views."""

from __future__ import annotations

from itertools import combinations, product

from ..model import Atom, CitationView, ConjunctiveQuery, Predicate, Var
from .implication import Conditions


def _homomorphisms(inner: ConjunctiveQuery, outer: ConjunctiveQuery):
    """Every way to send the subgoals of ``outer`` to those of ``inner``."""
    choices = [[a.alias for a in inner.atoms if a.relation == b.relation] for b in outer.atoms]
    for pick in product(*choices):
        yield dict(zip((b.alias for b in outer.atoms), pick))


def contained_in(q1: ConjunctiveQuery, q2: ConjunctiveQuery) -> bool:
    """Whether every database gives q1's rows to q2 too (sound for comparisons)."""
    known = Conditions(q1.where)
    if known.false:
        return True
    if len(q1.head) != len(q2.head):
        return False
    for h in _homomorphisms(q1, q2):
        to = lambda v: Var(h[v.atom], v.column)  # noqa: B023, E731
        heads = all(known.implies(Predicate(to(b), "=", a)) for a, b in zip(q1.head, q2.head))
        if heads and all(known.implies(Predicate(to(p.left), p.op, to(p.right) if isinstance(p.right, Var) else p.right)) for p in q2.where if not p.opaque) and not any(p.opaque for p in q2.where):
            return True
    return False


def equivalent(q1: ConjunctiveQuery, q2: ConjunctiveQuery) -> bool:
    return contained_in(q1, q2) and contained_in(q2, q1)


def expand(q: ConjunctiveQuery, used: list[tuple[CitationView, dict[str, str]]]) -> ConjunctiveQuery | None:
    """The rewriting that joins views, each standing for some subgoals of the query.

    Conditions of the query that only visible columns need are put on top.
    """
    atoms, where, visible = [], [], {}
    for k, (view, h) in enumerate(used):
        name = lambda alias, k=k: f"w{k}_{alias}"
        atoms += [Atom(a.relation, name(a.alias)) for a in view.query.atoms]
        where += [p.renamed({v: Var(name(v.atom), v.column) for v in p.vars}) for p in view.query.where]
        for v in view.query.head:
            if v.atom in h:
                visible.setdefault(Var(h[v.atom], v.column), []).append(Var(name(v.atom), v.column))
    for places in visible.values():
        where += [Predicate(places[0], "=", x) for x in places[1:]]
    at = {v: p[0] for v, p in visible.items()}
    if not all(v in at for v in q.head):
        return None
    where += [p.renamed({v: at[v] for v in p.vars}) for p in q.where if all(v in at for v in p.vars)]
    return ConjunctiveQuery(q.name, tuple(at[v] for v in q.head), tuple(atoms), tuple(where))


def _candidates(q: ConjunctiveQuery, views, size: int):
    from .mapping import enumerate_mappings

    options = [(m.view, dict(m.h)) for v in views for m in enumerate_mappings(v, q)]
    for used in combinations(options, size):
        covered = [to for _, h in used for to in h.values()]
        if set(covered) == {a.alias for a in q.atoms}:
            yield list(used)


def equivalent_rewriting(q: ConjunctiveQuery, views) -> list[str] | None:
    """Names of the fewest views whose join is the query, if any join is."""
    for size in range(1, len(q.atoms) + 1):
        for used in _candidates(q, views, size):
            r = expand(q, used)
            if r is not None and equivalent(r, q):
                return sorted(v.name for v, _ in used)
    return None


def contained_rewritings(q: ConjunctiveQuery, views) -> list[list[str]]:
    """Maximal rewritings among those contained in the query, as view names."""
    found = []
    for size in range(1, len(q.atoms) + 1):
        for used in _candidates(q, views, size):
            r = expand(q, used)
            if r is not None and not Conditions(r.where).false and contained_in(r, q):
                found.append((sorted(v.name for v, _ in used), r))
    # A rewriting goes if another gives more rows, or the same rows with fewer of its views.
    best = [n for n, r in found if not any(r is not s and contained_in(r, s) and (not contained_in(s, r) or set(m) < set(n)) for m, s in found)]
    return sorted({tuple(n) for n in best})


def expansion(q: ConjunctiveQuery, views, names) -> ConjunctiveQuery:
    """The contained rewriting of a query by just these views, as a query over relations."""
    for used in _candidates(q, [v for v in views if v.name in names], len(names)):
        r = expand(q, used) if sorted(v.name for v, _ in used) == sorted(names) else None
        if r is not None and contained_in(r, q):
            return r
    raise ValueError(f"{', '.join(names)} don't rewrite {q.name}")
