"""Covering sets of valid mappings, listed, counted or the cheapest alone.

A covering set hits, for every element that some valid mapping covers, the
mappings that cover it, and has no member to spare: a minimal transversal.
Mappings and elements are bits.
"""

from __future__ import annotations

import math
from collections import defaultdict
from itertools import product

from ..model import ConjunctiveQuery, Policy, ViewMapping
from .implication import Conditions


class TooMany(RuntimeError):
    """More covering sets than the policy allows."""


def bits(mask: int) -> list[int]:
    return [i for i in range(mask.bit_length()) if mask >> i & 1]


def requirements(valid: int, cover: dict[int, int]) -> list[int]:
    """For each coverable element, the mappings that cover it; only the strictest."""
    need = defaultdict(int)
    for m in bits(valid):
        for e in bits(cover[m]):
            need[e] |= 1 << m
    sets = sorted(set(need.values()), key=lambda s: (s.bit_count(), s))
    return [s for i, s in enumerate(sets) if not any(t & s == t for t in sets[:i])]


def _transversals(need: list[int], limit: int | None) -> list[int]:
    found = [0]
    for s in need:
        grown = {c for c in found if c & s}
        for c in found:
            if not c & s:
                for m in bits(s):
                    new = c | 1 << m
                    if not any(k & new == k for k in grown if k != new):
                        grown.add(new)
        found = [c for c in grown if not any(k != c and k & c == k for k in grown)] if len(grown) < 4000 else [c for c in grown if _minimal(c, need, s)]
        if limit is not None and len(found) > limit:
            raise TooMany(f"more than {limit} covering sets")
    return found


def _minimal(c: int, need: list[int], last: int) -> bool:
    seen = need[: need.index(last) + 1]
    return all(any(s & c == 1 << m for s in seen) for m in bits(c))


def classes(valid: int, cover: dict[int, int]) -> list[list[int]]:
    """Mappings that cover the same are interchangeable."""
    groups = defaultdict(list)
    for m in bits(valid):
        if cover[m]:
            groups[cover[m]].append(m)
    return [groups[k] for k in sorted(groups, key=lambda k: groups[k][0])]


def covering_sets(valid: int, cover: dict[int, int], limit: int | None = None) -> list[int]:
    """All covering sets; none if nothing is covered."""
    groups = classes(valid, cover)
    if not groups:
        return []
    one = sum(1 << g[0] for g in groups)
    by = {g[0]: g for g in groups}
    out = []
    for c in _transversals(requirements(one, cover), limit):
        members = [by[m] for m in bits(c)]
        if limit is not None and len(out) + math.prod(map(len, members)) > limit:
            raise TooMany(f"more than {limit} covering sets")
        out.extend(sum(1 << m for m in choice) for choice in product(*members))
    return sorted(out)


def count_covering_sets(valid: int, cover: dict[int, int]) -> int:
    """How many there are, without listing those of equal coverage."""
    groups = classes(valid, cover)
    by = {g[0]: len(g) for g in groups}
    return sum(math.prod(by[m] for m in bits(c)) for c in _transversals(requirements(sum(1 << m for m in by), cover), None)) if groups else 0


class Cost:
    """Views, unmatched subgoals and head variables, and unbound parameters of a set."""

    def __init__(self, mappings: list[ViewMapping], q: ConjunctiveQuery, cover: dict[int, int], policy: Policy, lambda_weights: dict[str, float] | None = None):
        self.mappings, self.q, self.cover, self.policy = {m.bit: m for m in mappings}, q, cover, policy
        known = Conditions(q.where)
        self.unbound = {m.bit: sum((lambda_weights or {}).get(f"{m.view.name}.{v}", 1.0) for v, x in zip(m.view.params, m.lambdas) if known._fixed(known.of(x)) is None) for m in mappings}
        self.bound = {m.bit: sum(known._fixed(known.of(x)) is not None for x in m.lambdas) for m in mappings}

    def __call__(self, c: int) -> float:
        members = [self.mappings[m] for m in bits(c)]
        if self.policy.cost:
            return self.policy.cost(members, self.q)
        w = self.policy.weights
        goals = {to for m in members for _, to in m.h}
        seen = 0
        for m in members:
            seen |= self.cover[m.bit]
        head = sum(1 for i in range(len(self.q.head)) if not seen >> i & 1)
        return w[0] * len(members) + w[1] * (len(self.q.atoms) - len(goals)) + w[2] * head + w[3] * sum(self.unbound[m.bit] for m in members)

    def key(self, c: int):
        """Cheapest first; then more bound parameters, fewer views, names."""
        return (self(c), -sum(self.bound[m] for m in bits(c)), c.bit_count(), sorted(self.mappings[m].name for m in bits(c)))


def min_by_enumeration(valid: int, cover: dict[int, int], cost: Cost) -> int:
    return min(covering_sets(valid, cover), key=cost.key, default=0)


def min_cover_exact(valid: int, cover: dict[int, int], cost: Cost) -> int:
    """Branch on the smallest unmet requirement; a set's members bound its cost below.

    Of mappings that cover the same and take the same subgoals only the cheapest
    can be in a cheapest set, so others are left out, unless the owner's own
    cost function may tell them apart.
    """
    w, own = cost.policy.weights, cost.policy.cost is None
    if own:
        first: dict = {}
        for m in sorted(bits(valid), key=lambda m: (cost.key(1 << m), m)):
            first.setdefault((cover[m], frozenset(to for _, to in cost.mappings[m].h)), m)
        valid = sum(1 << m for m in first.values())
    need = requirements(valid, cover)
    if not need:
        return 0
    best: list = [None, None]

    def grow(c: int, spent: float):
        if best[0] is not None and own and spent > best[0][0]:
            return
        open_ = [s for s in need if not s & c]
        if not open_:
            if all(any(s & c == 1 << m for s in need) for m in bits(c)):
                k = cost.key(c)
                if best[0] is None or k < best[0]:
                    best[:] = [k, c]
            return
        for m in bits(min(open_, key=int.bit_count)):
            grow(c | 1 << m, spent + w[0] + w[3] * cost.unbound[m])

    grow(0, 0.0)
    return best[1] or 0


def _pruned(c: int, need: list[int], cost: Cost) -> int:
    for m in sorted(bits(c), key=lambda m: (-cost(1 << m), m)):
        if all(s & c & ~(1 << m) for s in need):
            c &= ~(1 << m)
    return c


def min_cover_greedy(valid: int, cover: dict[int, int], cost: Cost, by: str = "gain") -> int:
    need = requirements(valid, cover)
    left, c = set(need), 0
    while left:
        gain = {m: sum(1 for s in left if s >> m & 1) for m in bits(valid)}
        gain = {m: g for m, g in gain.items() if g}
        if by == "gain":
            m = min(gain, key=lambda m: (-gain[m], cost.key(1 << m)))
        else:
            m = min(gain, key=lambda m: ((cost.policy.weights[0] + cost.policy.weights[3] * cost.unbound[m]) / gain[m], cost.key(1 << m)))
        c |= 1 << m
        left = {s for s in left if not s >> m & 1}
    return _pruned(c, need, cost)


def min_cover(valid: int, cover: dict[int, int], cost: Cost, strategy: str = "auto") -> int:
    """``auto`` is exact; only with an owner's own cost, which bounds nothing, and over 20 mappings it is the cheaper greedy."""
    if strategy == "exact" or strategy == "auto" and (cost.policy.cost is None or valid.bit_count() <= 20):
        return min_cover_exact(valid, cover, cost)
    if strategy in ("gain", "ratio"):
        return min_cover_greedy(valid, cover, cost, strategy)
    return min((min_cover_greedy(valid, cover, cost, by) for by in ("gain", "ratio")), key=cost.key)


def first_in_order(valid: int, cover: dict[int, int], cost: Cost, order) -> int:
    """The owner's first choice among sets that cover as much as can be."""
    sets = covering_sets(valid, cover, cost.policy.max_sets)
    named = {frozenset(cost.mappings[m].view.name for m in bits(c)): c for c in sets}
    for choice in order:
        if frozenset(choice) in named:
            return named[frozenset(choice)]
    return min(sets, key=cost.key, default=0)


def reason(valid: int, cover: dict[int, int], cost: Cost) -> list[int]:
    """The covering sets that the policy keeps of those of a mask."""
    p = cost.policy
    if p.alt == "min":
        best = min_cover(valid, cover, cost, p.strategy)
        return [best] if best else []
    if p.alt == "order":
        best = first_in_order(valid, cover, cost, p.order)
        return [best] if best else []
    return covering_sets(valid, cover, p.max_sets)
