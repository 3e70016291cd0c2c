"""What a conjunction of comparisons implies.

Variables fall into classes by equality; a class has an interval, excluded
constants and an order to other classes.  Sound; opaque predicates imply and
contradict nothing but themselves.  ``constant`` reads a constant by the type of
its column, so that times compare as times however they are written.
"""

from __future__ import annotations

import math
from itertools import product

from ..model import FLIP, Predicate, Var


class Conditions:
    def __init__(self, preds, is_integer=lambda v: False, constant=lambda v, c: c):
        self.opaque = {p.text() for p in preds if p.opaque}
        preds = [p for p in preds if not p.opaque]
        self.is_integer, self.constant = is_integer, constant
        self.up: dict[Var, Var] = {}
        self.less: dict[tuple[Var, Var], bool] = {}  # a <= b; True if a < b
        self.low: dict[Var, tuple] = {}
        self.high: dict[Var, tuple] = {}
        self.out: dict[Var, set] = {}
        self.apart: set[frozenset[Var]] = set()
        self.false = False
        for p in preds:
            if p.op == "=" and isinstance(p.right, Var):
                self._merge(p.left, p.right)
        order = []
        for p in preds:
            if isinstance(p.right, Var):
                a, b = self.of(p.left), self.of(p.right)
                if p.op == "<>":
                    self.apart.add(frozenset((a, b)))
                    self.false |= a == b
                elif p.op != "=":
                    order.append((a, b, p.op == "<") if p.op in ("<", "<=") else (b, a, p.op == ">"))
            else:
                self._bound(self.of(p.left), p.op, constant(p.left, p.right), self._whole(p.left))
        self._close(order)

    def of(self, v: Var) -> Var:
        while self.up.get(v, v) != v:
            v = self.up[v]
        return v

    def _merge(self, a: Var, b: Var) -> None:
        a, b = sorted((self.of(a), self.of(b)), key=str)
        self.up[b] = a

    def _whole(self, v: Var) -> bool:
        return self.is_integer(v)

    def _bound(self, v: Var, op: str, c, whole: bool) -> None:
        for kind, value in _sides(op, c, whole):
            if kind == "out":
                self.out.setdefault(v, set()).add(value)
            elif kind == "low":
                self.low[v] = max(self.low[v], value, key=lambda x: (x[0], x[1])) if v in self.low and _like(self.low[v][0], value[0]) else value
            elif kind == "high":
                self.high[v] = min(self.high[v], value, key=lambda x: (x[0], -x[1])) if v in self.high and _like(self.high[v][0], value[0]) else value
            elif kind == "never":
                self.false = True

    def _close(self, order) -> None:
        nodes = sorted({x for a, b, _ in order for x in (a, b)} | set(self.low) | set(self.high), key=str)
        for a, b, strict in order:
            self.less[a, b] = self.less.get((a, b), False) or strict
        for k, i, j in product(nodes, nodes, nodes):
            if (i, k) in self.less and (k, j) in self.less:
                strict = self.less[i, k] or self.less[k, j]
                self.less[i, j] = self.less.get((i, j), False) or strict
        for (a, b), strict in self.less.items():  # bounds travel along the order
            if a in self.low:
                c, open_ = self.low[a]
                new = (c, open_ or strict)
                if b not in self.low or _like(self.low[b][0], c) and (new[0], new[1]) > (self.low[b][0], self.low[b][1]):
                    self.low[b] = new
            if b in self.high:
                c, open_ = self.high[b]
                new = (c, open_ or strict)
                if a not in self.high or _like(self.high[a][0], c) and (new[0], -new[1]) < (self.high[a][0], -self.high[a][1]):
                    self.high[a] = new
        self.false |= any(strict and a == b for (a, b), strict in self.less.items())
        for v in set(self.low) & set(self.high):
            (l, lo), (h, ho) = self.low[v], self.high[v]
            if not _like(l, h) or l > h or l == h and (lo or ho or l in self.out.get(v, ())):
                self.false = True

    def _fixed(self, v: Var):
        if v in self.low and v in self.high and self.low[v][0] == self.high[v][0]:
            return self.low[v][0]
        return None

    def implies(self, p: Predicate) -> bool:
        if self.false:
            return True
        if p.opaque:
            return p.text() in self.opaque
        a = self.of(p.left)
        if isinstance(p.right, Var):
            b = self.of(p.right)
            return self._relates(a, p.op, b)
        return self._within(a, p.op, self.constant(p.left, p.right), self._whole(p.left))

    def _within(self, v: Var, op: str, c, whole: bool) -> bool:
        low, high = self.low.get(v), self.high.get(v)
        low = low if low and _like(low[0], c) else None
        high = high if high and _like(high[0], c) else None
        if op == "<>":
            return c in self.out.get(v, ()) or bool(low and (low[0] > c or low[0] == c and low[1])) or bool(high and (high[0] < c or high[0] == c and high[1])) or whole and isinstance(c, float) and not c.is_integer()
        if op == "=":
            return bool(low and high and low == (c, False) and high == (c, False))
        for kind, (x, open_) in _sides(op, c, whole):
            if kind == "low" and not (low and (low[0] > x or low[0] == x and (low[1] or not open_))):
                return False
            if kind == "high" and not (high and (high[0] < x or high[0] == x and (high[1] or not open_))):
                return False
        return True

    def _relates(self, a: Var, op: str, b: Var) -> bool:
        if op in (">", ">="):
            a, op, b = b, FLIP[op], a
        same = a == b or self._fixed(a) is not None and self._fixed(a) == self._fixed(b) or (a, b) in self.less and (b, a) in self.less and not self.false
        gap = None
        if a in self.high and b in self.low and _like(self.high[a][0], self.low[b][0]):
            (h, ho), (l, lo) = self.high[a], self.low[b]
            gap = "<" if h < l or h == l and (ho or lo) else "<=" if h == l else None
        if op == "=":
            return same
        if op == "<=":
            return same or (a, b) in self.less or gap is not None
        if op == "<":
            return self.less.get((a, b), False) or gap == "<" or ((a, b) in self.less or gap is not None) and frozenset((a, b)) in self.apart
        return frozenset((a, b)) in self.apart or self._relates(a, "<", b) or self._relates(b, "<", a)

    def contradicts(self, p: Predicate) -> bool:
        if p.opaque:
            return False
        no = {"=": "<>", "<>": "=", "<": ">=", ">": "<=", "<=": ">", ">=": "<"}[p.op]
        return self.implies(Predicate(p.left, no, p.right))


def _like(a, b) -> bool:
    number = lambda x: isinstance(x, (int, float)) and not isinstance(x, bool)
    return number(a) and number(b) or type(a) is type(b)


def _sides(op: str, c, whole: bool):
    """An interval's ends (value, open); integers have closed ends."""
    if whole and isinstance(c, (int, float)):
        if op == "=" and c != math.floor(c):
            return [("never", c)]
        if op in (">", ">="):
            return [("low", (math.floor(c) + 1 if op == ">" else math.ceil(c), False))]
        if op in ("<", "<="):
            return [("high", (math.ceil(c) - 1 if op == "<" else math.floor(c), False))]
    return {"=": [("low", (c, False)), ("high", (c, False))], "<>": [("out", c)], ">": [("low", (c, True))], ">=": [("low", (c, False))], "<": [("high", (c, True))], "<=": [("high", (c, False))]}[op]
