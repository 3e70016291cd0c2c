"""Queries, views, mappings and policies: small immutable values on the driver."""

from __future__ import annotations

import re
from collections.abc import Callable
from dataclasses import dataclass, field, replace
from typing import Any

OPS = ("=", "<>", "<=", ">=", "<", ">")
FLIP = {"=": "=", "<>": "<>", "<": ">", ">": "<", "<=": ">=", ">=": "<="}


@dataclass(frozen=True)
class Var:
    """A column of one subgoal; every position has a variable of its own."""

    atom: str
    column: str

    def __str__(self) -> str:
        return f"{self.atom}.{self.column}"

    @property
    def name(self) -> str:
        return f"{self.atom}__{self.column}"


@dataclass(frozen=True)
class Atom:
    relation: str
    alias: str


@dataclass(frozen=True)
class Predicate:
    """A comparison; ``right`` is a variable or a constant.

    An opaque predicate is an SQL text, with ``{0}``, ``{1}`` and so on for the
    variables of ``over``; it filters rows, and no reasoning looks into it.
    """

    left: Var | None
    op: str
    right: Any
    opaque: str | None = None
    over: tuple[Var, ...] = ()

    @property
    def vars(self) -> tuple[Var, ...]:
        if self.opaque:
            return self.over
        return (self.left, self.right) if isinstance(self.right, Var) else (self.left,)

    @property
    def is_local(self) -> bool:
        return len({v.atom for v in self.vars}) <= 1 and (self.opaque is not None or not isinstance(self.right, Var))

    def renamed(self, phi: dict[Var, Var]) -> "Predicate":
        if self.opaque:
            return replace(self, over=tuple(phi[v] for v in self.over))
        return Predicate(phi[self.left], self.op, phi[self.right] if isinstance(self.right, Var) else self.right)

    def sql(self, name) -> str:
        """The text of an opaque predicate with its variables written by ``name``."""
        return re.sub(r"\{(\d+)\}", lambda m: name(self.over[int(m[1])]), self.opaque)

    def text(self) -> str:
        """One text for a comparison and its mirror image."""
        if self.opaque:
            return f"[{self.sql(str)}]"
        if isinstance(self.right, Var) and str(self.right) < str(self.left):
            return f"{self.right} {FLIP[self.op]} {self.left}"
        return f"{self.left} {self.op} {self.right if isinstance(self.right, Var) else repr(self.right)}"


@dataclass(frozen=True)
class ConjunctiveQuery:
    name: str
    head: tuple[Var, ...]
    atoms: tuple[Atom, ...]
    where: tuple[Predicate, ...] = ()
    params: tuple[Var, ...] = ()

    @property
    def local(self) -> tuple[Predicate, ...]:
        return tuple(p for p in self.where if p.is_local)

    @property
    def global_(self) -> tuple[Predicate, ...]:
        return tuple(p for p in self.where if not p.is_local)

    def relation(self, alias: str) -> str:
        return next(a.relation for a in self.atoms if a.alias == alias)

    def columns(self) -> dict[Var, str]:
        """Result names of the head: the column's, or with its subgoal's if two share it."""
        names = [v.column for v in self.head]
        return {v: v.column if names.count(v.column) == 1 else v.name for v in self.head}


@dataclass(frozen=True)
class CitationQuery:
    """A query whose rows make snippets; ``fields`` names its head columns.

    ``params`` pairs each parameter with the view's parameter it takes its
    value from; without any, all instances of the view share the snippets.
    """

    query: ConjunctiveQuery
    fields: tuple[str, ...]
    params: tuple[tuple[Var, Var], ...] = ()


@dataclass(frozen=True)
class CitationView:
    """A view, its citation queries and its citation function.

    ``lists`` names the fields that are lists even if they hold one value; the
    others are scalars while all members of a citation agree on them.
    ``function`` takes the column of an instance's object (a map from field to
    values) and returns the column of the object to cite.
    """

    name: str
    query: ConjunctiveQuery
    citations: tuple[CitationQuery, ...] = ()
    lists: frozenset[str] = frozenset()
    function: Callable | None = field(default=None, compare=False)

    @property
    def params(self) -> tuple[Var, ...]:
        return self.query.params


@dataclass(frozen=True)
class ViewMapping:
    """``h`` takes subgoals of the view to those of the query, ``phi`` their variables."""

    name: str
    view: CitationView
    h: tuple[tuple[str, str], ...]
    bit: int = 0

    def phi(self, v: Var) -> Var | None:
        to = dict(self.h).get(v.atom)
        return None if to is None else Var(to, v.column)

    @property
    def partial(self) -> bool:
        return len(self.h) < len(self.view.query.atoms)

    def mapped(self, p: Predicate) -> bool:
        return all(self.phi(v) is not None for v in p.vars)

    def translate(self, p: Predicate) -> Predicate:
        return p.renamed({v: self.phi(v) for v in p.vars})

    @property
    def lambdas(self) -> tuple[Var, ...]:
        return tuple(self.phi(v) for v in self.view.params)


@dataclass(frozen=True)
class Policy:
    """How citations combine: alternatives, derivations, tuples, members of a set.

    ``fallback`` names a view without parameters that cites tuples which no
    covering set covers; ``max_contributors`` cuts the values of a field.
    """

    alt: str = "union"  # union, min, order
    deriv: str = "union"  # union, intersection, min
    agg: str = "union"  # union, intersection
    joint: str = "join"  # join, union
    agg_level: str = "auto"  # sets, mappings
    strategy: str = "auto"  # auto, exact, gain, ratio
    order: tuple[tuple[str, ...], ...] = ()
    weights: tuple[float, float, float, float] = (1.0, 1.0, 1.0, 1.0)
    cost: Callable | None = None
    fallback: str | None = None
    max_sets: int = 100_000
    max_contributors: int | None = None
    lambda_weights: Any = field(default=None, compare=False)  # of unbound parameters, by ``view.parameter``

    @classmethod
    def full(cls, **more) -> "Policy":
        return cls(**more)

    @classmethod
    def minimal(cls, **more) -> "Policy":
        return cls(alt="min", agg="intersection", **more)
