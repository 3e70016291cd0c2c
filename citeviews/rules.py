"""Rule texts and select-from-where texts to queries, and back.

A rule is ``lambda d.lang. Q(d.doc_id, x) :- documents d, labels l(quality = x),
d.doc_id = l.doc_id, d.doc_id > 100``.  Subgoals are a relation and an alias,
with optional bindings of columns to shared names or constants; parsing turns
shared names and constants into comparisons.  ``[d.lang LIKE 'd%' OR d.doc_id < 9]``
is an opaque predicate, any SQL condition over columns of subgoals.
"""

from __future__ import annotations

import re
from typing import Any

from .model import FLIP, OPS, Atom, ConjunctiveQuery, Predicate, Var

_TOKEN = re.compile(r"\s*(?:('(?:[^']|'')*')|(-?\d+\.\d+|-?\d+)|(<>|!=|<=|>=|:-|[=<>(),.*{}])|([A-Za-z_]\w*)|\[((?:'(?:[^']|'')*'|[^\]'])*)\])")
_IN_SQL = re.compile(r"'(?:[^']|'')*'|\b([A-Za-z_]\w*)\.([A-Za-z_]\w*)\b")


class RuleError(ValueError):
    """A text that isn't a conjunctive query."""


class _Text:
    def __init__(self, text: str):
        self.tokens, at = [], 0
        text = text.strip().rstrip(";")
        while at < len(text):
            m = _TOKEN.match(text, at)
            if not m or m.end() == at:
                raise RuleError(f"cannot read {text[at:at + 20]!r}")
            string, number, sign, word, sql = m.groups()
            if sql is not None:
                self.tokens.append(("sql", sql.strip()))
            elif string is not None:
                self.tokens.append(("const", string[1:-1].replace("''", "'")))
            elif number is not None:
                self.tokens.append(("const", float(number) if "." in number else int(number)))
            else:
                self.tokens.append(("sign", "<>" if sign == "!=" else sign) if sign else ("word", word))
            at = m.end()
        self.at = 0

    def peek(self, *values: str) -> bool:
        t = self.tokens[self.at] if self.at < len(self.tokens) else (None, None)
        return t[0] not in ("const", "sql") and t[1] is not None and str(t[1]).lower() in values

    def take(self, *values: str) -> bool:
        if self.peek(*values):
            self.at += 1
            return True
        return False

    def need(self, value: str) -> None:
        if not self.take(value):
            raise RuleError(f"{value!r} expected, found {self.tokens[self.at:self.at + 1]}")

    def next(self) -> tuple[str, Any]:
        if self.at >= len(self.tokens):
            raise RuleError("the text ends too early")
        self.at += 1
        return self.tokens[self.at - 1]

    def word(self) -> str:
        kind, value = self.next()
        if kind != "word":
            raise RuleError(f"a name expected, found {value!r}")
        return value

    @property
    def over(self) -> bool:
        return self.at >= len(self.tokens)

    def term(self) -> Any:
        """A constant, ``alias.column`` or a shared name (as text in a tuple)."""
        kind, value = self.next()
        if kind == "const":
            return value
        if kind != "word":
            raise RuleError(f"a term expected, found {value!r}")
        return Var(value, self.word()) if self.take(".") else ("name", value)


def opaque(sql: str) -> Predicate:
    """A condition that is kept as its text; ``alias.column`` outside strings are its variables."""
    over: list[Var] = []

    def place(m: re.Match) -> str:
        if m[1] is None:
            return m[0]
        v = Var(m[1], m[2])
        if v not in over:
            over.append(v)
        return "{%d}" % over.index(v)

    text = _IN_SQL.sub(place, sql)
    if not over:
        raise RuleError(f"no column in [{sql}]")
    return Predicate(None, "sql", None, text, tuple(over))


def parse_rule(text: str) -> ConjunctiveQuery:
    t = _Text(text)
    params: list = []
    if t.take("lambda"):
        params.append(t.term())
        while t.take(","):
            params.append(t.term())
        t.need(".")
    name = t.word()
    t.need("(")
    head = [] if t.peek(")") else [t.term()]
    while t.take(","):
        head.append(t.term())
    t.need(")")
    t.need(":-")
    atoms, bound, where = [], {}, []
    while True:
        start = t.at
        kind, _ = t.next()
        nxt = t.tokens[t.at] if not t.over else (None, None)
        t.at = start
        if kind == "word" and nxt[0] == "word" or kind == "word" and nxt == ("sign", "("):
            relation = t.word()
            alias = t.word() if not t.peek("(") else relation
            atoms.append(Atom(relation, alias))
            if t.take("("):
                while not t.take(")"):
                    column = t.word()
                    t.need("=")
                    value = t.term()
                    here = Var(alias, column)
                    if isinstance(value, tuple):
                        if value[1] in bound:
                            where.append(Predicate(bound[value[1]], "=", here))
                        else:
                            bound[value[1]] = here
                    else:
                        where.append(Predicate(here, "=", value))
                    t.take(",")
        elif kind == "sql":
            where.append(opaque(t.next()[1]))
        else:
            left = t.term()
            _, op = t.next()
            if op not in OPS:
                raise RuleError(f"no comparison: {op!r}")
            where.append((left, op, t.term()))
        if t.over:
            break
        t.need(",")
    return _built(name, head, atoms, where, params, bound)


def _built(name, head, atoms, where, params, bound) -> ConjunctiveQuery:
    def resolve(x):
        if isinstance(x, tuple):
            if x[1] not in bound:
                raise RuleError(f"unknown name {x[1]}")
            return bound[x[1]]
        return x

    aliases = [a.alias for a in atoms]
    if len(set(aliases)) < len(aliases):
        raise RuleError("two subgoals share an alias")
    preds = []
    for p in where:
        if not isinstance(p, Predicate):
            left, op, right = resolve(p[0]), p[1], resolve(p[2])
            if not isinstance(left, Var):
                left, op, right = right, FLIP[op], left
            if not isinstance(left, Var):
                raise RuleError("a comparison needs a variable")
            p = Predicate(left, op, right)
        preds.append(p)
    q = ConjunctiveQuery(name, tuple(map(resolve, head)), tuple(atoms), tuple(preds), tuple(map(resolve, params)))
    for v in (*q.head, *q.params, *(v for p in q.where for v in p.vars)):
        if not isinstance(v, Var) or v.atom not in aliases:
            raise RuleError(f"{v} is in no subgoal")
    return q


def format_rule(q: ConjunctiveQuery) -> str:
    show = lambda x: str(x) if isinstance(x, Var) else "'" + x.replace("'", "''") + "'" if isinstance(x, str) else str(x)
    front = f"lambda {', '.join(map(str, q.params))}. " if q.params else ""
    body = [f"{a.relation} {a.alias}" for a in q.atoms] + [p.text() if p.opaque else f"{p.left} {p.op} {show(p.right)}" for p in q.where]
    return f"{front}{q.name}({', '.join(map(str, q.head))}) :- {', '.join(body)}"


def from_sql(sql: str, catalog=None, name: str = "Q") -> ConjunctiveQuery:
    """SELECT columns FROM tables [JOIN ... ON ...] [WHERE a AND b]; nothing else."""
    t = _Text(sql)
    t.need("select")
    t.take("distinct")
    head = []
    while True:
        if t.take("*"):
            head.append("*")
        else:
            head.append(t.term())
        if not t.take(","):
            break
    t.need("from")
    atoms, where = [], []

    def compared():
        while True:
            left = t.term()
            _, op = t.next()
            if op not in OPS:
                raise RuleError(f"only comparisons joined by AND are conjunctive, found {op!r}")
            where.append((left, op, t.term()))
            if not t.take("and"):
                break

    def table():
        relation = t.word()
        t.take("as")
        stop = t.over or t.peek("where", "join", "inner", "on", ",", "cross", "group", "order", "left", "union")
        atoms.append(Atom(relation, relation if stop else t.word()))

    table()
    while not t.over:
        if t.take(","):
            table()
        elif t.take("cross"):
            t.need("join")
            table()
        elif t.peek("inner", "join"):
            t.take("inner")
            t.need("join")
            table()
            t.need("on")
            compared()
        elif t.take("where"):
            compared()
        else:
            raise RuleError(f"not conjunctive: {t.tokens[t.at][1]}")
    bound = {}
    if catalog is not None:
        for a in atoms:
            for c in catalog.columns(a.relation):
                bound[c] = None if c in bound else Var(a.alias, c)
        bound = {c: v for c, v in bound.items() if v}
    if "*" in head:
        head = [Var(a.alias, c) for a in atoms for c in catalog.columns(a.relation)]
    return _built(name, head, atoms, where, [], bound)
