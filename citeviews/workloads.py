"""Views and queries over the given tables, and generated ones for sweeps."""

from __future__ import annotations

import random

from .catalog import Catalog
from .model import CitationQuery, CitationView, ConjunctiveQuery, Predicate, Var
from .rules import parse_rule


def view(rule: str, *citations, lists=()) -> CitationView:
    q = parse_rule(rule)
    made = []
    for text, fields, *params in citations:
        c = parse_rule(text)
        made.append(CitationQuery(c, tuple(fields), tuple(zip(c.params, params[0] if params else q.params))))
    return CitationView(q.name, q, tuple(made), frozenset(lists))


def corpus_views() -> list[CitationView]:
    """Documents and their labels: by key, as a whole, by language."""
    by_lang = ("lambda d.lang. C(d.lang, d.source) :- documents d", ("lang", "sources"))
    return [
        view("lambda d.doc_id. DocCard(d.doc_id, d.source) :- documents d", ("lambda d.doc_id. C(d.doc_id, d.source) :- documents d", ("id", "sources")), lists=("sources",)),
        view("lambda l.doc_id. DocNote(l.doc_id, l.quality) :- labels l", ("lambda d.doc_id. C(d.doc_id, d.source, l.quality) :- documents d, labels l, d.doc_id = l.doc_id", ("id", "sources", "quality")), lists=("sources",)),
        view("AllDocs(d.doc_id, d.source, d.lang) :- documents d", ("C(r.r_name) :- region r, r.r_regionkey = 0", ("owner",)), ("C(r.r_name) :- region r, r.r_regionkey = 1", ("url",))),
        view("lambda d.lang. LateByLang(d.source, d.lang) :- documents d, d.doc_id > 100", by_lang, lists=("sources",)),
        view("lambda d.lang. LangLabelled(d.doc_id, d.source, d.lang, l.quality) :- documents d, labels l, d.doc_id = l.doc_id", by_lang, lists=("sources",)),
    ]


def key_views() -> list[CitationView]:
    """Two views by key and two over whole tables that show the same columns."""
    return [
        view("lambda d.doc_id. CardByKey(d.doc_id, d.source, d.lang) :- documents d"),
        view("lambda l.doc_id. NoteByKey(l.doc_id, l.quality) :- labels l"),
        view("CardAll(d.doc_id, d.source, d.lang) :- documents d"),
        view("NoteAll(l.doc_id, l.quality) :- labels l"),
    ]


CORPUS = {
    "a1": "A1(d.doc_id, d.source, d.lang, l.quality) :- documents d, labels l, d.doc_id = l.doc_id",
    "a2": "A2(d.doc_id, d.source, d.lang) :- documents d, d.doc_id > 150",
    "a3": "A3(d.source) :- documents d, labels l, d.lang = 'de', d.doc_id = l.doc_id",
    "a4": "A4(d.doc_id, d.source, d.lang, l.quality) :- documents d, labels l",
    "a5": "A5(d.doc_id, d.source, d.lang, l.quality) :- documents d, labels l, d.doc_id = l.doc_id",
    "a5k": "A5(d.doc_id, d.source, d.lang, l.quality) :- documents d, labels l, d.doc_id = l.doc_id, d.doc_id = 7",
    "a6": "A6(a.doc_id, b.doc_id, a.source) :- documents a, documents b, a.source = b.source",
}

TYPES = ("ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD")


def contributor_view() -> CitationView:
    return view(
        "lambda p.p_partkey. PartCard(p.p_partkey, p.p_name, p.p_retailprice) :- part p",
        ("lambda p.p_partkey. C(p.p_partkey, p.p_name, s.s_name) :- part p, lineitem l, supplier s, l.l_partkey = p.p_partkey, l.l_suppkey = s.s_suppkey", ("id", "name", "contributors")),
        lists=("contributors",),
    )


def catalog_views() -> list[CitationView]:
    """Fourteen views: parts by type, and one for each of the other relations in use."""
    owner = ("C(r.r_name) :- region r, r.r_regionkey = 0", ("owner",))
    typed = [view(f"Type{t.title()}(p.p_partkey, p.p_name, p.p_type, p.p_size, p.p_retailprice) :- part p, p.p_type = '{t}'", owner) for t in TYPES]
    rest = [
        "PartName(p.p_partkey, p.p_name) :- part p",
        "LineView(l.l_orderkey, l.l_partkey, l.l_linenumber, l.l_quantity) :- lineitem l",
        "CustomerView(c.c_custkey, c.c_name) :- customer c",
        "SupplierView(s.s_suppkey, s.s_name) :- supplier s",
        "NationView(n.n_nationkey, n.n_name) :- nation n",
        "RegionView(r.r_regionkey, r.r_name) :- region r",
        "OrderView(o.o_orderkey, o.o_totalprice) :- orders o",
        "DocView(d.doc_id, d.source, d.lang) :- documents d",
    ]
    return typed + [view(r, owner) for r in rest]


CATALOG = {
    "q0": "Q0(c.c_custkey, c.c_name) :- customer c",
    "q1": "Q1(s.s_suppkey, s.s_name) :- supplier s, nation n, s.s_nationkey = n.n_nationkey",
    "q2": "Q2(p.p_partkey, p.p_name, p.p_retailprice) :- part p, p.p_type = 'PROMO'",
    "q3": "Q3(p.p_partkey, p.p_retailprice, l.l_orderkey, l.l_quantity) :- part p, lineitem l, p.p_partkey = l.l_partkey, p.p_type = 'PROMO', p.p_size <= 2, l.l_returnflag = 'R'",
    "q4": "Q4(p.p_partkey, p.p_name) :- part p",
    "q5": "Q5(p.p_partkey, p.p_retailprice, l.l_orderkey, l.l_quantity) :- part p, lineitem l, p.p_partkey = l.l_partkey, p.p_partkey = 7, l.l_linenumber = 1",
    "q6": "Q6(p.p_partkey, p.p_name, p.p_retailprice) :- part p, p.p_type = 'PROMO', p.p_size >= 10, p.p_size <= 45",
    "q7": "Q7(d.doc_id, d.source) :- documents d, d.lang = 'de'",
}


def order_views() -> list[CitationView]:
    authors = "orders o, lineitem l, supplier s, l.l_orderkey = o.o_orderkey, l.l_suppkey = s.s_suppkey"
    return [
        view("lambda o.o_orderkey. OrderCard(o.o_orderkey, o.o_orderdate) :- orders o", (f"lambda o.o_orderkey. C(o.o_orderkey, s.s_name) :- {authors}", ("order", "contributors")), lists=("contributors",)),
        view("AllOrders(o.o_orderkey, o.o_orderdate) :- orders o", ("C(r.r_name) :- region r, r.r_regionkey = 0", ("owner",))),
        view("lambda c.c_custkey. CustOrders(o.o_orderkey, c.c_name) :- orders o, customer c, o.o_custkey = c.c_custkey", ("lambda c.c_custkey. C(c.c_name) :- customer c", ("venue",)), (f"lambda o.o_custkey. C(s.s_name) :- {authors}", ("contributors",)), lists=("contributors",)),
        view("lambda c.c_custkey. CustCard(c.c_custkey, c.c_name) :- customer c", ("lambda c.c_custkey. C(c.c_name, n.n_name) :- customer c, nation n, c.c_nationkey = n.n_nationkey", ("venue", "place"))),
        view("lambda p.p_partkey. PartGrant(p.p_partkey, p.p_name) :- part p", ("lambda p.p_partkey. C(p.p_name) :- part p", ("grant",))),
        view("AllParts(p.p_partkey, p.p_name) :- part p", ("C(r.r_name) :- region r, r.r_regionkey = 1", ("owner",))),
    ]


ORDERS = {
    "p1": "P1(o.o_orderkey, c.c_name) :- orders o, customer c, o.o_custkey = c.c_custkey, c.c_custkey = 7",
    "p2": "P2(o.o_orderkey, c.c_name) :- orders o, customer c, lineitem l, o.o_custkey = c.c_custkey, l.l_orderkey = o.o_orderkey, l.l_suppkey = 3, o.o_orderdate >= '1997-01-01', o.o_orderdate < '1998-01-01'",
    "p3": "P3(p.p_partkey, p.p_name) :- orders o, lineitem l, part p, l.l_orderkey = o.o_orderkey, l.l_partkey = p.p_partkey, o.o_custkey = 7",
}

#: Relations of generated products: dense key to cut them by, columns, rows at least at scale 0.01.
PARTS = {
    "region": ("r_regionkey", ("r_regionkey", "r_name"), 5),
    "nation": ("n_nationkey", ("n_nationkey", "n_name", "n_regionkey"), 25),
    "supplier": ("s_suppkey", ("s_suppkey", "s_name", "s_nationkey", "s_acctbal"), 100),
    "part": ("p_partkey", ("p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice"), 2000),
    "customer": ("c_custkey", ("c_custkey", "c_name", "c_nationkey", "c_mktsegment"), 1500),
    "documents": ("doc_id", ("doc_id", "source", "lang", "n_chars"), 1000),
}


def gen_query(n_tuples: int, n_subgoals: int = 4, seed: int = 1) -> ConjunctiveQuery:
    """A product of distinct random relations, cut by key ranges to about ``n_tuples`` rows."""
    rng = random.Random(seed)
    chosen = sorted(rng.sample(sorted(PARTS), n_subgoals), key=lambda r: PARTS[r][2])
    sizes, left = [], n_tuples
    for k, r in enumerate(chosen):
        n = max(1, min(PARTS[r][2], left if k == n_subgoals - 1 else round(left ** (1 / (n_subgoals - k)))))
        sizes.append(n)
        left = max(1, round(left / n))
    atoms = ", ".join(f"{r} t{k}" for k, r in enumerate(chosen))
    cuts = ", ".join(f"t{k}.{PARTS[r][0]} < {n}" for k, (r, n) in enumerate(zip(chosen, sizes)))
    head = ", ".join(f"t{k}.{c}" for k, r in enumerate(chosen) for c in PARTS[r][1][:2])
    return parse_rule(f"G({head}) :- {atoms}, {cuts}")


def gen_views(q: ConjunctiveQuery, n_views: int, n_lambda: int = 0, n_preds: int = 0, seed: int = 1, two: float = 0.25) -> list[CitationView]:
    """Views over one or two relations of the query, with one mapping each.

    About a share ``two`` takes two relations; parameters and local predicates
    are dealt out in turn.  Subgoals keep the query's aliases.
    """
    rng = random.Random(seed)
    rules = []
    for k in range(n_views):
        first = q.atoms[k % len(q.atoms)]
        atoms = [first] + ([rng.choice([a for a in q.atoms if a != first])] if len(q.atoms) > 1 and rng.random() < two else [])
        head = []
        for a in atoms:
            columns = PARTS[a.relation][1]
            shown = [v.column for v in q.head if v.atom == a.alias]
            head += [f"{a.alias}.{c}" for c in sorted({rng.choice(shown), *rng.sample(columns, rng.randint(1, len(columns)))})]
        rules.append((atoms, head, [], []))
    for k in range(n_lambda):
        atoms, _, params, _ = rules[k % n_views]
        free = [f"{a.alias}.{c}" for a in atoms for c in PARTS[a.relation][1] if f"{a.alias}.{c}" not in params]
        if free:
            params.append(rng.choice(free))
    for k in range(n_preds):
        atoms, *_, preds = rules[k % n_views]
        a = rng.choice(atoms)
        preds.append(f"{a.alias}.{PARTS[a.relation][0]} {rng.choice(('>=', '<'))} {rng.randint(1, 8)}")
    out = []
    for k, (atoms, head, params, preds) in enumerate(rules):
        lam = f"lambda {', '.join(params)}. " if params else ""
        body = ", ".join([*(f"{a.relation} {a.alias}" for a in atoms), *preds])
        out.append(view(f"{lam}G{k:02d}({', '.join(head)}) :- {body}", (f"C(n.n_name) :- nation n, n.n_nationkey = {k % 25}", ("owner",), ())))
    return out


def run(catalog: Catalog, name: str, approach: str, policy, **more):
    """A named query under one approach: (annotated rows or sets, prepared)."""
    from .operators import approaches as A

    rule, views = named(name)
    return getattr(A, approach)(catalog, views, rule, policy, **more)


def named(name: str) -> tuple[ConjunctiveQuery, list[CitationView]]:
    for rules, views in ((CORPUS, corpus_views), (CATALOG, catalog_views), (ORDERS, order_views)):
        if name in rules:
            return parse_rule(rules[name]), key_views() if name.startswith("a5") else views()
    raise KeyError(name)
