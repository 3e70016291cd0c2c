"""Driver-side reasoning against brute force."""

from itertools import combinations

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from citeviews.model import Policy, Predicate, Var
from citeviews.plans.covering import Cost, bits, count_covering_sets, covering_sets, min_by_enumeration, min_cover, min_cover_exact, min_cover_greedy
from citeviews.plans.containment import contained_in, equivalent, equivalent_rewriting
from citeviews.plans.implication import Conditions
from citeviews.plans.mapping import coverage, enumerate_mappings, possible_mappings
from citeviews.plans.partitioning import check_partitioning
from citeviews.rules import RuleError, format_rule, from_sql, parse_rule
from citeviews.workloads import corpus_views, gen_query, gen_views, named, view


def union(cover, members):
    out = 0
    for m in members:
        out |= cover[m]
    return out


def by_subsets(valid, cover):
    full = union(cover, bits(valid))
    out = []
    for k in range(1, valid.bit_count() + 1):
        for c in combinations(bits(valid), k):
            if full and union(cover, c) == full and all(union(cover, [x for x in c if x != m]) != full for m in c):
                out.append(sum(1 << m for m in c))
    return sorted(out)


@settings(max_examples=200, deadline=None)
@given(st.lists(st.integers(0, 31), min_size=1, max_size=9), st.integers(0, 511))
def test_covering_sets_match_subset_enumeration(covers, valid):
    cover = dict(enumerate(covers))
    valid &= (1 << len(covers)) - 1
    sets = covering_sets(valid, cover)
    assert sets == by_subsets(valid, cover)
    assert count_covering_sets(valid, cover) == len(sets)


def test_minimum_and_greedy():
    for seed in range(4):
        q = gen_query(1000)
        maps = possible_mappings(gen_views(q, 10, n_lambda=4, seed=seed), q)
        cover = {m.bit: coverage(m, q) for m in maps}
        cost = Cost(maps, q, cover, Policy())
        valid = (1 << len(maps)) - 1
        best = min_by_enumeration(valid, cover, cost)
        assert cost.key(min_cover_exact(valid, cover, cost)) == cost.key(best)
        assert min_cover(valid, cover, cost) in covering_sets(valid, cover)
        for by in ("gain", "ratio"):
            assert cost(min_cover_greedy(valid, cover, cost, by)) >= cost(best)


X, Y, Z = Var("a", "x"), Var("a", "y"), Var("b", "z")
whole = lambda v: v.column in "xy"


def test_implication():
    c = Conditions([Predicate(X, ">", 5), Predicate(X, "<=", Y), Predicate(Y, "=", Z)], whole)
    assert c.implies(Predicate(X, ">=", 6)) and c.implies(Predicate(Y, ">", 5)) and c.implies(Predicate(Z, ">=", X))
    assert not c.implies(Predicate(X, ">=", 7)) and not c.implies(Predicate(Y, "<", 9))
    assert c.implies(Predicate(X, "<>", 3)) and c.contradicts(Predicate(X, "<", 6))
    assert Conditions([Predicate(X, "<", Y), Predicate(Y, "<", X)]).false
    assert Conditions([Predicate(X, "=", "a"), Predicate(X, "=", "b")]).false
    assert Conditions([Predicate(X, "=", 2)]).implies(Predicate(X, "=", 2))


_pred = st.builds(lambda a, op, b: Predicate(a, op, b), st.sampled_from([X, Y, Z]), st.sampled_from(["=", "<>", "<", "<=", ">", ">="]), st.one_of(st.integers(0, 3), st.sampled_from([X, Y, Z])))


@settings(max_examples=300, deadline=None)
@given(st.lists(_pred, max_size=4), _pred)
def test_implication_is_sound(preds, p):
    ops = {"=": lambda a, b: a == b, "<>": lambda a, b: a != b, "<": lambda a, b: a < b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b}
    known = Conditions(preds, lambda v: True)
    for x in range(4):
        for y in range(4):
            for z in range(4):
                row = {X: x, Y: y, Z: z}
                holds = lambda q: ops[q.op](row[q.left], row[q.right] if isinstance(q.right, Var) else q.right)  # noqa: B023, E731
                if all(map(holds, preds)):
                    assert not known.false
                    if known.implies(p):
                        assert holds(p)


def test_rules_and_sql():
    q = parse_rule("lambda d.lang. Q(d.doc_id, x) :- documents d(lang = 'de'), labels l(quality = x, doc_id = 3), d.doc_id = l.doc_id")
    assert parse_rule(format_rule(q)) == q
    same = from_sql("SELECT d.doc_id FROM documents d, labels l WHERE d.doc_id = l.doc_id AND d.doc_id > 5")
    assert len(same.atoms) == 2 and len(same.where) == 2
    for bad in ("Q(x) :- t a", "Q(a.b) :- t a, t a", "Q(a.b) : t a"):
        with pytest.raises(RuleError):
            parse_rule(bad)
    for bad in ("SELECT a.b FROM t a WHERE a.b = 1 OR a.b = 2", "SELECT a.b FROM t a GROUP BY a.b"):
        with pytest.raises(RuleError):
            from_sql(bad)


def test_mappings_of_self_joins():
    v = view("V(x.doc_id) :- documents x")
    assert len(enumerate_mappings(v, parse_rule("Q(a.doc_id) :- documents a, documents b, documents c"))) == 3
    two = view("W(x.doc_id) :- documents x, documents y, x.source = y.source")
    assert len(enumerate_mappings(two, parse_rule("Q(a.doc_id) :- documents a, documents b, documents c"))) == 6
    assert not enumerate_mappings(v, parse_rule("Q(p.p_name) :- part p"))


def test_partitioning_and_containment():
    views = {v.name: v for v in corpus_views()}
    assert not check_partitioning(views.values())
    assert check_partitioning([views["DocNote"], view("L(d.lang) :- documents d")])
    early, late = (view(f"{n}(d.doc_id) :- documents d, d.doc_id {op} 10") for n, op in (("E", "<"), ("F", ">=")))
    assert not check_partitioning([early, late]) and check_partitioning([early, late], use_predicates=True)
    a, b = parse_rule("Q(d.doc_id) :- documents d, d.doc_id > 5"), parse_rule("Q(d.doc_id) :- documents d")
    assert contained_in(a, b) and not contained_in(b, a) and equivalent(b, b)
    assert equivalent_rewriting(named("a1")[0], views.values()) == ["LangLabelled"]
