"""Queries to DataFrames: one pruned, filtered scan for each subgoal, then joins.

Equalities become join keys and all else filters, so that the optimizer sees
plain scans, filters, joins and projections.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import ConjunctiveQuery, Predicate, Var, ViewMapping


def column(v: Var) -> Column:
    return F.col(v.name)


def condition(p: Predicate) -> Column:
    """The comparison as a column; null where it can't be told."""
    if p.opaque:
        return F.expr(f"({p.sql(lambda v: f'`{v.name}`')})")
    left, right = column(p.left), column(p.right) if isinstance(p.right, Var) else F.lit(p.right)
    return {"=": left == right, "<>": left != right, "<": left < right, "<=": left <= right, ">": left > right, ">=": left >= right}[p.op]


def flag(p: Predicate) -> Column:
    """Whether it holds; a null doesn't."""
    return F.coalesce(condition(p), F.lit(False))


def scans(catalog, q: ConjunctiveQuery, wanted: set[Var]) -> dict[str, DataFrame]:
    out = {}
    for a in q.atoms:
        mine = sorted({v.column for v in wanted if v.atom == a.alias} | {v.column for p in q.where for v in p.vars if v.atom == a.alias})
        df = catalog.table(a.relation)
        mine = mine or df.columns[:1]
        df = df.select(*[F.col(c).alias(Var(a.alias, c).name) for c in mine])
        for p in q.where:
            if {v.atom for v in p.vars} == {a.alias}:
                df = df.where(condition(p))
        out[a.alias] = df
    return out


def joined(catalog, q: ConjunctiveQuery, wanted, hint: str | None = None) -> DataFrame:
    """The join of all subgoals, with columns named after variables."""
    parts = scans(catalog, q, set(wanted))
    waiting = [p for p in q.where if len({v.atom for v in p.vars}) > 1]
    order = [a.alias for a in q.atoms]
    done = {order[0]}
    df = parts[order[0]]
    while len(done) < len(order):
        linked = [a for a in order if a not in done and any(p.op == "=" and not p.opaque and {v.atom for v in p.vars} <= done | {a} and a in {v.atom for v in p.vars} for p in waiting)]
        nxt = linked[0] if linked else next(a for a in order if a not in done)
        ready = [p for p in waiting if {v.atom for v in p.vars} <= done | {nxt}]
        right = parts[nxt].hint(hint) if hint else parts[nxt]
        on = None
        for p in ready:
            on = condition(p) if on is None else on & condition(p)
        df = df.join(right, on, "inner") if on is not None else df.crossJoin(right)
        waiting = [p for p in waiting if p not in ready]
        done.add(nxt)
    return df


def compile_query(catalog, q: ConjunctiveQuery, extra=(), distinct: bool = True, hint: str | None = None) -> DataFrame:
    """The result of a query; ``extra`` variables come along under their own names."""
    df = joined(catalog, q, {*q.head, *extra}, hint)
    names = q.columns()
    out = df.select(*[column(v).alias(names[v]) for v in dict.fromkeys(q.head)], *[column(v) for v in dict.fromkeys(extra) if v not in q.head])
    return out.distinct() if distinct else out


def existence(catalog, m: ViewMapping) -> tuple[DataFrame, list[tuple[Var, str]]] | None:
    """What the unmapped subgoals of a mapping ask of a tuple.

    Distinct values of a probe table and how the query's variables join it;
    nothing if they ask for nothing but their own rows.
    """
    v = m.view.query
    here = dict(m.h)
    open_ = [a for a in v.atoms if a.alias not in here]
    links = [p for p in v.where if {x.atom for x in p.vars} & set(here) and {x.atom for x in p.vars} - set(here)]
    plain = all(not p.opaque and p.op == "=" and isinstance(p.right, Var) for p in links)
    if plain:
        inner = ConjunctiveQuery("probe", (), tuple(open_), tuple(p for p in v.where if not {x.atom for x in p.vars} & set(here)))
        pairs = [(p.left, p.right) if p.left.atom in here else (p.right, p.left) for p in links]
    else:
        inner = ConjunctiveQuery("probe", (), v.atoms, v.where)
        pairs = [(x, x) for x in dict.fromkeys(x for p in links for x in p.vars if x.atom in here)]
    df = joined(catalog, inner, {b for _, b in pairs})
    names = [f"_e{m.bit}_{k}" for k in range(len(pairs))]
    df = df.select(*[column(b).alias(n) for (_, b), n in zip(pairs, names)]).distinct() if pairs else df.select(F.lit(1).alias("_any")).limit(1)
    return df, [(m.phi(a), n) for (a, _), n in zip(pairs, names)]
