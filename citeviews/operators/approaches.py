"""Three ways to find covering sets: by row with vectors, by row with flags, by schema.

``tuple_level`` reads view vectors that were computed once for every relation;
``semi_schema`` tests all predicates in the widened query; ``schema_level``
decides from the query, the views and the constraints alone.  The first two
group rows by the mask of valid mappings, reason once for each mask and send
the sets back by a broadcast join.  Where few mappings are open, all masks that
can occur are reasoned over beforehand and rows are read once; elsewhere the
widened result is staged, so that the query itself runs once all the same.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field, replace
import time

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import CitationView, ConjunctiveQuery, Policy, Predicate, Var, ViewMapping
from ..plans.compile import column, compile_query, condition, existence, flag, joined, scans
from ..plans.covering import Cost, TooMany, bits, reason
from ..plans.implication import Conditions
from ..plans.mapping import coverage, possible_mappings
from ..staging import staged

WORD = 62
#: Up to so many open mappings, every mask that can occur is reasoned over beforehand.
AHEAD = 8
#: Letters of sets up to which their table is written into the plan.
INLINE = 50_000
#: Above so many masks reasoning moves to the executors and the join isn't broadcast.
MANY = 10_000
#: Up to so many equalities that only views have are counted with and without; each doubles the work.
APART = 4


@dataclass
class Prepared:
    """A query with its mappings and what tells, for a row, which are valid."""

    q: ConjunctiveQuery
    mappings: list[ViewMapping]
    cover: dict[int, int]
    policy: Policy
    tests: dict[int, list[Predicate]] = field(default_factory=dict)
    vectors: dict[int, list[tuple[str, int]]] = field(default_factory=dict)
    probes: dict[int, tuple] = field(default_factory=dict)
    seconds: dict[str, float] = field(default_factory=dict)
    fallback: int | None = None  # bit of the view that cites what nothing covers

    @property
    def words(self) -> list[str]:
        return [f"_valid{k}" for k in range(max(1, (len(self.mappings) + WORD - 1) // WORD))]

    @property
    def lambdas(self) -> list[Var]:
        return list(dict.fromkeys(v for m in self.mappings for v in m.lambdas))

    def cost(self) -> Cost:
        return Cost(self.mappings, self.q, self.cover, self.policy, self.policy.lambda_weights)

    def decide(self, valid: int, cost: Cost) -> list[int]:
        """The covering sets of a mask; the fallback where there are none."""
        return reason(valid, self.cover, cost) or ([] if self.fallback is None else [1 << self.fallback])

    @property
    def real(self) -> list[ViewMapping]:
        return [m for m in self.mappings if m.bit != self.fallback]

    @property
    def open(self) -> list[int]:
        """Bits of the mappings that may hold for some rows and not for others."""
        return [m.bit for m in self.real if self.tests.get(m.bit) or self.vectors.get(m.bit) or m.bit in self.probes or m.lambdas]

    def mask(self, row) -> int:
        return sum(int(row[w]) << (WORD * k) for k, w in enumerate(self.words))

    @property
    def n_p(self) -> int:
        return sum(len(m.view.query.where) for m in self.real)

    @property
    def n_l(self) -> int:
        return sum(len(m.view.params) for m in self.real)

    def text(self, c: int) -> str:
        return "*".join(sorted(self.mappings[m].name for m in bits(c)))

    def texts(self, sets) -> str:
        return "|".join(sorted(map(self.text, sets)))


def conditions(catalog, q: ConjunctiveQuery) -> Conditions:
    """What the query's comparisons say, read by the types of its columns."""
    return Conditions(q.where, lambda v: catalog.is_integer(q.relation(v.atom), v.column), lambda v, c: catalog.constant(q.relation(v.atom), v.column, c))


def _prepared(catalog, views, q, policy, coverage_mode, closure) -> Prepared:
    maps = possible_mappings(views, q)
    return Prepared(q, maps, {m.bit: coverage(m, q, coverage_mode, closure) for m in maps}, policy)


def _with_fallback(e: Prepared, views) -> Prepared:
    """Adds the policy's fallback view as a mapping that no row makes valid."""
    if e.policy.fallback is None:
        return e
    view = next((v for v in views if v.name == e.policy.fallback), None)
    if view is None or view.params:
        raise ValueError(f"the fallback {e.policy.fallback} must be one of the views and have no parameters")
    e.fallback = len(e.mappings)
    e.mappings = [*e.mappings, ViewMapping(view.name, view, (), e.fallback)]
    e.cover[e.fallback] = 0
    return e


def vector_bits(catalog, views) -> dict[str, list[tuple[str, str, tuple[Predicate, ...]]]]:
    """For each relation: (view, subgoal, local predicates) by bit."""
    out: dict[str, list] = {}
    for v in views:
        for a in v.query.atoms:
            out.setdefault(a.relation, []).append((v.name, a.alias, tuple(p for p in v.query.where if {x.atom for x in p.vars} == {a.alias})))
    return out


def _vector(entries, first: int) -> Column:
    """One word of a vector: bits of the views whose local predicates hold."""
    total = F.lit(0).cast("long")
    for k, (_, _, preds) in enumerate(entries[first : first + WORD]):
        ok = F.lit(True)
        for p in preds:
            ok = ok & flag(p.renamed({x: Var("_", x.column) for x in p.vars}))
        total = total + F.when(ok, F.lit(1 << k)).otherwise(F.lit(0))
    return total


def annotate(df: DataFrame, entries) -> DataFrame:
    renamed = df.select("*", *[F.col(c).alias(Var("_", c).name) for c in df.columns])
    words = [_vector(entries, k).alias(f"_vv{k // WORD}") for k in range(0, max(1, len(entries)), WORD)]
    return renamed.select(*df.columns, *words)


def annotate_relations(catalog, views, out: str | None = None, all_: bool = False):
    """The catalog with a view vector on every relation that views restrict.

    A vector is read where a view has a local predicate, so other relations
    carry none unless ``all_`` asks for it.  With ``out`` the relations are
    written once, offline, as tables; later rows and views are added by
    ``annotate_delta``.
    """
    tables = {}
    for relation, entries in vector_bits(catalog, views).items():
        if not all_ and not any(preds for *_, preds in entries):
            continue
        df = annotate(catalog.table(relation), entries)
        if out:
            df.write.mode("overwrite").parquet(f"{out}/{relation}")
            df = catalog.spark.read.parquet(f"{out}/{relation}")
        tables[relation] = df
    return catalog.replaced(**tables)


def stored_relations(catalog, views, out: str):
    """The catalog over the annotated tables that ``annotate_relations`` wrote to ``out``."""
    names = [r for r, entries in vector_bits(catalog, views).items() if any(preds for *_, preds in entries)]
    return catalog.replaced(**{r: catalog.spark.read.parquet(f"{out}/{r}") for r in names})


def annotate_delta(catalog, views, relation: str, rows: DataFrame | None = None, view: CitationView | None = None, stored: DataFrame | None = None, out: str | None = None) -> DataFrame:
    """Vectors of new rows alone, or of stored rows with the bits of one new view.

    ``rows`` are annotated under the given views (and appended to ``out``).
    ``view`` comes after the given ones, so no bit that is stored changes: only
    the words its bits lie in are written anew.
    """
    if rows is not None:
        df = annotate(rows, vector_bits(catalog, views).get(relation, []))
        if out:
            df.write.mode("append").parquet(f"{out}/{relation}")
        return df
    first = len(vector_bits(catalog, views).get(relation, []))
    entries = vector_bits(catalog, [*views, view]).get(relation, [])
    base = [c for c in stored.columns if not c.startswith("_vv")]
    df = stored.select("*", *[F.col(c).alias(Var("_", c).name) for c in base])
    words = {c: F.col(c) for c in stored.columns if c.startswith("_vv")}
    for k in range(first, len(entries)):
        name, one = f"_vv{k // WORD}", _vector(entries[k : k + 1], 0)
        words[name] = words.get(name, F.lit(0).cast("long")).bitwiseOR(F.shiftleft(one, k % WORD))
    df = df.select(*base, *[w.alias(n) for n, w in words.items()])
    if out:
        df.write.mode("overwrite").parquet(f"{out}/{relation}")
    return df


def vector_names(catalog, views, relation: str) -> DataFrame:
    """The vectors of a relation as sorted lists of view names."""
    entries = vector_bits(catalog, views)[relation]
    df = annotate(catalog.table(relation), entries)
    named = [F.when(F.getbit(F.col(f"_vv{k // WORD}"), F.lit(k % WORD)) == 1, F.lit(e[0])) for k, e in enumerate(entries)]
    return df.select(*catalog.columns(relation), F.array_join(F.array_sort(F.array_distinct(F.array_compact(F.array(*named)))), ",").alias("views"))


def prepare_tuple_level(catalog, views, q: ConjunctiveQuery, policy: Policy = Policy(), mode: str = "visible", closure: bool = False, partial: str = "exists") -> Prepared:
    return _prepare(catalog, views, q, policy, mode, closure, partial, vectors=True)


def prepare_semi_schema(catalog, views, q: ConjunctiveQuery, policy: Policy = Policy(), mode: str = "visible", closure: bool = False, partial: str = "exists") -> Prepared:
    return _prepare(catalog, views, q, policy, mode, closure, partial, vectors=False)


def _prepare(catalog, views, q, policy, mode, closure, partial, vectors: bool) -> Prepared:
    """Mappings, and for each the predicates that the query doesn't settle."""
    began = time.perf_counter()
    views = list(views)
    e = _prepared(catalog, views, q, policy, mode, closure)
    known = conditions(catalog, q)
    at = {r: {(name, alias): k for k, (name, alias, _) in enumerate(x)} for r, x in vector_bits(catalog, views).items()}
    kept = []
    for m in e.mappings:
        here = [m.translate(p) for p in m.view.query.where if m.mapped(p)]
        if any(known.contradicts(p) for p in here) and not known.false or m.partial and partial == "forbid":
            continue
        kept.append((m, here))
    renumber = {m.bit: k for k, (m, _) in enumerate(kept)}
    e.cover = {renumber[b]: c for b, c in e.cover.items() if b in renumber}
    e.mappings = [replace(m, bit=renumber[m.bit]) for m, _ in kept]
    for m, (_, here) in zip(e.mappings, kept):
        single = lambda p: len({v.atom for v in p.vars}) == 1
        open_ = [p for p in here if not known.implies(p)]
        e.tests[m.bit] = [p for p in open_ if not (vectors and single(p))]
        # Vectors are read where the view has local predicates that the query leaves open.
        e.vectors[m.bit] = [(b, at[q.relation(b)][m.view.name, a]) for a, b in m.h if vectors and any(single(p) and p.vars[0].atom == b for p in open_)]
        if m.partial:
            e.probes[m.bit] = existence(catalog, m)
    e = _with_fallback(e, views)
    e.seconds["pre"] = time.perf_counter() - began
    return e


def _probed(df: DataFrame, e: Prepared, which) -> tuple[DataFrame, dict[int, Column]]:
    """``df`` joined with the probes of some mappings, and whether each found a partner."""
    found, met = {}, {}
    for bit in which:
        probe, pairs = e.probes[bit]
        alike = (tuple(v for v, _ in pairs), probe.select(*[F.col(n).alias(f"c{k}") for k, (_, n) in enumerate(pairs)]).semanticHash()) if pairs else None
        if alike in met:  # views that ask for the same partner share a join
            found[bit] = met[alike]
            continue
        mark = f"_there{bit}"
        probe = probe.withColumn(mark, F.lit(True))
        if pairs:
            on = None
            for v, n in pairs:
                on = (column(v) == F.col(n)) if on is None else on & (column(v) == F.col(n))
            df = df.join(probe, on, "left").drop(*[n for _, n in pairs])
        else:
            df = df.join(F.broadcast(probe), F.lit(True), "left").drop("_any")
        found[bit] = F.coalesce(F.col(mark), F.lit(False))
        if alike:
            met[alike] = found[bit]
    return df, found


def _tests(e: Prepared, m: ViewMapping, found: dict[int, Column], at: str | None = None) -> Column:
    """Whether a row passes what a mapping asks of it, or of one subgoal alone."""
    ok = F.lit(True)
    for p in e.tests[m.bit]:
        if at is None or {v.atom for v in p.vars} == {at}:
            ok = ok & flag(p)
    for b, j in e.vectors[m.bit]:
        if at in (None, b):
            ok = ok & (F.getbit(column(Var(b, f"_vv{j // WORD}")), F.lit(j % WORD)) == 1)
    if m.bit in found:
        ok = ok & found[m.bit]
    for v in m.lambdas:
        if at in (None, v.atom):
            ok = ok & column(v).isNotNull()
    return ok


def _words(e: Prepared, holds) -> list[Column]:
    """The mask's words: bits of the mappings for which ``holds`` gives true."""
    words = []
    for k, name in enumerate(e.words):
        total = F.lit(0).cast("long")
        for m in e.mappings[k * WORD : (k + 1) * WORD]:
            if m.bit != e.fallback:
                total = total + F.when(holds(m), F.lit(1 << (m.bit - k * WORD))).otherwise(F.lit(0))
        words.append(total.alias(name))
    return words


def execute(catalog, e: Prepared) -> DataFrame:
    """Head, parameters and the mask of valid mappings, for every derivation."""
    wanted = {*e.q.head, *e.lambdas, *(v for t in e.tests.values() for p in t for v in p.vars), *(v for _, pairs in e.probes.values() for v, _ in pairs)}
    used = {(b, k // WORD) for x in e.vectors.values() for b, k in x}
    wanted |= {Var(b, f"_vv{w}") for b, w in used}
    df, found = _probed(joined(catalog, e.q, wanted), e, e.probes)
    words = _words(e, lambda m: _tests(e, m, found))
    names = e.q.columns()
    return df.select(*[column(v).alias(names[v]) for v in dict.fromkeys(e.q.head)], *[column(v).alias(f"_l_{v.name}") for v in e.lambdas], *words)


def signatures(ext: DataFrame, e: Prepared) -> DataFrame:
    return ext.groupBy(*e.words).agg(F.count("*").alias("n_tuples"))


def _counted_join(catalog, e: Prepared, parts: dict[str, DataFrame], more: tuple[Predicate, ...]) -> DataFrame:
    """(words, n_tuples) of the query under ``more`` equalities: each side is counted before it is joined."""
    waiting = [p for p in (*e.q.where, *more) if len({v.atom for v in p.vars}) > 1]
    order = [a.alias for a in e.q.atoms]

    def summed(df: DataFrame, done: set[str]) -> DataFrame:
        keep = sorted({v for p in waiting for v in p.vars if v.atom in done}, key=str)
        keys = {a: catalog.keys.get(e.q.relation(a)) for a in done}
        if any(k and {Var(a, c) for c in k} <= {*keep} for a, k in keys.items()):  # few rows agree on a key
            return df.select(*[column(v) for v in keep], *e.words, "_n")
        return df.groupBy(*[column(v) for v in keep], *e.words).agg(F.sum("_n").alias("_n"))

    done = {order[0]}
    df = summed(parts[order[0]], done)
    while len(done) < len(order):
        left = [a for a in order if a not in done]
        ready = lambda a: [p for p in waiting if a in {v.atom for v in p.vars} and {v.atom for v in p.vars} <= done | {a}]
        nxt = next((a for a in left if any(p.op == "=" and not p.opaque for p in ready(a))), left[0])
        right = summed(parts[nxt], {nxt})
        right = right.select(*[c for c in right.columns if c not in e.words and c != "_n"], *[F.col(w).alias(f"_r{w}") for w in e.words], F.col("_n").alias("_rn"))
        now, on = ready(nxt), None
        for p in now:
            on = condition(p) if on is None else on & condition(p)
        df = df.join(right, on, "inner") if on is not None else df.crossJoin(right)
        words = {w: F.col(w).bitwiseAND(F.col(f"_r{w}")) for w in e.words}
        df = df.withColumns({**words, "_n": F.col("_n") * F.col("_rn")})
        waiting = [p for p in waiting if p not in now]
        done.add(nxt)
        df = summed(df, done)
    return df.groupBy(*e.words).agg(F.sum("_n").alias("n_tuples"))


def counted(catalog, e: Prepared) -> DataFrame:
    """(words, n_tuples): the signatures of all derivations, none of which is made.

    What mappings ask of one subgoal is a mask of that subgoal's rows.  Rows are
    counted by join columns and mask, counts are multiplied where sides join.
    Equalities across subgoals that the query doesn't have (a view may) are
    counted with and without: those without are all less those with.  Other
    conditions across subgoals are tested on every derivation.
    """
    atoms = [a.alias for a in e.q.atoms]
    across = {m.bit: [p for p in e.tests[m.bit] if len({v.atom for v in p.vars}) > 1] for m in e.real}
    apart = list(dict.fromkeys(p for t in across.values() for p in t))
    at = {bit: {v.atom for v, _ in pairs} or {atoms[0]} for bit, (_, pairs) in e.probes.items()}
    if len(apart) > APART or any(p.opaque or p.op != "=" for p in apart) or any(len(a) > 1 for a in at.values()):
        return signatures(execute(catalog, e), e)
    wanted = {*e.lambdas, *(v for t in (*e.tests.values(), apart) for p in t for v in p.vars), *(v for _, pairs in e.probes.values() for v, _ in pairs)}
    wanted |= {Var(b, f"_vv{k // WORD}") for x in e.vectors.values() for b, k in x}
    parts = {}
    for a, df in scans(catalog, e.q, wanted).items():
        df, found = _probed(df, e, [bit for bit, x in at.items() if x == {a}])
        parts[a] = df.select("*", *_words(e, lambda m: _tests(e, m, found, a)), F.lit(1).cast("long").alias("_n"))  # noqa: B023
    if not apart:
        return _counted_join(catalog, e, parts, ())
    out = None
    for k in range(1 << len(apart)):
        chosen = [p for i, p in enumerate(apart) if k >> i & 1]
        df = _counted_join(catalog, e, parts, tuple(chosen))
        # Rows with at least these equalities count for these, and against each part of them.
        signs = []
        for j in (j for j in range(k + 1) if j & k == j):
            true = {p for i, p in enumerate(apart) if j >> i & 1}
            may = sum(1 << m.bit for m in e.real if {*across[m.bit]} <= true)
            words = [F.lit(may >> (WORD * w) & ((1 << WORD) - 1)).cast("long").alias(f"_m{n}") for w, n in enumerate(e.words)]
            signs.append(F.struct(*words, F.lit((-1) ** (k ^ j).bit_count()).cast("long").alias("sign")))
        df = df.select(*e.words, "n_tuples", F.explode(F.array(*signs)).alias("_s"))
        df = df.select(*[F.col(w).bitwiseAND(F.col(f"_s._m{w}")).alias(w) for w in e.words], (F.col("n_tuples") * F.col("_s.sign")).alias("n_tuples"))
        out = df if out is None else out.unionByName(df)
    return out.groupBy(*e.words).agg(F.sum("n_tuples").alias("n_tuples")).where("n_tuples <> 0")


def shown_by_several(catalog, views, q: ConjunctiveQuery) -> DataFrame:
    """(variable, views, n): head variables that several views show in a tuple, those views, in how many tuples."""
    e = prepare_semi_schema(catalog, views, q)
    each = []
    for v in dict.fromkeys(q.head):
        shows = [m for m in e.real if v in {m.phi(x) for x in m.view.query.head}]
        names = F.array(*[F.when(F.getbit(F.col(e.words[m.bit // WORD]), F.lit(m.bit % WORD)) == 1, F.lit(m.view.name)) for m in shows]) if shows else F.array().cast("array<string>")
        each.append(F.struct(F.lit(str(v)).alias("variable"), F.array_sort(F.array_distinct(F.array_compact(names))).alias("names")))
    out = counted(catalog, e).select(F.explode(F.array(*each)).alias("_v"), "n_tuples").where("size(_v.names) > 1")
    return out.groupBy(F.col("_v.variable").alias("variable"), F.array_join("_v.names", ",").alias("views")).agg(F.sum("n_tuples").alias("n"))


def count_sets(catalog, e: Prepared) -> DataFrame:
    """(sets, n): how many derivations have each text of covering sets."""
    sigs = counted(catalog, e)
    if few_open(e):
        try:
            return sigs.join(reasoned_ahead(sigs.sparkSession, e), e.words).groupBy("sets").agg(F.sum("n_tuples").alias("n"))
        except TooMany:  # of a mask that perhaps no row has
            pass
    sigs = staged(sigs, "signatures")
    return sigs.join(reasoned(sigs, e), e.words).groupBy("sets").agg(F.sum("n_tuples").alias("n"))


def _answers(e: Prepared):
    """A function from rows of mask words to (words, sets, n_sets, set_list), and its schema."""
    schema = ", ".join(f"{w} long" for w in e.words) + ", sets string, n_sets long, set_list array<array<int>>"
    cost = e.cost()

    def answer(rows) -> list[tuple]:
        out = []
        for r in rows:
            sets = e.decide(e.mask(r), cost)
            out.append((*[int(r[w]) for w in e.words], e.texts(sets), len(sets), [bits(c) for c in sets]))
        return out

    return answer, schema


def few_open(e: Prepared) -> bool:
    """Whether all masks that can occur are few, and cheap to reason over."""
    return len(e.words) == 1 and len(e.open) <= AHEAD and len(e.real) <= 3 * AHEAD


def reasoned_ahead(spark, e: Prepared) -> DataFrame:
    """The sets of every mask that can occur, before any row is read."""
    fixed = sum(1 << m.bit for m in e.real if m.bit not in e.open)
    masks = [fixed | sum(1 << b for k, b in enumerate(e.open) if pattern >> k & 1) for pattern in range(1 << len(e.open))]
    answer, schema = _answers(e)
    rows = answer([{"_valid0": m} for m in masks])
    if sum(len(sets) for _, sets, *_ in rows) > INLINE:
        return F.broadcast(spark.createDataFrame(rows, schema))
    # A small table as literals is part of the plan: no job makes it.
    text = lambda s: "'" + s.replace("\\", "\\\\").replace("'", "\\'") + "'"
    lists = lambda x: f"cast(array({', '.join(f'array({", ".join(map(str, c))})' for c in x)}) as array<array<int>>)"
    values = ", ".join(f"({mask}L, {text(sets)}, {n}L, {lists(members)})" for mask, sets, n, members in rows)
    return F.broadcast(spark.sql(f"SELECT * FROM VALUES {values} AS t(_valid0, sets, n_sets, set_list)"))


def reasoned(sigs: DataFrame, e: Prepared) -> DataFrame:
    """(words, sets, n_sets, set_list): the sets of each mask, as text and as lists.

    Masks are collected where they are few; otherwise tasks reason over them.
    """
    answer, schema = _answers(e)
    few = sigs.select(*e.words).limit(MANY + 1).collect()
    if len(few) <= MANY:
        return F.broadcast(sigs.sparkSession.createDataFrame(answer(few), schema))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield pd.DataFrame(answer(b.to_dict("records")), columns=[*e.words, "sets", "n_sets", "set_list"])

    return sigs.mapInPandas(run, schema)


def populate(ext: DataFrame, e: Prepared, grouped: bool = True) -> DataFrame:
    """Every derivation with its covering sets."""
    if grouped and few_open(e):
        try:
            return ext.join(reasoned_ahead(ext.sparkSession, e), e.words)
        except TooMany:  # of a mask that perhaps no row has
            pass
    if grouped:
        ext = staged(ext, "widened")
        return ext.join(reasoned(signatures(ext, e), e), e.words)
    cost = e.cost()
    keep = ext.columns

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            sets = [e.decide(sum(int(x) << (WORD * k) for k, x in enumerate(row)), cost) for row in b[e.words].itertuples(index=False)]
            b["sets"], b["n_sets"], b["set_list"] = [e.texts(s) for s in sets], [len(s) for s in sets], [[bits(c) for c in s] for s in sets]
            yield b

    types = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in ext.schema.fields)
    return ext.mapInPandas(run, f"{types}, sets string, n_sets long, set_list array<array<int>>").select(*keep, "sets", "n_sets", "set_list")


def merge_derivations(ann: DataFrame, e: Prepared, how: str | None = None) -> DataFrame:
    """One row for each tuple of the result: what its derivations hold together."""
    head = list(e.q.columns().values())
    how = how or e.policy.deriv
    each = F.split("sets", r"\|")
    if how == "intersection":
        masks = ann.groupBy(*head).agg(*[F.bit_and(w).alias(w) for w in e.words])
        return masks.join(reasoned(masks.select(*e.words).distinct(), e), e.words).select(*head, "sets")
    if how == "min":
        return ann.groupBy(*head).agg(F.min_by("sets", F.struct("n_sets", "sets")).alias("sets"))
    merged = F.array_sort(F.array_distinct(F.flatten(F.collect_set(each))))
    return ann.groupBy(*head).agg(F.array_join(F.filter(merged, lambda x: x != ""), "|").alias("sets"))


def select_tuples(ann: DataFrame, where=None, keys: DataFrame | None = None) -> DataFrame:
    """The tuples a reader wants to cite: by condition, by a table of keys, or both."""
    if where is not None:
        ann = ann.where(where)
    return ann.join(keys, keys.columns, "left_semi") if keys is not None else ann


def aggregate(ann: DataFrame, e: Prepared) -> list[int]:
    """Covering sets of the selected tuples together, as masks.

    Sets of tuples are united, or intersected, by the engine; what comes back
    are the sets of the answer, at most as many as the policy allows.
    """
    level = e.policy.agg_level
    if level == "auto":
        level = "sets" if e.policy.agg == "union" else "mappings"
    cost = e.cost()
    if level == "mappings":
        fold = F.bit_and if e.policy.agg == "intersection" else F.bit_or
        row = ann.agg(*[fold(w).alias(w) for w in e.words]).first()
        return [] if row[0] is None else e.decide(e.mask(row), cost)
    groups = ann.select(*e.words, *[c for c in ("set_list",) if c in ann.columns]).dropDuplicates(e.words)
    if "set_list" not in ann.columns:
        groups = groups.join(reasoned(groups, e), e.words)
    wanted = groups.select(F.explode("set_list").alias("s")).groupBy("s").agg(F.count("*").alias("n"))
    if e.policy.agg == "intersection":
        wanted = wanted.where(F.col("n") == groups.count())
    most = e.policy.max_sets
    rows = wanted.select("s").limit(most + 1).collect()
    if len(rows) > most:
        raise TooMany(f"more than {most} covering sets")
    return sorted(sum(1 << m for m in r["s"]) for r in rows)


def all_instances(ann: DataFrame, e: Prepared, used) -> DataFrame:
    """(member, parameters as columns): distinct instances of all used mappings, in one pass.

    A mapping fills the columns of its own parameters; the others are null.
    """
    columns = [f"_l_{v.name}" for v in e.lambdas]
    each = []
    for k in used:
        m = e.mappings[k]
        mine = {f"_l_{v.name}" for v in m.lambdas}
        if mine:
            valid = F.getbit(F.col(e.words[k // WORD]), F.lit(k % WORD)) == 1
            each.append(F.when(valid, F.struct(F.lit(k).alias("member"), *[(F.col(c) if c in mine else F.lit(None).cast(ann.schema[c].dataType)).alias(c) for c in columns])))
    if not each:
        return ann.select(F.lit(0).alias("member")).limit(0)
    return ann.select(F.explode(F.array_compact(F.array(*each))).alias("i")).select("i.*").distinct()


def instances_used(ann: DataFrame, e: Prepared, m: ViewMapping) -> DataFrame:
    """Distinct parameter values of a mapping among tuples for which it is valid."""
    word, bit = e.words[m.bit // WORD], m.bit % WORD
    return ann.where(F.getbit(F.col(word), F.lit(bit)) == 1).select(*[F.col(f"_l_{v.name}").alias(p.name) for v, p in zip(m.lambdas, m.view.params)]).distinct()


def tuple_level(catalog, views, q, policy: Policy = Policy(), annotated=None, **more) -> tuple[DataFrame, Prepared]:
    views = list(views)
    e = prepare_tuple_level(catalog, views, q, policy, **more)
    return populate(execute(annotated or annotate_relations(catalog, views), e), e), e


def semi_schema(catalog, views, q, policy: Policy = Policy(), **more) -> tuple[DataFrame, Prepared]:
    e = prepare_semi_schema(catalog, list(views), q, policy, **more)
    return populate(execute(catalog, e), e), e


def non_restricting(m: ViewMapping, catalog) -> bool:
    """Whether foreign keys promise a partner for every unmapped subgoal."""
    v = m.view.query
    inside = set(dict(m.h))
    left = [a for a in v.atoms if a.alias not in inside]
    foreign = {(c, cols, p, key) for c, cols, p, key in catalog.foreign}
    while left:
        for a in left:
            touching = [p for p in v.where if a.alias in {x.atom for x in p.vars}]
            pairs = {}
            for p in touching:
                if p.op != "=" or p.opaque or not isinstance(p.right, Var):
                    break
                mine, other = (p.left, p.right) if p.left.atom == a.alias else (p.right, p.left)
                if other.atom not in inside:
                    break
                pairs.setdefault(other.atom, []).append((other.column, mine.column))
            else:
                if len(pairs) == 1:
                    (other, cols), = pairs.items()
                    want = (v.relation(other), tuple(c for c, _ in cols), a.relation, tuple(c for _, c in cols))
                    if want in foreign:
                        inside.add(a.alias)
                        left.remove(a)
                        break
        else:
            return False
    return True


def schema_valid_mappings(catalog, views, q: ConjunctiveQuery, policy: Policy = Policy(), mode: str = "visible", closure: bool = False) -> Prepared:
    """Mappings that are valid for every tuple of every database."""
    began = time.perf_counter()
    e = _prepared(catalog, list(views), q, policy, mode, closure)
    known = conditions(catalog, q)
    good = [m for m in e.mappings if all(known.implies(m.translate(p)) for p in m.view.query.where if m.mapped(p)) and non_restricting(m, catalog)]
    e.cover = {k: e.cover[m.bit] for k, m in enumerate(good)}
    e.mappings = [replace(m, bit=k) for k, m in enumerate(good)]
    e = _with_fallback(e, views)
    e.seconds["re"] = time.perf_counter() - began
    return e


def schema_level(catalog, views, q, policy: Policy = Policy(), **more) -> tuple[list[int], Prepared]:
    """Covering sets of the whole result; no row is read."""
    e = schema_valid_mappings(catalog, views, q, policy, **more)
    return e.decide((1 << len(e.real)) - 1, e.cost()), e


def schema_level_rows(catalog, e: Prepared, sets: list[int]) -> DataFrame:
    """The result with the parameters that the sets need, and the sets' text."""
    used = sorted({m for c in sets for m in bits(c)})
    extra = list(dict.fromkeys(v for m in used for v in e.mappings[m].lambdas))
    return compile_query(catalog, e.q, extra).withColumn("sets", F.lit(e.texts(sets)))


def schema_level_instances(catalog, e: Prepared, sets: list[int]) -> DataFrame:
    """Rows with the masks and parameters that generation reads: every mapping left is valid for all."""
    used = sorted({m for c in sets for m in bits(c)})
    params = list(dict.fromkeys(v for m in used for v in e.mappings[m].lambdas))
    df = joined(catalog, e.q, {*params, *e.q.head[:1]})
    words = [F.lit(sum(1 << (m - k * WORD) for m in used if m // WORD == k)).cast("long").alias(w) for k, w in enumerate(e.words)]
    return df.select(*[column(v).alias(f"_l_{v.name}") for v in e.lambdas if v in params], *[F.lit(None).cast("string").alias(f"_l_{v.name}") for v in e.lambdas if v not in params], *words)


def valid_by_definition(catalog, m: ViewMapping, q: ConjunctiveQuery) -> DataFrame:
    """Tuples of the widened query that lie in the widened view: a semi join."""
    v = m.view.query
    mapped = list(dict.fromkeys(Var(a.alias, c) for a in v.atoms if a.alias in dict(m.h) for c in catalog.columns(a.relation)))
    view = joined(catalog, v, mapped).select(*[column(x).alias(f"_v_{m.phi(x).name}") for x in mapped]).distinct()
    rows = joined(catalog, q, {Var(a.alias, c) for a in q.atoms for c in catalog.columns(a.relation)})
    on = None
    for x in mapped:
        c = F.col(m.phi(x).name).eqNullSafe(F.col(f"_v_{m.phi(x).name}"))
        on = c if on is None else on & c
    return rows.join(view, on, "left_semi")


def compare_approaches(catalog, views, q, policy: Policy = Policy()) -> DataFrame:
    """Tuples on which the two row-level approaches differ: none."""
    a, e = tuple_level(catalog, views, q, policy)
    b, _ = semi_schema(catalog, views, q, policy)
    cols = [*e.q.columns().values(), "sets"]
    return a.select(*cols).exceptAll(b.select(*cols)).unionByName(b.select(*cols).exceptAll(a.select(*cols)))


def choose_approach(q: ConjunctiveQuery, views, need_tuple: bool, annotated: bool, many: int = 20) -> str:
    if not need_tuple:
        return "schema_level"
    n_p = sum(len(m.view.query.local) for m in possible_mappings(views, q))
    return "tuple_level" if annotated and n_p > many else "semi_schema"
