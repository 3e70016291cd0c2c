"""Times and sizes of a run: steps are forced one by one, since plans are lazy."""

from __future__ import annotations

import time
import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import sources
from .model import ConjunctiveQuery, Policy
from .operators import approaches as A
from .operators import generate as G
from .plans.compile import compile_query
from .plans.mapping import possible_mappings
from .staging import shared_dir


class StepTimer:
    def __init__(self):
        self.seconds: dict[str, float] = {}

    def __call__(self, step: str, run):
        began = time.perf_counter()
        out = run()
        self.seconds[step] = self.seconds.get(step, 0.0) + time.perf_counter() - began
        return out

    def total(self, *steps: str) -> float:
        return sum(self.seconds.get(s, 0.0) for s in steps)


def sizes(catalog, views, q: ConjunctiveQuery) -> dict[str, int]:
    """Numbers of mappings, predicates and parameters under all mappings."""
    maps = possible_mappings(views, q)
    return {"n_v": len(maps), "n_p": sum(len(m.view.query.where) for m in maps), "n_l": sum(len(m.view.params) for m in maps)}


def measure(catalog, views, q: ConjunctiveQuery, approach: str, policy: Policy, annotated=None, cite: bool = False) -> dict:
    """One row of measures: sizes, and seconds of each step."""
    views, t = list(views), StepTimer()
    row = {"query": q.name, "approach": approach, "policy": policy.alt, **sizes(catalog, views, q)}
    if approach == "schema_level":
        sets, e = t("re", lambda: A.schema_level(catalog, views, q, policy))
        rows = A.schema_level_rows(catalog, e, sets)
        t("q", lambda: sources.force(rows))
        row |= {"n_cs": len(sets), "n_groups": 1, "n_t": compile_query(catalog, q, distinct=False).count()}
        if cite:
            t("cg", lambda: sources.force(G.cite_schema_level(catalog, e, sets)))
        ann = None
    else:
        prepare = A.prepare_tuple_level if approach == "tuple_level" else A.prepare_semi_schema
        e = t("pre", lambda: prepare(catalog, views, q, policy))
        if approach == "tuple_level" and annotated is None:  # offline work, in no step's time
            annotated = A.annotate_relations(catalog, views, f"{shared_dir(catalog.spark)}/vectors-{uuid.uuid4().hex}")
        base = annotated if approach == "tuple_level" else catalog
        ext = A.execute(base, e).persist()
        row["n_t"] = t("qe", ext.count)
        answer = t("re", lambda: A.reasoned(A.signatures(ext, e), e))
        n_groups = A.signatures(ext, e).count()
        ann = ext.join(answer, e.words)
        t("pop", lambda: sources.force(ann))
        sets = t("agg", lambda: A.aggregate(ann, e))
        row |= {"n_cs": len(sets), "n_groups": n_groups}
    if cite and ann is not None:
        t("cg", lambda: sources.force(G.generate(catalog, ann, e, sets)))
    if ann is not None:
        ext.unpersist()
    for s in ("pre", "qe", "re", "pop", "agg", "q", "cg"):
        row[f"t_{s}"] = round(t.seconds.get(s, 0.0), 4)
    row["t_cs"] = round(t.total("pre", "qe", "re", "pop", "agg", "q"), 4)
    return row


def weights(citations: DataFrame) -> DataFrame:
    """Bytes and listed values of citation objects."""
    size = F.length(F.to_json("citation"))
    values = F.aggregate(F.map_values("citation"), F.lit(0), lambda n, x: n + F.size(x))
    return citations.agg(F.count("*").alias("n"), F.avg(size).alias("avg_bytes"), F.max(size).alias("max_bytes"), F.sum(values).alias("n_values"))


def size_profile(citations: DataFrame, shares=(0.5, 0.9, 0.99)) -> DataFrame:
    """(share, bytes): approximate percentiles of the size of citation objects."""
    found = citations.agg(F.percentile_approx(F.length(F.to_json("citation")), list(shares)).alias("p"))
    return found.select(F.explode(F.arrays_zip(F.array(*[F.lit(x) for x in shares]).alias("share"), F.col("p").alias("bytes"))).alias("x")).select("x.*")


def approx_instances(catalog, views) -> DataFrame:
    """(view, n): estimated numbers of instances, a preview of what generation will join."""
    out = None
    for v in views:
        df = compile_query(catalog, v.query, v.params, distinct=False)
        names = v.query.columns()
        n = F.approx_count_distinct(F.struct(*[F.col(names.get(p, p.name)) for p in v.params])) if v.params else F.lit(1).cast("long")
        part = df.agg(n.alias("n")) if v.params else catalog.spark.range(1).select(n.alias("n"))
        part = part.select(F.lit(v.name).alias("view"), "n")
        out = part if out is None else out.unionByName(part)
    return out


def uncovered(ann: DataFrame) -> DataFrame:
    """(n_tuples, n_uncovered)."""
    return ann.agg(F.count("*").alias("n_tuples"), F.coalesce(F.sum((F.col("n_sets") == 0).cast("long")), F.lit(0)).alias("n_uncovered"))


def extra_bytes(e: A.Prepared) -> int:
    """Bytes that a row carries for masks and vectors."""
    return 8 * len(e.words) + 8 * len({(b, k // A.WORD) for x in e.vectors.values() for b, k in x})


def greedy_ratio(e: A.Prepared, valid: int, by: str = "gain") -> float:
    from .plans.covering import min_cover_exact, min_cover_greedy

    cost = e.cost()
    best = cost(min_cover_exact(valid, e.cover, cost))
    return cost(min_cover_greedy(valid, e.cover, cost, by)) / best if best else 1.0
