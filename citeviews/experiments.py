"""Sweeps over numbers of views, predicates, tuples and parameters, as tables."""

from __future__ import annotations

import uuid
from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .catalog import Catalog
from .metrics import measure
from .model import Policy
from .operators.approaches import annotate_relations
from .staging import shared_dir
from .workloads import CATALOG, ORDERS, gen_query, gen_views, named

APPROACHES = ("tuple_level", "semi_schema", "schema_level")
STEPS = ("t_pre", "t_qe", "t_re", "t_pop", "t_agg", "t_q", "t_cs", "t_cg")


def stored_vectors(catalog: Catalog, views) -> Catalog:
    """The offline step of the by-row approach: vectors written once."""
    return annotate_relations(catalog, views, f"{shared_dir(catalog.spark)}/vectors-{uuid.uuid4().hex}")


def _table(catalog: Catalog, rows: list[dict]) -> DataFrame:
    names = list(rows[0])
    kinds = {int: "long", float: "double", str: "string"}
    return catalog.spark.createDataFrame([tuple(r[n] for n in names) for r in rows], ", ".join(f"{n} {kinds[type(rows[0][n])]}" for n in names))


def _sweep(catalog, points, policies, approaches=APPROACHES, cite: bool = False) -> DataFrame:
    rows = []
    for name, value, q, views in points:
        annotated = stored_vectors(catalog, views) if "tuple_level" in approaches else None
        for p in [policies] if isinstance(policies, Policy) else policies:
            for a in approaches:
                rows.append({name: value, **measure(catalog, views, q, a, p, annotated, cite)})
    return _table(catalog, rows)


def vary_views(catalog, counts=range(5, 41, 5), n_tuples: int = 10_000, policy=Policy(), seed: int = 1, **more) -> DataFrame:
    q = gen_query(n_tuples, seed=seed)
    return _sweep(catalog, [("views", n, q, gen_views(q, n, seed=seed)) for n in counts], policy, **more)


def vary_predicates(catalog, counts=range(0, 51, 10), n_views: int = 15, n_tuples: int = 10_000, policy=Policy(), seed: int = 1, **more) -> DataFrame:
    q = gen_query(n_tuples, seed=seed)
    return _sweep(catalog, [("preds", n, q, gen_views(q, n_views, n_preds=n, seed=seed)) for n in counts], policy, **more)


def vary_tuples(catalog, counts=(100, 1_000, 10_000, 100_000, 1_000_000), n_views: int = 15, policy=Policy(), seed: int = 1, **more) -> DataFrame:
    out = []
    for n in counts:
        q = gen_query(n, seed=seed)
        out.append(("tuples", n, q, gen_views(q, n_views, 8, 8, seed=seed)))
    return _sweep(catalog, out, policy, **more)


def vary_lambda(catalog, counts=range(0, 31, 10), n_views: int = 15, n_tuples: int = 10_000, policy=Policy(), seed: int = 1, **more) -> DataFrame:
    q = gen_query(n_tuples, seed=seed)
    return _sweep(catalog, [("lambdas", n, q, gen_views(q, n_views, n, seed=seed)) for n in counts], policy, **more)


def report(catalog, names=(*CATALOG, *ORDERS), policies=(Policy.full(), Policy.minimal()), cite: bool = True, approaches=APPROACHES) -> DataFrame:
    """Measures of the realistic queries under every approach and policy."""
    rows = []
    for n in names:
        q, views = named(n)
        annotated = stored_vectors(catalog, views) if "tuple_level" in approaches else None
        for p in policies:
            rows += [measure(catalog, views, q, a, p, annotated, cite=cite) for a in approaches]
    return _table(catalog, rows)


def ratios(measures: DataFrame, by=("query",), step: str = "t_cs") -> DataFrame:
    """How many times one run takes another's: policies, and approaches, side by side."""
    full, least = (measures.where(F.col("policy") == p).groupBy(*by).pivot("approach", list(APPROACHES)).agg(F.first(step)) for p in ("union", "min"))
    named_ = lambda df, tag: df.select(*by, *[F.col(a).alias(f"{tag}_{a}") for a in APPROACHES])
    both = named_(full, "full").join(named_(least, "min"), list(by))
    part = lambda a, b: F.try_divide(F.col(a), F.col(b))
    return both.select(*by, *[part(f"full_{a}", f"min_{a}").alias(f"full_over_min_{a}") for a in APPROACHES], part("full_tuple_level", "full_schema_level").alias("tuple_over_schema"), part("full_semi_schema", "full_tuple_level").alias("semi_over_tuple"), part("min_semi_schema", "min_tuple_level").alias("min_semi_over_tuple"))


def compare_policies(catalog, name: str, cite: bool = True) -> DataFrame:
    """All covering sets against the cheapest one: sizes and times under every approach."""
    return report(catalog, (name,), cite=cite)


def policy_matrix(catalog, name: str, approach: str = "semi_schema") -> DataFrame:
    """Every combination of readings on one query: sets of all tuples, values cited, rows after ``+``."""
    from .operators import approaches as A
    from .operators import generate as G
    from .staging import staged

    q, views = named(name)
    rows = []
    for alt in ("union", "min"):
        ann, e = getattr(A, approach)(catalog, views, q, Policy(alt=alt))
        ann = staged(ann, "annotated")
        merged = {d: A.merge_derivations(ann, e, d).agg(F.count("*"), F.sum(F.size(F.split("sets", r"\|")))).first() for d in ("union", "intersection", "min")}
        for agg, level in product(("union", "intersection"), ("sets", "mappings")):
            for joint in ("join", "union"):
                e.policy = Policy(alt=alt, agg=agg, agg_level=level, joint=joint)
                sets = A.aggregate(ann, e)
                size = G.generate(catalog, ann, e, sets).agg(F.coalesce(F.sum(F.size("citation")), F.lit(0)).cast("long")).first()[0]
                for deriv, (n, total) in merged.items():
                    rows.append({"alt": alt, "deriv": deriv, "agg": agg, "level": level, "joint": joint, "sets": len(sets), "cited": size, "tuples": n, "tuple_sets": int(total or 0)})
    return _table(catalog, rows)
