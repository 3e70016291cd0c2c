"""Column functions, UDFs and table functions for citation masks and texts."""

from __future__ import annotations

import json

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import udtf

from ..operators.approaches import Prepared
from ..operators.generate import cite
from ..plans.covering import bits, covering_sets


def any_bit(mask: Column, k: int) -> Column:
    return F.getbit(mask, F.lit(k)) == 1


def format_covering_set(names, lambdas: dict[str, str]) -> Column:
    """Members of a set with the tuple's parameter values, as one text."""
    parts = [F.concat(F.lit(n), F.lit("("), F.col(lambdas[n]).cast("string"), F.lit(")")) if n in lambdas else F.lit(n) for n in sorted(names)]
    return F.concat_ws("*", *parts)


def cited(catalog, e: Prepared, where=None):
    """For ``DataFrame.transform``: annotated rows to the citations of those that are selected."""
    return lambda ann: cite(catalog, ann, e, where)


def per_group_citation(ann, e: Prepared, by: list[str]):
    """(by, sets): covering sets united over each group, one call of Python a group.

    Only the distinct masks of a group reach it, never its rows.
    """
    cost = e.cost()

    def unite(key, frame: pd.DataFrame) -> pd.DataFrame:
        sets = {c for row in frame[e.words].to_dict("records") for c in e.decide(e.mask(row), cost)}
        return pd.DataFrame([(*key, e.texts(sorted(sets)))], columns=[*by, "sets"])

    kinds = ", ".join(f"`{c}` {ann.schema[c].dataType.simpleString()}" for c in by)
    return ann.select(*by, *e.words).distinct().groupBy(*by).applyInPandas(unite, f"{kinds}, sets string")


def covering_sets_udf(e: Prepared):
    """Mask of valid mappings to its covering sets, as masks."""
    cover = e.cover

    @F.pandas_udf("array<long>")
    def sets(mask: pd.Series) -> pd.Series:
        known = {m: covering_sets(int(m), cover) for m in mask.unique()}
        return mask.map(known)

    return sets


def covering_sets_table(e: Prepared):
    """A table function: one row for each covering set of a mask."""
    cover, names = e.cover, {m.bit: m.name for m in e.mappings}

    @udtf(returnType="set_mask long, members string")
    class Sets:
        def eval(self, mask: int):
            for c in covering_sets(mask, cover):
                yield c, "*".join(sorted(names[m] for m in bits(c)))

    return Sets


def register_render(spark: SparkSession, name: str = "cite_render") -> None:
    """``cite_render(json, style)`` for SQL: an owner's own formatting code."""

    def render(text: str, style: str) -> str:
        if text is None:
            return None
        d = json.loads(text)
        join = {"short": "; ", "long": " | "}.get(style, ", ")
        return join.join(f"{k}: {', '.join(v) if isinstance(v, list) else v}" for k, v in sorted(d.items()))

    spark.udf.register(name, render, "string")


@F.pandas_udf(T.StringType())
def merge_citations_agg(values: pd.Series) -> str:
    """Citation objects in JSON merged into one; conflicting scalars become lists."""
    out: dict = {}
    for text in values.dropna():
        for k, v in json.loads(text).items():
            out.setdefault(k, set()).update(v if isinstance(v, list) else [v])
    return json.dumps({k: sorted(v) if len(v) > 1 else next(iter(v)) for k, v in sorted(out.items())})


def cosine(a: Column, b: Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)
    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))
