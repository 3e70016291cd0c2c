"""Relations with their keys and foreign keys, and checks of both."""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass, field, replace
from datetime import datetime

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import sources
from .model import CitationView

#: Keys and foreign keys of the given tables.
KEYS = {
    "region": ("r_regionkey",), "nation": ("n_nationkey",), "customer": ("c_custkey",), "supplier": ("s_suppkey",),
    "part": ("p_partkey",), "orders": ("o_orderkey",), "documents": ("doc_id",), "labels": ("doc_id",),
    "events": ("event_id",), "conversations": ("conv_id", "turn"),
}
FOREIGN = (
    ("nation", ("n_regionkey",), "region", ("r_regionkey",)), ("customer", ("c_nationkey",), "nation", ("n_nationkey",)),
    ("supplier", ("s_nationkey",), "nation", ("n_nationkey",)), ("orders", ("o_custkey",), "customer", ("c_custkey",)),
    ("lineitem", ("l_orderkey",), "orders", ("o_orderkey",)), ("lineitem", ("l_partkey",), "part", ("p_partkey",)),
    ("lineitem", ("l_suppkey",), "supplier", ("s_suppkey",)), ("labels", ("doc_id",), "documents", ("doc_id",)),
    ("events", ("user_id",), "customer", ("c_custkey",)),
)


class Tables(Mapping):
    """Relations that are opened when they are first asked for."""

    def __init__(self, opened: dict[str, DataFrame], names=(), read=None):
        self.opened, self.names, self.read = dict(opened), [*names], read

    def __getitem__(self, name: str) -> DataFrame:
        if name not in self.opened and name in self.names:
            self.opened[name] = self.read(name)
        return self.opened[name]

    def __contains__(self, name) -> bool:
        return name in self.opened or name in self.names

    def __iter__(self):
        return iter(dict.fromkeys([*self.names, *self.opened]))

    def __len__(self) -> int:
        return len({*self.names, *self.opened})

    def replaced(self, **tables: DataFrame) -> "Tables":
        return Tables({**self.opened, **tables}, self.names, self.read)


@dataclass(frozen=True)
class Catalog:
    spark: SparkSession
    tables: Mapping[str, DataFrame]
    keys: dict[str, tuple[str, ...]] = field(default_factory=dict)
    foreign: tuple = ()

    def table(self, relation: str) -> DataFrame:
        if relation not in self.tables:
            raise KeyError(f"no relation {relation}")
        return self.tables[relation]

    def columns(self, relation: str) -> list[str]:
        return [c for c in self.table(relation).columns if not c.startswith("_vv")]

    def is_integer(self, relation: str, column: str) -> bool:
        return isinstance(self.table(relation).schema[column].dataType, (T.IntegerType, T.LongType, T.ShortType, T.ByteType))

    def constant(self, relation: str, column: str, value):
        """A constant as reasoning compares it: an instant for columns of times."""
        if isinstance(value, str) and isinstance(self.table(relation).schema[column].dataType, (T.DateType, T.TimestampType, T.TimestampNTZType)):
            try:
                return datetime.fromisoformat(value).replace(tzinfo=None)
            except ValueError:
                year, *rest = value.strip().split("-")
                return datetime(*map(int, (year, *rest))) if len(rest) == 2 and all(x.isdigit() for x in (year, *rest)) else value
        return value

    def replaced(self, **tables: DataFrame) -> "Catalog":
        return replace(self, tables=(self.tables if isinstance(self.tables, Tables) else Tables(self.tables)).replaced(**tables))


def load_catalog(spark: SparkSession, sf_dir: str, relations=None) -> Catalog:
    names = relations or sources.TABLES
    return Catalog(spark, Tables({}, names, lambda n: sources.read_table(spark, sf_dir, n)), {k: v for k, v in KEYS.items() if k in names}, tuple(f for f in FOREIGN if f[0] in names and f[2] in names))


def key_violations(catalog: Catalog, relation: str, key: tuple[str, ...] | None = None) -> DataFrame:
    """(relation, n): rows in excess of one for each key."""
    key = key or catalog.keys[relation]
    counts = catalog.table(relation).groupBy(*key).agg(F.count("*").alias("k")).where("k > 1")
    return counts.agg(F.coalesce(F.sum(F.col("k") - 1), F.lit(0)).cast("long").alias("n")).select(F.lit(relation).alias("relation"), "n")


def foreign_violations(catalog: Catalog, one) -> DataFrame:
    """(child, parent, n): rows of the child without a parent."""
    child, columns, parent, key = one
    left, right = catalog.table(child).select(*columns), catalog.table(parent).select(*[F.col(k).alias(f"_{k}") for k in key])
    on = [F.col(c) == F.col(f"_{k}") for c, k in zip(columns, key)]
    return left.join(right, on, "left_anti").agg(F.count("*").alias("n")).select(F.lit(child).alias("child"), F.lit(parent).alias("parent"), "n")


def verify_constraints(catalog: Catalog) -> DataFrame:
    """(constraint, n): violations of every declared constraint."""
    parts = [key_violations(catalog, r).select(F.concat(F.lit("key "), "relation").alias("constraint"), "n") for r in catalog.keys]
    parts += [foreign_violations(catalog, f).select(F.concat("child", F.lit(" to "), "parent").alias("constraint"), "n") for f in catalog.foreign]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def instances(catalog: Catalog, view: CitationView) -> DataFrame:
    """(one column for each parameter, n_tuples): the instances of a view; one row without parameters."""
    from .plans.compile import compile_query

    names = view.query.columns()
    rows = compile_query(catalog, view.query, view.params)
    by = [F.col(names.get(p, p.name)).alias(p.name) for p in view.params]
    if not by:
        return rows.agg(F.count("*").alias("n_tuples"))
    kept = rows.select(*by).where(" and ".join(f"`{p.name}` is not null" for p in view.params))
    return kept.groupBy(*[p.name for p in view.params]).agg(F.count("*").alias("n_tuples"))


def cardinality_weights(catalog: Catalog, views) -> dict[str, float]:
    """Weights of unbound parameters by their estimated numbers of instances: one scan a view.

    For ``Cost(lambda_weights=...)``: 1 + log2 of the number, by ``view.parameter``.
    """
    import math

    out: dict[str, float] = {}
    for v in views:
        if v.params:
            from .plans.compile import column, joined

            row = joined(catalog, v.query, {*v.params}).agg(*[F.approx_count_distinct(column(p)).alias(p.name) for p in v.params]).first()
            out |= {f"{v.name}.{p}": 1.0 + math.log2(max(1, row[p.name])) for p in v.params}
    return out


class ViewError(ValueError):
    """A citation view that breaks a rule of registration."""


def validate_view(catalog: Catalog, view: CitationView) -> None:
    q = view.query
    for x in (q, *(c.query for c in view.citations)):
        for a in x.atoms:
            columns = catalog.columns(a.relation)
            for v in (*x.head, *x.params, *(v for p in x.where for v in p.vars)):
                if v.atom == a.alias and v.column not in columns:
                    raise ViewError(f"{view.name}: {a.relation} has no column {v.column}")
    for c in view.citations:
        if len(c.fields) != len(c.query.head):
            raise ViewError(f"{view.name}: a name is needed for each column of a citation query")
        for _, v in c.params:
            if v not in q.params:
                raise ViewError(f"{view.name}: {v} is no parameter of the view")


class Registry:
    """The owner's citation views, by name."""

    def __init__(self, catalog: Catalog, views=()):
        self.catalog, self.views = catalog, {}
        for v in views:
            self.add(v)

    def add(self, view: CitationView) -> "Registry":
        validate_view(self.catalog, view)
        if view.name in self.views:
            raise ViewError(f"two views are named {view.name}")
        self.views[view.name] = view
        return self

    def __iter__(self):
        return iter(sorted(self.views.values(), key=lambda v: v.name))

    def __getitem__(self, name: str) -> CitationView:
        return self.views[name]
