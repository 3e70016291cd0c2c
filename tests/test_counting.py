"""Counts of covering sets without their derivations."""

import pytest
from pyspark.sql import functions as F

from citeviews.catalog import Catalog
from citeviews.operators import approaches as A
from citeviews.queries import QUERIES
from citeviews.rules import parse_rule
from citeviews.workloads import corpus_views, named, view

DOCS, LABELS, SOURCES = 200_000, 100_000, 20


@pytest.fixture(scope="module")
def wide(spark, tmp_path_factory):
    """Documents 0 to DOCS - 1; the first LABELS have a label."""
    out = str(tmp_path_factory.mktemp("wide"))
    spark.range(DOCS).select(F.col("id").alias("doc_id"), F.concat(F.lit("src"), F.col("id") % SOURCES).alias("source"), F.lit("de").alias("lang")).write.parquet(f"{out}/documents.parquet")
    spark.range(LABELS).select(F.col("id").alias("doc_id"), F.lit(1).alias("quality")).write.parquet(f"{out}/labels.parquet")
    return out


def counts(df):
    return {r["sets"]: r["n"] for r in df.collect()}


def test_product_of_large_tables(spark, wide):
    late, early = DOCS - 101, 101
    assert counts(QUERIES["a4_product"](spark, wide)) == {
        "AllDocs*DocNote|DocCard*DocNote*LateByLang|LangLabelled": LABELS - early,
        "AllDocs*DocNote|LangLabelled": early,
        "AllDocs*DocNote|DocCard*DocNote*LateByLang": late * LABELS - (LABELS - early),
        "AllDocs*DocNote": early * LABELS - early,
    }


def test_self_join_of_a_large_table(spark, wide):
    got = counts(QUERIES["a6_selfjoin"](spark, wide))
    quarter = DOCS * DOCS // SOURCES // 4
    assert len(got) == 4 and set(got.values()) == {quarter}


def joined_rows(node):
    """The most rows that a join of an executed plan put out."""
    name, most = node.getClass().getSimpleName(), 0
    if name == "AdaptiveSparkPlanExec":
        return joined_rows(node.executedPlan())
    if name.endswith("QueryStageExec"):
        return joined_rows(node.plan())
    if "Join" in name:
        most = node.metrics().apply("numOutputRows").value()
    children = node.children()
    return max([most, *(joined_rows(children.apply(k)) for k in range(children.size()))])


def test_self_join_makes_no_pairs(spark, tmp_path):
    out, n = str(tmp_path), 2_000
    spark.range(n).select(F.col("id").alias("doc_id"), F.lit("src").alias("source"), F.lit("de").alias("lang")).write.parquet(f"{out}/documents.parquet")
    spark.range(0, n, 2).select(F.col("id").alias("doc_id"), F.lit(1).alias("quality")).write.parquet(f"{out}/labels.parquet")
    df = QUERIES["a6_selfjoin"](spark, out)
    assert sorted(counts(df).values()) == [n * n // 4] * 4
    assert 0 < joined_rows(df._jdf.queryExecution().executedPlan()) <= n


def test_self_join_under_two_views(spark, wide):
    got = counts(QUERIES["a6_two_views"](spark, wide))
    assert got == {"AllDocs#1*AllDocs#2|AllDocs#1*DocCard#2|AllDocs#2*DocCard#1|DocCard#1*DocCard#2": DOCS * DOCS // SOURCES}


VIEWS = [
    "lambda x.k. Card(x.k, x.g) :- item x",
    "Same(x.k, y.g) :- item x, note y, x.k = y.k",
    "Alike(x.g, y.k) :- item x, note y, x.g = y.g, y.k > 1",
    "Less(x.k) :- item x, note y, x.k < y.k",
    "Odd(y.k) :- note y, [y.k % 2 = 1 OR y.g IS NULL]",
    "Known(x.g) :- item x, meta m, m.g = x.g",
    "Held(x.k) :- item x, meta m, m.g = 'b'",
]


@pytest.mark.parametrize("rule", [
    "Q(a.k, a.g, b.k, b.g) :- item a, note b",
    "Q(a.k, a.g, b.k, b.g) :- item a, note b, a.g = b.g",
    "Q(a.k, a.g, b.k, b.g) :- item a, note b, a.k < b.k",
    "Q(a.k, a.g, b.k, c.g) :- item a, item b, note c, a.g = b.g, c.k > 0",
    "Q(a.k, a.g) :- item a, a.k > 1",
    "Q(a.k, b.k) :- item a, note b, a.k > 100",
])
@pytest.mark.parametrize("names", [("Card", "Same", "Odd", "Known"), ("Card", "Same", "Alike", "Held"), ("Card", "Less", "Same")])
def test_counts_are_those_of_the_derivations(spark, rule, names):
    rows = [(1, "a"), (1, "a"), (2, "b"), (3, None), (None, "a"), (4, "c")]
    item, note = spark.createDataFrame(rows, "k long, g string"), spark.createDataFrame([*rows[1:], (2, "a"), (5, "b")], "k long, g string")
    meta = spark.createDataFrame([("a",), ("b",), ("b",)], "g string")
    c = Catalog(spark, {"item": item, "note": note, "meta": meta})
    views = [view(r) for r in VIEWS if r.split("(")[0].split()[-1] in names]
    q = parse_rule(rule)
    for prepare, at in ((A.prepare_semi_schema, c), (A.prepare_tuple_level, A.annotate_relations(c, views))):
        e = prepare(c, views, q)
        masks = lambda df: sorted(tuple(r) for r in df.select(*e.words, "n_tuples").collect())  # noqa: B023, E731
        assert masks(A.counted(at, e)) == masks(A.signatures(A.execute(at, e), e))
    ann, e = A.semi_schema(c, views, q)
    assert counts(A.count_sets(c, e)) == counts(ann.groupBy("sets").agg(F.count("*").alias("n")))


def test_counts_of_the_corpus(catalog):
    for name in ("a1", "a2", "a4", "a6"):
        q, views = named(name)
        ann, e = A.semi_schema(catalog, corpus_views(), q)
        assert counts(A.count_sets(catalog, e)) == counts(ann.groupBy("sets").agg(F.count("*").alias("n")))
