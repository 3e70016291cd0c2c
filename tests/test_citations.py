"""The small running example, row-level and schema-level, and the given tables."""

import pytest
from pyspark.sql import functions as F

from citeviews import sources
from citeviews.catalog import Catalog, Registry, ViewError, verify_constraints
from citeviews.metrics import measure, sizes
from citeviews.model import Policy
from citeviews.operators import approaches as A
from citeviews.operators import generate as G
from citeviews.rules import parse_rule
from citeviews.streaming import run_to_memory, stream_agg, stream_annotate
from citeviews.workloads import corpus_views, named, run, view

VIEWS = [
    view("lambda i.item_id. ItemCard(i.item_id, i.name) :- item i", ("lambda i.item_id. C(i.item_id, i.name, p.pname) :- item i, item_by b, person p, i.item_id = b.item_id, b.person_id = p.person_id", ("id", "name", "by"))),
    view("lambda n.item_id. NoteCard(n.item_id, n.body) :- note n"),
    view("AllItems(i.item_id, i.name, i.kind) :- item i", ("C(m.value) :- meta m, m.key = 'Owner'", ("owner",)), ("C(m.value) :- meta m, m.key = 'URL'", ("url",))),
    view("lambda i.kind. LateByKind(i.name, i.kind) :- item i, i.item_id > 30"),
    view("lambda i.kind. KindNoted(i.item_id, i.name, i.kind, n.body) :- item i, note n, i.item_id = n.item_id"),
]
JOIN = parse_rule("Q(i.item_id, i.name, i.kind, n.body) :- item i, note n, i.item_id = n.item_id")
EARLY, LATE = "AllItems*NoteCard|KindNoted", "AllItems*NoteCard|ItemCard*LateByKind*NoteCard|KindNoted"


@pytest.fixture(scope="module")
def small(spark):
    make = lambda rows, schema: spark.createDataFrame(rows, schema)
    tables = {
        "item": make([(10, "a", "red"), (20, "b", "red"), (30, "c", "blue"), (40, "d", "green"), (50, "e", "green")], "item_id long, name string, kind string"),
        "note": make([(10, "x1"), (30, "x2"), (40, "x3"), (50, "x4")], "item_id long, body string"),
        "person": make([(1, "Ada", "u"), (2, "Bo", "u"), (3, "Cy", "v")], "person_id long, pname string, org string"),
        "item_by": make([(40, 1), (40, 2), (10, 3)], "item_id long, person_id long"),
        "meta": make([("Owner", "Dee"), ("URL", "example.org"), ("Version", "7")], "key string, value string"),
    }
    return Catalog(spark, tables, {"item": ("item_id",), "note": ("item_id",)}, (("note", ("item_id",), "item", ("item_id",)),))


def by_id(ann):
    return {r["item_id"]: r["sets"] for r in ann.select("item_id", "sets").collect()}


@pytest.mark.parametrize("approach", [A.tuple_level, A.semi_schema])
def test_sets_by_tuple(small, approach):
    ann, e = approach(small, VIEWS, JOIN)
    assert by_id(ann) == {10: EARLY, 30: EARLY, 40: LATE, 50: LATE}
    assert A.signatures(ann, e).count() == 2
    least, _ = approach(small, VIEWS, JOIN, Policy.minimal())
    assert set(by_id(least).values()) == {"KindNoted"}
    assert by_id(approach(small, VIEWS, JOIN, closure=True)[0])[40] == "AllItems*NoteCard|KindNoted|LateByKind*NoteCard"
    ungrouped = A.populate(A.execute(small if approach is A.semi_schema else A.annotate_relations(small, VIEWS), e), e, grouped=False)
    assert by_id(ungrouped) == by_id(ann)


def test_other_readings_of_coverage(small):
    body = by_id(A.semi_schema(small, VIEWS, JOIN, mode="body")[0])
    assert "ItemCard*NoteCard" in body[10] and "ItemCard*LateByKind*NoteCard" not in body[40]
    q = parse_rule("Q(i.name) :- item i, note n, i.kind = 'red', i.item_id = n.item_id")
    assert [r["sets"] for r in A.semi_schema(small, VIEWS, q)[0].collect()] == ["AllItems|ItemCard|KindNoted"]
    assert [r["sets"] for r in A.semi_schema(small, VIEWS, q, mode="visible+subgoals")[0].collect()] == ["KindNoted"]


def test_schema_level(small):
    sets, e = A.schema_level(small, VIEWS, JOIN)
    assert e.texts(sets) == EARLY
    sets, e = A.schema_level(small, VIEWS, parse_rule("Q(i.item_id, i.name, i.kind) :- item i, i.item_id > 35"))
    assert e.texts(sets) == "AllItems|ItemCard*LateByKind"
    noted = view("Noted(n.body) :- item i, note n, i.item_id = n.item_id")
    sets, e = A.schema_level(small, [noted], parse_rule("Q(n.body) :- note n"))
    assert e.texts(sets) == "Noted"  # the foreign key promises the item


def test_product_and_uncovered(small):
    q = parse_rule("Q(i.item_id, i.name, i.kind, n.item_id, n.body) :- item i, note n")
    ann, _ = A.semi_schema(small, VIEWS, q)
    assert ann.where("sets like '%KindNoted%'").count() == 4 and ann.count() == 20
    none, _ = A.semi_schema(small, [], JOIN)
    assert {r["sets"] for r in none.collect()} == {""}


def test_vectors(small):
    rows = {r["item_id"]: r["views"] for r in A.vector_names(small, VIEWS, "item").collect()}
    assert rows[10] == "AllItems,ItemCard,KindNoted" and rows[40] == "AllItems,ItemCard,KindNoted,LateByKind"


def test_aggregation_and_citations(small):
    ann, e = A.semi_schema(small, VIEWS, JOIN, Policy.minimal())
    assert e.texts(A.aggregate(ann, e)) == "KindNoted"
    kinds = A.instances_used(ann, e, next(m for m in e.mappings if m.name == "KindNoted"))
    assert sorted(r[0] for r in kinds.collect()) == ["blue", "green", "red"]
    ann, e = A.semi_schema(small, VIEWS[:3:2], parse_rule("Q(i.item_id, i.name) :- item i"))
    part = A.select_tuples(ann, "item_id = 40")
    rows = {r["set_id"]: r["citation"] for r in G.generate(small, part, e, A.aggregate(part, e)).collect()}
    assert rows == {"ItemCard": {"id": ["40"], "name": ["d"], "by": ["Ada", "Bo"]}, "AllItems": {"owner": ["Dee"], "url": ["example.org"]}}
    for fmt in ("json", "bibtex", "ris", "xml"):
        assert all(r["rendered"] for r in G.render(G.generate(small, part, e, A.aggregate(part, e)), fmt).collect())
    one = G.snippets_one_by_one(small, VIEWS[0], A.instances_used(part, e, next(m for m in e.mappings if m.name == "ItemCard")))
    assert one.count() == 4


def test_nulls_and_duplicates(spark, small):
    item = spark.createDataFrame([(10, None, "red"), (40, "d", None), (40, "d", None), (None, "z", "red")], "item_id long, name string, kind string")
    ann, _ = A.semi_schema(small.replaced(item=item), VIEWS, parse_rule("Q(i.item_id, i.name, i.kind) :- item i"))
    rows = sorted((str(r["item_id"]), r["sets"]) for r in ann.collect())
    assert rows == [("10", "AllItems|KindNoted"), ("40", "AllItems"), ("40", "AllItems"), ("None", "AllItems")]


def test_many_views_need_two_words(small):
    views = [view(f"V{k:03d}(i.item_id) :- item i, i.item_id > {k}") for k in range(70)]
    q = parse_rule("Q(i.item_id) :- item i")
    a, e = A.semi_schema(small, views, q)
    b, _ = A.tuple_level(small, views, q)
    assert len(e.words) == 2 and by_id(a) == by_id(b)
    assert len(by_id(a)[50].split("|")) == 50


def test_registry_rejects(small):
    bad = view("lambda i.item_id. V(i.item_id) :- item i", ("lambda i.kind. C(i.kind) :- item i", ("kind",), parse_rule("lambda i.kind. X(i.kind) :- item i").params))
    with pytest.raises(ViewError):
        Registry(small, [bad])
    with pytest.raises(ViewError):
        Registry(small, [view("V(i.nothing) :- item i")])


@pytest.mark.parametrize("name", ["a1", "a2", "a3", "q3", "p2"])
def test_approaches_agree(catalog, name):
    q, views = named(name)
    assert A.compare_approaches(catalog, views, q).count() == 0


def test_definition_and_schema_bound(catalog):
    q, views = named("a2")
    ann, e = A.semi_schema(catalog, views, q)
    for m in e.mappings:
        ours = ann.where(F.getbit("_valid0", F.lit(m.bit)) == 1).count()
        assert ours == A.valid_by_definition(catalog, m, q).count()
    sla = A.schema_valid_mappings(catalog, views, q)
    always = {m.name for m in e.mappings if ann.where(F.getbit("_valid0", F.lit(m.bit)) == 0).count() == 0}
    assert {m.name for m in sla.mappings} <= always


def test_sizes_and_measures(catalog):
    q, views = named("q4")
    assert sizes(catalog, views, q) == {"n_v": 7, "n_p": 6, "n_l": 0}
    row = measure(catalog, views, q, "tuple_level", Policy(), cite=True)
    assert row["n_cs"] == 7 and row["n_groups"] == 6 and row["t_cs"] > 0
    assert verify_constraints(catalog).where("n > 0").count() == 0


def test_stores(catalog, tmp_path):
    views = Registry(catalog, corpus_views())
    sources.save_views(views, str(tmp_path / "views"))
    again = sources.load_views(catalog, str(tmp_path / "views"))
    assert [v.query for v in again] == [v.query for v in views]
    q, _ = named("q7")
    from citeviews.plans.compile import compile_query
    from citeviews.rules import format_rule

    row = sources.snapshot(compile_query(catalog, q), format_rule(q), "1", str(tmp_path / "log")).first()
    df, same = sources.resolve(catalog, str(tmp_path / "log"), row["id"])
    assert same and df.count() == row["n_rows"]


def test_streams_equal_batches(spark, catalog, tmp_path):
    events = catalog.table("events")
    events.repartition(3).write.parquet(str(tmp_path / "in"))
    views = [view("All(e.event_id) :- events e"), view("Late(e.event_id) :- events e, e.event_id > 500")]
    q = parse_rule("Q(e.event_id) :- events e")
    e = A.prepare_semi_schema(catalog, views, q)
    stream = sources.stream_source(spark, str(tmp_path / "in"), events.schema)
    got = run_to_memory(stream_annotate(stream, e), "annotated", str(tmp_path / "c1"))
    batch, _ = A.semi_schema(catalog, views, q)
    assert got.groupBy("sets").count().collect().__len__() == batch.groupBy("sets").count().count()
    assert got.count() == batch.count()
    agg = run_to_memory(stream_agg(stream_annotate(sources.stream_source(spark, str(tmp_path / "in"), events.schema, 100), e), "ts", "1 day"), "windows", str(tmp_path / "c2"), "complete")
    assert agg.agg(F.sum("n")).first()[0] == batch.count()


def test_corpus_policies(catalog):
    ann, e = run(catalog, "a1", "semi_schema", Policy(alt="order", order=(("AllDocs", "DocNote"),)))
    assert {r["sets"] for r in ann.select("sets").distinct().collect()} == {"AllDocs*DocNote"}
