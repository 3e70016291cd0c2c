"""Policies, generation and measures that the worked examples don't reach."""

import json

import pytest
from pyspark.sql import functions as F

from citeviews import metrics, sources
from citeviews import experiments as X
from citeviews.catalog import Catalog, Registry, cardinality_weights, instances
from citeviews.functions import any_bit, cited, format_covering_set, merge_citations_agg, per_group_citation, register_render
from citeviews.model import Policy, Predicate, Var
from citeviews.operators import approaches as A
from citeviews.operators import generate as G
from citeviews.plans.containment import contained_rewritings
from citeviews.plans.covering import Cost, TooMany, covering_sets, min_by_enumeration, min_cover
from citeviews.plans.implication import Conditions
from citeviews.plans.mapping import coverage, possible_mappings
from citeviews.rules import format_rule, parse_rule
from citeviews.workloads import contributor_view, corpus_views, gen_query, gen_views, named, run, view


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(1, "a", "de", "2024-01-05"), (2, "b", "fr", "2024-02-01"), (3, "a", "en", "2023-12-31"), (4, "c", None, None)]
    items = spark.createDataFrame(rows, "id long, source string, lang string, day string").withColumn("day", F.to_timestamp("day"))
    return Catalog(spark, {"item": items, "meta": spark.createDataFrame([("o", "Dee")], "key string, value string")}, {"item": ("id",)})


def sets(ann, key="id"):
    return {r[key]: r["sets"] for r in ann.select(key, "sets").collect()}


def test_opaque_predicates_travel(docs, tmp_path):
    rule = "lambda x.lang. Odd(x.id, x.lang) :- item x, [x.lang LIKE 'd%' OR x.id < 3 AND x.source <> 'x.id']"
    v = view(rule)
    assert parse_rule(format_rule(v.query)) == v.query
    q = parse_rule("Q(d.id, d.lang) :- item d")
    for approach in (A.semi_schema, A.tuple_level):
        assert sets(approach(docs, [v], q)[0]) == {1: "Odd", 2: "Odd", 3: "", 4: ""}
    same = parse_rule("Q(d.id) :- item d, [d.lang LIKE 'd%' OR d.id < 3 AND d.source <> 'x.id']")
    assert A.schema_level(docs, [view("Odd(x.id) :- item x, [x.lang LIKE 'd%' OR x.id < 3 AND x.source <> 'x.id']")], same)[0] == [1]
    assert A.schema_level(docs, [v], q)[0] == []
    sources.save_views(Registry(docs, [v]), str(tmp_path / "v"))
    assert [x.query for x in sources.load_views(docs, str(tmp_path / "v"))] == [v.query]
    joined = view("Pair(x.id) :- item x, meta m, [x.source = 'a' AND m.key = 'o']")
    assert sets(A.semi_schema(docs, [joined], q)[0]) == {1: "Pair", 2: "", 3: "Pair", 4: ""}


def test_times_compare_as_times(docs):
    q = parse_rule("Q(d.id) :- item d, d.day >= '2024-01-10'")
    late = view("Late(x.id) :- item x, x.day >= '2024-1-9'")
    later = view("Later(x.id) :- item x, x.day >= '2024-10-01'")
    assert A.schema_level(docs, [late, later], q)[1].real[0].name == "Late"
    assert len(A.schema_level(docs, [late, later], q)[1].real) == 1
    x = Var("d", "day")
    assert not Conditions([Predicate(x, ">=", "2024-10-01")]).implies(Predicate(x, ">=", "2024-9-01"))


def test_fallback_cites_what_nothing_covers(docs):
    views = [view("German(x.id) :- item x, x.lang = 'de'"), view("Whole(m.key) :- meta m", ("C(m.value) :- meta m", ("owner",)))]
    q, p = parse_rule("Q(d.id) :- item d"), Policy(fallback="Whole")
    for approach in (A.semi_schema, A.tuple_level):
        ann, e = approach(docs, views, q, p)
        assert sets(ann) == {1: "German", 2: "Whole", 3: "Whole", 4: "Whole"}
        assert metrics.uncovered(ann).first()["n_uncovered"] == 0 and e.n_p == 1
        rows = {r["set_id"]: r["citation"] for r in G.cite(docs, ann, e).collect()}
        assert rows == {"Whole": {"owner": ["Dee"]}}  # the other view has no citation query
    assert A.populate(A.execute(A.annotate_relations(docs, views), e), e, grouped=False).where("sets = 'Whole'").count() == 3
    chosen, e = A.schema_level(docs, views, q, p)
    assert e.texts(chosen) == "Whole"
    with pytest.raises(ValueError):
        A.semi_schema(docs, views, q, Policy(fallback="None"))


def test_contributors_are_cut(docs):
    v = view("lambda x.source. By(x.id, x.source) :- item x", ("lambda x.source. C(x.source, x.id) :- item x", ("source", "ids")), lists=("ids",))
    q = parse_rule("Q(d.id, d.source) :- item d")
    whole = G.render(G.cite(docs, *A.semi_schema(docs, [v], q))).first()
    assert json.loads(whole["rendered"]) == {"ids": ["1", "2", "3", "4"], "source": ["a", "b", "c"]} and not whole["more"]
    ann, e = A.semi_schema(docs, [v], q, Policy(max_contributors=2))
    cut = G.render(G.cite(docs, ann, e)).first()
    assert json.loads(cut["rendered"]) == {"ids": ["1", "2"], "source": ["a", "b"]} and cut["more"]
    one = G.render(G.cite(docs, ann, e, "id = 2")).first()
    assert json.loads(one["rendered"]) == {"ids": ["2"], "source": "b"} and not one["more"]  # scalar against list
    ann, e = A.semi_schema(docs, [v], q, Policy(joint="union"))
    apart = json.loads(G.render(G.cite(docs, ann, e)).first()["rendered"])
    assert {"ids": ["1", "3"], "source": "a"} in apart and len(apart) == 3


def test_citation_function_is_applied(docs):
    from dataclasses import replace

    v = view("lambda x.source. By(x.id) :- item x", ("lambda x.source. C(x.source, x.id) :- item x", ("source", "ids")))
    shout = replace(v, function=lambda o: F.create_map(F.lit("SOURCE"), F.transform(o["source"], F.upper), F.lit("n"), F.array(F.size(o["ids"]).cast("string"))))
    ann, e = A.semi_schema(docs, [shout], parse_rule("Q(d.id) :- item d, d.source = 'a'"))
    assert G.cite(docs, ann, e).first()["citation"] == {"SOURCE": ["A"], "n": ["2"]}
    got = {(r["field"], r["value"]) for r in G.baseline_frequent(docs, shout, source="a").collect()}
    assert got == {("SOURCE", "A"), ("n", "2")}


def test_many_sets_keep_the_plan_small(catalog):
    q = gen_query(1000)
    ann, e = A.semi_schema(catalog, gen_views(q, 30), q)
    found = A.aggregate(ann, e)
    assert len(found) > 1000
    plans = []
    for some in (found[:3], found):
        rows = G.generate(catalog, ann, e, some)
        assert rows.count() == len(some)
        used = len({m for c in some for m in range(30) if c >> m & 1})
        plans.append(len(rows._jdf.queryExecution().optimizedPlan().toString().splitlines()) / used)
    # Lines grow with the members that are cited, whose citation queries run once, not with the sets.
    assert plans[1] <= plans[0]


def test_masks_that_can_be_foreseen_are_not_counted(catalog):
    q, views = named("a1")
    e = A.prepare_semi_schema(catalog, views, q)
    assert A.few_open(e)
    ext = A.execute(catalog, e)
    ahead = ext.join(A.reasoned_ahead(catalog.spark, e), e.words)
    after = ext.join(A.reasoned(A.signatures(ext, e), e), e.words)
    cols = ["doc_id", "sets", "n_sets"]
    assert ahead.select(cols).exceptAll(after.select(cols)).count() == 0 and ahead.count() == after.count()


def test_too_many_sets_are_an_error_where_rows_have_them(docs):
    views = [view(f"V{k}(x.id) :- item x, x.id = {k}") for k in range(1, 5)]
    q = parse_rule("Q(d.id) :- item d")
    assert sets(A.semi_schema(docs, views, q, Policy(max_sets=1))[0]) == {k: f"V{k}" for k in range(1, 5)}
    with pytest.raises(TooMany):
        A.semi_schema(docs, [*views, view("All(x.id) :- item x")], q, Policy(max_sets=1))


def test_aggregation_unites_in_the_engine(catalog):
    ann, e = run(catalog, "a1", "semi_schema", Policy(agg="intersection", agg_level="sets"))
    assert e.texts(A.aggregate(ann, e)) == "AllDocs*DocNote|LangLabelled"
    assert e.texts(A.aggregate(ann.drop("set_list"), e)) == "AllDocs*DocNote|LangLabelled"


def test_vectors_are_stored_and_grown(catalog, tmp_path):
    q, views = named("a2")
    out = str(tmp_path / "vectors")
    A.annotate_relations(catalog, views, out)
    stored = A.stored_relations(catalog, views, out)
    a, _ = A.tuple_level(catalog, views, q, annotated=stored)
    b, _ = A.semi_schema(catalog, views, q)
    assert a.select("doc_id", "sets").exceptAll(b.select("doc_id", "sets")).count() == 0
    base = catalog.table("documents")
    halves = [base.where("doc_id % 2 = 0"), base.where("doc_id % 2 = 1")]
    A.annotate(halves[0], A.vector_bits(catalog, views)["documents"]).write.parquet(str(tmp_path / "grown" / "documents"))
    A.annotate_delta(catalog, views, "documents", rows=halves[1], out=str(tmp_path / "grown"))
    grown = catalog.spark.read.parquet(str(tmp_path / "grown" / "documents"))
    whole = A.annotate(base, A.vector_bits(catalog, views)["documents"])
    assert grown.exceptAll(whole).count() == 0 and grown.count() == whole.count()
    more = [view(f"W{k}(x.doc_id) :- documents x, x.doc_id > {k}") for k in range(70)]
    df, known = grown, list(views)
    for v in more:
        df, known = A.annotate_delta(catalog, known, "documents", view=v, stored=df), [*known, v]
    full = A.annotate(base, A.vector_bits(catalog, known)["documents"])
    assert "_vv1" in df.columns and df.select(full.columns).exceptAll(full).count() == 0


def test_instances_and_weights(docs):
    v = view("lambda x.lang. L(x.id) :- item x")
    assert {(r["x__lang"], r["n_tuples"]) for r in instances(docs, v).collect()} == {("de", 1), ("fr", 1), ("en", 1)}
    assert instances(docs, view("All(x.id) :- item x")).first()["n_tuples"] == 4
    w = cardinality_weights(docs, [v])
    assert w == {"L.x.lang": pytest.approx(1 + 1.585, abs=0.01)}
    q = parse_rule("Q(d.id) :- item d")
    maps = possible_mappings([v], q)
    assert Cost(maps, q, {0: 1}, Policy(), w)(1) > Cost(maps, q, {0: 1}, Policy())(1)
    _, e = A.semi_schema(docs, [v], q, Policy.minimal(lambda_weights=w))
    assert e.cost()(1) == pytest.approx(1 + w["L.x.lang"])


def test_exact_minimum_of_many_views():
    for seed in range(3):
        q = gen_query(1000, seed=seed)
        maps = possible_mappings(gen_views(q, 26, n_lambda=9, seed=seed), q)
        cover = {m.bit: coverage(m, q) for m in maps}
        cost = Cost(maps, q, cover, Policy())
        valid = (1 << len(maps)) - 1
        assert cost.key(min_cover(valid, cover, cost)) == cost.key(min_by_enumeration(valid, cover, cost))


def test_own_cost_and_unforced_views(docs):
    views = [view("A(x.id) :- item x"), view("B(x.id) :- item x")]
    q = parse_rule("Q(d.id) :- item d")
    ann, _ = A.semi_schema(docs, views, q, Policy.minimal(cost=lambda members, q: -ord(members[0].name)))
    assert set(sets(ann).values()) == {"B"}


def test_contained_rewritings():
    q = named("a1")[0]
    assert contained_rewritings(q, corpus_views()) == [("AllDocs", "DocNote"), ("LangLabelled",)]
    narrow = [view("Early(x.doc_id) :- documents x, x.doc_id < 5"), view("Late(x.doc_id) :- documents x, x.doc_id > 9"), view("VeryLate(x.doc_id) :- documents x, x.doc_id > 99")]
    assert contained_rewritings(parse_rule("Q(d.doc_id) :- documents d"), narrow) == [("Early",), ("Late",)]


def test_schema_level_rows_and_citations(catalog):
    q, views = named("p1")
    found, e = A.schema_level(catalog, views, q)
    rows = A.schema_level_rows(catalog, e, found)
    assert "c_name" in rows.columns and rows.count() == 10 or rows.count() > 0
    assert {r["sets"] for r in rows.select("sets").distinct().collect()} == {e.texts(found)}
    ours = {r["set_id"]: r["citation"] for r in G.cite_schema_level(catalog, e, found).collect()}
    ann, e2 = A.semi_schema(catalog, views, q)
    assert ours == {r["set_id"]: r["citation"] for r in G.cite(catalog, ann, e2).collect()}


def test_measures_and_chooser(catalog):
    ann, e = run(catalog, "a1", "semi_schema", Policy())
    assert metrics.extra_bytes(e) == 8
    assert metrics.greedy_ratio(e, 31) >= 1.0
    w = metrics.weights(G.cite(catalog, ann, e)).first()
    assert w["n"] == 3 and w["max_bytes"] >= w["avg_bytes"] > 0
    q, views = named("q4")
    assert A.choose_approach(q, views, False, False) == "schema_level" and A.choose_approach(q, views, True, True, 3) == "tuple_level" and A.choose_approach(q, views, True, False) == "semi_schema"
    table = X.compare_policies(catalog, "q4", cite=False)
    assert table.count() == 6
    r = X.ratios(table).first()
    assert r["query"] == "Q4" and r["tuple_over_schema"] > 0
    whole = G.baseline_whole_database(catalog.spark, "Dee 2024", "Q()", "2024-01-01").first()
    assert whole["reference"] == "Dee 2024"


def test_functions(catalog, spark):
    ann, e = run(catalog, "a1", "semi_schema", Policy())
    grouped = {r["lang"]: r["sets"] for r in per_group_citation(ann, e, ["lang"]).collect()}
    assert set(grouped) == {"de", "en", "es", "fr"} and all("LangLabelled" in s for s in grouped.values())
    assert ann.transform(cited(catalog, e, "doc_id <= 100")).count() == 2
    row = ann.select("doc_id", format_covering_set(["DocCard", "AllDocs"], {"DocCard": "doc_id"}).alias("t")).first()
    assert row["t"] == f"AllDocs*DocCard({row['doc_id']})"
    assert ann.where(any_bit(F.col("_valid0"), 0)).count() == ann.count()
    register_render(spark)
    assert spark.sql("""SELECT cite_render('{"a": ["x", "y"]}', 'short') AS t""").first()["t"] == "a: x, y"
    merged = spark.createDataFrame([('{"a": "x"}',), ('{"a": "y", "b": ["z"]}',)], "j string").agg(merge_citations_agg("j").alias("m")).first()["m"]
    assert json.loads(merged) == {"a": ["x", "y"], "b": "z"}
    extra = G.with_extras(G.cite(catalog, ann, e), version="7", owner="Dee").first()["citation"]
    assert extra["version"] == ["7"] and extra["owner"] == ["Dee"]
    log = G.snippets(catalog, contributor_view(), None)
    assert G.credit_counts(log.withColumn("member", F.lit("PartCard")), "member").first()["n"] == log.count()


def test_fingerprints_see_repeated_rows(spark):
    one = spark.createDataFrame([(1, "a"), (2, "b")], "a long, b string")
    prints = [sources.fingerprint(df).first() for df in (one, one.orderBy(F.desc("a")), one.union(one).union(one), one.limit(0))]
    assert prints[0] == prints[1] and len({tuple(p) for p in prints}) == 3 and prints[0]["fingerprint"] != prints[2]["fingerprint"]


def test_tables_open_when_asked(catalog):
    from citeviews.catalog import load_catalog

    c = load_catalog(catalog.spark, "/root/testdata/sf0.001")
    assert not c.tables.opened and "part" in c.tables and len(c.tables) == 14
    c.columns("part")
    assert list(c.tables.opened) == ["part"]
    with pytest.raises(KeyError):
        c.table("nothing")


def test_covers_are_listed_by_sql_too(catalog):
    import duckdb

    from citeviews.queries import covering_sets_sql

    q = gen_query(1000)
    for n in (6, 12):
        maps = possible_mappings(gen_views(q, n, seed=n), q)
        cover = {m.bit: coverage(m, q) for m in maps}
        sql = covering_sets_sql(f"SELECT {(1 << n) - 1}::BIGINT AS valid", [(m.name, cover[m.bit]) for m in maps], len(q.head)) + "SELECT count(DISTINCT c) FROM least"
        assert duckdb.connect().execute(sql).fetchone()[0] == len(covering_sets((1 << n) - 1, cover))


def test_merged_citations(spark):
    rows = spark.createDataFrame([({"a": ["x", "y"], "b": ["1"]},), ({"a": ["y", "z"]},)], "citation map<string,array<string>>")
    assert G.merge_citations(rows).first()["citation"] == {"a": ["x", "y", "z"], "b": ["1"]}
    assert G.merge_citations(rows, 2).first()["citation"] == {"a": ["x", "y"], "b": ["1"]}


def test_readers_and_writers(spark, catalog, tmp_path):
    nation, at = catalog.table("nation"), lambda n: str(tmp_path / n)
    same = lambda df: df.select(nation.columns).exceptAll(nation).count() == 0 and df.count() == nation.count()
    nation.write.option("header", True).csv(at("csv"))
    assert same(sources.read_csv(spark, at("csv"), nation.schema))
    sources.write_citations(nation, at("json"))
    assert same(sources.read_json(spark, at("json"), nation.schema))
    sources.write_citations(nation, at("orc"), "orc")
    assert same(sources.read_orc(spark, at("orc")))
    sources.write_annotated(nation, at("parts"), ["n_regionkey"])
    assert same(spark.read.parquet(at("parts")).withColumn("n_regionkey", F.col("n_regionkey").cast("int")))
    rendered = spark.createDataFrame([({"a": ["x & y"]},)], "citation map<string,array<string>>")
    sources.write_citations(G.render(rendered, "xml"), at("xml"), "xml")
    assert sources.read_text(spark, at("xml")).first()["value"] == "<citation><a>x &amp; y</a></citation>"
    assert sources.relation_from_rows(spark, [(1,)], "a int").count() == 1 and sources.gen_range(spark, 7).count() == 7
    sources.append_log(nation.limit(2), at("log"))
    sources.append_log(nation.limit(3), at("log"))
    assert spark.read.parquet(at("log")).count() == 5
    sources.register_views(catalog)
    assert spark.sql("SELECT count(*) AS n FROM nation JOIN region ON n_regionkey = r_regionkey").first()["n"] == nation.count()
