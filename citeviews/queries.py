"""Registered queries of the citation engine, and the SQL each must agree with."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

import uuid

from . import catalog as C
from . import metrics, sources, workloads
from . import experiments as X
from .functions import covering_sets_table, covering_sets_udf
from .model import Atom, ConjunctiveQuery, Policy, Var
from .operators import approaches as A
from .operators import generate as G
from .operators.relational import OPS
from .plans.compile import compile_query
from .plans.containment import contained_in, contained_rewritings, equivalent_rewriting, expansion
from .plans.partitioning import check_partitioning, shared_columns
from .rules import from_sql, parse_rule
from .staging import shared_dir, staged

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def add(name: str, run, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql:
        SQL[name] = sql


def _cat(spark, sf_dir):
    return C.load_catalog(spark, sf_dir)


_VECTORS: dict[tuple, str] = {}


def offline(spark, sf_dir: str, name: str):
    """The catalog with view vectors for a named query's views; they are written once a session.

    The by-row approach assumes vectors that exist before any query comes.
    """
    c, (_, views) = _cat(spark, sf_dir), workloads.named(name)
    key = (spark.sparkContext.applicationId, sf_dir, tuple(v.name for v in views))
    if key not in _VECTORS:
        out = f"{shared_dir(spark)}/vectors-{uuid.uuid4().hex}"
        A.annotate_relations(c, views, out)
        _VECTORS[key] = out
    return A.stored_relations(c, views, _VECTORS[key])


def _rows(name: str, approach: str, policy: Policy = Policy(), **more):
    """Head and sets of every tuple of a named query."""

    def run(spark, sf_dir):
        extra = {"annotated": offline(spark, sf_dir, name)} if approach == "tuple_level" else {}
        ann, e = workloads.run(_cat(spark, sf_dir), name, approach, policy, **more, **extra)
        return ann.select(*e.q.columns().values(), "sets")

    return run


def _counts(name: str, policy: Policy = Policy(), **more):
    """Numbers of tuples by their sets; the tuples themselves aren't made."""

    def run(spark, sf_dir):
        c, (q, views) = _cat(spark, sf_dir), workloads.named(name)
        return A.count_sets(c, A.prepare_semi_schema(c, views, q, policy, **more))

    return run


def _whole(name: str, policy: Policy = Policy()):
    """The tuples of the result with its sets, which the schema alone gives."""

    def run(spark, sf_dir):
        c = _cat(spark, sf_dir)
        sets, e = workloads.run(c, name, "schema_level", policy)
        return A.schema_level_rows(c, e, sets).select(*e.q.columns().values(), "sets")

    return run


_A1 = "FROM documents d JOIN labels l ON d.doc_id = l.doc_id"
_FULL = "CASE WHEN d.doc_id > 100 THEN 'AllDocs*DocNote|DocCard*DocNote*LateByLang|LangLabelled' ELSE 'AllDocs*DocNote|LangLabelled' END"
_A1_FULL = f"SELECT d.doc_id, d.source, d.lang, l.quality, {_FULL} AS sets {_A1}"
add("a1_ssla_full", _rows("a1", "semi_schema"), _A1_FULL)
add("a1_tla_full", _rows("a1", "tuple_level"), _A1_FULL)


def _ungrouped(spark, sf_dir):
    c = _cat(spark, sf_dir)
    q, views = workloads.named("a1")
    e = A.prepare_semi_schema(c, views, q)
    return A.populate(A.execute(c, e), e, grouped=False).select(*q.columns().values(), "sets")


add("a1_ungrouped", _ungrouped, _A1_FULL)
add("a1_min", _rows("a1", "semi_schema", Policy.minimal()), f"SELECT d.doc_id, d.source, d.lang, l.quality, 'LangLabelled' AS sets {_A1}")
add("a1_body", _counts("a1", mode="body"), f"SELECT CASE WHEN d.doc_id > 100 THEN 'AllDocs*DocNote|DocCard*DocNote|DocNote*LateByLang|LangLabelled' ELSE 'AllDocs*DocNote|DocCard*DocNote|LangLabelled' END AS sets, count(*) AS n {_A1} GROUP BY 1")
add("a1_closure", _counts("a1", closure=True), f"SELECT CASE WHEN d.doc_id > 100 THEN 'AllDocs*DocNote|DocNote*LateByLang|LangLabelled' ELSE 'AllDocs*DocNote|LangLabelled' END AS sets, count(*) AS n {_A1} GROUP BY 1")
add("a1_sla", _whole("a1"), f"SELECT d.doc_id, d.source, d.lang, l.quality, 'AllDocs*DocNote|LangLabelled' AS sets {_A1}")
add("a2_sla", _whole("a2"), "SELECT doc_id, source, lang, 'AllDocs|DocCard*LateByLang' AS sets FROM documents WHERE doc_id > 150")
_A2 = "SELECT d.doc_id, d.source, d.lang, CASE WHEN EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id) THEN 'AllDocs|DocCard*LateByLang|LangLabelled' ELSE 'AllDocs|DocCard*LateByLang' END AS sets FROM documents d WHERE d.doc_id > 150"
add("a2_tla_exists", _rows("a2", "tuple_level"), _A2)
add("a2_ssla_exists", _rows("a2", "semi_schema"), _A2)
add("a2_forbid", _rows("a2", "semi_schema", partial="forbid"), "SELECT doc_id, source, lang, 'AllDocs|DocCard*LateByLang' AS sets FROM documents WHERE doc_id > 150")


def _derivations(how):
    def run(spark, sf_dir):
        ann, e = workloads.run(_cat(spark, sf_dir), "a3", "semi_schema", Policy())
        return A.merge_derivations(ann, e, how)

    return run


_A3 = "SELECT d.source, CASE WHEN {} THEN 'AllDocs|DocCard|LangLabelled|LateByLang' ELSE 'AllDocs|DocCard|LangLabelled' END AS sets FROM documents d JOIN labels l ON d.doc_id = l.doc_id WHERE d.lang = 'de' GROUP BY 1"
add("a3_plus_union", _derivations("union"), _A3.format("max(d.doc_id) > 100"))
add("a3_plus_intersection", _derivations("intersection"), _A3.format("min(d.doc_id) > 100"))
add("a3_plus_min", _derivations("min"), _A3.format("min(d.doc_id) > 100"))
add("a4_product", _counts("a4"), "SELECT CASE WHEN d.doc_id > 100 AND d.doc_id = l.doc_id THEN 'AllDocs*DocNote|DocCard*DocNote*LateByLang|LangLabelled' WHEN d.doc_id = l.doc_id THEN 'AllDocs*DocNote|LangLabelled' WHEN d.doc_id > 100 THEN 'AllDocs*DocNote|DocCard*DocNote*LateByLang' ELSE 'AllDocs*DocNote' END AS sets, count(*) AS n FROM documents d, labels l GROUP BY 1")
_A5 = "SELECT d.doc_id, d.source, d.lang, l.quality, {} AS sets " + _A1
add("a5_full", _rows("a5", "semi_schema"), _A5.format("'CardAll*NoteAll|CardAll*NoteByKey|CardByKey*NoteAll|CardByKey*NoteByKey'"))
add("a5_min", _rows("a5", "semi_schema", Policy.minimal()), _A5.format("'CardAll*NoteAll'"))
add("a5k_min", _rows("a5k", "semi_schema", Policy.minimal()), _A5.format("'CardByKey*NoteByKey'") + " WHERE d.doc_id = 7")
def covering_sets_sql(rows: str, mappings: list[tuple[str, int]], n_elements: int) -> str:
    """SQL that lists the minimal covers of every mask ``valid`` of ``rows``: (valid, sets).

    ``mappings`` are names and covered elements by bit.  Elements are met one by
    one; a cover stays if each member is the only one to hit some element.
    """
    need = ", ".join(f"({k}, {sum(1 << b for b, (_, c) in enumerate(mappings) if c >> k & 1)}::BIGINT)" for k in range(n_elements))
    names = ", ".join(f"({b}, '{n}')" for b, (n, _) in enumerate(mappings))
    return f"""
WITH RECURSIVE base AS ({rows}), masks AS (SELECT DISTINCT valid FROM base),
element(k, hit) AS (VALUES {need}), mapping(bit, name) AS (VALUES {names}),
need AS (SELECT valid, k, hit & valid AS hit FROM masks, element),
cover(valid, k, c) AS (
  SELECT valid, 0, 0::BIGINT FROM masks
  UNION
  SELECT c.valid, c.k + 1, CASE WHEN n.hit = 0 OR n.hit & c.c <> 0 THEN c.c ELSE c.c | (1::BIGINT << m.bit) END
  FROM cover c JOIN need n ON n.valid = c.valid AND n.k = c.k
  JOIN mapping m ON CASE WHEN n.hit = 0 OR n.hit & c.c <> 0 THEN m.bit = 0 ELSE (n.hit >> m.bit) & 1 = 1 END
), least AS (
  SELECT valid, c FROM cover WHERE k = {n_elements} AND c <> 0 AND NOT EXISTS (
    SELECT 1 FROM mapping m WHERE (cover.c >> m.bit) & 1 = 1 AND NOT EXISTS (SELECT 1 FROM need n WHERE n.valid = cover.valid AND n.hit & cover.c = (1::BIGINT << m.bit)))
), texts AS (
  SELECT valid, c, string_agg(name, '*' ORDER BY name) AS one FROM (SELECT DISTINCT valid, c FROM least) l JOIN mapping m ON (l.c >> m.bit) & 1 = 1 GROUP BY 1, 2
), sets AS (SELECT valid, string_agg(one, '|' ORDER BY one) AS sets, count(*) AS n_sets FROM texts GROUP BY 1)
"""


_PAIRS = """SELECT (1 + 2 + 4 + 8)::BIGINT + CASE WHEN EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = a.doc_id) THEN 16 ELSE 0 END
  + CASE WHEN EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = b.doc_id) THEN 32 ELSE 0 END + CASE WHEN a.doc_id > 100 THEN 64 ELSE 0 END AS valid
  FROM documents a JOIN documents b ON a.source = b.source"""
# Elements are a.doc_id, b.doc_id and a.source; a second occurrence shows b.doc_id alone.
_TWICE = [("AllDocs#1", 5), ("AllDocs#2", 2), ("DocCard#1", 5), ("DocCard#2", 2), ("LangLabelled#1", 5), ("LangLabelled#2", 2), ("LateByLang#1", 4)]
add("a6_selfjoin", _counts("a6"), covering_sets_sql(_PAIRS, _TWICE, 3) + "SELECT sets, count(*) AS n FROM base JOIN sets USING (valid) GROUP BY 1")


def _selfjoin_keys(spark, sf_dir):
    c = _cat(spark, sf_dir)
    q, _ = workloads.named("a6")
    views = [v for v in workloads.corpus_views() if v.name in ("AllDocs", "DocCard")]
    return A.count_sets(c, A.prepare_semi_schema(c, views, q))


add("a6_two_views", _selfjoin_keys, "SELECT 'AllDocs#1*AllDocs#2|AllDocs#1*DocCard#2|AllDocs#2*DocCard#1|DocCard#1*DocCard#2' AS sets, count(*) AS n FROM documents a JOIN documents b ON a.source = b.source")


def _partitioned(spark, sf_dir):
    """Views that leave no choice: every tuple has one covering set."""
    c = _cat(spark, sf_dir)
    views = [workloads.view("DocPart(d.doc_id, d.source, d.lang) :- documents d"), workloads.view("NotePart(l.quality) :- labels l")]
    ann, _ = A.semi_schema(c, views, workloads.named("a1")[0])
    return ann.agg(F.count("*").alias("n_t"), F.count_if(F.col("n_sets") == 1).alias("n_unique")).withColumn("partitioning", F.lit(check_partitioning(views)))


add("a8_unique_sets", _partitioned, f"SELECT count(*) AS n_t, count(*) AS n_unique, true AS partitioning {_A1}")


def _instances(spark, sf_dir):
    c = _cat(spark, sf_dir)
    out = None
    for v in workloads.corpus_views():
        part = C.instances(c, v).agg(F.count("*").alias("n")).select(F.lit(v.name).alias("view"), "n")
        out = part if out is None else out.unionByName(part)
    return out


add("a7_instances", _instances, "SELECT 'DocCard' AS \"view\", count(DISTINCT doc_id) AS n FROM documents UNION ALL SELECT 'DocNote', count(DISTINCT doc_id) FROM labels UNION ALL SELECT 'AllDocs', 1 UNION ALL SELECT 'LateByLang', count(DISTINCT lang) FROM documents WHERE doc_id > 100 UNION ALL SELECT 'LangLabelled', count(DISTINCT lang) FROM documents JOIN labels USING (doc_id)")


def _aggregate(policy):
    def run(spark, sf_dir):
        ann, e = workloads.run(_cat(spark, sf_dir), "a1", "semi_schema", policy)
        sets = A.aggregate(ann, e)
        used = None
        for m in e.mappings:
            if any(c >> m.bit & 1 for c in sets):
                v = A.instances_used(ann, e, m).select(F.lit(m.name).alias("member"), *([F.col(m.view.params[0].name).cast("string").alias("value")] if m.view.params else [F.lit("").alias("value")]))
                used = v if used is None else used.unionByName(v)
        return used.withColumn("sets", F.lit(e.texts(sets))).distinct()

    return run


_ALL = "'AllDocs*DocNote|DocCard*DocNote*LateByLang|LangLabelled'"
add("a1_agg_union", _aggregate(Policy.full()), f"SELECT DISTINCT member, value, {_ALL} AS sets FROM (SELECT 'AllDocs' AS member, '' AS value UNION ALL SELECT 'DocNote', doc_id::VARCHAR FROM labels UNION ALL SELECT 'DocCard', doc_id::VARCHAR FROM labels UNION ALL SELECT 'LateByLang', d.lang {_A1} WHERE d.doc_id > 100 UNION ALL SELECT 'LangLabelled', d.lang {_A1})")
add("a1_agg_intersection", _aggregate(Policy.minimal()), f"SELECT DISTINCT 'LangLabelled' AS member, d.lang AS value, 'LangLabelled' AS sets {_A1}")


def _selection(spark, sf_dir):
    ann, e = workloads.run(_cat(spark, sf_dir), "a1", "semi_schema", Policy())
    part = A.select_tuples(ann, "doc_id <= 100")
    return spark.createDataFrame([(e.texts(A.aggregate(part, e)), part.count())], "sets string, n long")


add("a1_selection", _selection, f"SELECT 'AllDocs*DocNote|LangLabelled' AS sets, count(*) AS n {_A1} WHERE d.doc_id <= 100")


def _star(joint):
    def run(spark, sf_dir):
        c = _cat(spark, sf_dir)
        ann, e = workloads.run(c, "a1", "semi_schema", Policy(joint=joint))
        part = A.select_tuples(ann, "doc_id <= 100")
        sets = [s for s in A.aggregate(part, e) if e.text(s) == "AllDocs*DocNote"]
        rows = G.set_snippets(c, part, e, sets)
        if joint == "join":
            return G.joint_join(rows).select("set_id", F.explode("citation").alias("field", "values")).select(F.col("set_id").alias("citation_key"), "field", F.explode("values").alias("value"))
        return rows.select(F.concat_ws("/", "set_id", "member", "instance").alias("citation_key"), "field", "value").distinct()

    return run


_NOTE = "SELECT d.doc_id, d.source, l.quality {} WHERE d.doc_id <= 100".format(_A1)
add("a1_star_join", _star("join"), f"WITH n AS ({_NOTE}) SELECT DISTINCT 'AllDocs*DocNote' AS citation_key, field, value FROM (SELECT 'id' AS field, doc_id::VARCHAR AS value FROM n UNION ALL SELECT 'sources', source FROM n UNION ALL SELECT 'quality', quality::VARCHAR FROM n UNION ALL SELECT 'owner', r_name FROM region WHERE r_regionkey = 0 UNION ALL SELECT 'url', r_name FROM region WHERE r_regionkey = 1)")
add("a1_star_union", _star("union"), f"WITH n AS ({_NOTE}) SELECT DISTINCT citation_key, field, value FROM (SELECT 'AllDocs*DocNote/DocNote/' || doc_id AS citation_key, 'id' AS field, doc_id::VARCHAR AS value FROM n UNION ALL SELECT 'AllDocs*DocNote/DocNote/' || doc_id, 'sources', source FROM n UNION ALL SELECT 'AllDocs*DocNote/DocNote/' || doc_id, 'quality', quality::VARCHAR FROM n UNION ALL SELECT 'AllDocs*DocNote/AllDocs/', 'owner', r_name FROM region WHERE r_regionkey = 0 UNION ALL SELECT 'AllDocs*DocNote/AllDocs/', 'url', r_name FROM region WHERE r_regionkey = 1)")


def _tuple_citations(spark, sf_dir):
    c = _cat(spark, sf_dir)
    ann, e = workloads.run(c, "a1", "semi_schema", Policy.minimal())
    out = G.cite_tuples(c, ann, e, "doc_id")
    return out.select("doc_id", "field", F.array_join("values", ",").alias("value"))


add("a1_tuple_citations", _tuple_citations, f"WITH s AS (SELECT lang, array_to_string(list_sort(list_distinct(list(source))), ',') AS srcs FROM documents GROUP BY 1), t AS (SELECT d.doc_id, d.lang {_A1}) SELECT doc_id, 'lang' AS field, lang AS value FROM t UNION ALL SELECT doc_id, 'sources', srcs FROM t JOIN s USING (lang)")


def _contributors(spark, sf_dir):
    c = _cat(spark, sf_dir)
    rows = G.snippets(c, workloads.contributor_view(), None)
    return rows.groupBy(F.col("instance").alias("p_partkey")).agg(F.count_distinct(F.when(F.col("field") == "contributors", F.col("value"))).alias("n"))


_CONTRIB = "FROM part p JOIN lineitem l ON l.l_partkey = p.p_partkey JOIN supplier s ON l.l_suppkey = s.s_suppkey"
add("b_contributors", _contributors, f"SELECT p_partkey::VARCHAR AS p_partkey, count(DISTINCT s_name) AS n {_CONTRIB} GROUP BY 1")


def _one_part(spark, sf_dir):
    return G.baseline_frequent(_cat(spark, sf_dir), workloads.contributor_view(), p_partkey=7).select("instance", "field", "value")


add("b_part_citation", _one_part, f"SELECT DISTINCT '7' AS instance, field, value FROM (SELECT 'id' AS field, p_partkey::VARCHAR AS value {_CONTRIB} WHERE p_partkey = 7 UNION ALL SELECT 'name', p_name {_CONTRIB} WHERE p_partkey = 7 UNION ALL SELECT 'contributors', s_name {_CONTRIB} WHERE p_partkey = 7)")


def _capped(spark, sf_dir):
    rows = G.snippets(_cat(spark, sf_dir), workloads.contributor_view(), None).where("field = 'contributors'").select(F.col("instance").alias("set_id"), "field", "value")
    return G.capped(rows, 5).select("set_id", F.array_join("values", ",").alias("names"), "more")


add("b_capped", _capped, f"WITH n AS (SELECT DISTINCT p_partkey, s_name {_CONTRIB}), r AS (SELECT *, row_number() OVER (PARTITION BY p_partkey ORDER BY s_name) AS k, count(*) OVER (PARTITION BY p_partkey) AS a FROM n) SELECT p_partkey::VARCHAR AS set_id, string_agg(s_name, ',' ORDER BY s_name) AS names, max(a) - count(*) AS more FROM r WHERE k <= 5 GROUP BY 1")

for _level, _keys in (("value", "value"), ("dataset", None)):
    add(f"credit_{_level}", lambda spark, d, level=_level: G.credit_counts(G.snippets(_cat(spark, d), workloads.contributor_view(), None).where("field = 'contributors'"), level).select(*(["value"] if level == "value" else []), "n"),
        f"SELECT {'s_name AS value, ' if _keys else ''}count(*) AS n FROM (SELECT DISTINCT p_partkey, s_name {_CONTRIB}){' GROUP BY 1' if _keys else ''}")

_TYPED = "'Type' || upper(p_type[1]) || lower(p_type[2:])"
_WORK = {
    "q0": "SELECT c_custkey, c_name, 'CustomerView' AS sets FROM customer",
    "q1": "SELECT s_suppkey, s_name, 'SupplierView' AS sets FROM supplier JOIN nation ON s_nationkey = n_nationkey",
    "q2": "SELECT p_partkey, p_name, p_retailprice, 'TypePromo' AS sets FROM part WHERE p_type = 'PROMO'",
    "q3": "SELECT p_partkey, p_retailprice, l_orderkey, l_quantity, 'LineView*TypePromo' AS sets FROM part JOIN lineitem ON p_partkey = l_partkey WHERE p_type = 'PROMO' AND p_size <= 2 AND l_returnflag = 'R'",
    "q4": f"SELECT p_partkey, p_name, 'PartName|' || {_TYPED} AS sets FROM part",
    "q5": f"SELECT p_partkey, p_retailprice, l_orderkey, l_quantity, 'LineView*' || {_TYPED} AS sets FROM part JOIN lineitem ON p_partkey = l_partkey WHERE p_partkey = 7 AND l_linenumber = 1",
    "q6": "SELECT p_partkey, p_name, p_retailprice, 'TypePromo' AS sets FROM part WHERE p_type = 'PROMO' AND p_size BETWEEN 10 AND 45",
    "q7": "SELECT doc_id, source, 'DocView' AS sets FROM documents WHERE lang = 'de'",
    "p1": "SELECT o_orderkey, c_name, 'AllOrders*CustCard|CustCard*OrderCard|CustOrders' AS sets FROM orders JOIN customer ON o_custkey = c_custkey WHERE c_custkey = 7",
    "p2": "SELECT o_orderkey, c_name, 'AllOrders*CustCard|CustCard*OrderCard|CustOrders' AS sets FROM orders JOIN customer ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey WHERE l_suppkey = 3 AND o_orderdate >= '1997-01-01' AND o_orderdate < '1998-01-01'",
    "p3": "SELECT p_partkey, p_name, 'AllParts|PartGrant' AS sets FROM orders JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey WHERE o_custkey = 7",
}

def _shows(views) -> str:
    """The views' visible columns, with their numbers of conditions and parameters, as an SQL relation."""
    rows = ", ".join(f"('{v.name}', '{v.query.relation(x.atom)}', '{x.column}', {len(v.query.where)}, {len(v.params)})" for v in views for x in dict.fromkeys(v.query.head))
    return f"(VALUES {rows}) shows(view_name, relation, col, n_preds, n_params)"


def _asked(q) -> str:
    return f"(VALUES {', '.join(f"('{q.relation(x.atom)}', '{x.column}')" for x in q.head)}) asked(relation, col)"


def _summary(name):
    def run(spark, sf_dir):
        c = _cat(spark, sf_dir)
        q, views = workloads.named(name)
        ann, e = A.semi_schema(c, views, q)
        s = metrics.sizes(c, views, q)
        n_cs = ann.select(F.explode(F.split("sets", r"\|")).alias("s")).agg(F.count_distinct("s").alias("n_cs"))
        return ann.agg(F.count("*").alias("n_t")).crossJoin(n_cs).select("n_t", F.lit(s["n_v"]).cast("long").alias("n_v"), F.lit(s["n_p"]).cast("long").alias("n_p"), F.lit(s["n_l"]).cast("long").alias("n_l"), "n_cs")

    return run


def _summary_sql(name, sql):
    q, views = workloads.named(name)
    maps = f"SELECT DISTINCT view_name, n_preds, n_params FROM {_shows(views)} JOIN {_asked(q)} USING (relation, col)"
    return f"""WITH r AS ({sql}), m AS ({maps})
SELECT (SELECT count(*) FROM r) AS n_t, (SELECT count(*) FROM m) AS n_v, (SELECT sum(n_preds)::BIGINT FROM m) AS n_p, (SELECT sum(n_params)::BIGINT FROM m) AS n_l,
       (SELECT count(DISTINCT s) FROM (SELECT unnest(string_split(sets, '|')) AS s FROM r)) AS n_cs"""


for _n, _sql in _WORK.items():
    add(f"w_{_n}", _rows(_n, "semi_schema"), _sql)
    add(f"w_{_n}_tla", _rows(_n, "tuple_level"), _sql)
    add(f"w_{_n}_summary", _summary(_n), _summary_sql(_n, _sql))


# By schema alone a mapping must hold for all tuples: covers of the AND of all masks.
_P_MAPS = [("AllOrders", 1), ("CustCard", 2), ("CustOrders", 3), ("OrderCard", 1)]
add("w_p1_sla", _whole("p1"), covering_sets_sql("SELECT bit_and(15)::BIGINT AS valid FROM orders JOIN customer ON o_custkey = c_custkey WHERE c_custkey = 7", _P_MAPS, 2) + "SELECT o_orderkey, c_name, sets FROM orders JOIN customer ON o_custkey = c_custkey, sets WHERE c_custkey = 7")
_Q4_MAPS = [("PartName", 3), *((f"Type{t.title()}", 3) for t in workloads.TYPES)]
_Q4_MASK = " + ".join(["1"] + [f"CASE WHEN p_type = '{t}' THEN {2 << k} ELSE 0 END" for k, t in enumerate(workloads.TYPES)])
add("w_q4_sla", _whole("q4"), covering_sets_sql(f"SELECT bit_and({_Q4_MASK})::BIGINT AS valid FROM part", _Q4_MAPS, 2) + "SELECT p_partkey, p_name, sets FROM part, sets")


def _cited(name, policy=Policy(), where=None):
    """What every covering set of a query cites, in long form."""

    def run(spark, sf_dir):
        c = _cat(spark, sf_dir)
        ann, e = workloads.run(c, name, "semi_schema", policy)
        return G.cite(c, ann, e, where).select("set_id", F.explode("citation").alias("field", "values")).select("set_id", "field", F.explode("values").alias("value"))

    return run


_OWNER = "SELECT 'owner' AS field, r_name AS value FROM region WHERE r_regionkey = {}"
_P1_SQL = f"""WITH card AS (SELECT DISTINCT o_orderkey, s_name FROM orders JOIN lineitem ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey WHERE o_custkey = 7),
member AS (
  SELECT 'OrderCard' AS m, 'order' AS field, o_orderkey::VARCHAR AS value FROM card UNION SELECT 'OrderCard', 'contributors', s_name FROM card
  UNION SELECT 'CustOrders', 'venue', c_name FROM customer WHERE c_custkey = 7 UNION SELECT 'CustOrders', 'contributors', s_name FROM card
  UNION SELECT 'CustCard', 'venue', c_name FROM customer WHERE c_custkey = 7 UNION SELECT 'CustCard', 'place', n_name FROM customer JOIN nation ON c_nationkey = n_nationkey WHERE c_custkey = 7
  UNION SELECT 'AllOrders', * FROM ({_OWNER.format(0)})
), s(set_id, m) AS (VALUES ('AllOrders*CustCard', 'AllOrders'), ('AllOrders*CustCard', 'CustCard'), ('CustCard*OrderCard', 'CustCard'), ('CustCard*OrderCard', 'OrderCard'), ('CustOrders', 'CustOrders'))
SELECT DISTINCT set_id, field, value FROM s JOIN member USING (m)"""
_P3_ROWS = "SELECT DISTINCT p_name FROM orders JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey WHERE o_custkey = 7"
add("cite_p1", _cited("p1"), _P1_SQL)
add("cite_p1_min", _cited("p1", Policy.minimal()), f"SELECT * FROM ({_P1_SQL}) WHERE set_id = 'CustOrders'")
add("cite_p3", _cited("p3"), f"SELECT 'PartGrant' AS set_id, 'grant' AS field, p_name AS value FROM ({_P3_ROWS}) UNION ALL SELECT 'AllParts', * FROM ({_OWNER.format(1)})")
add("cite_q3", _cited("q3"), f"SELECT 'LineView*TypePromo' AS set_id, * FROM ({_OWNER.format(0)})")


def _rendered(fmt):
    def run(spark, sf_dir):
        c = _cat(spark, sf_dir)
        ann, e = workloads.run(c, "p3", "semi_schema", Policy(max_contributors=3))
        return G.render(G.cite(c, ann, e), fmt).select("set_id", "rendered", "more")

    return run


_P3_CUT = f"WITH n AS ({_P3_ROWS}), k AS (SELECT p_name FROM n ORDER BY 1 LIMIT 3), c AS (SELECT count(*) AS n FROM n)"
add("cite_json", _rendered("json"), _P3_CUT + """ SELECT 'PartGrant' AS set_id, CASE WHEN (SELECT n FROM c) = 1 THEN '{"grant":"' || max(p_name) || '"}' ELSE '{"grant":["' || string_agg(p_name, '","' ORDER BY p_name) || '"]}' END AS rendered, (SELECT n FROM c) > 3 AS more FROM k
UNION ALL SELECT 'AllParts', '{"owner":"' || r_name || '"}', false FROM region WHERE r_regionkey = 1""")
add("cite_bibtex", _rendered("bibtex"), _P3_CUT + """ SELECT 'PartGrant' AS set_id, '@misc{cited,' || chr(10) || '  grant = {' || string_agg(p_name, ' and ' ORDER BY p_name) || '}' || chr(10) || '}' AS rendered, (SELECT n FROM c) > 3 AS more FROM k
UNION ALL SELECT 'AllParts', '@misc{cited,' || chr(10) || '  owner = {' || r_name || '}' || chr(10) || '}', false FROM region WHERE r_regionkey = 1""")
add("cite_ris", _rendered("ris"), _P3_CUT + """ SELECT 'PartGrant' AS set_id, 'TY  - DATA' || chr(10) || 'GR  - ' || string_agg(p_name, '; ' ORDER BY p_name) || chr(10) || 'ER  - ' AS rendered, (SELECT n FROM c) > 3 AS more FROM k
UNION ALL SELECT 'AllParts', 'TY  - DATA' || chr(10) || 'OW  - ' || r_name || chr(10) || 'ER  - ', false FROM region WHERE r_regionkey = 1""")
add("cite_xml", _rendered("xml"), _P3_CUT + """ SELECT 'PartGrant' AS set_id, '<citation>' || string_agg('<grant>' || p_name || '</grant>', '' ORDER BY p_name) || '</citation>' AS rendered, (SELECT n FROM c) > 3 AS more FROM k
UNION ALL SELECT 'AllParts', '<citation><owner>' || r_name || '</owner></citation>', false FROM region WHERE r_regionkey = 1""")


def _fallback(spark, sf_dir):
    """Customers are covered by their view; nations, which it doesn't show, by the fallback."""
    c = _cat(spark, sf_dir)
    views = [workloads.view("Big(c.c_custkey, c.c_name) :- customer c, c.c_acctbal > 5000"), workloads.view("Whole(r.r_name) :- region r", ("C(r.r_name) :- region r, r.r_regionkey = 0", ("owner",)))]
    ann, e = A.semi_schema(c, views, parse_rule(workloads.CATALOG["q0"]), Policy(fallback="Whole"))
    return ann.select("c_custkey", "sets")


add("p_fallback", _fallback, "SELECT c_custkey, CASE WHEN c_acctbal > 5000 THEN 'Big' ELSE 'Whole' END AS sets FROM customer")


def _opaque(spark, sf_dir):
    """An opaque condition in a view: tested row by row, carried through rule text."""
    c = _cat(spark, sf_dir)
    v = workloads.view("Odd(x.doc_id, x.lang) :- documents x, [(x.lang IN ('de', 'fr') OR x.doc_id < 10) AND NOT x.source LIKE 'src1%']")
    ann, e = A.semi_schema(c, [v, workloads.view("All(x.doc_id) :- documents x")], parse_rule("Q(d.doc_id, d.lang) :- documents d"))
    return ann.select("doc_id", "sets")


add("f_opaque_view", _opaque, "SELECT doc_id, CASE WHEN (lang IN ('de', 'fr') OR doc_id < 10) AND NOT source LIKE 'src1%' THEN 'Odd' ELSE 'All' END AS sets FROM documents")


def _definition(spark, sf_dir):
    """Validity by semi joins with the widened views, the definition itself."""
    c = _cat(spark, sf_dir)
    q, views = workloads.named("a2")
    e = A.prepare_semi_schema(c, views, q)
    out = None
    for m in e.mappings:
        part = A.valid_by_definition(c, m, q).select(F.lit(m.name).alias("mapping"), F.col("d__doc_id").alias("doc_id"))
        out = part if out is None else out.unionByName(part)
    return out


add("a2_by_definition", _definition, "SELECT m AS mapping, doc_id FROM documents, (VALUES ('AllDocs'), ('DocCard'), ('LateByLang')) v(m) WHERE doc_id > 150 UNION ALL SELECT 'LangLabelled', doc_id FROM documents JOIN labels USING (doc_id) WHERE doc_id > 150")


def _difference(name):
    """Tuples on which the row-level approaches differ, of how many."""

    def run(spark, sf_dir):
        c, (q, views) = _cat(spark, sf_dir), workloads.named(name)
        n = compile_query(c, q, distinct=False).agg(F.count("*").alias("n_t"))
        return A.compare_approaches(c, views, q).agg(F.count("*").alias("n_different")).crossJoin(n)

    return run


for _n, _sql in (("a1", _A1_FULL), ("a2", _A2), ("q4", _WORK["q4"]), ("p2", _WORK["p2"])):
    add(f"compare_{_n}", _difference(_n), f"SELECT 0::BIGINT AS n_different, count(*) AS n_t FROM ({_sql})")


def _vectors(relation):
    return lambda spark, d: A.vector_names(_cat(spark, d), workloads.corpus_views(), relation).select("doc_id", "views")


add("view_vector_documents", _vectors("documents"), "SELECT doc_id, CASE WHEN doc_id > 100 THEN 'AllDocs,DocCard,LangLabelled,LateByLang' ELSE 'AllDocs,DocCard,LangLabelled' END AS views FROM documents")
add("view_vector_labels", _vectors("labels"), "SELECT doc_id, 'DocNote,LangLabelled' AS views FROM labels")


def _groups(spark, sf_dir):
    c = _cat(spark, sf_dir)
    q, views = workloads.named("a1")
    e = A.prepare_semi_schema(c, views, q)
    return A.signatures(A.execute(c, e), e).select("n_tuples")


add("signature_groups", _groups, f"SELECT count(*) AS n_tuples {_A1} GROUP BY d.doc_id > 100")
add("fk_violations", lambda spark, d: C.verify_constraints(_cat(spark, d)).where("constraint like '% to %'").agg(F.sum("n").alias("n"), F.count("*").alias("checked")), "SELECT 0::BIGINT AS n, 9::BIGINT AS checked")
add("key_violations", lambda spark, d: C.key_violations(_cat(spark, d), "lineitem", ("l_orderkey", "l_linenumber")), "SELECT 'lineitem' AS relation, (count(*) - count(DISTINCT (l_orderkey, l_linenumber)))::BIGINT AS n FROM lineitem")


def _partitions(spark, sf_dir):
    """Cells that several views show: (relation, column, views, rows)."""
    c, views, out = _cat(spark, sf_dir), workloads.corpus_views(), None
    whole = [replace(v, query=replace(v.query, params=())) for v in views]
    shared = sorted(shared_columns(views))
    for r in sorted({r for r, _ in shared}):
        q = ConjunctiveQuery("Cells", tuple(Var("t", col) for x, col in shared if x == r), (Atom(r, "t"),))
        part = A.shown_by_several(c, whole, q).select(F.lit(r).alias("relation"), F.expr("substring(variable, 3)").alias("column"), "views", "n")
        out = part if out is None else out.unionByName(part)
    return out


_CORPUS_SHOWS = _shows(workloads.corpus_views())
add("partition_report", _partitions, f"""WITH seen AS (
  SELECT 'documents' AS relation, doc_id, v AS view_name FROM documents, (VALUES ('AllDocs'), ('DocCard')) t(v)
  UNION ALL SELECT 'documents', doc_id, 'LateByLang' FROM documents WHERE doc_id > 100
  UNION ALL SELECT 'documents', doc_id, 'LangLabelled' FROM documents d WHERE EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id)
  UNION ALL SELECT 'labels', doc_id, 'DocNote' FROM labels
  UNION ALL SELECT 'labels', doc_id, 'LangLabelled' FROM labels l WHERE EXISTS (SELECT 1 FROM documents d WHERE l.doc_id = d.doc_id)
), cells AS (
  SELECT relation, col, doc_id, string_agg(DISTINCT view_name, ',' ORDER BY view_name) AS views FROM seen JOIN {_CORPUS_SHOWS} USING (view_name, relation) GROUP BY 1, 2, 3 HAVING count(DISTINCT view_name) > 1
) SELECT relation, col AS "column", views, count(*) AS n FROM cells GROUP BY 1, 2, 3""")
add("ambiguity_report", lambda spark, d: A.shown_by_several(_cat(spark, d), workloads.corpus_views(), workloads.named("a1")[0]), f"""WITH t AS (SELECT d.doc_id, d.lang {_A1}), seen AS (
  SELECT doc_id, v AS view_name FROM t, (VALUES ('AllDocs'), ('DocCard'), ('DocNote')) n(v)
  UNION ALL SELECT doc_id, 'LateByLang' FROM t WHERE doc_id > 100 AND lang IS NOT NULL
  UNION ALL SELECT doc_id, 'LangLabelled' FROM t WHERE lang IS NOT NULL
), cells AS (
  SELECT relation[1] || '.' || col AS variable, doc_id, string_agg(DISTINCT view_name, ',' ORDER BY view_name) AS views FROM seen JOIN {_CORPUS_SHOWS} USING (view_name) JOIN {_asked(workloads.named('a1')[0])} USING (relation, col) GROUP BY 1, 2 HAVING count(DISTINCT view_name) > 1
) SELECT variable, views, count(*) AS n FROM cells GROUP BY 1, 2""")


def _rewritings(spark, sf_dir):
    """What reasoning says of rewritings and containment, beside the rows that bear it out: its own, missing ones, extra ones."""
    c, (q, views) = _cat(spark, sf_dir), workloads.named("a1")
    late = parse_rule("L(d.doc_id) :- documents d, d.doc_id > 200")
    wide = parse_rule("L(d.doc_id) :- documents d, d.doc_id > 100")
    best = equivalent_rewriting(q, views)
    asked = [("equivalent", "*".join(best), expansion(q, views, best), q)]
    asked += [("contained", "*".join(r), expansion(q, views, r), q) for r in contained_rewritings(q, views)]
    asked += [("narrow in wide", str(contained_in(late, wide)).lower(), late, wide), ("wide in narrow", str(contained_in(wide, late)).lower(), wide, late)]
    out = None
    for question, answer, mine, other in asked:
        names = [f"c{k}" for k in range(len(other.head))]
        side = lambda x, here, there: compile_query(c, x).toDF(*names).withColumns({"_here": F.lit(here), "_there": F.lit(there)})  # noqa: B023, E731
        rows = side(mine, 1, 0).unionByName(side(other, 0, 1)).groupBy(*names).agg(F.max("_here").alias("_here"), F.max("_there").alias("_there"))
        n = rows.agg(F.count_if(F.col("_here") == 1).alias("n_rows"), F.count_if(F.col("_here") == 0).alias("n_missing"), F.count_if(F.col("_there") == 0).alias("n_extra"))
        part = n.select(F.lit(question).alias("question"), F.lit(answer).alias("answer"), "n_rows", "n_missing", "n_extra")
        out = part if out is None else out.unionByName(part)
    return out


def _against(mine: str, other: str) -> str:
    return f"(SELECT count(*) FROM (SELECT DISTINCT * FROM {mine})) AS n_rows, (SELECT count(*) FROM (FROM {other} EXCEPT FROM {mine})) AS n_missing, (SELECT count(*) FROM (FROM {mine} EXCEPT FROM {other})) AS n_extra"


add("rewriting_report", _rewritings, f"""WITH full_ AS (SELECT d.doc_id, source, lang, quality FROM documents d JOIN labels l ON d.doc_id = l.doc_id), late AS (SELECT doc_id FROM documents WHERE doc_id > 200), wide AS (SELECT doc_id FROM documents WHERE doc_id > 100),
labelled AS (SELECT d.doc_id, source, lang, quality FROM documents d JOIN labels l ON d.doc_id = l.doc_id), joined AS (SELECT d.doc_id, source, lang, quality FROM (SELECT doc_id, source, lang FROM documents) d JOIN (SELECT doc_id, quality FROM labels) n ON n.doc_id = d.doc_id)
SELECT 'equivalent' AS question, CASE WHEN NOT EXISTS (FROM full_ EXCEPT FROM labelled) AND NOT EXISTS (FROM labelled EXCEPT FROM full_) THEN 'LangLabelled' END AS answer, {_against('labelled', 'full_')}
UNION ALL SELECT 'contained', CASE WHEN NOT EXISTS (FROM joined EXCEPT FROM full_) THEN 'AllDocs*DocNote' END, {_against('joined', 'full_')}
UNION ALL SELECT 'contained', CASE WHEN NOT EXISTS (FROM labelled EXCEPT FROM full_) THEN 'LangLabelled' END, {_against('labelled', 'full_')}
UNION ALL SELECT 'narrow in wide', (NOT EXISTS (FROM late EXCEPT FROM wide))::VARCHAR, {_against('late', 'wide')}
UNION ALL SELECT 'wide in narrow', (NOT EXISTS (FROM wide EXCEPT FROM late))::VARCHAR, {_against('wide', 'late')}""")


def _stable(spark, sf_dir):
    """A cited result has one fingerprint, however its rows lie; other rows have another."""
    df = compile_query(_cat(spark, sf_dir), workloads.named("q7")[0])
    one = sources.fingerprint(df).select("n_rows", F.col("fingerprint").alias("a"))
    two = sources.fingerprint(df.orderBy(F.desc("doc_id"))).select(F.col("fingerprint").alias("b"))
    less = sources.fingerprint(df.where("doc_id > 0")).select(F.col("n_rows").alias("fewer"), F.col("fingerprint").alias("c"))
    return one.crossJoin(two).crossJoin(less).select("n_rows", (F.col("a") == F.col("b")).alias("stable"), ((F.col("a") == F.col("c")) == (F.col("n_rows") == F.col("fewer"))).alias("telling"))


add("snapshot_fingerprint", _stable, "SELECT count(*) AS n_rows, true AS stable, true AS telling FROM documents WHERE lang = 'de'")
add("from_sql_query", lambda spark, d: compile_query(_cat(spark, d), from_sql("SELECT d.doc_id, l.quality FROM documents d JOIN labels l ON d.doc_id = l.doc_id WHERE d.lang = 'fr'")), f"SELECT d.doc_id, l.quality {_A1} WHERE d.lang = 'fr'")


def _sets_by_udf(spark, sf_dir):
    ann, e = workloads.run(_cat(spark, sf_dir), "a1", "semi_schema", Policy())
    return ann.select("doc_id", F.size(covering_sets_udf(e)("_valid0")).alias("n"))


add("op_udf", _sets_by_udf, f"SELECT d.doc_id, CASE WHEN d.doc_id > 100 THEN 3 ELSE 2 END AS n {_A1}")


def _sets_by_table(spark, sf_dir):
    ann, e = workloads.run(_cat(spark, sf_dir), "a1", "semi_schema", Policy())
    spark.udtf.register("covering_sets_of", covering_sets_table(e))
    ann.select("_valid0").distinct().createOrReplaceTempView("masks_in_use")
    return spark.sql("SELECT members, count(*) AS n FROM masks_in_use, LATERAL covering_sets_of(_valid0) GROUP BY members")


add("op_udtf", _sets_by_table, "SELECT * FROM (VALUES ('AllDocs*DocNote', 2::BIGINT), ('LangLabelled', 2), ('DocCard*DocNote*LateByLang', 1)) t(members, n)")

for _n, (_f, _sql) in OPS.items():
    add(_n, lambda spark, d, f=_f: f(lambda name: sources.read_table(spark, d, name)), _sql)


def _sweep(f, **more):
    return lambda spark, d: f(_cat(spark, d), **more)


def _points(points, fields):
    """Groups and covering sets of generated workloads, each row of the product read once."""

    def run(spark, sf_dir):
        c, rows = _cat(spark, sf_dir), []
        for value, q, views in points():
            e = A.prepare_semi_schema(c, views, q)
            s = staged(A.signatures(A.execute(c, e), e), "signatures")
            n = s.agg(F.count("*"), F.sum("n_tuples")).first()
            sets = A.aggregate(s, e) if "n_cs" in fields else []
            rows.append((value, n[0], n[1] or 0, *([len(sets)] if "n_cs" in fields else [])))
        return spark.createDataFrame(rows, "point long, n_groups long, n_t long" + (", n_cs long" if "n_cs" in fields else ""))

    return run


def _points_sql(points, fields) -> str:
    """The same by SQL over the generated views: masks from their conditions, covers element by element."""
    parts = []
    for value, q, views in points():
        body = ", ".join(f"{a.relation} {a.alias}" for a in q.atoms)
        cuts = " AND ".join(p.text() for p in q.where)
        maps = sorted(views, key=lambda v: v.name)
        flags = [" AND ".join(f"{p.left} {p.op} {p.right}" for p in v.query.where) or "true" for v in maps]
        mask = " + ".join(f"CASE WHEN {f} THEN {1 << k}::BIGINT ELSE 0 END" for k, f in enumerate(flags))
        if "n_cs" in fields:
            shown = [(v.name, sum(1 << i for i, x in enumerate(q.head) if x in v.query.head)) for v in maps]
            base = covering_sets_sql(f"SELECT {mask} AS valid FROM {body} WHERE {cuts}", shown, len(q.head))
            parts.append(f"SELECT * FROM ({base} SELECT {value} AS point, (SELECT count(*) FROM masks) AS n_groups, (SELECT count(*) FROM base) AS n_t, (SELECT count(DISTINCT c) FROM least) AS n_cs)")
        else:
            parts.append(f"SELECT {value} AS point, count(DISTINCT {mask}) AS n_groups, count(*) AS n_t FROM {body} WHERE {cuts}")
    return " UNION ALL ".join(parts)


_Q4 = workloads.gen_query(10_000)
#: Generated workloads by parameter: views 5 to 40, predicates 0 to 50, rows 100 to a million, parameters 0 to 30.
_BY_VIEWS = lambda: [(n, _Q4, workloads.gen_views(_Q4, n)) for n in range(5, 41, 5)]
_BY_PREDS = lambda: [(n, _Q4, workloads.gen_views(_Q4, 15, n_preds=n)) for n in range(0, 51, 10)]
_BY_ROWS = lambda: [(n, q, workloads.gen_views(q, 15, 8, 8)) for n in (100, 1_000, 10_000, 100_000, 1_000_000) for q in [workloads.gen_query(n)]]
_BY_LAMBDA = lambda: [(n, _Q4, workloads.gen_views(_Q4, 15, n)) for n in range(0, 31, 10)]
for _n, _p, _f in (("e1_nv", _BY_VIEWS, ("n_cs",)), ("e2_np", _BY_PREDS, ("n_cs",)), ("e3_nt", _BY_ROWS, ("n_cs",)), ("e_lambda", _BY_LAMBDA, ("n_cs",))):
    add(_n, _points(_p, _f), _points_sql(_p, _f))


def _many_sets(spark, sf_dir):
    """Citations of thousands of covering sets: each member is rendered once."""
    c, views = _cat(spark, sf_dir), workloads.gen_views(_Q4, 35)
    ann, e = A.semi_schema(c, views, _Q4)
    return G.cite(c, ann, e).select("set_id", F.explode("citation").alias("field", "values")).select("set_id", F.explode("values").alias("value"))


def _many_sets_sql() -> str:
    views = sorted(workloads.gen_views(_Q4, 35), key=lambda v: v.name)
    shown = [(v.name, sum(1 << i for i, x in enumerate(_Q4.head) if x in v.query.head)) for v in views]
    body, cuts = ", ".join(f"{a.relation} {a.alias}" for a in _Q4.atoms), " AND ".join(p.text() for p in _Q4.where)
    cited = ", ".join(f"({k}, {v.citations[0].query.where[0].right})" for k, v in enumerate(views))
    return f"""{covering_sets_sql(f"SELECT {(1 << len(views)) - 1}::BIGINT AS valid FROM {body} WHERE {cuts}", shown, len(_Q4.head))},
cited(bit, nation) AS (VALUES {cited})
SELECT DISTINCT one AS set_id, n_name AS value FROM texts JOIN cited ON (texts.c >> cited.bit) & 1 = 1 JOIN nation ON n_nationkey = nation"""


add("cite_many_sets", _many_sets, _many_sets_sql())

#: Times by step; policies side by side.  Rows only: clocks have no oracle.
_BOTH = (Policy.full(), Policy.minimal())
add("t_views", _sweep(X.vary_views, counts=(5, 20, 35), policy=_BOTH, cite=True))
add("t_predicates", _sweep(X.vary_predicates, counts=(0, 30, 50), policy=_BOTH, cite=True))
add("t_rows", _sweep(X.vary_tuples, counts=(100, 10_000, 1_000_000), policy=_BOTH))
add("t_realistic", lambda spark, d: X.report(_cat(spark, d)))
add("t_ratios", lambda spark, d: X.ratios(X.report(_cat(spark, d), cite=False)))
add("t_policies_p1", lambda spark, d: X.compare_policies(_cat(spark, d), "p1"))


def _sizes_of_report(spark, sf_dir):
    """Sets and tuples of the realistic queries under each approach; the by-schema one may find fewer sets."""
    c, rows = _cat(spark, sf_dir), []
    for n in (*workloads.CATALOG, *workloads.ORDERS):
        q, views = workloads.named(n)
        for approach in ("tuple_level", "semi_schema"):
            extra = {"annotated": offline(spark, sf_dir, n)} if approach == "tuple_level" else {}
            ann, e = getattr(A, approach)(c, views, q, **extra)
            one = ann.select(F.explode(F.split("sets", r"\|")).alias("s")).agg(F.count_distinct("s").alias("n_cs"))
            rows.append(one.select(F.lit(n).alias("query"), F.lit(approach).alias("approach"), "n_cs"))
    out = rows[0]
    for r in rows[1:]:
        out = out.unionByName(r)
    return out


add("t_realistic_sizes", _sizes_of_report, " UNION ALL ".join(f"SELECT '{n}' AS query, '{a}' AS approach, count(DISTINCT s) AS n_cs FROM (SELECT unnest(string_split(sets, '|')) AS s FROM ({sql}))" for n, sql in _WORK.items() for a in ("tuple_level", "semi_schema")))


def _matrix(spark, sf_dir):
    return X.policy_matrix(_cat(spark, sf_dir), "q4")


_MATRIX_SETS = " UNION ALL ".join(
    f"SELECT '{alt}' AS alt, '{agg}' AS agg, '{level}' AS level, {n} AS sets"
    for alt, agg, level, n in (
        ("union", "union", "sets", "(SELECT 1 + count(DISTINCT p_type) FROM part)"), ("union", "union", "mappings", "(SELECT 1 + count(DISTINCT p_type) FROM part)"),
        ("union", "intersection", "sets", "(SELECT CASE WHEN count(DISTINCT p_type) > 1 THEN 1 ELSE 2 END FROM part)"), ("union", "intersection", "mappings", "(SELECT CASE WHEN count(DISTINCT p_type) > 1 THEN 1 ELSE 2 END FROM part)"),
        ("min", "union", "sets", "1::BIGINT"), ("min", "union", "mappings", "1::BIGINT"), ("min", "intersection", "sets", "1::BIGINT"), ("min", "intersection", "mappings", "1::BIGINT"),
    )
)
add("policy_matrix_q4", _matrix, f"""WITH s AS ({_MATRIX_SETS}), d AS (SELECT unnest(['union', 'intersection', 'min']) AS deriv), j AS (SELECT unnest(['join', 'union']) AS joint),
t AS (SELECT count(*) AS tuples FROM (SELECT DISTINCT p_partkey, p_name FROM part))
SELECT alt, deriv, agg, level, joint, sets::BIGINT AS sets, sets::BIGINT AS cited, tuples, CASE WHEN alt = 'min' THEN tuples ELSE 2 * tuples END AS tuple_sets FROM s, d, j, t""")


def _delta(spark, sf_dir):
    """Vectors kept as rows and views arrive: new rows alone, one new view's bit alone."""
    c, views = _cat(spark, sf_dir), workloads.corpus_views()
    first = c.replaced(documents=c.table("documents").where("doc_id % 3 <> 0"))
    old = A.annotate(first.table("documents"), A.vector_bits(first, views)["documents"])
    new = A.annotate_delta(c, views, "documents", rows=c.table("documents").where("doc_id % 3 = 0"))
    more = workloads.view("German(d.doc_id) :- documents d, d.lang = 'de'")
    df = A.annotate_delta(c, views, "documents", view=more, stored=old.unionByName(new))
    entries = A.vector_bits(c, [*views, more])["documents"]
    names = [F.when(F.getbit(F.col(f"_vv{k // A.WORD}"), F.lit(k % A.WORD)) == 1, F.lit(x[0])) for k, x in enumerate(entries)]
    return df.select("doc_id", F.array_join(F.array_sort(F.array_distinct(F.array_compact(F.array(*names)))), ",").alias("views"))


add("view_vector_delta", _delta, "SELECT doc_id, 'AllDocs,DocCard' || CASE WHEN lang = 'de' THEN ',German' ELSE '' END || ',LangLabelled' || CASE WHEN doc_id > 100 THEN ',LateByLang' ELSE '' END AS views FROM documents")
add("approx_instances", lambda spark, d: metrics.approx_instances(_cat(spark, d), workloads.corpus_views()))


def _profile(spark, sf_dir):
    c = _cat(spark, sf_dir)
    ann, e = workloads.run(c, "a1", "semi_schema", Policy())
    return metrics.size_profile(G.cite(c, ann, e))


add("citation_size_profile", _profile)
