"""Relational operators around citations, each with the SQL that means the same.

``op`` registers a query: a name, its DataFrame form and its SQL.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

OPS: dict[str, tuple[Callable, str]] = {}


def op(name: str, sql: str):
    def add(f):
        OPS[name] = (f, sql)
        return f

    return add


def join_band(left: DataFrame, right: DataFrame, a: str, b: str, width: int) -> DataFrame:
    """Rows with |a - b| <= width: equal or neighbouring cells join by equality."""
    cells = right.withColumn("_cell", F.explode(F.array(*[F.floor(F.col(b) / width) + k for k in (-1, 0, 1)])))
    mine = left.withColumn("_cell", F.floor(F.col(a) / width))
    return mine.join(cells, "_cell").where(F.abs(F.col(a) - F.col(b)) <= width).drop("_cell")


def asof(log: DataFrame, versions: DataFrame, by: str, ts: str, value: str) -> DataFrame:
    """The version in force when each row of the log was made: one pass over the union."""
    both = log.select(by, ts, F.lit(None).cast(versions.schema[value].dataType).alias(value), F.lit(1).alias("_log"), *[c for c in log.columns if c not in (by, ts)])
    both = both.unionByName(versions.select(by, ts, value, F.lit(0).alias("_log")), allowMissingColumns=True)
    w = Window.partitionBy(by).orderBy(ts, "_log").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(w)).where("_log = 1").drop("_log")


def interval_join(points: DataFrame, spans: DataFrame, at: str, start: str, end: str, width: int) -> DataFrame:
    """Points inside spans, joined by cells of the span's length."""
    cells = spans.withColumn("_cell", F.explode(F.sequence(F.floor(F.col(start) / width), F.floor(F.col(end) / width))))
    return points.withColumn("_cell", F.floor(F.col(at) / width)).join(cells, "_cell").where((F.col(at) >= F.col(start)) & (F.col(at) < F.col(end))).drop("_cell")


def salted_counts(df: DataFrame, key: str, salts: int = 16) -> DataFrame:
    """Counts by a key that may be skewed, in two steps."""
    part = df.withColumn("_salt", F.pmod(F.xxhash64(*df.columns), F.lit(salts))).groupBy(key, "_salt").agg(F.count("*").alias("n"))
    return part.groupBy(key).agg(F.sum("n").alias("n"))


@op("op_scan_prune", "SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice > 400000")
def _(t):
    return t("orders").select("o_orderkey", "o_totalprice").where("o_totalprice > 400000")


@op("op_filter_and", "SELECT p_partkey, p_size FROM part WHERE p_size BETWEEN 10 AND 20 AND p_type <> 'PROMO'")
def _(t):
    return t("part").where(F.col("p_size").between(10, 20) & (F.col("p_type") != "PROMO")).select("p_partkey", "p_size")


@op("op_filter_opaque", "SELECT doc_id, lang FROM documents WHERE (lang IN ('de', 'fr') OR doc_id < 10) AND NOT source LIKE 'src1%'")
def _(t):
    return t("documents").where((F.col("lang").isin("de", "fr") | (F.col("doc_id") < 10)) & ~F.col("source").like("src1%")).select("doc_id", "lang")


@op("op_project_distinct", "SELECT DISTINCT p_brand, p_type FROM part")
def _(t):
    return t("part").select("p_brand", "p_type").distinct()


@op("op_flag_nullsafe", "SELECT d.doc_id, coalesce(l.toxic = 1, false) AS is_toxic, l.toxic IS NOT DISTINCT FROM NULL AS is_open FROM documents d LEFT JOIN labels l USING (doc_id)")
def _(t):
    j = t("documents").select("doc_id").join(t("labels"), "doc_id", "left")
    return j.select("doc_id", F.coalesce(F.col("toxic") == 1, F.lit(False)).alias("is_toxic"), F.col("toxic").eqNullSafe(F.lit(None).cast("int")).alias("is_open"))


_INNER = "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey"


def _inner(t, hint):
    return t("orders").join(t("customer").hint(hint), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_mktsegment")


@op("op_join_inner_merge", _INNER)
def _(t):
    return _inner(t, "merge")


@op("op_join_shuffle_hash", _INNER)
def _(t):
    return _inner(t, "shuffle_hash")


@op("op_join_broadcast", "SELECT s_suppkey, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey")
def _(t):
    return t("supplier").join(F.broadcast(t("nation")), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_name")


@op("op_join_theta", "SELECT n_nationkey, s_suppkey FROM nation JOIN supplier ON n_nationkey > s_nationkey AND s_suppkey < 20")
def _(t):
    return t("nation").join(F.broadcast(t("supplier").where("s_suppkey < 20")), F.col("n_nationkey") > F.col("s_nationkey")).select("n_nationkey", "s_suppkey")


@op("op_join_band", "SELECT d.doc_id, p.p_partkey FROM documents d JOIN part p ON abs(d.n_chars - p.p_partkey * 10) <= 3")
def _(t):
    return join_band(t("documents").select("doc_id", "n_chars"), t("part").select("p_partkey", (F.col("p_partkey") * 10).alias("at")), "n_chars", "at", 3).select("doc_id", "p_partkey")


@op("op_join_cross", "SELECT r_name, n_name FROM region, nation")
def _(t):
    return t("region").select("r_name").crossJoin(t("nation").select("n_name"))


@op("op_join_semi", "SELECT doc_id FROM documents d WHERE EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id)")
def _(t):
    return t("documents").select("doc_id").join(t("labels"), "doc_id", "left_semi")


@op("op_join_anti", "SELECT doc_id FROM documents d WHERE NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id)")
def _(t):
    return t("documents").select("doc_id").join(t("labels"), "doc_id", "left_anti")


@op("op_join_left", "SELECT c_custkey, count(event_id) AS n FROM customer LEFT JOIN events ON user_id = c_custkey GROUP BY c_custkey")
def _(t):
    return t("customer").join(t("events"), F.col("user_id") == F.col("c_custkey"), "left").groupBy("c_custkey").agg(F.count("event_id").alias("n"))


@op("op_join_full", "SELECT coalesce(a.k, b.k) AS k, a.n AS n_customers, b.n AS n_suppliers FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY 1) b ON a.k = b.k")
def _(t):
    a = t("customer").groupBy(F.col("c_nationkey").alias("k")).agg(F.count("*").alias("n_customers"))
    return a.join(t("supplier").groupBy(F.col("s_nationkey").alias("k")).agg(F.count("*").alias("n_suppliers")), "k", "full").select("k", "n_customers", "n_suppliers")


@op("op_join_self", "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey")
def _(t):
    a, b = t("supplier").alias("a"), t("supplier").alias("b")
    return a.join(b, (F.col("a.s_nationkey") == F.col("b.s_nationkey")) & (F.col("a.s_suppkey") < F.col("b.s_suppkey"))).select(F.col("a.s_suppkey").alias("a"), F.col("b.s_suppkey").alias("b"))


@op("op_join_asof", "SELECT event_id, o_orderkey AS version FROM (SELECT event_id, user_id, ts FROM events) e ASOF LEFT JOIN (SELECT o_custkey, o_orderdate, max(o_orderkey) AS o_orderkey FROM orders GROUP BY ALL) o ON e.user_id = o.o_custkey AND e.ts >= o.o_orderdate")
def _(t):
    versions = t("orders").groupBy(F.col("o_custkey").alias("user_id"), F.col("o_orderdate").cast(t("events").schema["ts"].dataType).alias("ts")).agg(F.max("o_orderkey").alias("version"))
    return asof(t("events").select("user_id", "ts", "event_id"), versions, "user_id", "ts", "version").select("event_id", "version")


@op("op_join_interval", "SELECT doc_id, p_partkey FROM documents JOIN part ON n_chars >= p_partkey * 20 AND n_chars < p_partkey * 20 + p_size")
def _(t):
    spans = t("part").select("p_partkey", (F.col("p_partkey") * 20).alias("a"), (F.col("p_partkey") * 20 + F.col("p_size")).alias("b"))
    return interval_join(t("documents").select("doc_id", "n_chars"), spans, "n_chars", "a", "b", 50).select("doc_id", "p_partkey")


@op("op_agg_hash", "SELECT l_returnflag, count(*) AS n, sum(l_quantity) AS quantity, min(l_shipdate)::VARCHAR[:10] AS first, max(l_linenumber) AS last_line FROM lineitem GROUP BY 1".replace("min(l_shipdate)::VARCHAR[:10]", "strftime(min(l_shipdate), '%Y-%m-%d')"))
def _(t):
    return t("lineitem").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"), F.date_format(F.min("l_shipdate"), "yyyy-MM-dd").alias("first"), F.max("l_linenumber").alias("last_line"))


@op("op_agg_bits", "SELECT p_brand, bit_and(p_size) AS every, bit_or(p_size) AS some, bit_xor(p_size) AS odd FROM part GROUP BY 1")
def _(t):
    return t("part").groupBy("p_brand").agg(F.bit_and("p_size").alias("every"), F.bit_or("p_size").alias("some"), F.bit_xor("p_size").alias("odd"))


@op("op_agg_distinct", "SELECT p_brand, count(DISTINCT p_size) AS sizes, count(DISTINCT p_type) AS types FROM part GROUP BY 1")
def _(t):
    return t("part").groupBy("p_brand").agg(F.countDistinct("p_size").alias("sizes"), F.countDistinct("p_type").alias("types"))


@op("op_agg_grouping_sets", "SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_brand), (p_type), ())")
def _(t):
    return t("part").groupingSets([[F.col("p_brand")], [F.col("p_type")], []], F.col("p_brand"), F.col("p_type")).agg(F.count("*").alias("n"))


@op("op_agg_rollup", "SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY ROLLUP (p_brand, p_type)")
def _(t):
    return t("part").rollup("p_brand", "p_type").agg(F.count("*").alias("n"))


@op("op_agg_cube", "SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY CUBE (p_brand, p_type)")
def _(t):
    return t("part").cube("p_brand", "p_type").agg(F.count("*").alias("n"))


@op("op_agg_pivot", "SELECT source, count(*) FILTER (lang = 'de') AS de, count(*) FILTER (lang = 'en') AS en FROM documents GROUP BY 1")
def _(t):
    return t("documents").groupBy("source").pivot("lang", ["de", "en"]).count().na.fill(0)


@op("op_agg_having", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) > 12")
def _(t):
    return t("orders").groupBy("o_custkey").agg(F.count("*").alias("n")).where("n > 12")


@op("op_agg_salted", "SELECT source, count(*) AS n FROM documents GROUP BY 1")
def _(t):
    return salted_counts(t("documents").select("source", "doc_id"), "source")


@op("op_win_rank", "SELECT p_partkey, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, ntile(4) OVER w AS nt FROM part WINDOW w AS (PARTITION BY p_type ORDER BY p_size, p_partkey), v AS (PARTITION BY p_type ORDER BY p_size)")
def _(t):
    w, v = Window.partitionBy("p_type").orderBy("p_size", "p_partkey"), Window.partitionBy("p_type").orderBy("p_size")
    return t("part").select("p_partkey", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("nt"))


@op("op_win_lag_lead", "SELECT o_orderkey, lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after, first_value(o_orderkey) OVER w AS first FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def _(t):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return t("orders").select("o_orderkey", F.lag("o_orderkey").over(w).alias("before"), F.lead("o_orderkey").over(w).alias("after"), F.first("o_orderkey").over(w).alias("first"))


@op("op_win_running", "SELECT l_orderkey, l_linenumber, l_partkey, sum(l_quantity) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice ROWS UNBOUNDED PRECEDING) AS so_far FROM lineitem")
def _(t):
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice").rowsBetween(Window.unboundedPreceding, 0)
    return t("lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.sum("l_quantity").over(w).alias("so_far"))


@op("op_win_moving_range", "SELECT p_partkey, count(*) OVER (PARTITION BY p_type ORDER BY p_size RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS near FROM part")
def _(t):
    return t("part").select("p_partkey", F.count("*").over(Window.partitionBy("p_type").orderBy("p_size").rangeBetween(-2, 2)).alias("near"))


@op("op_win_share", "SELECT source, lang, n, round(n / sum(n) OVER (PARTITION BY source), 6) AS share FROM (SELECT source, lang, count(*) AS n FROM documents GROUP BY 1, 2)")
def _(t):
    c = t("documents").groupBy("source", "lang").agg(F.count("*").alias("n"))
    return c.withColumn("share", F.round(F.col("n") / F.sum("n").over(Window.partitionBy("source")), 6))


@op("op_topk", "SELECT p_partkey, p_size FROM part ORDER BY p_size DESC, p_partkey LIMIT 10")
def _(t):
    return t("part").select("p_partkey", "p_size").orderBy(F.desc("p_size"), "p_partkey").limit(10)


@op("op_topk_group", "SELECT p_type, p_partkey FROM part QUALIFY row_number() OVER (PARTITION BY p_type ORDER BY p_size DESC, p_partkey) <= 3")
def _(t):
    w = Window.partitionBy("p_type").orderBy(F.desc("p_size"), "p_partkey")
    return t("part").withColumn("k", F.row_number().over(w)).where("k <= 3").select("p_type", "p_partkey")


@op("op_sort_limit", "SELECT c_custkey FROM customer ORDER BY c_name LIMIT 7 OFFSET 5")
def _(t):
    return t("customer").orderBy("c_name").select("c_custkey").offset(5).limit(7)


@op("op_union", "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier")
def _(t):
    return t("customer").select(F.col("c_nationkey").alias("k")).unionByName(t("supplier").select(F.col("s_nationkey").alias("k"))).distinct()


@op("op_intersect", "SELECT l_partkey AS k FROM lineitem WHERE l_returnflag = 'R' INTERSECT SELECT l_partkey FROM lineitem WHERE l_returnflag = 'A'")
def _(t):
    f = lambda x: t("lineitem").where(F.col("l_returnflag") == x).select(F.col("l_partkey").alias("k"))
    return f("R").intersect(f("A"))


@op("op_except", "SELECT c_custkey AS k FROM customer EXCEPT SELECT o_custkey FROM orders")
def _(t):
    return t("customer").select(F.col("c_custkey").alias("k")).subtract(t("orders").select(F.col("o_custkey").alias("k")))


@op("op_str", "SELECT p_partkey, upper(p_name) AS up, substr(p_name, 2, 3) AS part, length(p_name) AS n, replace(p_brand, 'B', 'b') AS brand, concat_ws('-', p_type, p_brand) AS both, levenshtein(p_type, p_brand) AS far FROM part")
def _(t):
    return t("part").select("p_partkey", F.upper("p_name").alias("up"), F.substring("p_name", 2, 3).alias("part"), F.length("p_name").alias("n"), F.replace("p_brand", F.lit("B"), F.lit("b")).alias("brand"), F.concat_ws("-", "p_type", "p_brand").alias("both"), F.levenshtein("p_type", "p_brand").alias("far"))


@op("op_date", "SELECT o_orderkey, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS first, strftime(o_orderdate + INTERVAL 30 DAY, '%Y-%m-%d') AS due, date_diff('day', DATE '1995-01-01', o_orderdate::DATE)::INT AS days FROM orders")
def _(t):
    d = F.col("o_orderdate")
    return t("orders").select("o_orderkey", F.year(d).alias("y"), F.month(d).alias("m"), F.date_format(F.date_trunc("month", d), "yyyy-MM-dd").alias("first"), F.date_format(d + F.expr("INTERVAL 30 DAYS"), "yyyy-MM-dd").alias("due"), F.datediff(F.to_date(d), F.lit("1995-01-01").cast("date")).alias("days"))


@op("op_math", "SELECT p_partkey, abs(p_size - 25) AS away, floor(p_retailprice)::BIGINT AS low, ceil(p_retailprice)::BIGINT AS high, round(sqrt(p_size), 6) AS root, greatest(p_size, 10) AS most, p_size % 7 AS rest FROM part")
def _(t):
    s, r = F.col("p_size"), F.col("p_retailprice")
    return t("part").select("p_partkey", F.abs(s - 25).alias("away"), F.floor(r).alias("low"), F.ceil(r).alias("high"), F.round(F.sqrt(s), 6).alias("root"), F.greatest(s, F.lit(10)).alias("most"), F.pmod(s, F.lit(7)).alias("rest"))


@op("op_array", "SELECT source, array_to_string(list_sort(list_distinct(list(lang))), ',') AS langs, len(list_distinct(list(lang)))::INT AS n FROM documents GROUP BY 1")
def _(t):
    a = F.array_sort(F.collect_set("lang"))
    return t("documents").groupBy("source").agg(F.array_join(a, ",").alias("langs"), F.size(a).alias("n"))


@op("op_map", "SELECT source, coalesce(sum(n) FILTER (lang = 'de'), 0)::BIGINT AS de, count(*)::INT AS kinds FROM (SELECT source, lang, count(*) AS n FROM documents GROUP BY 1, 2) GROUP BY 1")
def _(t):
    c = t("documents").groupBy("source", "lang").agg(F.count("*").alias("n"))
    m = c.groupBy("source").agg(F.map_from_entries(F.collect_list(F.struct("lang", "n"))).alias("m"))
    return m.select("source", F.coalesce(F.try_element_at("m", F.lit("de")), F.lit(0)).alias("de"), F.size(F.map_keys("m")).alias("kinds"))


@op("op_json", "SELECT event_id, json_array_length(json_keys(props))::INT AS n FROM events")
def _(t):
    return t("events").select("event_id", F.size(F.json_object_keys("props")).alias("n"))


@op("op_hash_rows", "SELECT count(*) AS n, count(DISTINCT doc_id) AS ids FROM documents")
def _(t):
    d = t("documents").select("doc_id", F.xxhash64("doc_id", "source").alias("h"))
    return d.agg(F.count("*").alias("n"), F.countDistinct("h").alias("ids"))


@op("st_tumbling", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, count(*) AS n FROM events GROUP BY 1")
def _(t):
    return t("events").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "n")


@op("st_sessions", "SELECT user_id, count(*) AS sessions FROM (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS p FROM events) WHERE p IS NULL OR ts - p >= INTERVAL 1 DAY GROUP BY 1")
def _(t):
    return t("events").groupBy("user_id", F.session_window("ts", "1 day")).agg(F.count("*").alias("n")).groupBy("user_id").agg(F.count("*").alias("sessions"))
