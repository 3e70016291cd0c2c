"""Citations from covering sets: snippets, objects, merged objects, texts.

A citation query runs once for all instances in use, as a join with their
parameter values; nothing runs before tuples were selected.  What a mapping
cites is rendered once; covering sets are a small table of (set, member) that
joins it, so neither the plan nor the citation queries grow with their number.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import CitationView
from ..plans.compile import column, joined
from ..plans.covering import bits
from ..staging import staged
from .approaches import Prepared, aggregate, all_instances, reasoned

#: Up to so many instances, those of a view are sent to all rows of a citation query without parameters.
SMALL = 100_000


def snippets(catalog, view: CitationView, instances: DataFrame | None, distinct: bool = True) -> DataFrame:
    """(view, instance, field, value) of the instances in use, for every citation query.

    ``instances`` has a column for each parameter; None means all there are.
    Whoever collects sets of values may go without ``distinct``.
    """
    out = None
    for c in view.citations:
        names = [p.name for _, p in c.params]
        df = joined(catalog, c.query, {*c.query.head, *(a for a, _ in c.params)})
        df = df.select(*[column(v).cast("string").alias(f"_f{k}") for k, v in enumerate(c.query.head)], *[column(a).alias(f"_p_{p.name}") for a, p in c.params])
        label = F.concat_ws(",", *[F.col(p.name).cast("string") for p in view.params]) if view.params else F.lit("")
        if instances is not None:
            if names:
                on = [df[f"_p_{n}"] == instances[n] for n in names]
                df = df.join(instances, on)
            elif view.params:  # the same snippets for every instance
                few = instances.limit(SMALL + 1).count() <= SMALL
                df = df.crossJoin(F.broadcast(instances) if few else instances)
        else:
            df = df.select(*[f"_f{k}" for k in range(len(c.fields))], *[F.col(f"_p_{n}").alias(n) for n in names])
            label = F.concat_ws(",", *[F.col(n).cast("string") for n in names]) if names else F.lit("")
        pairs = F.explode(F.array(*[F.struct(F.lit(f).alias("field"), F.col(f"_f{k}").alias("value")) for k, f in enumerate(c.fields)]))
        part = df.select(F.lit(view.name).alias("view"), label.alias("instance"), pairs.alias("_x")).select("view", "instance", "_x.field", "_x.value").where("value is not null")
        out = part if out is None else out.unionByName(part)
    if out is not None and distinct:
        out = out.distinct()
    if out is None:
        out = catalog.spark.createDataFrame([], "view string, instance string, field string, value string")
    return out


def snippets_one_by_one(catalog, view: CitationView, instances: DataFrame) -> DataFrame:
    """The same with a run for each instance, for comparison."""
    out = None
    for r in instances.toLocalIterator():
        part = snippets(catalog, view, catalog.spark.createDataFrame([tuple(r)], instances.schema))
        out = part if out is None else out.unionByName(part)
    return out if out is not None else snippets(catalog, view, instances)


def member_snippets(catalog, ann: DataFrame, e: Prepared, used) -> DataFrame:
    """(bit, member, instance, field, value): what each mapping in use cites.

    Instances of all mappings are gathered in one pass over the tuples; then
    every citation query runs once.
    """
    used = sorted(used)
    params = staged(all_instances(ann, e, used), "instances") if any(e.mappings[k].view.params for k in used) else None
    out = None
    for k in used:
        m = e.mappings[k]
        mine = None
        if m.view.params:
            mine = params.where(F.col("member") == k).select(*[F.col(f"_l_{v.name}").alias(p.name) for v, p in zip(m.lambdas, m.view.params)])
        part = _by_function(m.view, snippets(catalog, m.view, mine, distinct=False)).select(F.lit(k).alias("bit"), F.lit(m.name).alias("member"), "instance", "field", "value")
        out = part if out is None else out.unionByName(part)
    return out.distinct() if out is not None else catalog.spark.createDataFrame([], "bit int, member string, instance string, field string, value string")


def _by_function(view: CitationView, rows: DataFrame) -> DataFrame:
    """The snippets after the view's citation function, which sees one instance's object at a time."""
    if view.function is None:
        return rows
    fields = rows.groupBy("instance", "field").agg(F.array_sort(F.collect_set("value")).alias("values"))
    objects = fields.groupBy("instance").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("field", "values")))).alias("object"))
    made = objects.select("instance", F.explode(view.function(F.col("object"))).alias("field", "values"))
    return made.select("instance", "field", F.explode("values").alias("value"))


def set_members(catalog, e: Prepared, sets: list[int]) -> DataFrame:
    """(set_id, bit): the members of every covering set."""
    return catalog.spark.createDataFrame([(e.text(c), k) for c in sets for k in bits(c)], "set_id string, bit int")


def set_snippets(catalog, ann: DataFrame, e: Prepared, sets: list[int]) -> DataFrame:
    """(set_id, member, instance, field, value): what each covering set cites, in long form."""
    cited = member_snippets(catalog, ann, e, {k for c in sets for k in bits(c)})
    return cited.join(F.broadcast(set_members(catalog, e, sets)), "bit").select("set_id", "member", "instance", "field", "value")


def _lists(e: Prepared) -> list[str]:
    """Fields that are lists whatever they hold."""
    return sorted({f for m in e.mappings for f in m.view.lists})


def _scalars(entries, lists: list[str]):
    """Names of the fields that all members agree on and that no view calls a list."""
    kept = F.filter(entries, lambda x: (F.size(x["value"]) == 1) & ~x["key"].isin(*lists) if lists else F.size(x["value"]) == 1)
    return F.transform(kept, lambda x: x["key"])


def _cut(values, most: int | None):
    return values if most is None else F.slice(values, 1, most)


def joint_join(rows: DataFrame) -> DataFrame:
    """One object for each set, from its snippets: values of a field united over its members."""
    merged = rows.groupBy("set_id", "field").agg(F.array_sort(F.collect_set("value")).alias("values"))
    return merged.groupBy("set_id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("field", "values")))).alias("citation"))


def joint_union(rows: DataFrame) -> DataFrame:
    """The members' objects side by side, one for each instance."""
    merged = rows.groupBy("set_id", "member", "instance", "field").agg(F.array_sort(F.collect_set("value")).alias("values"))
    each = merged.groupBy("set_id", "member", "instance").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("field", "values")))).alias("object"))
    return each.groupBy("set_id").agg(F.array_sort(F.collect_set(F.to_json("object"))).alias("citation"))


def _first_values(cited: DataFrame, by: list[str], most: int | None) -> DataFrame:
    """(by, field, values, n): the values of a field in order, at most ``most``, and how many there are.

    With a cut, a window keeps the first ones before anything is collected.
    """
    rows = cited.select(*by, "field", "value").distinct()
    if most is not None:
        w = Window.partitionBy(*by, "field")
        rows = rows.withColumn("_k", F.row_number().over(w.orderBy("value"))).withColumn("_n", F.count("*").over(w)).where(F.col("_k") <= most)
        return rows.groupBy(*by, "field").agg(F.array_sort(F.collect_list("value")).alias("values"), F.max("_n").alias("n"))
    return rows.groupBy(*by, "field").agg(F.array_sort(F.collect_list("value")).alias("values"), F.count("*").alias("n"))


def generate(catalog, ann: DataFrame, e: Prepared, sets: list[int]) -> DataFrame:
    """(set_id, citation, scalars, more): one row for each covering set.

    Values are collected once for each member, and sets unite the members'
    lists; ``more`` says that ``Policy.max_contributors`` cut some field.  A
    citation is an object (a map from field to values) or, for policies that
    keep members side by side, an array of objects in JSON.
    """
    most, lists = e.policy.max_contributors, _lists(e)
    cited = member_snippets(catalog, ann, e, {k for c in sets for k in bits(c)})
    members = F.broadcast(set_members(catalog, e, sets))
    if e.policy.joint == "join":
        fields = _first_values(cited, ["bit"], most)
        of_sets = members.join(fields, "bit").groupBy("set_id", "field").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("values")))).alias("all"), F.max(F.col("n") > F.size("values")).alias("cut"))
        united = of_sets.select("set_id", "field", _cut(F.col("all"), most).alias("values"), (F.col("cut") | (F.size("all") > F.size(_cut(F.col("all"), most)))).alias("more"))
        out = united.groupBy("set_id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("field", "values")))).alias("citation"), F.bool_or("more").alias("more"))
        return out.select("set_id", "citation", _scalars(F.map_entries("citation"), lists).alias("scalars"), "more")
    fields = _first_values(cited, ["bit", "instance"], most)
    objects = fields.groupBy("bit", "instance").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("field", "values")))).alias("object"), F.bool_or(F.col("n") > F.size("values")).alias("more"))
    texts = objects.select("bit", _json(F.col("object"), _scalars(F.map_entries("object"), lists)).alias("text"), "more")
    each = texts.groupBy("bit").agg(F.array_sort(F.collect_set("text")).alias("texts"), F.bool_or("more").alias("more"))
    out = members.join(each, "bit").groupBy("set_id").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("texts")))).alias("citation"), F.bool_or("more").alias("more"))
    return out.select("set_id", "citation", F.array().cast("array<string>").alias("scalars"), "more")


def cite(catalog, ann: DataFrame, e: Prepared, where=None, keys: DataFrame | None = None) -> DataFrame:
    """Citations of the selected tuples: the query runs once, then only what it left is read.

    ``ann`` are rows of ``tuple_level`` or ``semi_schema``.
    """
    from .approaches import select_tuples

    part = select_tuples(ann, where, keys)
    # Masks stand for sets: a row of thousands of sets stays some bytes wide.
    part = staged(part.select(*[c for c in part.columns if c.startswith("_l_")], *e.words), "selected")
    return generate(catalog, part, e, aggregate(part, e))


def cite_schema_level(catalog, e: Prepared, sets: list[int]) -> DataFrame:
    """Citations of the whole result under the by-schema approach."""
    from .approaches import schema_level_instances

    rows = staged(schema_level_instances(catalog, e, sets).distinct(), "parameters")
    return generate(catalog, rows, e, sets)


def merge_citations(citations: DataFrame, most: int | None = None) -> DataFrame:
    """All citation objects as one, field by field, each with at most ``most`` values."""
    entries = citations.select(F.explode("citation").alias("field", "values")).select("field", F.explode("values").alias("value"))
    fields = _first_values(entries, [], most)
    return fields.agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("field", "values")))).alias("citation"))


def capped(rows: DataFrame, n: int) -> DataFrame:
    """At most ``n`` values of a field, in order, and how many more there are."""
    w = Window.partitionBy("set_id", "field")
    ranked = rows.select("set_id", "field", "value").distinct().withColumn("k", F.row_number().over(w.orderBy("value"))).withColumn("all", F.count("*").over(w))
    return ranked.where(F.col("k") <= n).groupBy("set_id", "field").agg(F.array_sort(F.collect_list("value")).alias("values"), (F.max("all") - F.count("*")).alias("more"))


def cite_tuples(catalog, ann: DataFrame, e: Prepared, key: str) -> DataFrame:
    """(key, set_no, field, values): each tuple with its own instances' snippets."""
    ann = staged(ann.select(F.col(key).alias("_key"), *[c for c in ann.columns if c.startswith("_l_")], *e.words), "tuples")
    cited = staged(member_snippets(catalog, ann, e, [m.bit for m in e.mappings]), "cited")
    label = {m.bit: F.concat_ws(",", *[F.col(f"_l_{v.name}").cast("string") for v in m.lambdas]) if m.lambdas else F.lit("") for m in e.mappings}
    sets = reasoned(ann.select(*e.words).distinct(), e).select(*e.words, F.posexplode("set_list").alias("set_no", "_set")).select(*e.words, "set_no", F.explode("_set").alias("bit"))
    rows = ann.join(sets, e.words)
    instance = F.coalesce(*[F.when(F.col("bit") == b, x) for b, x in label.items()])
    mine = rows.select("_key", "set_no", "bit", instance.alias("instance"))
    found = mine.join(cited, ["bit", "instance"]).groupBy(F.col("_key").alias(key), "set_no", "field").agg(F.array_sort(F.collect_set("value")).alias("values"))
    return found if e.policy.max_contributors is None else found.withColumn("values", _cut(F.col("values"), e.policy.max_contributors))


def _json(citation, scalars):
    """An object as JSON: scalars as texts, all else as arrays."""
    one = lambda x: F.to_json(F.array(x))
    name = lambda x: F.regexp_replace(one(x), r"^\[|\]$", "")
    field = lambda x: F.concat(name(x["key"]), F.lit(":"), F.when(F.array_contains(scalars, x["key"]), name(F.get(x["value"], F.lit(0)))).otherwise(F.to_json(x["value"])))
    return F.concat(F.lit("{"), F.array_join(F.transform(F.map_entries(citation), field), ","), F.lit("}"))


def render(citations: DataFrame, fmt: str = "json", citation: str = "citation") -> DataFrame:
    """Adds ``rendered``: the object as JSON, BibTeX, RIS or XML."""
    c = F.col(citation)
    if citations.schema[citation].dataType.simpleString() == "array<string>":  # members side by side
        if fmt != "json":
            raise ValueError("citations that keep members side by side are rendered as JSON")
        return citations.withColumn("rendered", F.concat(F.lit("["), F.array_join(c, ","), F.lit("]")))
    entries = F.map_entries(c)
    text = lambda x, sep: F.array_join(x["value"], sep)
    if fmt == "json":
        out = _json(c, F.col("scalars")) if "scalars" in citations.columns else F.to_json(c)
    elif fmt == "bibtex":
        out = F.concat(F.lit("@misc{cited,\n"), F.array_join(F.transform(entries, lambda x: F.concat(F.lit("  "), x["key"], F.lit(" = {"), text(x, " and "), F.lit("}"))), ",\n"), F.lit("\n}"))
    elif fmt == "ris":
        out = F.concat(F.lit("TY  - DATA\n"), F.array_join(F.transform(entries, lambda x: F.concat(F.upper(F.rpad(F.substring(x["key"], 1, 2), 2, "X")), F.lit("  - "), text(x, "; "))), "\n"), F.lit("\nER  - "))
    elif fmt == "xml":
        safe = lambda s: F.replace(F.replace(F.replace(s, F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit(">"), F.lit("&gt;"))
        out = F.concat(F.lit("<citation>"), F.array_join(F.flatten(F.transform(entries, lambda x: F.transform(x["value"], lambda v: F.concat(F.lit("<"), x["key"], F.lit(">"), safe(v), F.lit("</"), x["key"], F.lit(">"))))), ""), F.lit("</citation>"))
    else:
        raise ValueError(f"no format {fmt}")
    return citations.withColumn("rendered", out)


def with_extras(citations: DataFrame, **extras) -> DataFrame:
    """Adds fixed fields such as query text, version, owner or address; they replace fields of their names."""
    more = F.create_map(*[F.lit(x) if i % 2 == 0 else F.array(F.lit(x)) for pair in extras.items() for i, x in enumerate(pair)])
    own = F.map_filter("citation", lambda k, _: ~k.isin(*extras)) if extras else F.col("citation")
    return citations.withColumn("citation", F.map_concat(own, more))


def credit_counts(log: DataFrame, level: str = "value") -> DataFrame:
    """How often each value (or view, or the whole) is cited in a log of snippets."""
    keys = {"value": ["field", "value"], "member": ["member"], "dataset": []}[level]
    return log.groupBy(*keys).agg(F.count("*").alias("n"))


def baseline_whole_database(spark, reference: str, query_text: str, accessed: str) -> DataFrame:
    return spark.createDataFrame([(reference, query_text, accessed)], "reference string, query_text string, accessed string")


def baseline_frequent(catalog, view: CitationView, **values) -> DataFrame:
    """The prepared citation of one instance of a frequent query."""
    p = [x for x in view.params]
    one = catalog.spark.createDataFrame([tuple(values[x.column] for x in p)], [x.name for x in p]) if p else None
    return _by_function(view, snippets(catalog, view, one).drop("view")).select(F.lit(view.name).alias("view"), "instance", "field", "value")
