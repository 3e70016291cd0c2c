"""Readers and writers: tables, citations, views, snapshots and logs."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def read_table(spark: SparkSession, sf_dir: str, name: str, columns=None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_csv(spark: SparkSession, path: str, schema) -> DataFrame:
    return spark.read.schema(schema).option("header", True).csv(path)


def read_json(spark: SparkSession, path: str, schema) -> DataFrame:
    return spark.read.schema(schema).json(path)


def read_orc(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.orc(path)


def read_text(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.text(path)


def read_jdbc(spark: SparkSession, url: str, table: str, column: str, low: int, high: int, parts: int, **options) -> DataFrame:
    """A database table, read in ranges of a numeric column."""
    r = spark.read.format("jdbc").options(url=url, dbtable=table, partitionColumn=column, lowerBound=low, upperBound=high, numPartitions=parts)
    return r.options(**options).load()


def relation_from_rows(spark: SparkSession, rows, schema) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def gen_range(spark: SparkSession, n: int, name: str = "id") -> DataFrame:
    return spark.range(n).withColumnRenamed("id", name)


def register_views(catalog) -> None:
    for name, df in catalog.tables.items():
        df.createOrReplaceTempView(name)


def write_annotated(df: DataFrame, path: str, partition_by=(), mode: str = "errorifexists") -> None:
    w = df.write.mode(mode)
    (w.partitionBy(*partition_by) if partition_by else w).parquet(path)


def write_bucketed(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """A table whose rows of a key lie together, so that later joins need no exchange."""
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(table)


def write_citations(df: DataFrame, path: str, fmt: str = "json", mode: str = "errorifexists") -> None:
    """json, csv, orc and parquet by column; text formats write ``rendered``."""
    if fmt in ("bibtex", "ris", "xml", "text"):
        df.select(F.col("rendered").alias("value")).write.mode(mode).text(path)
    else:
        df.write.mode(mode).format(fmt).save(path)


def force(df: DataFrame) -> None:
    """Run a plan and keep nothing."""
    df.write.format("noop").mode("overwrite").save()


def save_views(registry, path: str) -> None:
    from ..rules import format_rule

    rows = [(v.name, format_rule(v.query), json.dumps([{"rule": format_rule(c.query), "fields": c.fields, "params": [[str(a), str(b)] for a, b in c.params]} for c in v.citations]), sorted(v.lists)) for v in registry]
    registry.catalog.spark.createDataFrame(rows, "name string, rule string, citations string, lists array<string>").coalesce(1).write.mode("overwrite").parquet(path)


def load_views(catalog, path: str):
    from ..catalog import Registry
    from ..model import CitationQuery, CitationView, Var
    from ..rules import parse_rule

    out = Registry(catalog)
    for r in catalog.spark.read.parquet(path).collect():  # the owner's views: few by nature
        cited = tuple(CitationQuery(parse_rule(c["rule"]), tuple(c["fields"]), tuple((Var(*a.split(".")), Var(*b.split("."))) for a, b in c["params"])) for c in json.loads(r["citations"]))
        out.add(CitationView(r["name"], parse_rule(r["rule"]), cited, frozenset(r["lists"])))
    return out


SNAPSHOT = T.StructType([T.StructField(n, t) for n, t in (("id", T.StringType()), ("query_text", T.StringType()), ("version", T.StringType()), ("accessed", T.TimestampType()), ("n_rows", T.LongType()), ("fingerprint", T.LongType()))])


def fingerprint(df: DataFrame) -> DataFrame:
    """(n_rows, fingerprint): the same for any order of the same rows, repeated ones included."""
    h = F.xxhash64(*[F.col(f"`{c}`") for c in df.columns])
    low = F.sum(h.bitwiseAND(F.lit((1 << 31) - 1)))
    return df.agg(F.count("*").alias("n_rows"), F.coalesce(F.bit_xor(h).bitwiseXOR(F.xxhash64(low)), F.lit(0)).alias("fingerprint"))


def snapshot(df: DataFrame, query_text: str, version: str, path: str) -> DataFrame:
    """Append a row about a cited result to the manifest and return it."""
    row = fingerprint(df).select(F.sha2(F.concat_ws("|", F.lit(query_text), F.lit(version), F.col("fingerprint").cast("string")), 256).alias("id"), F.lit(query_text).alias("query_text"), F.lit(version).alias("version"), F.current_timestamp().alias("accessed"), "n_rows", "fingerprint")
    row.write.mode("append").parquet(path)
    return row


def resolve(catalog, path: str, id_: str) -> tuple[DataFrame, bool]:
    """Run a cited query again; whether it still gives the cited rows."""
    from ..plans.compile import compile_query
    from ..rules import parse_rule

    row = catalog.spark.read.schema(SNAPSHOT).parquet(path).where(F.col("id") == id_).first()
    if row is None:
        raise KeyError(id_)
    df = compile_query(catalog, parse_rule(row["query_text"]))
    return df, fingerprint(df).first()["fingerprint"] == row["fingerprint"]


def append_log(df: DataFrame, path: str) -> None:
    df.write.mode("append").parquet(path)


def stream_source(spark: SparkSession, path: str, schema, max_files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(path)
