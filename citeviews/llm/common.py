"""Helpers shared by the operators: shared-folder tables, samples, components."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def words_of(text: str | None) -> list[bytes]:
    """UTF-8 words between the six ASCII blanks, with A-Z (and nothing else) lower-cased.

    Bytes know neither other blanks nor other letters, as the contracts ask.
    """
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def bounded_batches(docs: DataFrame, rows: int = 1000) -> DataFrame:
    """``docs``; its texts reach Python at most ``rows`` at a time, so that a batch
    of long texts stays small.  Sets a session setting that may change at run time.
    """
    conf, name = docs.sparkSession.conf, "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(conf.get(name)) <= rows:
        conf.set(name, str(rows))
    return docs


def packed(docs: DataFrame, **made: Column) -> DataFrame:
    """All columns as one, ``_row``, beside what is made of them: no name of theirs can clash.

    ``select("_row.*")`` gives them back as they were.
    """
    return docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), *[x.alias(n) for n, x in made.items()])


def unused(docs: DataFrame, name: str) -> str:
    """``name``, or the like of it that no column has."""
    taken = {c.lower() for c in docs.columns}
    while name.lower() in taken:
        name += "_"
    return name


def same_text(text: Column) -> Column:
    """Tells rows that share an id apart by their texts; equal rows stay alike."""
    return F.xxhash64(F.lit(3), text)


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share; a temporary one only in local mode, where none is set."""
    sc = spark.sparkContext
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        where = sc.getCheckpointDir()
    if not where:
        if not re.fullmatch(r"local(\[.*\])?", sc.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        where = tempfile.mkdtemp(prefix="shared-")
        sc.setCheckpointDir(where)
    return where.rstrip("/")


#: Tables written by this process that nobody removed yet.
_STAGED: set[str] = set()


def staged(df: DataFrame, what: str) -> DataFrame:
    """Write ``df`` as a table in the shared folder and read it back.

    Cuts the lineage: a lost executor costs a re-read, not a recomputation.
    ``drop`` removes a table once nothing reads it any more, ``clear`` all.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _STAGED.add(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.staged_at = path
    return out


def _remove(spark: SparkSession, path: str) -> None:
    sc = spark.sparkContext
    where = sc._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(sc._jsc.hadoopConfiguration()).delete(where, True)
    _STAGED.discard(path)


def drop(*tables: DataFrame) -> None:
    """Remove staged tables whose readers have all been written."""
    for t in tables:
        _remove(t.sparkSession, t.staged_at)


def clear(spark: SparkSession) -> None:
    """Remove every staged table; results that still read one can't be run again."""
    for path in sorted(_STAGED):
        _remove(spark, path)


def fold(column, modulus: int):
    """crc32 of the id as text, modulo ``modulus``: the folds of the contracts."""
    return F.pmod(F.crc32(column.cast("string").cast("binary")), F.lit(modulus))


def hash_share(*columns):
    """A number in [0, 1) that depends on the values only."""
    return (F.xxhash64(*columns).bitwiseAND(F.lit((1 << 52) - 1))) / F.lit(float(1 << 52))


def labelled_sample(rows: DataFrame, label: str, key: str, per_label: int, most: int | None = None) -> DataFrame:
    """About ``per_label`` rows of each label, about ``most`` in all, chosen by the hash of their key.

    One count by label fixes a hash bound for each, so the choice is a filter
    at the scan: no shuffle of texts, and no label has to fit one task.
    """
    counts = rows.groupBy(label).count().collect()
    if not counts:
        return rows.limit(0)
    if most is not None:
        per_label = min(per_label, most / len(counts))
    bound = F.create_map(*[F.lit(x) for r in counts for x in (r[0], min(1.0, per_label / r[1]))])
    return rows.where(hash_share(F.lit(17), F.col(key)) < F.try_element_at(bound, F.col(label)))


def components(edges: DataFrame) -> DataFrame:
    """Connected components of (u, v) edges: (node, root), root the least node.

    Stars are contracted in turn from both sides until nothing changes.  Each
    step reads written tables, so joins on a hub can be split by the engine.
    """
    now = staged(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "edges")
    mark = _mark(now)
    while True:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = staged(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m")), "least")
        large = now.join(least.withColumnRenamed("u", "v"), "v").select("u", F.col("m").alias("v")).where("u <> v").distinct()
        large = staged(large, "edges")
        drop(now, least)
        least = staged(large.groupBy("u").agg(F.min("v").alias("m")), "least")
        small = large.join(least, "u")
        small = small.select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.u", "e.v").where("u <> v")
        now = staged(small.distinct(), "edges")
        drop(large, least)
        after = _mark(now)
        if after == mark:
            break
        mark = after
    roots = now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(roots)


def _mark(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v"))).first())
