"""Line dedup by distinct-site spread, with DataFrame functions only.

A line (trimmed of blanks) that stands on many sites is boilerplate.  How many
sites hold it is estimated by HyperLogLog sketches of the sites, one per line
hash, filled where the lines are read and merged by aggregation.  Lines whose
estimate lies near the threshold, and no others, get an exact distinct count.
One cheap pass before (number, least and greatest site of each line) spares
lines of one site, or with fewer occurrences than sites asked for, the sketch.
Boilerplate stays where it stands first (in the document with the least id)
and goes elsewhere.

Rows: null texts stay null and empty ones empty; blank lines are never removed;
a null site counts as one more site; rows that share an id are one document for
"stands first", each keeps or loses lines of its own text, and repeated rows
fare alike; a null id comes after all others; a very long text is one row of
lines that are cut and put together where it lies; an empty table gives an
empty result; other columns, whatever their names, are kept as they are (one
named as ``out`` is replaced).  Line hashes have 64 bits.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop, packed, same_text, staged

TRIM = " \t\r"


def lines_of(text):
    """The trimmed lines of a text column."""
    return F.transform(F.split(text, "\n", -1), lambda x: F.btrim(x, F.lit(TRIM)))


def _exploded(docs: DataFrame, text: str, site: str, key: str) -> DataFrame:
    """(key, site hash, line hash) of every line that isn't blank."""
    rows = docs.select(F.col(key).alias("_key"), F.xxhash64(F.lit(1), F.col(site)).alias("_site"), F.explode(lines_of(F.col(text))).alias("_line"))
    return rows.where("_line <> ''").select("_key", "_site", F.xxhash64("_line").alias("_hash"))


def spreads(docs: DataFrame, min_sites: int = 10, text: str = "text", site: str = "source", key: str = "doc_id", lg_k: int = 12, near: float = 0.2) -> DataFrame:
    """(hash, first, estimate, exact) of the lines that may reach ``min_sites`` sites.

    ``exact`` is null where the estimate is farther than ``near`` from the threshold.
    """
    lines = _exploded(docs, text, site, key)
    spans = lines.groupBy("_hash").agg(F.count("*").alias("n"), F.min("_site").alias("a"), F.max("_site").alias("b"), F.min("_key").alias("first"))
    several = staged(spans.where((F.col("n") >= min_sites) & ((F.col("a") != F.col("b")) | F.lit(min_sites <= 1))).select("_hash", "first"), "lines")
    met = lines.select("_hash", "_site").join(several.select("_hash"), "_hash", "left_semi")
    sketches = met.groupBy("_hash").agg(F.hll_sketch_agg("_site", lg_k).alias("sketch"))
    spread = staged(sketches.select("_hash", F.hll_sketch_estimate("sketch").alias("estimate")), "spread")
    close = spread.where(F.col("estimate").between(min_sites * (1 - near), min_sites * (1 + near)))
    exact = met.join(close.select("_hash"), "_hash", "left_semi").distinct().groupBy("_hash").agg(F.count("*").alias("exact"))
    out = staged(spread.join(exact, "_hash", "left").join(several, "_hash").select("_hash", "first", "estimate", "exact"), "spreads")
    drop(several, spread)
    return out


def boilerplate(docs: DataFrame, min_sites: int = 10, text: str = "text", site: str = "source", key: str = "doc_id", **more) -> DataFrame:
    """(hash, first, spread) of the lines that at least ``min_sites`` sites hold."""
    found = spreads(docs, min_sites, text, site, key, **more)
    return found.select("_hash", "first", F.coalesce("exact", "estimate").alias("spread")).where(F.col("spread") >= min_sites)


def mark_lines(docs: DataFrame, min_sites: int = 10, text: str = "text", site: str = "source", key: str = "doc_id") -> DataFrame:
    """(_row, _gone): every document as one column, and the numbers of its lines that go.

    Lines find their row again by id and text, so rows that share an id never
    lose each other's lines.
    """
    found = boilerplate(docs, min_sites, text, site, key)
    numbered = docs.select(F.col(key).alias("_key"), same_text(F.col(text)).alias("_same"), F.posexplode(lines_of(F.col(text))).alias("_pos", "_line")).where("_line <> ''")
    hit = numbered.select("_key", "_same", "_pos", F.xxhash64("_line").alias("_hash")).join(found, "_hash")
    hit = hit.where(F.col("first").isNotNull() & (F.col("_key").isNull() | (F.col("_key") != F.col("first"))))
    gone = hit.groupBy(F.col("_key").alias("_of"), F.col("_same").alias("_like")).agg(F.collect_set("_pos").alias("_gone"))
    rows = packed(docs, _key=F.col(key), _same=same_text(F.col(text)))
    return rows.join(gone, F.col("_key").eqNullSafe(F.col("_of")) & (F.col("_same") == F.col("_like")), "left").select("_row", "_gone")


def remove_lines(docs: DataFrame, min_sites: int = 10, text: str = "text", site: str = "source", key: str = "doc_id", out: str = "_n_removed") -> DataFrame:
    """The documents without boilerplate, and ``out``, how many lines went."""
    marked = mark_lines(docs, min_sites, text, site, key)
    whole = F.col("_row").getField(text)
    left = F.array_join(F.filter(F.split(whole, "\n", -1), lambda x, i: ~F.array_contains(F.col("_gone"), i)), "\n")
    cut = F.when(F.col("_gone").isNull(), whole).otherwise(left)
    kept = [cut.alias(c) if c == text else F.col("_row").getField(c).alias(c) for c in docs.columns if c != out]
    return marked.select(*kept, F.coalesce(F.size("_gone"), F.lit(0)).alias(out))


def summary(docs: DataFrame, min_sites: int = 10, text: str = "text", site: str = "source", key: str = "doc_id") -> DataFrame:
    """(key, n_lines_left, n_removed, text_md5) of every document after removal."""
    out = remove_lines(docs.select(key, text, site), min_sites, text, site, key)
    return out.select(key, F.size(F.split(F.coalesce(F.col(text), F.lit("")), "\n", -1)).cast("long").alias("n_lines_left"), F.col("_n_removed").cast("long").alias("n_removed"), F.md5(F.coalesce(F.col(text), F.lit("")).cast("binary")).alias("text_md5"))
