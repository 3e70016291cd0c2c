"""A corpus pipeline over ``documents``: each stage works on what the last kept.

All but the last stage return the columns of ``documents``.  Every stage's
result is written as a table and read again before the next begins.

Rows: a null text has no language and goes at the first stage, as do empty texts
and texts without letters; null and repeated ids are kept apart by their texts;
repeated rows of one id and text count as copies, one of them stays; rows with
a null id link with nothing, so they stay where no other stage drops them; very
long texts are handled as the operators say; an empty table gives an empty
result; extra columns, whatever their names, come along up to the last stage.
"""

from __future__ import annotations

from fractions import Fraction

from citeviews import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from citeviews.llm import byte_bpe, decontam, language_id, line_dedup, minhash
from citeviews.llm.common import drop, packed, staged, table, unused

#: A document stays if its language is recognised with this probability.
SURE = 0.5


def recognised(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in a learned language; those without letters or in doubt go."""
    model = language_id.fit(docs.where("lang is not null"))
    lang, score = unused(docs, "_lang"), unused(docs, "_score")
    guessed = language_id.predict(docs, model, out=(lang, score))
    return guessed.where((F.col(lang) != "und") & (F.col(score) >= SURE)).select(*docs.columns)


def without_boilerplate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines of many sites go; documents that held nothing else go with them."""
    gone = unused(docs, "_n_removed")
    left = line_dedup.remove_lines(docs, out=gone)
    emptied = (F.col(gone) > 0) & (F.btrim(F.col("text"), F.lit(" \t\r\n")) == "")
    n_chars = F.when(F.col(gone) > 0, F.length("text").cast("long")).otherwise(F.col("n_chars")).alias("n_chars")
    return left.where(~F.coalesce(emptied, F.lit(False))).select(*[n_chars if c == "n_chars" else F.col(c) for c in docs.columns])


def without_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays, the one with the least id."""
    gone = staged(minhash.link(docs, 5, Fraction(4, 5)).where("not kept").select(F.col("doc_id").alias("_gone")).distinct(), "gone")
    left = packed(docs, _key=F.col("doc_id"), _text=F.col("text")).join(gone, F.col("_key") == F.col("_gone"), "left_anti")
    often = staged(docs.where("doc_id is not null").groupBy(F.col("doc_id").alias("_id")).count().where("count > 1").select("_id"), "repeated")
    if not often.limit(1).count():
        return left.select("_row.*")
    once = left.join(often, F.col("_key") == F.col("_id"), "left_anti")
    again = left.join(often, F.col("_key") == F.col("_id"), "left_semi").dropDuplicates(["_key", "_text"])
    return once.unionByName(again).select("_row.*")


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go."""
    return decontam.clean(docs, table(spark, sf_dir, "benchmark")).select(*docs.columns)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, n_tokens, ids) of every document."""
    out = byte_bpe.encode(docs, _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))
    return out.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), "ids")


STAGES = [
    ("language ID", recognised),
    ("line dedup", without_boilerplate),
    ("MinHash near-dedup", without_copies),
    ("benchmark decontamination", without_benchmark),
    ("byte-level BPE", encoded),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, before = table(spark, sf_dir, "documents"), None
    for name, stage in STAGES:
        docs = staged(stage(spark, docs, sf_dir), name.replace(" ", "-"))
        if before is not None:
            drop(before)
        before = docs
    return docs


#: Learned models and tokenizers are not SQL; tests compare with brute force.
ORACLE_SQL = None
