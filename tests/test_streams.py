"""Streams against the same work on whole tables."""

import pandas as pd
import pytest
from pyspark.sql import functions as F

from citeviews import sources
from citeviews import streaming as S
from citeviews.operators import approaches as A
from citeviews.rules import parse_rule
from citeviews.workloads import view

VIEWS = [view("All(e.event_id, e.user_id) :- events e"), view("Late(e.event_id) :- events e, e.event_id > 500")]
Q = parse_rule("Q(e.event_id, e.user_id) :- events e")


@pytest.fixture(scope="module")
def events(catalog, tmp_path_factory):
    df, path = catalog.table("events"), str(tmp_path_factory.mktemp("events") / "in")
    df.repartition(3).write.parquet(path)
    e = A.prepare_semi_schema(catalog, VIEWS, Q)
    batch = df.withColumn("ts", F.col("ts").cast("timestamp"))
    return path, df, batch, e


def stream(spark, events, files=100):
    return sources.stream_source(spark, events[0], events[1].schema, files)


def test_sliding_windows(spark, events, tmp_path):
    got = S.run_to_memory(S.stream_agg(S.stream_annotate(stream(spark, events), events[3]), "ts", "2 days", "1 day"), "sliding", str(tmp_path / "c"), "complete")
    want = S.stream_annotate(events[2], events[3]).groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(F.bit_and("_valid0").alias("all_valid"), F.bit_or("_valid0").alias("some_valid"), F.count("*").alias("n"))
    assert got.count() == want.count() and got.exceptAll(want).count() == 0


def test_sessions(spark, events, tmp_path):
    got = S.run_to_memory(S.stream_sessions(S.stream_annotate(stream(spark, events), events[3]), "ts", "user_id", "1 day"), "sessions", str(tmp_path / "c"), "complete")
    want = S.stream_annotate(events[2], events[3]).groupBy("user_id", F.session_window("ts", "1 day").alias("w")).agg(F.bit_and("_valid0").alias("all_valid"), F.count("*").alias("n"))
    assert got.count() == want.count() and got.select("user_id", "n").exceptAll(want.select("user_id", "n")).count() == 0


def test_dedup_and_enrich(spark, events, catalog, tmp_path):
    twice = stream(spark, events).unionByName(stream(spark, events))
    got = S.run_to_memory(S.stream_enrich(S.stream_dedup(twice, "event_id", "ts", "10000 days"), catalog.table("customer"), "user_id", "c_custkey"), "enriched", str(tmp_path / "c"))
    want = events[1].join(catalog.table("customer"), F.col("user_id") == F.col("c_custkey"), "left")
    assert got.count() == events[1].count() and got.where("c_name is not null").count() == want.where("c_name is not null").count()


def test_pairs(spark, events, tmp_path):
    kinds = [r[0] for r in events[1].groupBy("event_type").count().orderBy(F.desc("count"), "event_type").limit(2).collect()]
    part = lambda df, k: df.where(F.col("event_type") == k)
    first, second = (part(stream(spark, events), k) for k in kinds)
    got = S.run_to_memory(S.stream_pairs(first, second, "user_id", "ts", "5 days", "10000 days"), "pairs", str(tmp_path / "c"))
    a, b = (part(events[2], k) for k in kinds)
    want = a.select("user_id", F.col("ts").alias("t1")).join(b.select(F.col("user_id").alias("u"), F.col("ts").alias("t2")), F.expr("user_id = u AND t2 >= t1 AND t2 <= t1 + INTERVAL 5 DAYS"))
    assert got.count() == want.count()


def test_running_state(spark, events, tmp_path):
    q = S.stream_running(S.stream_annotate(stream(spark, events, 1), events[3]), "user_id").writeStream.format("memory").queryName("running").outputMode("update").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    last = spark.table("running").groupBy("user").agg(F.max_by(F.struct("all_valid", "n"), "n").alias("x")).select("user", "x.*")
    want = S.stream_annotate(events[2], events[3]).groupBy(F.col("user_id").alias("user")).agg(F.bit_and("_valid0").alias("all_valid"), F.count("*").alias("n"))
    assert last.count() == want.count() and last.exceptAll(want).count() == 0


def test_vectors_and_log(spark, events, catalog, tmp_path):
    entries = A.vector_bits(catalog, VIEWS)["events"]
    log = S.stream_vectors(stream(spark, events, 1), entries)
    S.stream_to_log(log, str(tmp_path / "log"), str(tmp_path / "c")).awaitTermination()
    got = spark.read.parquet(str(tmp_path / "log"))
    want = A.annotate(events[1], entries)
    assert got.select("event_id", "_vv0").exceptAll(want.select("event_id", "_vv0")).count() == 0 and got.count() == want.count()


def test_late_rows_are_dropped(spark, tmp_path):
    for k, day in enumerate(("2024-01-10", "2024-01-20", "2024-01-01", "2024-02-10")):
        pdf = pd.DataFrame({"id": [k], "ts": [pd.Timestamp(day)], "_valid0": [1]})
        spark.createDataFrame(pdf).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        import time

        time.sleep(1.1)  # files are taken in the order of their times
    schema = spark.read.parquet(str(tmp_path / "in")).schema
    rows = sources.stream_source(spark, str(tmp_path / "in"), schema, 1)
    got = S.run_to_memory(S.stream_agg(rows, "ts", "1 day", watermark="1 day"), "late", str(tmp_path / "c"))
    days = {r["w"]["start"].day for r in got.collect()}
    assert 10 in days and 1 not in days
