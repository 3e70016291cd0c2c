"""Citations over arriving rows: flags, windows, sessions, state and sinks."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.approaches import Prepared, annotate
from ..plans.compile import flag
from ..model import Var


def _timed(rows: DataFrame, ts: str) -> DataFrame:
    """Watermarks need an instant; times without a zone are read in the session's."""
    return rows.withColumn(ts, F.col(ts).cast("timestamp"))


def stream_annotate(rows: DataFrame, e: Prepared, most: int = 12) -> DataFrame:
    """Rows of a one-subgoal query with their masks and covering sets.

    All flag patterns are reasoned over beforehand, so that rows only join a
    small fixed table.
    """
    alias = e.q.atoms[0].alias
    df = rows.select("*", *[F.col(c).alias(Var(alias, c).name) for c in rows.columns])
    for p in e.q.where:
        df = df.where(flag(p))
    tests = [m.bit for m in e.real if e.tests[m.bit]]
    if len(tests) > most:
        raise ValueError(f"more than {most} open mappings")
    always = sum(1 << m.bit for m in e.real if not e.tests[m.bit])
    masks = {always | sum(1 << b for k, b in enumerate(tests) if pattern >> k & 1) for pattern in range(1 << len(tests))}
    cost = e.cost()
    sets = rows.sparkSession.createDataFrame([(m, e.texts(e.decide(m, cost))) for m in sorted(masks)], "_valid0 long, sets string")
    word = F.lit(always).cast("long")
    for b in tests:
        ok = F.lit(True)
        for p in e.tests[b]:
            ok = ok & flag(p)
        word = word + F.when(ok, F.lit(1 << b)).otherwise(F.lit(0))
    return df.select(*rows.columns, word.alias("_valid0")).join(F.broadcast(sets), "_valid0")


def stream_agg(rows: DataFrame, ts: str, length: str, slide: str | None = None, watermark: str = "2 hours", mask: str = "_valid0") -> DataFrame:
    """For each window: masks valid for all and for some rows, and their number."""
    w = F.window(ts, length, slide) if slide else F.window(ts, length)
    return _timed(rows, ts).withWatermark(ts, watermark).groupBy(w.alias("w")).agg(F.bit_and(mask).alias("all_valid"), F.bit_or(mask).alias("some_valid"), F.count("*").alias("n"))


def stream_sessions(rows: DataFrame, ts: str, user: str, gap: str, watermark: str = "2 hours", mask: str = "_valid0") -> DataFrame:
    return _timed(rows, ts).withWatermark(ts, watermark).groupBy(user, F.session_window(ts, gap).alias("w")).agg(F.bit_and(mask).alias("all_valid"), F.count("*").alias("n"))


def stream_dedup(rows: DataFrame, key: str, ts: str, watermark: str = "2 hours") -> DataFrame:
    return _timed(rows, ts).withWatermark(ts, watermark).dropDuplicatesWithinWatermark([key])


def stream_enrich(rows: DataFrame, static: DataFrame, left: str, right: str) -> DataFrame:
    return rows.join(static, rows[left] == static[right], "left")


def stream_pairs(first: DataFrame, second: DataFrame, user: str, ts: str, within: str, watermark: str = "2 hours") -> DataFrame:
    """Rows of one stream with later ones of another, of the same user in time."""
    a = _timed(first, ts).withWatermark(ts, watermark).select(F.col(user).alias("user"), F.col(ts).alias("t1"))
    b = _timed(second, ts).withWatermark(ts, watermark).select(F.col(user).alias("user2"), F.col(ts).alias("t2"))
    return a.join(b, F.expr(f"user = user2 AND t2 >= t1 AND t2 <= t1 + INTERVAL {within}")).drop("user2")


def stream_running(rows: DataFrame, user: str, mask: str = "_valid0") -> DataFrame:
    """Running mask and number of rows of each user, kept in state."""

    def step(key, batches: Iterator[pd.DataFrame], state: GroupState):
        valid, n = state.get if state.exists else (-1, 0)
        for b in batches:
            for m in b[mask]:
                valid, n = valid & int(m), n + 1
        state.update((valid, n))
        yield pd.DataFrame({"user": [key[0]], "all_valid": [valid], "n": [n]})

    return rows.groupBy(user).applyInPandasWithState(step, "user long, all_valid long, n long", "valid long, n long", "update", GroupStateTimeout.NoTimeout)


def stream_vectors(rows: DataFrame, entries) -> DataFrame:
    """View vectors of arriving rows."""
    return annotate(rows, entries)


def stream_to_log(df: DataFrame, path: str, checkpoint: str):
    """Append each batch once: a batch that is tried again overwrites itself."""

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return df.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def run_to_memory(df: DataFrame, name: str, checkpoint: str, mode: str = "append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)
