"""Embedding near-dedup by collision-counting projections.

Equal vectors are one class.  Classes are dealt to blocks: in each of several
tables a block is a cell of a few random projections, so that near vectors
share a block in some table.  In a block, vectors are sorted along many
one-dimensional projections; around each vector a window collects those close
on that line, and the windows that hold a pair are counted.  Pairs with at
least the calibrated count are verified by their cosine in double precision.

Numbers of cells, tables and the count follow from the number of vectors, how
far two of them lie apart on average (measured over all of them: embeddings
often share a mean, and then cells must be finer), the threshold and ``recall``
(chance that a pair at the threshold is found).  A pair is counted in the first
table in which it shares a block.  Large blocks are cut into tiles; a block
yields sums and a spanning forest, never all its pairs.

Rows: vectors that are null, zero, or hold null or non-finite components link
with nothing (0 links, kept); rows with a null id are returned with a null
component and kept; repeated ids are rows of one class if their vectors are
equal and count as links like other rows; ids may be of any type that has an
order; vectors of different lengths link with nothing of another length; an
empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import components, staged

TILE, WIDTH, LINES, WINDOW, ROWS = 2048, 1.2, 16, 0.45, 200


def _phi(x: float) -> float:
    return 0.5 * math.erfc(-x / math.sqrt(2))


def same_cell(sigma: float, width: float) -> float:
    """Chance that two projections that differ by N(0, sigma) share a cell."""
    r = width / sigma
    return 1 - 2 * _phi(-r) - 2 / (math.sqrt(2 * math.pi) * r) * (1 - math.exp(-r * r / 2))


def plan(n: int, cosine: float, recall: float, apart: float = math.sqrt(2.0)) -> tuple[int, int, int]:
    """(projections per table, tables, least count of windows) for ``n`` vectors that lie ``apart``.

    Cells hold about ``ROWS`` vectors.
    """
    near = math.sqrt(2 - 2 * cosine)
    p1, p2 = same_cell(near, WIDTH), same_cell(max(apart, 1.5 * near), WIDTH)
    each = max(1, math.ceil(math.log(max(n, 2) / ROWS) / -math.log(p2)) if n > ROWS else 1)
    tables = max(1, math.ceil(math.log((1 - recall) / 2) / math.log(1 - p1**each)))
    hit = 2 * _phi(WINDOW / near) - 1
    least = next(c for c in range(LINES, -1, -1) if c == 0 or sum(math.comb(LINES, k) * hit**k * (1 - hit) ** (LINES - k) for k in range(c, LINES + 1)) >= 1 - (1 - recall) / 2)
    return each, tables, least


def distance_apart(classes: DataFrame, d: int) -> float:
    """Root of the mean squared distance between unit vectors: the mean of them all tells it."""

    def sums(batches):
        total, n = np.zeros(d), 0
        for batch in batches:
            if len(batch):
                total += _unit(np.vstack(batch["_v"].to_numpy())).sum(axis=0)
                n += len(batch)
        yield pd.DataFrame({"at": np.arange(d + 1), "x": np.append(total, n)})

    rows = classes.select("_v").mapInPandas(sums, "at int, x double").groupBy("at").agg(F.sum("x").alias("x")).toArrow().to_pandas().sort_values("at")["x"].to_numpy()
    mean = rows[:-1] / max(1.0, rows[-1])
    return math.sqrt(max(0.0, 2.0 - 2.0 * float(mean @ mean)))


def collisions(lines: np.ndarray, window: float = WINDOW) -> np.ndarray:
    """How many windows hold each pair: matrix of rows against rows."""
    n = len(lines)
    count = np.zeros(n * n, np.int8)
    for x in lines.T:
        order = np.argsort(x, kind="stable")
        y = x[order]
        lo, hi = np.searchsorted(y, y - window, "left"), np.searchsorted(y, y + window, "right")
        size = hi - lo
        other = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size) + np.repeat(lo, size)
        count[np.repeat(order, size) * n + order[other]] += 1
    return count.reshape(n, n)


def _unit(raw: np.ndarray) -> np.ndarray:
    x = raw.astype(np.float64)
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))


def _forest(i: np.ndarray, j: np.ndarray, ids: np.ndarray) -> list[tuple[int, int]]:
    """(least, member) pairs that join what the links (i, j) join."""
    up = {}

    def find(x):
        while up.setdefault(x, x) != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for a, b in zip(ids[i].tolist(), ids[j].tolist()):
        a, b = find(a), find(b)
        if a != b:
            up[max(a, b)] = min(a, b)
    return [(find(x), x) for x in list(up) if find(x) != x]


def link(vectors: DataFrame, cosine: float = 0.95, recall: float = 0.99, key: str = "vec_id", vector: str = "embedding", seed: int = 5) -> DataFrame:
    """(key, n_links, component_id, kept) of every row."""
    kind = "float" if vectors.schema[vector].dataType.simpleString() == "array<float>" else "double"
    rows = vectors.select(F.col(key).alias("_key"), F.col(vector).cast(f"array<{kind}>").alias("_v"))
    odd = lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))
    good = F.col("_v").isNotNull() & ~F.exists("_v", odd) & F.exists("_v", lambda x: x != 0) & F.col("_key").isNotNull()
    rows = rows.withColumn("_good", F.coalesce(good, F.lit(False)))
    # Zeros of either sign are one value.
    sound = rows.where("_good").select("_key", F.transform("_v", lambda x: F.when(x == 0, F.lit(0.0).cast(kind)).otherwise(x)).alias("_v"))
    # Classes get numbers of their own; their table is written, so numbers stay.
    classes = sound.groupBy("_v").agg(F.min("_key").alias("least"), F.count("*").alias("mult"))
    classes = staged(classes.withColumn("rep", F.monotonically_increasing_id()), "classes")
    sizes = classes.groupBy(F.size("_v").alias("d")).count().collect()
    links, edges = [], []
    for r in sizes:  # one search for each length of vectors
        part = classes.where(F.size("_v") == r["d"])
        found = staged(_search(part, r["d"], r["count"], cosine, recall, seed), "found")
        links.append(found.where("other is null").select("rep", "links"))
        edges.append(found.where("other is not null").select(F.col("rep").alias("u"), F.col("other").alias("v")))
    spark = vectors.sparkSession
    empty = spark.createDataFrame([], "rep long, links long, u long, v long")
    all_links, all_edges = empty.select("rep", "links"), empty.select("u", "v")
    for a, b in zip(links, edges):
        all_links, all_edges = all_links.unionByName(a), all_edges.unionByName(b)
    roots = staged(components(all_edges), "roots")
    summed = all_links.groupBy("rep").agg(F.sum("links").alias("links"))
    named = roots.join(classes.select("rep", "least"), F.col("node") == F.col("rep")).groupBy("root").agg(F.min("least").alias("of_root"))
    named = roots.join(named, "root").select("node", "of_root")
    known = classes.join(summed, "rep", "left").join(named, F.col("rep") == F.col("node"), "left")
    known = staged(known.select("_v", (F.coalesce("links", F.lit(0)) + F.col("mult") - 1).alias("n"), F.coalesce("of_root", "least").alias("root")), "known")
    out = sound.join(known, "_v").select("_key", F.col("n").alias("n_links"), F.col("root").alias("component_id"))
    out = out.unionByName(rows.where("not _good").select("_key", F.lit(0).cast("long").alias("n_links"), F.col("_key").alias("component_id")))
    return out.select(F.col("_key").alias(key), "n_links", "component_id", F.coalesce(F.col("_key") == F.col("component_id"), F.lit(True)).alias("kept"))


def _search(classes: DataFrame, d: int, n: int, cosine: float, recall: float, seed: int) -> DataFrame:
    """(rep, links, other): linked rows of a class by block, or an edge of a forest."""
    each, tables, least = plan(n, cosine, recall, distance_apart(classes, d))
    rng = np.random.default_rng(seed)
    axes, shifts = rng.standard_normal((d, tables * each)), rng.uniform(0, WIDTH, tables * each)
    lines = rng.standard_normal((d, LINES))
    mix = rng.integers(1 << 61, 1 << 62, each) * 2 + 1

    @F.pandas_udf("array<int>")
    def cells(vs: pd.Series) -> pd.Series:
        if not len(vs):
            return pd.Series([], dtype=object)
        at = np.floor((_unit(np.vstack(vs.to_numpy())) @ axes + shifts) / WIDTH).astype(np.int64)
        with np.errstate(over="ignore"):
            return pd.Series(list(((at.reshape(len(at), tables, each) * mix).sum(axis=2) >> 32).astype(np.int32)))

    keyed = staged(classes.select("rep", "mult", "_v", cells("_v").alias("_cells")), "cells")
    dealt = keyed.select("*", F.posexplode("_cells").alias("_table", "_cell"))
    blocks = staged(dealt.groupBy("_table", "_cell").agg(F.count("*").alias("_n")).where("_n > 1"), "blocks")
    dealt = dealt.join(blocks, ["_table", "_cell"])
    tiles = F.ceil(F.col("_n") / TILE).cast("int")
    dealt = dealt.withColumn("_mine", F.pmod(F.xxhash64("rep"), tiles).cast("int")).withColumn("_with", F.explode(F.sequence(F.lit(0), tiles - 1)))
    # Earlier tables alone tell whether a pair was counted before.
    dealt = dealt.select("_table", "_cell", "rep", "mult", "_v", F.slice("_cells", 1, F.col("_table")).alias("_cells"), "_mine", F.least("_mine", "_with").alias("_lo"), F.greatest("_mine", "_with").alias("_hi"))

    def block(frame: pd.DataFrame) -> pd.DataFrame:
        none = pd.DataFrame({"rep": [], "links": [], "other": []})
        if len(frame) < 2:
            return none
        t, lo, hi = int(frame["_table"].iloc[0]), frame["_lo"].iloc[0], frame["_hi"].iloc[0]
        x, ids, mult = _unit(np.vstack(frame["_v"].to_numpy())), frame["rep"].to_numpy(np.int64), frame["mult"].to_numpy(np.int64)
        before = np.vstack(frame["_cells"].to_numpy()).reshape(len(frame), t)
        i, j = np.nonzero(np.triu(collisions(x @ lines) >= least, 1))
        if lo != hi:
            mine = frame["_mine"].to_numpy()
            i, j = i[mine[i] != mine[j]], j[mine[i] != mine[j]]
        new = ~(before[i] == before[j]).any(axis=1)
        i, j = i[new], j[new]
        linked = np.concatenate([(x[i[k : k + 100_000]] * x[j[k : k + 100_000]]).sum(axis=1) for k in range(0, len(i), 100_000)] or [np.zeros(0)]) >= cosine
        i, j = i[linked], j[linked]
        if not len(i):
            return none
        sums = np.bincount(i, mult[j], len(ids)) + np.bincount(j, mult[i], len(ids))
        at = np.flatnonzero(sums)
        forest = _forest(i, j, ids)
        return pd.DataFrame({
            "rep": pd.array([*ids[at], *(a for a, _ in forest)], "Int64"),
            "links": pd.array([*sums[at].astype(np.int64), *[None] * len(forest)], "Int64"),
            "other": pd.array([*[None] * len(at), *(b for _, b in forest)], "Int64"),
        })

    return dealt.groupBy("_table", "_cell", "_lo", "_hi").applyInPandas(block, "rep long, links long, other long")
