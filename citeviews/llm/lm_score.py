"""LM scoring: context-tree weighting against a smoothed word-frequency base.

Counts are taken over all training documents, and the context model has the
same depth at every size.  Documents are dealt to blocks of some megabytes of
text; each block asks for its distinct codes (contexts with byte) once.  Codes
and their counts are written as tables and dealt by the two latest bytes of the
context: a bucket holds whole branches of the tree, so a task builds its
branches and answers for their codes.  With more text there are more buckets,
and the blocks of a bucket are dealt to more tasks; results don't depend on
either.  Only the nodes above the branches (at most 256 contexts) are sent to all.  Answers go back to the blocks by a join.
Words of the base that are frequent enough to fit ``max_hot`` are looked up in
a broadcast table, all others by a join; the sum is exact.

The code length per byte is ``bits_per_byte``: the bits that the model needs for
the text, over the ``n_coded`` bytes of the word sequence with its end.

Rows: a null text is scored as an empty one (its end alone); repeated rows are
scored, and counted, each; a null id has no remainder, such rows are learnt
from; a very long text is one row of bytes, worked on in steps of ``BATCH``
places at least a text long; an empty table gives an empty result; a table with
no training rows leaves all tokens unknown and each bit at one half; other
columns are not read.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator
from itertools import groupby, islice
from operator import itemgetter

import numpy as np
import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, fold, staged, words_of
from .context_tree import Model, Slots, Top, counted, stream

#: Places of a step, places of a block, bytes of the context that name a branch, blocks that one task answers.
BATCH, BLOCK, LOW, TOGETHER = 2_000_000, 1 << 24, 2, 512
#: Buckets of branches: so many for texts of up to ``SIZE`` bytes, more by the root of the size.
BUCKETS, SIZE = 128, 1 << 29
TEXT, WORD = -1, -2  # rows that hold no codes, in place of a bucket


def _slices(sizes: list[int]) -> Iterator[slice]:
    start = total = 0
    for i, n in enumerate(sizes):
        if total and total + n > BATCH:
            yield slice(start, i)
            start = i
            total = 0
        total += n
    if start < len(sizes):
        yield slice(start, len(sizes))


def buckets_of(n_bytes: int) -> int:
    """How many buckets keep a bucket's distinct codes about as many at any size: they grow slower than texts."""
    return min(1 << 16, BUCKETS * max(1, math.ceil(math.sqrt(n_bytes / SIZE))))


def _bucket(codes: np.ndarray, low: int, buckets: int) -> np.ndarray:
    context = (codes >> np.uint64(8)) & np.uint64((1 << 8 * low) - 1)
    return ((context * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(48)).astype(np.int64) % buckets


def _planes(values: np.ndarray) -> bytes:
    """Numbers, first all first bytes, then all second ones: sorted codes compress well so."""
    return values.view(np.uint8).reshape(-1, values.itemsize).T.tobytes()


def _codes(packed: bytes, kind=np.uint64) -> np.ndarray:
    return np.frombuffer(packed, np.uint8).reshape(np.dtype(kind).itemsize, -1).T.copy().view(kind).ravel()


def _packed(keys: np.ndarray, ns: np.ndarray, low: int, n_buckets: int) -> Iterator[tuple[int, bytes, bytes]]:
    """(bucket, codes, counts) of all codes."""
    buckets = _bucket(keys, low, n_buckets).astype(np.uint16)
    order = np.argsort(buckets, kind="stable")
    keys, ns, ends = keys[order], ns[order], np.cumsum(np.bincount(buckets, minlength=n_buckets))
    for k, (a, b) in enumerate(zip([0, *ends[:-1]], ends)):
        if b > a:
            yield k, _planes(keys[a:b]), _planes(ns[a:b])


def counts_of(rows: DataFrame, depth: int, n_buckets: int = BUCKETS) -> DataFrame:
    """Codes of each block by bucket with training counts, its texts, and training words.

    One table: ``bucket`` tells what a row holds.  Codes that only held-out
    documents have are counted 0.
    """
    low, columns = min(LOW, depth), ["block", "bucket", "codes", "counts", "_key", "held_out", "body", "word", "n"]

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        block, size = TaskContext.get().partitionId() << 32, 0
        parts: list[tuple[np.ndarray, np.ndarray]] = []
        words: Counter = Counter()

        def frame(bucket, **more):
            return pd.DataFrame({"block": block, "bucket": bucket, **more}).reindex(columns=columns).astype({"n": "Int64"})

        def asked():
            some = _packed(*_merged(parts), low, n_buckets)
            while got := list(islice(some, max(16, n_buckets // 8))):
                yield frame([k for k, _, _ in got], codes=[c for _, c, _ in got], counts=[n for _, _, n in got])

        def met():
            return frame(WORD, word=list(words), n=list(words.values()))

        for batch in batches:
            lists, held = [words_of(t) for t in batch["_text"]], batch["held_out"].to_numpy(bool)
            for ws, out in zip(lists, held):
                if not out:
                    words.update(ws)
                if len(words) > 200_000:
                    yield met()
                    words.clear()
            bodies = [b" ".join(ws) for ws in lists]
            for part in _slices([len(b) + 1 for b in bodies]):
                yield frame(TEXT, _key=batch["_key"].iloc[part].reset_index(drop=True), held_out=held[part], body=bodies[part])
                for kind in (False, True):
                    of = [b for b, out in zip(bodies[part], held[part]) if out == kind]
                    if of:
                        keys, ns = counted(stream(of, depth)[0])
                        parts.append((keys, ns.astype(np.int32) * (not kind)))
                size += sum(len(b) + 1 for b in bodies[part])
                if len(parts) > 2 and sum(len(k) for k, _ in parts[1:]) > BATCH // 2:
                    parts.append(_merged(parts))
                if size >= BLOCK:
                    yield from asked()
                    size, block = 0, block + 1
        if parts:
            yield from asked()
        if words:
            yield met()

    kind = rows.schema["_key"].dataType.simpleString()
    return staged(rows.mapInPandas(count, f"block long, bucket int, codes binary, counts binary, _key {kind}, held_out boolean, body binary, word binary, n long"), "counts")


def _merged(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """All codes once with their summed counts; empties ``parts``, to hold them once only."""
    keys, ns = (np.concatenate([p[k] for p in parts]) for k in (0, 1))
    parts.clear()
    order = np.argsort(keys, kind="stable")
    keys = keys[order]
    ns = ns[order]
    del order
    first = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]])) if len(keys) else np.zeros(0, np.int64)
    return keys[first], np.add.reduceat(ns, first, dtype=ns.dtype) if len(first) else ns


def _rows(batches: Iterator[pd.DataFrame]) -> Iterator[tuple]:
    for batch in batches:
        yield from batch.itertuples(index=False, name=None)


def fit(asked: DataFrame, depth: int, shares: int = 1) -> tuple[DataFrame, Top | None]:
    """The codes of training by bucket with their counts, and the nodes above all branches.

    With ``shares``, the blocks of a bucket are first summed in so many parts.
    """
    low = min(LOW, depth)

    def summed(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for (bucket, _), group in groupby(_rows(batches), itemgetter(0, 1)):
            parts, fresh = [], 0
            for *_, codes, ns in group:
                codes, ns = _codes(codes), _codes(ns, np.int32)
                parts.append((codes[ns > 0], ns[ns > 0].astype(np.int64)))
                fresh += len(parts[-1][0])
                if fresh > BATCH:
                    parts.append(_merged(parts))
                    fresh = 0
            keys, ns = _merged(parts)
            for a in range(0, len(keys), BATCH):
                yield pd.DataFrame({"bucket": [bucket], "codes": [_planes(keys[a : a + BATCH])], "counts": [_planes(ns[a : a + BATCH])]})

    def grow(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for bucket, group in groupby(_rows(batches), itemgetter(0)):
            parts, fresh = [], 0
            for _, codes, ns in group:
                codes, ns = _codes(codes), _codes(ns, np.int64 if shares > 1 else np.int32).astype(np.int64)
                parts.append((codes[ns > 0], ns[ns > 0]))
                fresh += len(parts[-1][0])
                if fresh > BATCH:
                    parts.append(_merged(parts))
                    fresh = 0
            keys, ns = _merged(parts)
            if not len(keys):
                continue
            yield pd.DataFrame({"bucket": [bucket], "codes": [_planes(keys)], "counts": [_planes(ns)], "bits": -1, "node": 0, "total": 0.0})
            if not low:
                continue
            above, of = np.unique(keys & np.uint64((1 << 8 * low) - 1), return_inverse=True)
            for bits, (nodes, sums) in enumerate([*Model(keys, ns, depth, low).below, (above, np.bincount(of, ns, len(above)))]):
                yield pd.DataFrame({"bucket": bucket, "codes": None, "counts": None, "bits": bits, "node": nodes.astype(np.int64), "total": sums})

    dealt = asked.select("bucket", "codes", "counts")
    if shares > 1:
        parted = asked.select("bucket", F.pmod(F.xxhash64("block"), F.lit(shares)).cast("int").alias("share"), "codes", "counts")
        dealt = staged(parted.repartition("bucket", "share").sortWithinPartitions("bucket", "share").mapInPandas(summed, "bucket int, codes binary, counts binary"), "sums")
    dealt = dealt.repartition("bucket").sortWithinPartitions("bucket")
    grown = staged(dealt.mapInPandas(grow, "bucket int, codes binary, counts binary, bits int, node long, total double"), "grams")
    grams, top = grown.where("codes is not null").select("bucket", "codes", "counts"), None
    if low:
        sums = grown.where("bits >= 0").groupBy("bits", "node").agg(F.sum("total").alias("total")).toArrow().to_pandas().sort_values(["bits", "node"])
        at = [sums[sums["bits"] == k] for k in range(9)]
        at = [(x["node"].to_numpy().astype(np.uint64), x["total"].to_numpy()) for x in at]
        top = Top(*at[8], at[:8], low)
    return grams, top


def answers(asked: DataFrame, grams: DataFrame, top, depth: int, shares: int = 1) -> DataFrame:
    """(block, codes, logs): log10 probabilities of the codes that a block asks for.

    The blocks of a bucket are answered in ``shares`` parts, each by its own model of the bucket.
    """
    low = min(LOW, depth)

    def answer(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        none = (np.zeros(0, np.uint64), np.zeros(0, np.int64))
        for _, group in groupby(_rows(batches), itemgetter(0, 1)):
            model, out, size = None, [], 0
            for *_, block, codes, ns in group:
                codes = _codes(codes)
                if block < 0:
                    model = Model(codes, _codes(ns, np.int64), depth, low, top.value)
                    continue
                model = model or Model(*none, depth, low, top.value)
                out.append((block, _planes(codes), model.score(codes).astype(np.float32).tobytes()))
                size += len(codes)
                if size > BATCH:
                    yield pd.DataFrame(out, columns=["block", "codes", "logs"])
                    out, size = [], 0
            if out:
                yield pd.DataFrame(out, columns=["block", "codes", "logs"])

    share = F.pmod(F.xxhash64("block"), F.lit(shares)).cast("int").alias("share")
    both = asked.select("bucket", share, "block", "codes", F.lit(None).cast("binary").alias("counts"))
    both = both.unionByName(grams.select("bucket", F.explode(F.sequence(F.lit(0), F.lit(shares - 1))).alias("share"), F.lit(-1).cast("long").alias("block"), "codes", "counts"))
    return both.repartition("bucket", "share").sortWithinPartitions("bucket", "share", "block").mapInPandas(answer, "block long, codes binary, logs binary")


def hot_words(counts: DataFrame, max_hot: int) -> tuple[int, pd.DataFrame]:
    """The least count whose words fit ``max_hot``, and those words."""
    steps = counts.groupBy(F.floor(F.log2("c") * 4).alias("step")).agg(F.count("*").alias("n"), F.min("c").alias("least")).orderBy(F.desc("step")).collect()
    least, total = 1 << 62, 0
    for r in steps:
        if total + r["n"] > max_hot:
            break
        total, least = total + r["n"], r["least"]
    return least, counts.where(F.col("c") >= least).toArrow().to_pandas()


def score(docs: DataFrame, text: str = "text", key: str = "doc_id", folds: int = 5, held: int = 1, depth: int = 5, max_hot: int = 1 << 17) -> DataFrame:
    """One row per document; see the module's text for what each column holds."""
    spark = docs.sparkSession
    rows = bounded_batches(docs).select(F.col(key).alias("_key"), F.coalesce(F.col(text), F.lit("")).alias("_text"), F.coalesce(fold(F.col(key), folds) == held, F.lit(False)).alias("held_out"))
    n_bytes = rows.agg(F.coalesce(F.sum(F.octet_length("_text") + 1), F.lit(0))).first()[0]
    shares = max(1, math.ceil(n_bytes / BLOCK / TOGETHER))
    met = counts_of(rows, depth, buckets_of(n_bytes))
    asked, texts = met.where("bucket >= 0"), met.where(f"bucket = {TEXT}").select("block", "_key", "held_out", "body")
    grams, top = fit(asked, depth, shares)
    logs = answers(asked, grams, spark.sparkContext.broadcast(top), depth, shares)
    counts = staged(met.where(f"bucket = {WORD}").groupBy("word").agg(F.sum("n").alias("c")), "words")
    ends = texts.where("not held_out").count()
    words, kinds = counts.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count("*")).first()
    total, kinds = words + ends, kinds + (ends > 0)
    least, hot = hot_words(counts, max_hot)
    scale = math.log10(total + 0.5 * (kinds + 1))
    table = spark.sparkContext.broadcast({w: math.log10(c + 0.5) - scale for w, c in zip(map(bytes, hot["word"]), hot["c"].tolist())})
    end_log = math.log10(ends + 0.5) - scale

    def run(batch: pd.DataFrame, answered: pd.DataFrame) -> pd.DataFrame:
        known, out = table.value, []
        slots = Slots(np.concatenate([_codes(c) for c in answered["codes"]]))
        values = np.concatenate([np.frombuffer(v, np.float32) for v in answered["logs"]]).astype(np.float64)
        for part in _slices((batch["body"].str.len() + 1).tolist()):
            bodies = [bytes(b) for b in batch["body"].iloc[part]]
            codes, starts = stream(bodies, depth)
            at = slots.find(codes)
            if len(at) and at.min() < 0:
                raise RuntimeError("a block lacks an answer for one of its codes")
            scores = np.add.reduceat(values[at], starts[:-1]).tolist()
            for key_, held_, body, s in zip(batch["_key"].iloc[part], batch["held_out"].iloc[part], bodies, scores):
                ws = body.split()
                logs = list(map(known.get, ws))
                rare = [w for w, x in zip(ws, logs) if x is None]
                out.append((key_, held_, len(ws) + 1, len(ws) - len(rare) + (ends > 0), math.fsum(x for x in logs if x is not None) + end_log, s, len(body) + 1, rare))
        frame = pd.DataFrame(out, columns=["_key", "held_out", "n_tokens", "n_known", "base_score", "score", "n_coded", "rare"])
        frame["_key"] = pd.array(frame["_key"], dtype=batch["_key"].dtype if len(frame) else None) if frame["_key"].notna().all() else frame["_key"]
        return frame

    kind = rows.schema["_key"].dataType.simpleString()
    part = texts.groupBy("block").cogroup(logs.groupBy("block")).applyInPandas(run, f"_key {kind}, held_out boolean, n_tokens long, n_known long, base_score double, score double, n_coded long, rare array<binary>")
    part = staged(part.withColumn("_row", F.monotonically_increasing_id()), "scored")
    rare = part.select("_row", F.explode("rare").alias("word")).groupBy("_row", "word").agg(F.count("*").alias("k"))
    met = rare.join(counts.where(F.col("c") < least), "word", "left")
    met = met.groupBy("_row").agg(F.sum(F.when(F.col("c").isNotNull(), F.col("k"))).alias("met"), F.sum(F.col("k") * (F.log10(F.coalesce("c", F.lit(0)) + 0.5) - scale)).alias("log"))
    return part.drop("rare").join(met, "_row", "left").select(
        F.col("_key").alias(key), "held_out", "n_tokens",
        (F.col("n_known") + F.coalesce("met", F.lit(0))).alias("n_known"),
        F.lit(total).cast("long").alias("train_tokens"),
        (F.col("base_score") + F.coalesce("log", F.lit(0.0))).alias("base_score"), "score",
        "n_coded", (-F.col("score") * math.log2(10.0) / F.col("n_coded")).alias("bits_per_byte"),
    )
