"""MinHash near-dedup with HyperMinHash registers.

A document's shingles are hashed once into ``REGISTERS`` buckets; a bucket
keeps, for its least hash, the count of leading zeros and some mantissa bits in
16 bits.  Empty buckets borrow from others by a fixed order.  Six registers
make a band; documents that share a band are candidates.  The share of equal
registers, corrected for chance collisions, estimates the Jaccard similarity;
what may reach the threshold is verified on the full shingle sets.

Equal sequences of words are one class from the start (by a 128-bit digest of
all words).  In a bucket of a band every class is first compared with the least one; what those links join is one component.
Only classes of different components are then compared among each other, in
tiles, so that a group of copies is never expanded into all pairs and no link
between components is lost.

Rows: null texts and texts without words have an empty set and link with
nothing; rows with a null id are returned with a null component and kept;
rows that share an id, whatever their texts, are one node and all get its
component; ids may be of any type that
has an order; a very long text is one row whose shingles are verified as one
set; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from fractions import Fraction
import hashlib

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, components, staged, words_of

REGISTERS, BAND, MANTISSA, TILE = 192, 6, 10, 512
BANDS = REGISTERS // BAND
_ORDER = np.random.default_rng(7).integers(0, REGISTERS, (64, REGISTERS))


def shingles(text: str | None, width: int) -> set:
    """Distinct runs of ``width`` words; fewer words are one shingle."""
    words = words_of(text)
    if not words:
        return set()
    if len(words) < width:
        return {tuple(words)}
    return set(zip(*[words[k:] for k in range(width)]))


_MULTIPLIERS = np.random.default_rng(11).integers(1 << 62, 1 << 63, 16, dtype=np.uint64) | np.uint64(1)


class _Hashes(dict):
    """64-bit hashes of words met so far."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 100_000:
            self.clear()
        h = xxhash.xxh3_64_intdigest(word)
        if len(word) < 100:
            self[word] = h
        return h


_WORDS = _Hashes()


def shingle_hashes(words: list[bytes], width: int) -> np.ndarray:
    """Distinct 64-bit hashes of the shingles, sorted."""
    if not words:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(_WORDS.__getitem__, words), np.uint64, len(words))
    k = min(width, len(h))
    out = np.full(len(h) - k + 1, len(words) if len(words) < width else width, np.uint64)
    for j in range(k):
        out = (out ^ (out >> np.uint64(29))) * _MULTIPLIERS[0] + h[j : len(h) - k + 1 + j] * _MULTIPLIERS[1]
    out = (out ^ (out >> np.uint64(32))) * _MULTIPLIERS[2]
    out ^= out >> np.uint64(29)
    out = np.sort(out)
    return out[np.concatenate([[True], out[1:] != out[:-1]])]


def registers(hashes: np.ndarray) -> np.ndarray:
    """HyperMinHash registers: 6 bits of leading zeros, 10 of mantissa."""
    if not len(hashes):
        return np.zeros(REGISTERS, np.uint16)
    # The top half of a hash, times the number of buckets, gives bucket and remainder.
    scaled = (hashes >> np.uint64(32)) * np.uint64(REGISTERS)
    bucket = (scaled >> np.uint64(32)).astype(np.int64)
    rest = (scaled << np.uint64(32)) | (hashes & np.uint64(0xFFFFFFFF))
    # Hashes are sorted, so the first of each bucket is its least.
    used, first = np.unique(bucket, return_index=True)
    least = rest[first] | np.uint64(1 << 6)
    zeros = 63 - np.floor(np.log2(least.astype(np.float64))).astype(np.int64)
    zeros = np.clip(zeros, 0, 62)
    mantissa = ((least << (zeros + 1).astype(np.uint64)) >> np.uint64(64 - MANTISSA)).astype(np.int64)
    out = np.full(REGISTERS, -1, np.int64)
    out[used] = (zeros << MANTISSA) | mantissa
    own = out >= 0
    for row in _ORDER:
        if (out >= 0).all():
            break
        empty = np.flatnonzero(out < 0)
        out[empty] = np.where(own[row[empty]], out[row[empty]], -1)
    out[out < 0] = out[used[0]]
    return out.astype(np.uint16)


_BAND_MIX = np.random.default_rng(13).integers(1 << 61, 1 << 62, BAND, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def band_keys(regs: np.ndarray) -> np.ndarray:
    """One 64-bit key for each band of registers."""
    h = ((regs.reshape(BANDS, BAND).astype(np.uint64) + np.uint64(1)) * _BAND_MIX).sum(axis=1, dtype=np.uint64)
    return ((h ^ (h >> np.uint64(31))) * _MULTIPLIERS[3]).view(np.int64)


def estimate(equal: np.ndarray) -> np.ndarray:
    """Jaccard similarity from the share of equal registers, less chance collisions."""
    chance = 1.0 / (3.0 * (1 << MANTISSA))
    return np.maximum(0.0, (equal - chance) / (1.0 - chance))


def floor_of(n, threshold: float):
    """The least estimate at which a pair is verified: five deviations below."""
    return threshold - 5.0 * np.sqrt(threshold * (1 - threshold) / np.minimum(REGISTERS, np.maximum(n, 1)))


def signatures(docs: DataFrame, width: int, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(_key, n_shingles, _set, _bands, _regs): set size, digest of the words, band keys, registers."""

    @F.pandas_udf("n long, set binary, bands array<long>, regs binary")
    def of(texts: pd.Series) -> pd.DataFrame:
        out = []
        for t in texts:
            words = words_of(t)
            h = shingle_hashes(words, width)
            if len(h):
                regs = registers(h)
                out.append((len(h), hashlib.blake2b(b" ".join(words), digest_size=16).digest(), band_keys(regs), regs.tobytes()))
            else:
                out.append((0, None, None, None))
        return pd.DataFrame(out, columns=["n", "set", "bands", "regs"])

    rows = bounded_batches(docs).select(F.col(key).alias("_key"), of(F.col(text)).alias("_s"))
    return rows.select("_key", F.col("_s.n").alias("n_shingles"), F.col("_s.set").alias("_set"), F.col("_s.bands").alias("_bands"), F.col("_s.regs").alias("_regs"))


def _matrix(regs) -> np.ndarray:
    return np.frombuffer(b"".join(regs), np.uint16).reshape(-1, REGISTERS)


def _may(equal: np.ndarray, na: np.ndarray, nb: np.ndarray, threshold: float) -> np.ndarray:
    """Whether pairs with this share of equal registers may reach the threshold."""
    small, large = np.minimum(na, nb), np.maximum(na, nb)
    return (estimate(equal) >= floor_of(small, threshold)) & (small >= threshold * large - 1e-9)


def _estimated(pairs: DataFrame, threshold: float) -> DataFrame:
    """Pairs (a, b, na, nb, ra, rb) whose estimate may reach the threshold."""

    @F.pandas_udf("boolean")
    def may(ra: pd.Series, rb: pd.Series, na: pd.Series, nb: pd.Series) -> pd.Series:
        if not len(ra):
            return pd.Series([], dtype=bool)
        return pd.Series(_may((_matrix(ra) == _matrix(rb)).mean(axis=1), na.to_numpy(), nb.to_numpy(), threshold))

    return pairs.where(may("ra", "rb", "na", "nb")).select("a", "b")


def verified(pairs: DataFrame, docs: DataFrame, width: int, least: Fraction, text: str = "text", key: str = "doc_id") -> DataFrame:
    """The pairs (a, b) of ids whose full shingle sets are similar enough."""
    texts = docs.select(F.col(key).alias("_key"), F.col(text).alias("_text"))
    both = pairs.join(texts.select(F.col("_key").alias("b"), F.col("_text").alias("_tb")), "b").join(texts.select(F.col("_key").alias("a"), F.col("_text").alias("_ta")), "a")

    def test(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        last, held = None, set()
        for batch in batches:
            good = []
            for ta, tb in zip(batch["_ta"], batch["_tb"]):
                if ta != last:
                    last, held = ta, shingles(ta, width)
                other = shingles(tb, width)
                common = len(held & other)
                good.append(common * least.denominator >= least.numerator * (len(held) + len(other) - common))
            yield batch.loc[good, ["a", "b"]]

    kind = pairs.schema["a"].dataType.simpleString()
    return both.mapInPandas(test, f"a {kind}, b {kind}").distinct()


def link(docs: DataFrame, width: int = 5, least: Fraction = Fraction(4, 5), text: str = "text", key: str = "doc_id") -> DataFrame:
    """(key, n_shingles, component_id, kept) of every row."""
    named = docs.select(key, text).where(F.col(key).isNotNull())
    sig = staged(signatures(docs, width, text, key), "signatures")
    full = sig.where("n_shingles > 0 and _key is not null")
    classes = staged(full.groupBy("_set").agg(F.min("_key").alias("rep")), "classes")
    reps = full.join(classes.withColumnRenamed("_set", "_rs"), (F.col("rep") == F.col("_key")) & (F.col("_rs") == F.col("_set")))
    reps = staged(reps.select("rep", "_set", "n_shingles", "_bands", "_regs").dropDuplicates(["rep", "_set"]).drop("_set"), "reps")
    banded = reps.select("rep", F.posexplode("_bands").alias("_band", "_bits"))
    buckets = banded.groupBy("_band", "_bits").agg(F.min("rep").alias("center"), F.count("*").alias("n")).where("n > 1")
    members = staged(banded.join(staged(buckets, "buckets"), ["_band", "_bits"]), "members")
    stars = members.where("rep <> center").select(F.col("center").alias("a"), F.col("rep").alias("b")).distinct()
    threshold = float(least)
    # An id with several texts is one node: it joins the classes of them all.
    several = full.select("_key", "_set").distinct().groupBy("_key").agg(F.count("*").alias("n")).where("n > 1").select("_key")
    shared = full.select("_key", "_set").join(several, "_key").join(classes, "_set").select(F.col("_key").alias("a"), F.col("rep").alias("b")).where("a <> b").distinct()
    edges = staged(verified(_with_registers(stars, reps, threshold), named, width, least, text, key).unionByName(shared), "links")
    roots = staged(components(edges.toDF("u", "v")), "roots")
    more = _rest(members, roots, reps, named, width, least, text, key)
    if more.limit(1).count():
        roots = staged(components(edges.toDF("u", "v").unionByName(more)), "roots")
    known = staged(classes.join(roots, F.col("rep") == F.col("node"), "left").select("_set", F.coalesce("root", "rep").alias("component_id")), "known")
    out = sig.join(known, "_set", "left").select(F.col("_key").alias(key), "n_shingles", F.coalesce("component_id", "_key").alias("component_id"))
    return out.select(key, "n_shingles", F.when(F.col(key).isNotNull(), F.col("component_id")).alias("component_id"), F.coalesce(F.col(key) == F.col("component_id"), F.lit(True)).alias("kept"))


def _with_registers(pairs: DataFrame, reps: DataFrame, threshold: float) -> DataFrame:
    side = lambda x: reps.select(F.col("rep").alias(x), F.col("n_shingles").alias("n" + x), F.col("_regs").alias("r" + x))
    return staged(_estimated(pairs.join(side("b"), "b").join(side("a"), "a"), threshold), "pairs")


def _groups(df: DataFrame, keys: list[str], run, schema: str) -> DataFrame:
    """``run`` on each group of rows, as arrays by column; groups are of bounded size.

    Rows are sorted and streamed, which costs less for each group than a frame.
    """

    def stream(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held = None
        for batch in batches:
            frame = batch if held is None else pd.concat([held, batch], ignore_index=True)
            if not len(frame):
                continue
            k = frame[keys].to_numpy()
            cuts = [0, *(np.flatnonzero((k[1:] != k[:-1]).any(axis=1)) + 1).tolist(), len(frame)]
            columns = {c: frame[c].to_numpy() for c in frame.columns}
            out = [row for a, b in zip(cuts[:-2], cuts[1:-1]) for row in run({c: v[a:b] for c, v in columns.items()})]
            held = frame.iloc[cuts[-2] :]
            yield pd.DataFrame(out, columns=names)
        if held is not None:
            yield pd.DataFrame(run({c: held[c].to_numpy() for c in held.columns}), columns=names)

    names = [x.split()[0] for x in schema.split(", ")]
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return df.repartition(parts, *keys).sortWithinPartitions(*keys).mapInPandas(stream, schema)


def _pairs(g: dict, threshold: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows (i, j) and estimates of a tile's pairs of different components.

    A pair is looked at only in the first band that it shares.
    """
    lo, hi = (np.flatnonzero(g["_mine"] == g[x][0]) for x in ("_lo", "_hi"))
    regs, bands = _matrix(g["_regs"]), np.vstack(g["_bands"])[:, : int(g["_band"][0])]
    found = []
    for i in lo:
        j = hi[hi > i] if g["_lo"][0] == g["_hi"][0] else hi
        j = j[g["root"][j] != g["root"][i]]
        if len(j):
            equal = (regs[j] == regs[i]).mean(axis=1)
            j_ = _may(equal, g["n_shingles"][i], g["n_shingles"][j], threshold) & ~(bands[j] == bands[i]).any(axis=1)
            found.extend(zip([i] * int(j_.sum()), j[j_], equal[j_]))
    if not found:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
    i, j, e = zip(*found)
    return np.array(i), np.array(j), np.array(e)


def _rest(members: DataFrame, roots: DataFrame, reps: DataFrame, docs: DataFrame, width: int, least: Fraction, text: str, key: str) -> DataFrame:
    """Links (u, v) between components of a bucket that no star compared.

    Registers alone first tell which rows of a tile have a partner that may
    reach the threshold.  Those rows meet again with their texts; pairs are
    verified there, likeliest first, and skipped once a link joined them.
    """
    threshold, tile, kind = float(least), ["_band", "_bits", "_lo", "_hi"], reps.schema["rep"].dataType.simpleString()
    placed = members.where("rep <> center").join(roots, F.col("rep") == F.col("node"), "left").select("_band", "_bits", "n", "rep", F.coalesce("root", "rep").alias("root"))
    placed = staged(placed, "placed")
    mixed = staged(placed.groupBy("_band", "_bits").agg(F.min("root").alias("r0"), F.max("root").alias("r1")).where("r0 <> r1").select("_band", "_bits"), "mixed")
    tiles = F.ceil(F.col("n") / TILE).cast("int")
    dealt = placed.join(mixed, ["_band", "_bits"]).join(reps, "rep").withColumn("_mine", F.pmod(F.xxhash64("rep"), tiles).cast("int")).withColumn("_other", F.explode(F.sequence(F.lit(0), tiles - 1)))
    dealt = dealt.select("_band", "_bits", "rep", "root", "n_shingles", "_bands", "_regs", "_mine", F.least("_mine", "_other").alias("_lo"), F.greatest("_mine", "_other").alias("_hi"))

    def open_rows(g: dict) -> list[tuple]:
        if len(g["rep"]) < 2:
            return []
        i, j, _ = _pairs(g, threshold)
        return [tuple(g[c][0] for c in tile) + (g["rep"][k],) for k in sorted({*i.tolist(), *j.tolist()})]

    rows = staged(_groups(dealt, tile, open_rows, f"_band int, _bits long, _lo int, _hi int, rep {kind}"), "open")
    texts = docs.select(F.col(key).alias("rep"), F.col(text).alias("_text"))
    again = dealt.join(rows, [*tile, "rep"]).join(texts, "rep")

    def links(g: dict) -> list[tuple]:
        up: dict = {}

        def find(x):
            while up.setdefault(x, x) != x:
                up[x] = up[up[x]]
                x = up[x]
            return x

        i, j, e = _pairs(g, threshold)
        sets, out = {}, []
        for k in np.argsort(-e, kind="stable").tolist():
            a, b = int(i[k]), int(j[k])
            ra, rb = find(g["root"][a]), find(g["root"][b])
            if ra == rb:
                continue
            x, y = (sets[r] if r in sets else sets.setdefault(r, shingles(g["_text"][r], width)) for r in (a, b))
            common = len(x & y)
            if common * least.denominator >= least.numerator * (len(x) + len(y) - common):
                up[ra] = rb
                out.append((g["rep"][a], g["rep"][b]))
        return out

    return staged(_groups(again, tile, links, f"u {kind}, v {kind}"), "rest")
