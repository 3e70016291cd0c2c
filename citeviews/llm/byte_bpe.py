"""Byte-level BPE encoding and decoding with overlapping chunks.

Long texts are cut into chunks that overlap; chunks are split into pieces in
parallel, and neighbouring chunks are stitched at the first place in their
overlap where both splits have a boundary.  From there on both would split
alike, so the pieces of the later chunk go on where those of the earlier end.

Rows: null and empty texts have no ids; repeated rows and ids, null ones too,
are encoded each; a very long text is cut into chunks in one pass, and they are
dealt to all tasks; an empty table gives an empty result; other columns are not
read.
"""

from __future__ import annotations

import hashlib
from array import array
from functools import lru_cache
from itertools import chain

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bpe
from .common import bounded_batches, staged

CHUNK, OVERLAP = 1 << 16, 1 << 10


def boundaries(units: list[str], start: int) -> np.ndarray:
    """Offsets at which the units begin, and where the last ends."""
    return start + np.concatenate([[0], np.cumsum(np.fromiter(map(len, units), np.int64, len(units)))])


def meeting(left: np.ndarray, right: np.ndarray) -> int:
    """The first offset that both splits have as a boundary, -1 if there is none.

    The right chunk's own start is none of its boundaries (it may cut a unit),
    nor is the left chunk's end.
    """
    both = np.intersect1d(left[:-1], right[1:], assume_unique=True)
    return int(both[0]) if len(both) else -1


class Encoder:
    def __init__(self, path: str):
        self.ranks = bpe.tiktoken_ranks(path)
        self.bytes_of: list = [None] * (1 + max(self.ranks.ids.values()))
        for token, i in self.ranks.ids.items():
            self.bytes_of[i] = token
        self.kind = "H" if len(self.bytes_of) <= 1 << 16 else "I"
        self.known = bpe.Memo(self._unit, 400_000)

    def _unit(self, unit: str) -> bytes:
        """Ids of one unit, packed."""
        ids, parts = self.ranks.ids, self.ranks.parts
        word = unit[1:] if unit[0] == " " else unit
        if word.isascii() and word.isalpha():  # one piece, as most units are
            return array(self.kind, map(ids.__getitem__, parts(unit.encode()))).tobytes()
        return array(self.kind, [ids[t] for p in bpe.PIECE.findall(unit) for t in parts(p.encode("utf-8"))]).tobytes()

    def ids(self, units: list[str]) -> np.ndarray:
        return np.frombuffer(b"".join(map(self.known.__getitem__, units)), self.kind)

    def decode(self, ids) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids.tolist() if isinstance(ids, np.ndarray) else ids))

    def encode(self, text: str, chunk: int = CHUNK, overlap: int = OVERLAP) -> list[int]:
        """Ids of one text, chunk by chunk."""
        return self.ids(list(chain.from_iterable(stitch([bpe.UNIT.findall(text[a:b]) for a, b in spans(len(text), chunk, overlap)], spans(len(text), chunk, overlap))))).tolist()


def spans(n: int, chunk: int, overlap: int) -> list[tuple[int, int]]:
    starts = range(0, max(1, n - overlap), chunk) if n > chunk + overlap else [0]
    return [(a, min(n, a + chunk + overlap) if n > chunk + overlap else n) for a in starts]


def stitch(chunks: list[list[str]], at: list[tuple[int, int]]) -> list[list[str]]:
    """What each chunk contributes.  A gap with no meeting point is split again."""
    done: list[list[str]] = []
    held, start = chunks[0], at[0][0]
    for units, (a, _) in zip(chunks[1:], at[1:]):
        left, right = boundaries(held, start), boundaries(units, a)
        m = meeting(left[left >= a] if (left >= a).any() else left[-1:], right)
        if m < 0:  # one unit spans the overlap: join both texts and split them anew
            held = bpe.UNIT.findall("".join(held) + "".join(units)[int(left[-1]) - a :])
            continue
        k = int(np.searchsorted(left, m))
        done.append(held[:k])
        held, start = units[int(np.searchsorted(right, m)) :], m
    return [*done, held]


@lru_cache(maxsize=2)
def encoder(path: str) -> Encoder:
    return Encoder(path)


def encode(docs: DataFrame, path: str, text: str = "text", key: str = "doc_id", chunk: int = CHUNK, overlap: int = OVERLAP) -> DataFrame:
    """(key, ids array<int>) of every text.

    Short texts are encoded where they are read.  Chunks of long ones are dealt
    to all tasks, split and encoded there; their ids meet again by text.
    """
    rows = bounded_batches(docs).select(F.col(key).alias("_key"), F.coalesce(F.col(text), F.lit("")).alias("_text"))

    @F.pandas_udf("array<int>")
    def whole(texts: pd.Series) -> pd.Series:
        e = encoder(path)
        return pd.Series([e.ids(bpe.UNIT.findall(t)).astype(np.int32) for t in texts])

    short = rows.where(F.length("_text") <= chunk + overlap).select("_key", whole("_text").alias("ids"))
    return short.unionByName(_long(rows.where(F.length("_text") > chunk + overlap), path, chunk, overlap)).withColumnRenamed("_key", key)


def edges(text: str, chunk: int, overlap: int) -> tuple[list[int], list[int]]:
    """Boundaries of a chunk's split in its first overlap, and in the one it shares with the next.

    Offsets count from where that overlap begins; a chunk's own ends are none.
    """
    at = boundaries(bpe.UNIT.findall(text), 0)[1:]
    at = at[at < len(text)] if len(text) > chunk else at
    return at[at <= overlap].tolist(), (at[(at >= chunk) & (at <= chunk + overlap)] - chunk).tolist()


def owned(chunks: list[tuple[int, list[int], list[int]]]) -> list[tuple[int, int, int]]:
    """(chunk, run, offset of its first own unit) of a text's chunks (number, first, shared boundaries).

    Neighbours part at the first boundary that both splits have in their
    overlap; where there is none, one unit spans it and they form one run.
    """
    out, run, last = [], 0, None
    for k, head, tail in sorted(chunks):
        both = set(last) & set(head) if last is not None else {0}
        if both:
            run = k
        out.append((k, run, min(both) if both else -1))
        last = tail
    return out


def _long(rows: DataFrame, path: str, chunk: int, overlap: int) -> DataFrame:
    """(_key, ids) of long texts: chunks are split and encoded where they lie.

    Only boundaries inside overlaps meet by text; a chunk then encodes the units
    it owns, and ids are put together.  Chunks that one unit spans are encoded
    as one.
    """
    kind = rows.schema["_key"].dataType.simpleString()

    def cut(batches):
        for batch in batches:
            for key, row, text in zip(batch["_key"], batch["_row"], batch["_text"]):
                at = spans(len(text), chunk, overlap)
                for k in range(0, len(at), 64):
                    part = at[k : k + 64]
                    yield pd.DataFrame({"_key": pd.Series([key] * len(part), dtype=batch["_key"].dtype), "_row": row, "_k": range(k, k + len(part)), "_text": [text[a:b] for a, b in part]})

    dealt = rows.withColumn("_row", F.monotonically_increasing_id()).mapInPandas(cut, f"_key {kind}, _row long, _k int, _text string")
    chunks = staged(dealt.repartition("_row", "_k"), "chunks")

    @F.pandas_udf("head array<int>, tail array<int>")
    def marks(texts: pd.Series) -> pd.DataFrame:
        return pd.DataFrame([edges(t, chunk, overlap) for t in texts], columns=["head", "tail"])

    @F.pandas_udf("array<struct<k:int,run:int,own:int>>")
    def places(lists: pd.Series) -> pd.Series:
        return pd.Series([[{"k": k, "run": r, "own": o} for k, r, o in owned([(x["_k"], x["head"], x["tail"]) for x in parts])] for parts in lists])

    met = chunks.select("_row", "_k", marks("_text").alias("_m")).groupBy("_row").agg(F.collect_list(F.struct("_k", "_m.head", "_m.tail")).alias("_parts"))
    runs = met.select("_row", F.explode(places("_parts")).alias("_p")).select("_row", F.col("_p.k").alias("_k"), F.col("_p.run").alias("_run"), F.col("_p.own").alias("_own"))
    # A run ends where the next one begins.
    after = runs.where("_own >= 0 and _k > 0").select("_row", (F.col("_k") - 1).alias("_k"), F.col("_own").alias("_next"))
    placed = chunks.join(runs, ["_row", "_k"]).join(after, ["_row", "_k"], "left")

    def run(batch: pd.DataFrame) -> pd.DataFrame:
        batch = batch.sort_values("_k")
        texts = batch["_text"].tolist()
        whole = "".join(t[:chunk] for t in texts[:-1]) + texts[-1]
        start, stop = int(batch["_own"].iloc[0]), batch["_next"].iloc[-1]
        stop = len(whole) if pd.isna(stop) else (len(texts) - 1) * chunk + chunk + int(stop)
        ids = encoder(path).ids(bpe.UNIT.findall(whole[start:stop])).astype(np.int32)
        return pd.DataFrame({"_key": batch["_key"].iloc[:1].reset_index(drop=True), "_row": batch["_row"].iloc[0], "_run": batch["_run"].iloc[0], "ids": [ids]})

    pieces = placed.groupBy("_row", "_run").applyInPandas(run, f"_key {kind}, _row long, _run int, ids array<int>")
    joined = pieces.groupBy("_row").agg(F.first("_key").alias("_key"), F.array_sort(F.collect_list(F.struct("_run", "ids"))).alias("_s"))
    return joined.select("_key", F.flatten(F.col("_s.ids")).alias("ids"))


def decode(encoded: DataFrame, path: str, ids: str = "ids") -> DataFrame:
    """Adds ``decoded``, the bytes that the ids stand for."""

    @F.pandas_udf("binary")
    def back(lists: pd.Series) -> pd.Series:
        e = encoder(path)
        return pd.Series([e.decode(x) if x is not None else None for x in lists])

    return encoded.withColumn("decoded", back(F.col(ids)))


def digests(docs: DataFrame, path: str, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(key, n_tokens, ids_sha256, decoded_sha256), the ids decoded again.

    The same encoder and decoder as above, in one pass for short texts.
    """
    rows = bounded_batches(docs).select(F.col(key).alias("_key"), F.coalesce(F.col(text), F.lit("")).alias("_text"))
    far = CHUNK + OVERLAP

    def sums(lists) -> pd.DataFrame:
        e = encoder(path)
        sha = lambda b: hashlib.sha256(b).hexdigest()
        return pd.DataFrame([(len(x), sha(",".join(map(str, x)).encode()), sha(e.decode(x))) for x in (ids.tolist() for ids in lists)], columns=["n_tokens", "ids_sha256", "decoded_sha256"])

    @F.pandas_udf("n_tokens long, ids_sha256 string, decoded_sha256 string")
    def of_texts(texts: pd.Series) -> pd.DataFrame:
        e = encoder(path)
        return sums(e.ids(bpe.UNIT.findall(t)) for t in texts)

    @F.pandas_udf("n_tokens long, ids_sha256 string, decoded_sha256 string")
    def of_ids(lists: pd.Series) -> pd.DataFrame:
        return sums(lists)

    short = rows.where(F.length("_text") <= far).select("_key", of_texts("_text").alias("d"))
    long = _long(rows.where(F.length("_text") > far), path, CHUNK, OVERLAP).select("_key", of_ids("ids").alias("d"))
    return short.unionByName(long).select(F.col("_key").alias(key), "d.*")
