"""Token-id output in directly addressable codes, and its reader.

Texts are encoded word by word (words between blanks are encoded alike
wherever they stand), ids are dealt into ranges of ascending keys, and each
range is written as segments: the keys and lengths of some documents and the
ids of all of them as ``Codes``.  Segments are rows of a table, so that any
store that Spark writes will do; ``codes`` is the binary format itself.

Rows: null and empty texts hold the end id alone; null keys come first; rows
that repeat a key follow each other, shorter ones first; a very long text is
one document of one segment; an empty table gives no segments; other columns
are not read.  A document is never cut: a segment
ends once it holds ``SEGMENT`` ids or more.
"""

from __future__ import annotations

from array import array
from collections.abc import Iterator
from functools import lru_cache
import re
import unicodedata
import uuid
import zlib

import numpy as np
import pandas as pd
import regex
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe
from .codes import Codes
from .common import bounded_batches, shared_dir

SEGMENT = 1 << 20
#: Characters that Python takes for blanks and the tokenizer doesn't, or that
#: may belong to a special token: such texts are encoded in one piece.
_WHOLE = ("<|", "\x1c", "\x1d", "\x1e", "\x1f")


#: Fixed value: how the vocabulary splits a word without blanks.
_PIECE = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")
#: Below this letter, normalising to composed form changes nothing.
_COMPOSED = "\u0250"


def _latin_pieces() -> re.Pattern:
    """The same split for texts whose characters all fit one byte."""
    kinds = {c: unicodedata.category(c)[0] for c in map(chr, range(256))}
    letters, numbers = (re.escape("".join(c for c, k in kinds.items() if k == x)) for x in "LN")
    return re.compile(rf"'s|'t|'re|'ve|'m|'ll|'d|[{letters}]+|[{numbers}]|[^\s{letters}{numbers}]+")


_LATIN_PIECE = _latin_pieces()


def latin(text: str) -> bool:
    try:
        return text.isascii() or text.encode("latin-1") is not None
    except UnicodeEncodeError:
        return False


def narrow(size: int) -> bool:
    return size <= 1 << 16


class WordEncoder:
    """Ids of texts.  Texts of one-byte characters are split into pieces at once,
    others word by word: Latin words here, the rest by the library."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.merges = self.tokenizer.model.tokenize
        self.kind = "H" if narrow(self.tokenizer.get_vocab_size()) else "I"
        self.letters = {b: c for c, b in bpe.byte_letters().items()}
        self.pieces = bpe.Memo(self._piece, 800_000)
        self.known = bpe.Memo(self._word, 100_000)

    def whole(self, text: str) -> bytes:
        return array(self.kind, self.tokenizer.encode(text, add_special_tokens=False).ids).tobytes()

    def _piece(self, piece: str) -> bytes:
        """The library's merges on a piece; printable ASCII stands for its own bytes."""
        letters = piece if piece.isascii() and piece.isprintable() else "".join(map(self.letters.__getitem__, piece.encode("utf-8")))
        return array(self.kind, [t.id for t in self.merges(letters)]).tobytes()

    def _word(self, word: str) -> bytes:
        if not word.isascii() and max(word) >= _COMPOSED:
            return self.whole(word)
        word = word.lower()
        if word.isalpha():
            return self.pieces[word]
        if word[:-1].isalpha() and word[-1] in ".,":
            return self.pieces[word[:-1]] + self.pieces[word[-1]]
        return b"".join(map(self.pieces.__getitem__, _PIECE.findall(word)))

    def encode(self, text: str) -> bytes:
        if any(x in text for x in _WHOLE):
            return self.whole(text)
        if latin(text):
            return b"".join(map(self.pieces.__getitem__, _LATIN_PIECE.findall(text.lower())))
        return b"".join(map(self.known.__getitem__, text.split()))


@lru_cache(maxsize=2)
def encoder(path: str) -> WordEncoder:
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    return WordEncoder(path)


def encode(docs: DataFrame, path: str, end: int | None = 1, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(_key, _ids): ids as bytes (16 or 32 bits by the size of the vocabulary), the end id last."""

    @F.pandas_udf("binary")
    def ids(texts: pd.Series) -> pd.Series:
        e = encoder(path)
        tail = b"" if end is None else array(e.kind, [end]).tobytes()
        return pd.Series([e.encode(t) + tail for t in texts], dtype=object)

    return bounded_batches(docs).select(F.col(key).alias("_key"), ids(F.coalesce(F.col(text), F.lit(""))).alias("_ids"))


def _bounds_below(bounds: list, key: Column) -> Column:
    """How many of the sorted bounds lie below the key: first every root of their number, then those between."""
    step = max(1, int(len(bounds) ** 0.5))
    low = lambda some: F.coalesce(F.size(F.filter(some, lambda b: b < key)), F.lit(0))
    whole = F.greatest(low(F.array(*[F.lit(b) for b in bounds[::step]])) - 1, F.lit(0)) * step
    return whole + low(F.slice(F.array(*[F.lit(b) for b in bounds]), whole + 1, step))


def write(docs: DataFrame, path: str, out: str, end: int | None = 1, parts: int | None = None, width: int = 8, text: str = "text", key: str = "doc_id") -> None:
    """Write the documents in ascending order of their keys.

    Range bounds come from the keys alone, so texts are encoded only once.
    """
    spark = docs.sparkSession
    parts = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    bounds = docs.select(F.percentile_approx(key, [k / parts for k in range(1, parts)], 100 * parts)).first()[0] if parts > 1 else None
    bounds = sorted(set(bounds or []))
    encoded = encode(docs, path, end, text, key)
    part = _bounds_below(bounds, F.col("_key")) if bounds else F.lit(0)
    part = F.when(F.col("_key").isNull(), F.lit(0)).otherwise(part)
    dealt = encoded.withColumn("_part", part.cast("int")).repartitionById(len(bounds) + 1, F.col("_part"))
    dealt = dealt.sortWithinPartitions("_part", F.col("_key").asc_nulls_first(), F.length("_ids"), "_ids")

    def segments(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        kind_ = np.dtype(encoder(path).kind)
        keys, ids, total, at, inside = [], [], 0, None, 0

        def flush():
            flat = np.frombuffer(b"".join(ids), kind_)
            return pd.DataFrame({"part": [at], "inside": [inside], "n_ids": [len(flat)], "keys": [keys], "sizes": [[len(x) // kind_.itemsize for x in ids]], "codes": [Codes.of(flat, width).to_bytes()]})

        for batch in batches:
            for p, k, x in zip(batch["_part"], batch["_key"], batch["_ids"]):
                if ids and (p != at or total >= SEGMENT):
                    yield flush()
                    inside = inside + total if p == at else 0
                    keys, ids, total = [], [], 0
                at = p
                keys.append(None if pd.isna(k) else k)
                ids.append(x)
                total += len(x) // kind_.itemsize
        if ids:
            yield flush()

    kind = encoded.schema["_key"].dataType.simpleString()
    dealt.mapInPandas(segments, f"part int, inside long, n_ids long, keys array<{kind}>, sizes array<int>, codes binary").write.parquet(out)


def read(spark: SparkSession, path: str) -> DataFrame:
    """The segments, with ``first``: how many ids stand before each.

    A segment knows what stands before it in its part; parts are as many as
    ``write`` was told to make, and one total for each is broadcast.
    """
    rows = spark.read.parquet(path)
    totals = rows.groupBy("part").agg(F.sum("n_ids").alias("n")).orderBy("part").collect()
    before, total = [], 0
    for r in totals:
        before.append((r["part"], total))
        total += r["n"]
    starts = spark.createDataFrame(before, "part int, before long")
    return rows.join(F.broadcast(starts), "part").withColumn("first", F.col("before") + F.col("inside"))


def documents(segments: DataFrame) -> DataFrame:
    """(key, start, n_tokens, ids_crc32) of every document in the segments."""

    def unpack(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for first, keys, sizes, raw in zip(batch["first"], batch["keys"], batch["sizes"], batch["codes"]):
                flat = Codes.from_bytes(raw).all().astype("<u4").tobytes()
                sizes = np.asarray(sizes, np.int64)
                ends = np.cumsum(sizes)
                sums = [zlib.crc32(flat[4 * (e - n) : 4 * e]) for e, n in zip(ends.tolist(), sizes.tolist())]
                yield pd.DataFrame({"key": keys, "start": first + ends - sizes, "n_tokens": sizes, "ids_crc32": np.array(sums, np.int64)})

    kind = segments.schema["keys"].dataType.elementType.simpleString()
    return segments.select("first", "keys", "sizes", "codes").mapInPandas(unpack, f"key {kind}, start long, n_tokens long, ids_crc32 long")


def token_at(segments: DataFrame, places: DataFrame, place: str = "place") -> DataFrame:
    """(place, id): single ids of the whole corpus, read without decoding others."""

    @F.pandas_udf("int")
    def one(raw: pd.Series, i: pd.Series) -> pd.Series:
        return pd.Series([Codes.from_bytes(r)[int(k)] for r, k in zip(raw, i)], dtype="int32")

    # Both sides meet by cells of a segment's size, so the join is an equality and any number of places will do.
    cell = lambda at: F.floor(at / F.lit(SEGMENT))
    last = F.col("first") + F.col("n_ids") - 1
    spans = segments.where("n_ids > 0").withColumn("_cell", F.explode(F.sequence(cell(F.col("first")), cell(last))))
    hit = places.select(place).withColumn("_cell", cell(F.col(place))).join(spans, "_cell")
    hit = hit.where((F.col(place) >= F.col("first")) & (F.col(place) <= last))
    return hit.select(place, one("codes", F.col(place) - F.col("first")).alias("id"))


def round_trip(docs: DataFrame, path: str, end: int = 1, text: str = "text", key: str = "doc_id") -> DataFrame:
    """Write to the shared folder, read back: (key, start, n_tokens, ids_crc32)."""
    out = f"{shared_dir(docs.sparkSession)}/tokens-{uuid.uuid4().hex}"
    write(docs, path, out, end, None, 8, text, key)
    return documents(read(docs.sparkSession, out)).withColumnRenamed("key", key)
