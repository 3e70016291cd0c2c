"""Token counts: exact counts at every prefix of a text, kept as a table.

A text is cut into units; each distinct unit gets its prefix table once, by
dynamic programming over the bytes of its pieces (``Ranks.prefix_counts``).
The count of a whole text is the last entry of its table.  ``prefix_tables``
stores the count at every character of every text; truncation and budget
questions are answered from the stored table by binary search, and no text is
encoded again.

Rows: nulls and empty texts count 0 tokens; repeated rows are counted each; a
null id is kept; a very long text is one row, and takes time in proportion to
its bytes, whether it is one word or holds thousands of special strings; an
empty table gives an empty result; other columns of the input are not read.
"""

from __future__ import annotations

import re
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bpe
from .common import bounded_batches

#: Ends that a cut inside a contraction leaves: it is no contraction then, but two pieces.
_CUT = re.compile("'[rvl]")


def longest_prefix(counts: np.ndarray, budget: int) -> int:
    """The most characters whose tokens stay within a budget, from the counts at every prefix.

    Counts may fall by a longer prefix; the least count from each place on
    never falls, so a binary search finds the last place within the budget.
    """
    least = np.minimum.accumulate(counts[::-1])[::-1]
    return max(0, int(np.searchsorted(least, budget, "right")) - 1)


class PrefixTable:
    """Token counts at every prefix of a text, in characters."""

    def __init__(self, counter: "Counter", text: str):
        self.counts = counter.table(text)

    def count(self, chars: int | None = None) -> int:
        """Tokens of the first ``chars`` characters."""
        last = len(self.counts) - 1
        return int(self.counts[last if chars is None else max(0, min(chars, last))])

    def truncate(self, budget: int) -> int:
        """The most characters whose tokens stay within the budget."""
        return longest_prefix(self.counts, budget)


class Counter:
    def __init__(self, path: str):
        self.ranks = bpe.json_ranks(path)
        special = sorted(bpe.special_tokens(path), key=len, reverse=True)
        self.special = re.compile("|".join(map(re.escape, special)) if special else r"(?!)")
        self.pieces = bpe.Memo(lambda p: self.ranks.prefix_counts(p.encode("utf-8"))[-1])
        self.known = bpe.Memo(lambda u: sum(map(self.pieces.__getitem__, bpe.PIECE.findall(u))))
        self.tables = bpe.Memo(self._unit_table, 100_000)

    def _plain(self, text: str) -> int:
        return sum(map(self.known.__getitem__, bpe.UNIT.findall(text)))

    def count(self, text: str) -> int:
        """Tokens of a whole text; special strings stand alone as one token."""
        if "<" not in text or not self.special.search(text):
            return self._plain(text)
        total = at = 0
        for m in self.special.finditer(text):
            total += self._plain(text[at : m.start()]) + 1
            at = m.end()
        return total + self._plain(text[at:])

    def _piece_table(self, piece: str) -> np.ndarray:
        """Counts at every character of a piece."""
        counts = np.array(self.ranks.prefix_counts(piece.encode("utf-8")), np.int32)
        if piece.isascii():
            return counts
        ends = np.cumsum([0, *(len(c.encode("utf-8")) for c in piece)])
        return counts[ends]

    def _unit_table(self, unit: str) -> np.ndarray:
        """Counts at every character of a unit, each as if the text ended there."""
        word = unit.lstrip(bpe.BLANKS)
        blanks = len(unit) - len(word)
        out = np.zeros(len(unit) + 1, np.int32)
        if blanks:  # blanks at the end of a text are one piece
            out[: blanks + 1] = self._piece_table(unit[:blanks])
        at = total = 0
        for piece in bpe.PIECE.findall(unit):
            end = at + len(piece)
            if end > blanks:
                counts = self._piece_table(piece)
                if len(piece) == 3 and _CUT.match(piece):
                    counts = counts.copy()
                    counts[2] = self._plain(piece[:2])
                start = max(at, blanks)
                out[start + 1 : end + 1] = total + counts[start + 1 - at : end + 1 - at]
                total += int(counts[-1])
            else:
                total += self.pieces[piece]
            at = end
        return out

    def _ordinary(self, text: str) -> np.ndarray:
        parts, total = [np.zeros(1, np.int32)], 0
        for unit in bpe.UNIT.findall(text):
            t = self.tables[unit]
            parts.append(t[1:] + total)
            total += int(t[-1])
        return np.concatenate(parts)

    def table(self, text: str) -> np.ndarray:
        """Counts at every character of a text."""
        parts, total, at = [np.zeros(1, np.int32)], 0, 0
        for m in self.special.finditer(text):
            before = self._ordinary(text[at : m.start()])
            parts.append(before[1:] + total)
            # A part of a special string is ordinary text that goes on from the marks before it.
            mark = m.start()
            while mark > at and not text[mark - 1].isalnum():
                mark -= 1
            held = self._ordinary(text[mark : m.end() - 1])
            parts.append(held[m.start() - mark + 1 :] + (total + int(before[mark - at])))
            total += int(before[-1]) + 1
            parts.append(np.array([total], np.int32))
            at = m.end()
        parts.append(self._ordinary(text[at:])[1:] + total)
        return np.concatenate(parts).astype(np.int32)


@lru_cache(maxsize=2)
def counter(path: str) -> Counter:
    return Counter(path)


def count_tokens(docs: DataFrame, path: str, text: str = "text", key: str = "doc_id", limit: int = 1024) -> DataFrame:
    """(key, n_bytes, n_tokens, over_limit) of every text."""

    @F.pandas_udf("long")
    def tokens(texts: pd.Series) -> pd.Series:
        count = counter(path).count
        return pd.Series([count(t) if t else 0 for t in texts], dtype="int64")

    rows = bounded_batches(docs).select(F.col(key), F.coalesce(F.col(text), F.lit("")).alias("_text"))
    counted = rows.select(key, F.octet_length("_text").cast("long").alias("n_bytes"), tokens("_text").alias("n_tokens"))
    return counted.withColumn("over_limit", F.col("n_tokens") > limit)


def prefix_tables(docs: DataFrame, path: str, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(key, counts): for every text its token counts after 0, 1, 2, ... characters.

    Four bytes a character; write it once, and ask it any number of questions.
    """

    @F.pandas_udf("array<int>")
    def tables(texts: pd.Series) -> pd.Series:
        table = counter(path).table
        return pd.Series([table(t or "") for t in texts], dtype=object)

    return bounded_batches(docs).select(F.col(key), tables(F.col(text)).alias("counts"))


def truncation_of(tables: DataFrame, budget: int, key: str = "doc_id") -> DataFrame:
    """(key, keep_chars, n_tokens): the longest prefix within a budget, from stored tables alone."""

    @F.pandas_udf("keep_chars long, n_tokens long")
    def cut(lists: pd.Series) -> pd.DataFrame:
        kept = [longest_prefix(c, budget) for c in lists]
        return pd.DataFrame({"keep_chars": kept, "n_tokens": [int(c[k]) for c, k in zip(lists, kept)]}, dtype="int64")

    return tables.select(F.col(key), cut("counts").alias("_c")).select(key, "_c.*")


def truncation_points(docs: DataFrame, path: str, budget: int, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(key, keep_chars, n_tokens): the longest prefix within a token budget."""
    return truncation_of(prefix_tables(docs, path, text, key), budget, key)
