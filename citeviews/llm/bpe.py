"""Byte-pair encoding of single pieces, with the prefix table of the counter.

Vocabulary files are read where the work runs; their path is a parameter.
"""

from __future__ import annotations

import base64
import json
import re
from functools import lru_cache

import regex

#: Unicode white space as the tokenizer libraries see it, and the
#: split pattern that goes with both byte-level vocabularies.
BLANK = "\\t-\\r\\x20\\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000"
BLANKS = "\t\n\x0b\x0c\r\x20\x85\xa0\u1680\u2000\u2001\u2002\u2003\u2004\u2005\u2006\u2007\u2008\u2009\u200a\u2028\u2029\u202f\u205f\u3000"
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"

#: Blanks followed by one run of other characters.  No match of SPLIT crosses
#: the end of such a unit, and a unit splits alike wherever it stands.
UNIT = re.compile(f"[{BLANK}]*[^{BLANK}]+|[{BLANK}]+")
PIECE = regex.compile(SPLIT)
CACHE = 500_000
_NEVER = 1 << 60


class Memo(dict):
    """Results for strings met lately: when one generation is full, it becomes the
    old one, from which what is met again moves over; the one before is let go."""

    def __init__(self, make, most: int = CACHE):
        super().__init__()
        self.make, self.most, self.old = make, most // 2, {}

    def __missing__(self, text: str):
        got = self.old.pop(text, None)
        if got is None:
            got = self.make(text)
        if len(text) < 100:
            if len(self) >= self.most:
                self.old = dict(self)
                self.clear()
            self[text] = got
        return got


def byte_letters() -> dict[str, int]:
    """The printable stand-ins that byte-level vocabulary files use for bytes."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spare = (b for b in range(256) if b not in set(plain))
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(spare)}


class Ranks:
    """Token ids by bytes, and the merge order between two neighbours."""

    def __init__(self, ids: dict[bytes, int], merges: dict[tuple[bytes, bytes], int] | None = None):
        self.ids = ids
        self.merges = merges
        self._fits: dict[tuple[bytes, bytes], bool] = {}
        self._ends: dict[bytes, tuple[int, ...]] = {}

    def ends(self) -> dict[bytes, tuple[int, ...]]:
        """By three last bytes, the lengths of the tokens that end so, longest first."""
        if not self._ends:
            lengths: dict[bytes, set[int]] = {}
            for token in self.ids:
                if len(token) > 2:
                    lengths.setdefault(token[-3:], set()).add(len(token))
            self._ends = {k: tuple(sorted(v, reverse=True)) for k, v in lengths.items()}
        return self._ends

    def _order(self, left: bytes, right: bytes) -> int:
        return self.merges.get((left, right), _NEVER) if self.merges is not None else self.ids.get(left + right, _NEVER)

    def parts(self, piece: bytes) -> list[bytes]:
        """Tokens of one piece: the lowest-ranked neighbouring pair joins first."""
        if self.merges is not None or len(piece) > 400:
            return [piece] if self.merges is None and piece in self.ids else self.join([piece[i : i + 1] for i in range(len(piece))])
        if piece in self.ids:
            return [piece]
        cuts = list(range(len(piece) + 1))
        rank = self.ids.get
        order = [rank(piece[i : i + 2], _NEVER) for i in range(len(piece) - 1)]
        while order:
            best = min(order)
            if best == _NEVER:
                break
            i = order.index(best)
            del order[i], cuts[i + 1]
            if i < len(order):
                order[i] = rank(piece[cuts[i] : cuts[i + 2]], _NEVER)
            if i:
                order[i - 1] = rank(piece[cuts[i - 1] : cuts[i + 1]], _NEVER)
        return [piece[a:b] for a, b in zip(cuts, cuts[1:])]

    def join(self, parts: list) -> list:
        """Merge neighbours, the lowest-ranked first, until none may merge."""
        if len(parts) > 400:
            return self._long(parts)
        of = self.merges.get if self.merges is not None else lambda pair, never: self.ids.get(pair[0] + pair[1], never)
        order = [of(pair, _NEVER) for pair in zip(parts, parts[1:])]
        while order:
            best = min(order)
            if best == _NEVER:
                break
            i = order.index(best)
            parts[i : i + 2] = [parts[i] + parts[i + 1]]
            del order[i]
            if i < len(order):
                order[i] = of((parts[i], parts[i + 1]), _NEVER)
            if i:
                order[i - 1] = of((parts[i - 1], parts[i]), _NEVER)
        return parts

    def _long(self, parts: list[bytes]) -> list[bytes]:
        """The same with a heap, for pieces of any length."""
        import heapq

        n = len(parts)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heap = [(r, i, parts[i], parts[i + 1]) for i in range(n - 1) if (r := self._order(parts[i], parts[i + 1])) != _NEVER]
        heapq.heapify(heap)
        alive: list[bytes | None] = list(parts)
        while heap:
            _, i, left, right = heapq.heappop(heap)
            j = after[i] if alive[i] is not None else n
            if j >= n or alive[i] != left or alive[j] != right:
                continue
            alive[i], alive[j] = left + right, None
            after[i] = after[j]
            if after[j] < n:
                before[after[j]] = i
                if (r := self._order(alive[i], alive[after[i]])) != _NEVER:
                    heapq.heappush(heap, (r, i, alive[i], alive[after[i]]))
            if before[i] >= 0 and (r := self._order(alive[before[i]], alive[i])) != _NEVER:
                heapq.heappush(heap, (r, before[i], alive[before[i]], alive[i]))
        return [p for p in alive if p is not None]

    def fits(self, left: bytes, right: bytes) -> bool:
        """Whether two tokens stay apart side by side (no left one: the token holds)."""
        if len(self._fits) > 2 * CACHE:
            self._fits.clear()
        got = self._fits[left, right] = self.parts(left + right) == ([left, right] if left else [right])
        return got

    def prefix_counts(self, piece: bytes) -> list[int]:
        """Token count of every prefix of a piece, by one pass of dynamic programming.

        The last token of a prefix is the one that ends there and stays apart
        from the last token of what stands before it; there is exactly one.
        """
        if len(piece) == 1:
            return [0, 1]
        ids, known, ends = self.ids, self._fits, self.ends()
        counts, last = [0], [b""]
        for end in range(1, len(piece) + 1):
            for n in (*ends.get(piece[end - 3 : end], ()), 2, 1) if end > 2 else (2, 1)[2 - end :]:
                start = end - n
                token = piece[start:end]
                if start >= 0 and token in ids:
                    key = (last[start], token)
                    apart = known.get(key)
                    if self.fits(*key) if apart is None else apart:
                        counts.append(counts[start] + 1)
                        last.append(token)
                        break
            else:  # a token that its own merges don't reach
                parts = self.parts(piece[:end])
                counts.append(len(parts))
                last.append(parts[-1])
        return counts


@lru_cache(maxsize=4)
def tiktoken_ranks(path: str) -> Ranks:
    with open(path, "rb") as lines:
        return Ranks({base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)})


@lru_cache(maxsize=4)
def json_ranks(path: str) -> Ranks:
    """Ranks of a byte-level BPE file of the tokenizers library."""
    with open(path, encoding="utf-8") as f:
        model = json.load(f)["model"]
    letters = byte_letters()
    raw = lambda s: bytes(letters[c] for c in s)
    merges = [m.split(" ") if isinstance(m, str) else m for m in model["merges"]]
    known = {raw(t): i for t, i in model["vocab"].items() if all(c in letters for c in t)}
    return Ranks(known, {(raw(a), raw(b)): i for i, (a, b) in enumerate(merges)})


@lru_cache(maxsize=4)
def special_tokens(path: str) -> tuple[str, ...]:
    with open(path, encoding="utf-8") as f:
        return tuple(t["content"] for t in json.load(f)["added_tokens"])
