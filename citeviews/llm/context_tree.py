"""Context-tree weighting over bytes, each byte split into eight binary choices.

Every context of 0 to ``depth`` bytes holds, for every place in the binary tree
of the next byte, how often 0 and 1 followed.  Estimates of all depths are
mixed by the weights that context-tree weighting gives them on the training
counts: a node keeps the share that its own estimate has in its weighted
probability and leaves the rest to the longer context.  A context that training
never met holds no counts, so it and all beyond it say one half.
"""

from __future__ import annotations

import math

import numpy as np

END = 10  # ends a text; words never hold it
_LN2 = math.log(2.0)


def _lgamma(x: np.ndarray) -> np.ndarray:
    """log Gamma of numbers >= 0.5 by Stirling's series after a shift by 6."""
    shift = np.zeros_like(x)
    y = x.copy()
    for _ in range(6):
        shift += np.log(y)
        y += 1.0
    i = 1.0 / (y * y)
    return (y - 0.5) * np.log(y) - y + 0.9189385332046727 + (1.0 / 12 - i * (1.0 / 360 - i / 1260)) / y - shift


def stream(texts: list[bytes], depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Codes of (context, byte) at every place of every text, and texts' first places.

    Each text is followed by END and preceded by ``depth`` END bytes.
    """
    pad = bytes([END]) * depth
    sizes = np.fromiter((len(t) + 1 for t in texts), np.int64, len(texts))
    raw = np.frombuffer(b"".join(pad + t + b"\n" for t in texts), np.uint8).astype(np.uint64)
    starts = np.concatenate([[0], np.cumsum(sizes)])
    code = raw.copy()
    for d in range(1, depth + 1):
        code[d:] |= raw[:-d] << np.uint64(8 * d)
    body = np.ones(len(raw), bool)
    at = starts[:-1] + np.arange(len(texts)) * depth
    for d in range(depth):
        body[at + d] = False
    return code[body], starts


def counted(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    codes = np.sort(codes)
    first = np.flatnonzero(np.concatenate([[True], codes[1:] != codes[:-1]])) if len(codes) else np.zeros(0, np.int64)
    return codes[first], np.diff(np.concatenate([first, [len(codes)]]))


class Slots:
    """Open addressing over whole arrays: place of each key, -1 if it isn't there."""

    def __init__(self, keys: np.ndarray):
        self.bits = max(4, int(len(keys) * 2 - 1).bit_length())
        self.at = np.full(1 << self.bits, -1, np.int32)
        self.keys = keys
        todo, slot = np.arange(len(keys), dtype=np.int32), self._slot(keys)
        while len(todo):
            free = self.at[slot] < 0
            self.at[slot[free]] = todo[free]
            lost = self.at[slot] != todo
            todo, slot = todo[lost], (slot[lost] + 1) & (len(self.at) - 1)

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def find(self, keys: np.ndarray) -> np.ndarray:
        if not len(self.keys):
            return np.full(len(keys), -1, np.int32)
        slot = self._slot(keys)
        found = self.at[slot]
        todo = np.flatnonzero((found >= 0) & (self.keys[found] != keys))
        while len(todo):
            slot[todo] = (slot[todo] + 1) & (len(self.at) - 1)
            got = self.at[slot[todo]]
            found[todo] = got
            todo = todo[(got >= 0) & (self.keys[got] != keys[todo])]
        return found


def _kt(zero: np.ndarray, one: np.ndarray) -> np.ndarray:
    return _lgamma(zero + 0.5) + _lgamma(one + 0.5) - _lgamma(zero + one + 1.0) - math.log(math.pi)


def _last(d: int, j: int) -> np.uint64:
    """Bits of a node's key that name the node ``d`` bytes of context deep."""
    return np.uint64((1 << (8 * d + j)) - 1)


class Top:
    """Nodes less than ``low`` bytes deep, shared by all branches.

    ``codes`` and ``counts`` are those of ``low - 1`` bytes of context; ``below``
    holds, for each leading number of bits, (nodes, summed log weights) of what
    hangs below the nodes of that depth.
    """

    def __init__(self, codes: np.ndarray, counts: np.ndarray, below: list[tuple[np.ndarray, np.ndarray]], low: int):
        self.levels: list[list[tuple[np.ndarray, np.ndarray, np.ndarray]]] = []
        for j in range(8):
            nodes, sums, made = *below[j], []
            for d in range(low - 1, -1, -1):
                g, inverse = np.unique(codes & _last(d + 1, 0), return_inverse=True)
                keys, _, zero, one = Model._nodes(g, np.bincount(inverse, counts, len(g)), j)
                kt = _kt(zero, one)
                parts = np.bincount(np.searchsorted(keys, nodes & _last(d, j)), sums, len(keys))
                weighted = np.logaddexp(kt, parts) - _LN2
                made.append((keys, (one + 0.5) / (zero + one + 1.0), np.exp(kt - _LN2 - weighted)))
                nodes, sums = keys, weighted
            self.levels.append(made)


class Model:
    """Built from (context, byte) codes and counts; gives log10 probabilities.

    A branch holds all codes of some contexts of ``low`` bytes: nodes at least
    that deep are its own, the others those of ``top``.  Without a top it only
    gives ``below``, what a top is built from.
    """

    def __init__(self, codes: np.ndarray, counts: np.ndarray, depth: int, low: int = 0, top: Top | None = None):
        self.depth = depth
        order = np.argsort(codes)
        codes, counts = codes[order], counts[order].astype(np.float64)
        full = codes
        log10 = np.zeros(len(full))
        self.keys, self.one, self.keep, self.below = [], [], [], []
        grams, back = {}, {}
        for d in range(low, depth + 1):
            g, inverse = np.unique(full & _last(d + 1, 0), return_inverse=True)
            grams[d] = (g, np.bincount(inverse, counts, len(g)))
            back[d] = inverse.astype(np.int32)
        for j in range(8):
            level = {d: self._nodes(*grams[d], j) for d in range(low, depth + 1)}
            weighted = None
            keep = {}
            for d in range(depth, low - 1, -1):
                keys, _, zero, one = level[d]
                kt = _kt(zero, one)
                if weighted is None:
                    weighted, keep[d] = kt, np.ones(len(kt))
                else:
                    below = level[d + 1][0]
                    parts = np.bincount(np.searchsorted(keys, below & _last(d, j)), weighted, len(keys))
                    weighted = np.logaddexp(kt, parts) - _LN2
                    keep[d] = np.exp(kt - _LN2 - weighted)
            if low:
                nodes, of = np.unique(level[low][0] & _last(low - 1, j), return_inverse=True)
                self.below.append((nodes, np.bincount(of, weighted, len(nodes))))
            if low and top is None:
                continue
            q = None
            for d in range(depth, low - 1, -1):
                keys, of, zero, one = level[d]
                p1 = (one + 0.5) / (zero + one + 1.0)
                node = of[back[d]]
                bit = ((full >> np.uint64(7 - j)) & np.uint64(1)).astype(bool)
                p = np.where(bit, p1[node], 1.0 - p1[node])
                q = p if q is None else keep[d][node] * p + (1.0 - keep[d][node]) * q
                self.keys.append(keys)
                self.one.append(p1.astype(np.float32))
                self.keep.append(keep[d].astype(np.float32))
            for d, (keys, p1, k) in zip(range(low - 1, -1, -1), top.levels[j] if low else []):
                if len(full):
                    node = np.searchsorted(keys, (full & _last(d + 1, 0)) >> np.uint64(8 - j))
                    q = k[node] * np.where(bit, p1[node], 1.0 - p1[node]) + (1.0 - k[node]) * q
                self.keys.append(keys)
                self.one.append(p1.astype(np.float32))
                self.keep.append(k.astype(np.float32))
            log10 += np.log10(q)
        self.known = Slots(full)
        self.log10 = log10.astype(np.float32)

    @staticmethod
    def _nodes(grams: np.ndarray, counts: np.ndarray, j: int):
        """Keys (context, j leading bits) with counts of the next bit."""
        keys = grams >> np.uint64(8 - j)
        bit = ((grams >> np.uint64(7 - j)) & np.uint64(1)).astype(bool)
        unique, of = np.unique(keys, return_inverse=True)
        zero = np.bincount(of, np.where(bit, 0.0, counts), len(unique))
        one = np.bincount(of, np.where(bit, counts, 0.0), len(unique))
        return unique, of.astype(np.int32), zero, one

    def new(self, codes: np.ndarray) -> np.ndarray:
        """log10 probabilities of codes that training didn't meet."""
        total = np.zeros(len(codes))
        for j in range(8):
            bit = ((codes >> np.uint64(7 - j)) & np.uint64(1)).astype(bool)
            q = np.full(len(codes), 0.5)
            for k, d in enumerate(range(self.depth, -1, -1)):
                keys, one, keep = (x[j * (self.depth + 1) + k] for x in (self.keys, self.one, self.keep))
                want = (codes & np.uint64((1 << 8 * (d + 1)) - 1)) >> np.uint64(8 - j)
                at = np.minimum(np.searchsorted(keys, want), max(0, len(keys) - 1))
                here = keys[at] == want if len(keys) else np.zeros(len(codes), bool)
                p = np.where(bit, one[at], 1.0 - one[at]) if len(keys) else q
                w = keep[at] if len(keys) else q
                q = np.where(here, w * p + (1.0 - w) * q, q)
            total += np.log10(q)
        return total

    def score(self, codes: np.ndarray) -> np.ndarray:
        at = self.known.find(codes)
        out = self.log10[at].astype(np.float64) if len(self.log10) else np.zeros(len(codes))
        lost = np.flatnonzero(at < 0)
        if len(lost):
            unique, of = np.unique(codes[lost], return_inverse=True)
            out[lost] = self.new(unique)[of]
        return out
