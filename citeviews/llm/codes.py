"""Directly addressable codes: ids in chunk levels with continuation bitmaps.

An id is cut into chunks of ``width`` bits, lowest first.  Level k holds the
k-th chunks of all ids that have one, and a bitmap that says which of them go
on; a directory of ranks (ones before every 512th bit) leads from a place in
level k to its place in level k + 1, so any id is read without its neighbours.
"""

from __future__ import annotations

import struct

import numpy as np

MAGIC, STEP = b"DAC1", 512
_ONES = np.array([bin(i).count("1") for i in range(256)], np.uint8)


class Codes:
    """A sequence of ids; ``codes[i]`` reads one, ``all()`` reads them all."""

    def __init__(self, n: int, width: int, levels: list[tuple[np.ndarray, np.ndarray, np.ndarray]]):
        self.n, self.width, self.levels = n, width, levels

    @classmethod
    def of(cls, ids: np.ndarray, width: int = 8) -> "Codes":
        ids = np.asarray(ids)
        rest, levels = ids.astype(ids.dtype if ids.dtype.kind == "u" else np.uint64), []
        n = len(rest)
        kind = np.uint8 if width <= 8 else np.uint16 if width <= 16 else np.uint32
        while True:
            more = rest >> rest.dtype.type(width) if width < 8 * rest.itemsize else np.zeros_like(rest)
            on = more > 0
            bits = np.packbits(on, bitorder="little")
            ranks = np.concatenate([[0], np.cumsum(np.add.reduceat(on, np.arange(0, len(on), STEP)))]).astype(np.uint32) if len(on) else np.zeros(1, np.uint32)
            levels.append(((rest & rest.dtype.type((1 << min(width, 8 * rest.itemsize)) - 1)).astype(kind), bits, ranks))
            rest = more[on]
            if not len(rest):
                return cls(n, width, levels)

    def __len__(self) -> int:
        return self.n

    def __getitem__(self, i: int) -> int:
        if not 0 <= i < self.n:
            raise IndexError(i)
        value = shift = 0
        for chunks, bits, ranks in self.levels:
            value |= int(chunks[i]) << shift
            shift += self.width
            if not bits[i >> 3] >> (i & 7) & 1:
                break
            block = i // STEP
            i = int(ranks[block]) + int(_ONES[bits[block * STEP // 8 : i >> 3]].sum()) + bin(int(bits[i >> 3]) & ((1 << (i & 7)) - 1)).count("1")
        return value

    def all(self) -> np.ndarray:
        out = np.zeros(0, np.uint64)
        for chunks, bits, _ in reversed(self.levels):
            value = chunks.astype(np.uint64)
            if len(out):
                on = np.unpackbits(bits, count=len(chunks), bitorder="little").astype(bool)
                value[on] |= out << np.uint64(self.width)
            out = value
        return out

    def to_bytes(self) -> bytes:
        parts = [MAGIC, struct.pack("<QBB", self.n, self.width, len(self.levels))]
        for arrays in self.levels:
            for a in arrays:
                parts += [struct.pack("<Q", len(a)), a.tobytes()]
        return b"".join(parts)

    @classmethod
    def from_bytes(cls, raw: bytes) -> "Codes":
        if raw[:4] != MAGIC:
            raise ValueError("not a file of directly addressable codes")
        n, width, count = struct.unpack_from("<QBB", raw, 4)
        at, levels = 14, []
        kind = np.uint8 if width <= 8 else np.uint16 if width <= 16 else np.uint32
        for _ in range(count):
            arrays = []
            for dtype in (kind, np.uint8, np.uint32):
                (size,) = struct.unpack_from("<Q", raw, at)
                arrays.append(np.frombuffer(raw, dtype, size, at + 8))
                at += 8 + arrays[-1].nbytes
            levels.append(tuple(arrays))
        return cls(n, width, levels)
