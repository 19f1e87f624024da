"""Minimal perfect hashing by cascaded bit arrays, vectorised.

Each level owns a bit array of ``GAMMA`` slots per remaining key; a key alone in its slot
settles there, the others fall to the next level. A settled key's index is the rank of its bit
over all levels, so n keys get the indices 0..n-1.
"""

from __future__ import annotations

import numpy as np

from hypermat.llm.scan import U, mix

GAMMA = 2
MAX_LEVELS = 40


def _slot(keys: np.ndarray, level: int, size: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        return (mix(keys + U(level + 1) * U(0x9E3779B97F4A7C15)) % U(size)).astype(np.int64)


class PerfectHash:
    def __init__(self, bits: list[np.ndarray], rest: np.ndarray):
        self.bits, self.rest = bits, rest  # rest: sorted keys that no level could settle
        self.rank, at = [], 0
        for level in bits:
            self.rank.append(at + np.cumsum(level) - level)
            at += int(level.sum())
        self.settled = at

    @classmethod
    def build(cls, keys: np.ndarray) -> PerfectHash:
        """``keys``: distinct uint64."""
        bits, left = [], keys
        while len(left) and len(bits) < MAX_LEVELS:
            size = max(8, GAMMA * len(left))
            slot = _slot(left, len(bits), size)
            alone = np.bincount(slot, minlength=size) == 1
            bits.append(alone)
            left = left[~alone[slot]]
        return cls([b.astype(np.int64) for b in bits], np.sort(left))

    def lookup(self, keys: np.ndarray) -> np.ndarray:
        """Index of each key; -1 where no level holds it (a key outside the set may still get
        the index of another, so compare fingerprints)."""
        out = np.full(len(keys), -1, dtype=np.int64)
        todo = np.arange(len(keys))
        for level, (bit, rank) in enumerate(zip(self.bits, self.rank)):
            if not len(todo):
                break
            slot = _slot(keys[todo], level, len(bit))
            hit = bit[slot] == 1
            out[todo[hit]] = rank[slot[hit]]
            todo = todo[~hit]
        if len(todo) and len(self.rest):
            at = np.minimum(np.searchsorted(self.rest, keys[todo]), len(self.rest) - 1)
            found = self.rest[at] == keys[todo]
            out[todo[found]] = self.settled + at[found]
        return out

    def to_bytes(self) -> bytes:
        sizes = np.array([len(b) for b in self.bits], dtype="<i8")
        packed = b"".join(np.packbits(b.astype(np.uint8)).tobytes() for b in self.bits)
        head = np.array([len(sizes), len(self.rest)], dtype="<i8")
        return head.tobytes() + sizes.tobytes() + self.rest.astype("<u8").tobytes() + packed

    @classmethod
    def from_bytes(cls, raw: bytes) -> PerfectHash:
        levels, n_rest = (int(x) for x in np.frombuffer(raw, "<i8", 2))
        sizes = np.frombuffer(raw, "<i8", levels, 16)
        at = 16 + 8 * levels
        rest = np.frombuffer(raw, "<u8", n_rest, at).astype(U)
        at += 8 * n_rest
        bits = []
        for size in sizes.tolist():
            width = (size + 7) // 8
            bits.append(np.unpackbits(np.frombuffer(raw, np.uint8, width, at))[:size].astype(np.int64))
            at += width
        return cls(bits, rest)
