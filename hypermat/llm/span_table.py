"""A bounded memory of encoded byte spans, filled and read by array operations."""

from __future__ import annotations

import numpy as np

from hypermat.llm import scan


class SpanTable:
    """Token ids by span hash. ``ask`` encodes a list of byte strings that are not known yet; at
    most ``limit`` spans are kept, about 50 bytes each."""

    def __init__(self, ask, values: np.ndarray, limit: int):
        self.ask, self.values, self.limit = ask, values, limit
        self.forget()

    def forget(self) -> None:
        self.hash, self.at, self.size = np.zeros(0, scan.U), np.zeros(0, np.int64), np.zeros(0, np.int64)
        self.flat, self.used = np.zeros(1 << 16, np.uint32), 0

    def _add(self, hashes: np.ndarray, lists: list) -> None:
        size = np.array([len(x) for x in lists], np.int64)
        flat = np.concatenate([np.zeros(0, np.uint32), *lists]).astype(np.uint32)
        if self.used + len(flat) > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros(max(len(self.flat), len(flat)), np.uint32)])
        self.flat[self.used : self.used + len(flat)] = flat
        at = self.used + np.cumsum(size) - size
        self.used += len(flat)
        every = np.concatenate([self.hash, hashes])
        order = np.argsort(every, kind="stable")
        self.hash, self.at, self.size = every[order], np.concatenate([self.at, at])[order], np.concatenate([self.size, size])[order]

    def _known(self, hashes: np.ndarray) -> np.ndarray:
        if not len(self.hash):
            return np.zeros(len(hashes), bool)
        return self.hash[np.minimum(np.searchsorted(self.hash, hashes), len(self.hash) - 1)] == hashes

    def encode(self, data: np.ndarray, start: np.ndarray, end: np.ndarray, owner: np.ndarray, owners: int) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the spans one after the other, and their number per owner; spans stand in order
        of their owners."""
        if not len(start):
            return np.zeros(0, np.uint32), np.zeros(owners, np.int64)
        distinct, first, back = np.unique(scan.hash_spans(data, start, end, self.values), return_index=True, return_inverse=True)
        fresh = ~self._known(distinct)
        if fresh.any():
            if len(self.hash) + int(fresh.sum()) > self.limit:
                self.forget()
                fresh[:] = True
            raw, at = data.tobytes(), first[fresh]
            self._add(distinct[fresh], self.ask([raw[a:b] for a, b in zip(start[at].tolist(), end[at].tolist())]))
        slot = np.searchsorted(self.hash, distinct)[back]
        size = self.size[slot]
        ids = self.flat[np.repeat(self.at[slot] - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))]
        return ids, np.bincount(owner, size, owners).astype(np.int64)


_MARKS = scan.byte_set(*[(m, m) for m in b".,;:!?"])
_ALNUM = scan.byte_set((48, 57), (65, 90), (97, 122))


def closing_marks(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Which words end in an ASCII letter or digit and one mark after it."""
    if not len(start):
        return np.zeros(0, bool)
    return _MARKS[data[end - 1]] & (end - start > 1) & _ALNUM[data[np.maximum(end - 2, 0)]]


def replace_texts(ids: np.ndarray, counts: np.ndarray, other: dict[int, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """The ids of some texts exchanged for others."""
    if not other:
        return ids, counts
    parts = np.split(ids, np.cumsum(counts)[:-1])
    for i, x in other.items():
        parts[i] = np.asarray(x, np.uint32)
    return np.concatenate(parts), np.array([len(p) for p in parts], np.int64)
