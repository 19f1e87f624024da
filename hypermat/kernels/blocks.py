"""Storage forms of one block in numpy arrays, and the counters that kernels report."""

from __future__ import annotations

import math
import time
from dataclasses import asdict, dataclass, field
from functools import cached_property

import numpy as np


@dataclass
class KernelStats:
    """What one kernel run did. ``comparisons`` counts heap order tests, ``probes`` steps of
    column lookups, ``visited`` columns walked (inner indices matched by outer products),
    ``initialised`` words of an accumulator set before use, ``peak_state`` the most items held
    besides operands and result, ``transposing`` the seconds in which B was turned for the kernel."""

    products: int = 0
    inserts: int = 0
    pops: int = 0
    comparisons: int = 0
    probes: int = 0
    visited: int = 0
    initialised: int = 0
    peak_state: int = 0
    seconds: float = 0.0
    transposing: float = 0.0

    def as_dict(self) -> dict:
        return asdict(self)


class Timer:
    def __init__(self, stats: KernelStats):
        self.stats = stats

    def __enter__(self):
        self.began = time.perf_counter()
        return self.stats

    def __exit__(self, *_):
        self.stats.seconds += time.perf_counter() - self.began


def arrays(rows: list, cols: list, values: list, kind) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Lists of plain kernels as arrays; an empty result keeps the operands' type."""
    return np.array(rows, np.int64), np.array(cols, np.int64), np.array(values) if values else np.zeros(0, kind)


@dataclass
class Compressed:
    """Doubly compressed form of one block along its major index: ids of non-empty lines,
    offsets, minor indices and values. ``aux[c]`` is the first line whose id is in chunk c or
    later. Column form: lines are columns; row form: lines are rows."""

    ids: np.ndarray
    cp: np.ndarray
    ir: np.ndarray
    num: np.ndarray
    extent: int
    chunk: int = 0
    aux: np.ndarray = field(default_factory=lambda: np.zeros(2, np.int64))

    def __post_init__(self):
        n, lines = self.extent, len(self.ids)
        self.chunk = n + 1 if not lines else math.ceil((n + 1) / lines)
        bounds = np.arange(math.ceil(n / self.chunk) + 1) * self.chunk
        self.aux = np.searchsorted(self.ids, bounds) if lines else np.zeros(2, np.int64)

    @classmethod
    def of(cls, major: np.ndarray, minor: np.ndarray, values: np.ndarray, extent: int) -> Compressed:
        """From triplets in any order."""
        order = np.lexsort((minor, major))
        major, minor, values = major[order], minor[order], values[order]
        ids, first = np.unique(major, return_index=True)
        return cls(ids.astype(np.int64), np.append(first, len(major)).astype(np.int64), minor.astype(np.int64), values, extent)

    @cached_property
    def lists(self) -> tuple[list, list, list, list, list]:
        """ids, cp, ir, num and aux as Python lists, for kernels that go entry by entry."""
        return self.ids.tolist(), self.cp.tolist(), self.ir.tolist(), self.num.tolist(), np.asarray(self.aux).tolist()

    @property
    def nnz(self) -> int:
        return len(self.ir)

    def find(self, line: int, stats: KernelStats | None = None) -> int:
        """Ordinal of a line, -1 if empty: the chunk index, then a search within the chunk."""
        ids, _, _, _, aux = self.lists
        c, probes = line // self.chunk, 0
        low, high = aux[c], aux[c + 1] if c + 1 < len(aux) else len(ids)
        while low < high:
            probes += 1
            mid = (low + high) // 2
            if ids[mid] < line:
                low = mid + 1
            else:
                high = mid
        if stats is not None:
            stats.probes += probes
        return low if low < len(ids) and ids[low] == line else -1

    def line(self, at: int) -> tuple[np.ndarray, np.ndarray]:
        return self.ir[self.cp[at] : self.cp[at + 1]], self.num[self.cp[at] : self.cp[at + 1]]

    def get(self, line: int, minor: int, zero=0):
        """One element, or ``zero``."""
        at = self.find(line)
        if at < 0:
            return zero
        ids, values = self.line(at)
        i = int(np.searchsorted(ids, minor))
        return values[i] if i < len(ids) and ids[i] == minor else zero

    def pointers(self) -> np.ndarray:
        """Plain compressed offsets: one per line of the block, empty ones included."""
        sizes = np.zeros(self.extent, np.int64)
        sizes[self.ids] = np.diff(self.cp)
        return np.concatenate([[0], np.cumsum(sizes)])

    def turned(self, extent: int) -> Compressed:
        """The other form of the same block."""
        return Compressed.of(self.ir, np.repeat(self.ids, np.diff(self.cp)), self.num, extent)

    def words(self) -> dict[str, int]:
        """Storage in words: this form, and plain compressed lines."""
        return {"dcc": 2 * self.nnz + 2 * len(self.ids) + 1 + len(self.aux), "csc": self.extent + 1 + 2 * self.nnz}


def from_pointers(pointers: np.ndarray, ir: np.ndarray, num: np.ndarray) -> Compressed:
    """Doubly compressed form of plain compressed lines: repeated pointers go."""
    sizes = np.diff(pointers)
    ids = np.flatnonzero(sizes)
    return Compressed(ids, np.append(pointers[ids], pointers[-1]), ir, num, len(sizes))
