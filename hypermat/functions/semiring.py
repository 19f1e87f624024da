"""Semirings: how entries multiply and how equal positions add up.

A semiring has two faces with one meaning: Column expressions for plans that Catalyst compiles,
and numpy callables for block kernels. ``times`` always gets (left value, right value).
"""

from __future__ import annotations

import operator
from collections.abc import Callable
from dataclasses import dataclass, field
from typing import Any

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

LARGEST = (1 << 62) - 1


@dataclass(frozen=True)
class Semiring:
    name: str
    times: Callable[[Column, Column], Column]
    plus: Callable[[Column], Column]
    zero: Any
    one: Any
    kind: str = "bigint"
    np_times: Callable = field(default=np.multiply)
    np_plus: np.ufunc = field(default=np.add)
    commutative: bool = True
    idempotent: bool = False
    ring: bool = False

    def zero_column(self) -> Column:
        return F.lit(self.zero).cast(self.kind)

    @property
    def scalar(self) -> tuple[Callable, Callable]:
        """Times and plus of plain Python numbers, for kernels that go entry by entry."""
        plus = {np.add: operator.add, np.minimum: min, np.maximum: max, np.logical_or: operator.or_}.get(self.np_plus, self.np_plus)
        times = {np.multiply: operator.mul, np.add: operator.add, np.minimum: min, np.logical_and: operator.and_, _left: lambda a, b: a, _right: lambda a, b: b, _pair: lambda a, b: 1}.get(self.np_times, self.np_times)
        return times, plus


def _left(a, b):
    return a + np.zeros_like(b)


def _right(a, b):
    return b + np.zeros_like(a)


def _pair(a, b):
    return np.ones(np.broadcast(a, b).shape, dtype=np.int64)


PLUS_TIMES = Semiring("plus_times", lambda a, b: a * b, F.sum, 0, 1, ring=True)
PLUS_TIMES_DOUBLE = Semiring("plus_times_double", lambda a, b: a * b, F.sum, 0.0, 1.0, "double", ring=True)
PLUS_TIMES_DECIMAL = Semiring("plus_times_decimal", lambda a, b: a * b, F.sum, 0, 1, "decimal(38,0)", ring=True)
MIN_PLUS = Semiring("min_plus", lambda a, b: a + b, F.min, LARGEST, 0, np_times=np.add, np_plus=np.minimum, idempotent=True)
MAX_PLUS = Semiring("max_plus", lambda a, b: a + b, F.max, -LARGEST, 0, np_times=np.add, np_plus=np.maximum, idempotent=True)
MAX_MIN = Semiring("max_min", lambda a, b: F.least(a, b), F.max, -LARGEST, LARGEST, np_times=np.minimum, np_plus=np.maximum, idempotent=True)
OR_AND = Semiring("or_and", lambda a, b: a & b, F.bool_or, False, True, "boolean", np.logical_and, np.logical_or, idempotent=True)
PLUS_PAIR = Semiring("plus_pair", lambda a, b: F.lit(1).cast("bigint"), F.sum, 0, 1, np_times=_pair)
PLUS_FIRST = Semiring("plus_first", lambda a, b: a, F.sum, 0, 1, np_times=_left, commutative=False)
PLUS_SECOND = Semiring("plus_second", lambda a, b: b, F.sum, 0, 1, np_times=_right, commutative=False)
MIN_FIRST = Semiring("min_first", lambda a, b: a, F.min, LARGEST, 0, np_times=_left, np_plus=np.minimum, commutative=False, idempotent=True)

SEMIRINGS = {s.name: s for s in (PLUS_TIMES, PLUS_TIMES_DOUBLE, PLUS_TIMES_DECIMAL, MIN_PLUS, MAX_PLUS, MAX_MIN, OR_AND, PLUS_PAIR, PLUS_FIRST, PLUS_SECOND, MIN_FIRST)}


def user_semiring(name: str, times: str, plus: str, zero, one, kind: str = "bigint", **flags) -> Semiring:
    """A semiring from two SQL texts: ``times`` over the columns a_val and b_val, ``plus`` an
    aggregate over the column val; these are the names that every relational product uses. Block
    kernels need numpy callables as well (``np_times``, ``np_plus``)."""
    return Semiring(name, lambda a, b: F.expr(times), lambda x: F.expr(plus), zero, one, kind, commutative=flags.pop("commutative", False), **flags)
