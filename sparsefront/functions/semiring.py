"""Pairs of operations that parameterise a product.

``add`` is an aggregate (associative and commutative, so partial results combine before a shuffle), ``mul`` a column expression of edge
value and vector value, ``zero`` the identity of add, which sparse vectors leave out (None: SQL null stands for it).
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Semiring:
    name: str
    add: Callable[[Column], Column]
    mul: Callable[[Column, Column], Column]
    zero: object
    one: object
    idempotent: bool
    collision_free: bool = False  # every product is the same value, so unsorted writes may overwrite each other
    ufunc: str | None = None  # NumPy's name of add, for the Arrow reduction

    def nonzero(self, c: Column) -> Column:
        return c.isNotNull() if self.zero is None else c.isNotNull() & (c != F.lit(self.zero))


def _both(f):
    return lambda w, x: F.when(w.isNotNull() & x.isNotNull(), f(w, x))


OR_AND = Semiring("or_and", F.bool_or, lambda w, x: F.lit(True), False, True, True, True, "logical_or")
PLUS_TIMES = Semiring("plus_times", F.sum, lambda w, x: w * x, 0, 1, False, False, "add")
MIN_PLUS = Semiring("min_plus", F.min, lambda w, x: w + x, None, 0, True, False, "minimum")
MAX_MIN = Semiring("max_min", F.max, _both(F.least), None, None, True, False, "maximum")
MAX_TIMES = Semiring("max_times", F.max, lambda w, x: w * x, None, 1, True, False, "maximum")
MIN_FIRST = Semiring("min_first", F.min, lambda w, x: x, None, None, True, False, "minimum")
MAX_FIRST = Semiring("max_first", F.max, lambda w, x: x, None, None, True, False, "maximum")
PLUS_PAIR = Semiring("plus_pair", F.sum, lambda w, x: F.when(x.isNotNull(), F.lit(1)).cast("long"), 0, 1, False, False, "add")
ALL = {s.name: s for s in (OR_AND, PLUS_TIMES, MIN_PLUS, MAX_MIN, MAX_TIMES, MIN_FIRST, MAX_FIRST, PLUS_PAIR)}
