"""Semirings and the unary and binary operators of the algebra, as Spark aggregates and expressions."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Semiring:
    """``add`` aggregates products that meet in one cell; ``multiply`` makes a product; ``pattern`` says values are never read."""

    name: str
    add: Callable[[Column], Column]
    multiply: Callable[[Column, Column], Column]
    pattern: bool = False


plus_times = Semiring("plus.times", F.sum, lambda x, y: x * y)
lor_land = Semiring("lor.land", F.bool_or, lambda x, y: x & y)
lor_first = Semiring("lor.first", F.bool_or, lambda x, y: x)
lor_second = Semiring("lor.second", F.bool_or, lambda x, y: y)
any_pair = Semiring("any.pair", F.any_value, lambda x, y: F.lit(True), pattern=True)
bor_second = Semiring("bor.second", F.bit_or, lambda x, y: y)
min_first = Semiring("min.first", F.min, lambda x, y: x)
min_second = Semiring("min.second", F.min, lambda x, y: y)
min_plus = Semiring("min.plus", F.min, lambda x, y: x + y)
plus_pair = Semiring("plus.pair", F.sum, lambda x, y: F.lit(1).cast("long"))

ALL = {s.name: s for s in (plus_times, lor_land, lor_first, lor_second, any_pair, bor_second, min_first, min_second, min_plus, plus_pair)}

#: Monoids for unions, reductions and duplicates.
MONOIDS: dict[str, Callable[[Column], Column]] = {
    "plus": F.sum,
    "min": F.min,
    "max": F.max,
    "lor": F.bool_or,
    "land": F.bool_and,
    "bor": F.bit_or,
    "band": F.bit_and,
    "any": F.any_value,
    "count": F.count,
}

#: Binary operators for intersections and for unions that do not commute.
BINARY: dict[str, Callable[[Column, Column], Column]] = {
    "plus": lambda x, y: x + y,
    "minus": lambda x, y: x - y,
    "times": lambda x, y: x * y,
    "min": F.least,
    "max": F.greatest,
    "land": lambda x, y: x & y,
    "lor": lambda x, y: x | y,
    "band": lambda x, y: x.bitwiseAND(y),
    "bor": lambda x, y: x.bitwiseOR(y),
    "andnot": lambda x, y: x.bitwiseAND(F.bitwise_not(y)),
    "first": lambda x, y: x,
    "second": lambda x, y: y,
    "pair": lambda x, y: F.lit(True),
    "safe_div": lambda x, y: F.when(y == 0, F.lit(0.0)).otherwise(x / y),
}

UNARY: dict[str, Callable[[Column], Column]] = {
    "identity": lambda x: x,
    "not": F.bitwise_not,
    "popcount": lambda x: F.bit_count(x).cast("long"),
    "negate": lambda x: -x,
    "abs": F.abs,
    "one": lambda x: F.lit(1).cast("long"),
}

#: Predicates of select, on the entry (i, j, x) and a threshold.
SELECT: dict[str, Callable[[Column, Column | None, Column, object], Column]] = {
    "gt": lambda i, j, x, k: x > k,
    "ge": lambda i, j, x, k: x >= k,
    "lt": lambda i, j, x, k: x < k,
    "nonzero": lambda i, j, x, k: x != 0,
    "upper": lambda i, j, x, k: i < j,
    "lower": lambda i, j, x, k: i > j,
    "offdiag": lambda i, j, x, k: i != j,
}
