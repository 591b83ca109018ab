"""Global variables of a run: an identity and an associative merge, folded in rank order.

Rows are range-partitioned by rank; each partition folds its own, and the partial results
are folded in the partitions' order. Only associativity is used, so merges needn't commute.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce
from typing import Any

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chroma_rounds.operators.ordering import _dealt

PRIME = 1_000_003


@dataclass(frozen=True)
class Reducer:
    """``zero``; ``lift``: a row's column as a view; ``merge`` of two views as columns; ``join`` of two collected views; ``kind`` of the view."""

    name: str
    kind: str
    zero: Callable[[], Column]
    lift: Callable[[Column], Column]
    merge: Callable[[Column, Column], Column]
    join: Callable[[Any, Any], Any]


def fold(rows: DataFrame, rank: str, value: Column, r: Reducer) -> Any:
    """The reducer's value over ``rows`` in the order of ``rank``; one view a partition comes to the driver."""
    dealt = _dealt(rows.select(F.col(rank).alias("_rank"), r.lift(value).cast(r.kind).alias("_value")), ["_rank"])
    views = F.transform(F.array_sort(F.collect_list(F.struct("_rank", "_value"))), lambda x: x["_value"])
    partial = dealt.groupBy("_part").agg(F.aggregate(views, r.zero().cast(r.kind), lambda a, x: r.merge(a, x).cast(r.kind)).alias("view"))
    got = [x["view"] for x in sorted(partial.collect(), key=lambda x: x["_part"])]
    return reduce(r.join, got) if got else rows.sparkSession.range(1).select(r.zero().cast(r.kind).alias("z")).head()["z"]


def add() -> Reducer:
    return Reducer("sum", "bigint", lambda: F.lit(0), lambda c: c, lambda a, x: a + x, lambda a, x: a + x)


def least() -> Reducer:
    return Reducer("min", "bigint", lambda: F.lit((1 << 62)), lambda c: c, F.least, min)


def greatest() -> Reducer:
    return Reducer("max", "bigint", lambda: F.lit(-(1 << 62)), lambda c: c, F.greatest, max)


def text() -> Reducer:
    """Concatenation."""
    return Reducer("concat", "string", lambda: F.lit(""), lambda c: c, F.concat, lambda a, x: a + x)


def affine() -> Reducer:
    """Composition of x -> a x + b modulo a prime; a view is (a, b), later maps are applied after earlier ones."""

    def merge(p, x):
        return F.array(p[0] * x[0] % PRIME, (p[1] * x[0] + x[1]) % PRIME)

    return Reducer("affine", "array<bigint>", lambda: F.array(F.lit(1), F.lit(0)), lambda c: F.array(c % 97 + 2, c % 89), merge, lambda p, x: [p[0] * x[0] % PRIME, (p[1] * x[0] + x[1]) % PRIME])


def matrix() -> Reducer:
    """Product of 2 by 2 matrices modulo a prime, row by row."""

    def times(p, x):
        return [(p[2 * i] * x[j] + p[2 * i + 1] * x[2 + j]) % PRIME for i in (0, 1) for j in (0, 1)]

    return Reducer("matrix", "array<bigint>", lambda: F.array(*map(F.lit, (1, 0, 0, 1))), lambda c: F.array(c % 7 + 1, F.lit(1), c % 3, F.lit(1)), lambda p, x: F.array(*times(p, x)), times)


def last() -> Reducer:
    """The value of the latest row."""
    return Reducer("last", "bigint", lambda: F.lit(None), lambda c: c, lambda a, x: F.coalesce(x, a), lambda a, x: a if x is None else x)


def count() -> Reducer:
    return Reducer("count", "bigint", lambda: F.lit(0), lambda c: F.lit(1), lambda a, x: a + x, lambda a, x: a + x)


def listing() -> Reducer:
    """All values, in order."""
    return Reducer("list", "array<bigint>", lambda: F.array(), F.array, F.concat, lambda a, x: a + x)
