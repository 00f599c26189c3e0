"""Join predicates: the condition, and how rows of one cell are brought together."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class Predicate:
    """``local`` is the flavour used if the caller asks for ``auto``."""

    local = "loop"

    def condition(self, left: DataFrame, right: DataFrame) -> Column:
        raise NotImplementedError

    def keys(self, left: DataFrame, right: DataFrame) -> tuple[DataFrame, DataFrame, list[str]]:
        """The sides with extra key columns (``_k0`` ...) on which a local join may be an equality, and their names."""
        return left, right, []


@dataclass(frozen=True)
class Equi(Predicate):
    left: str
    right: str
    local = "hash"

    def condition(self, left, right):
        return left[self.left] == right[self.right]

    def keys(self, left, right):
        return left.withColumn("_k0", F.col(self.left)), right.withColumn("_k0", F.col(self.right)), ["_k0"]


@dataclass(frozen=True)
class Band(Predicate):
    """abs(left - right) <= width, on numbers."""

    left: str
    right: str
    width: int
    local = "band"

    def condition(self, left, right):
        return F.abs(left[self.left] - right[self.right]) <= self.width

    def keys(self, left, right):
        # Buckets as wide as the band: a left row can only meet its own bucket and the two beside it.
        wide = max(self.width, 1)
        bucket = lambda c: F.floor(F.col(c) / wide)
        near = F.explode(F.sequence(bucket(self.left) - 1, bucket(self.left) + 1))
        return left.where(F.col(self.left).isNotNull()).withColumn("_k0", near), right.withColumn("_k0", bucket(self.right)), ["_k0"]


@dataclass(frozen=True)
class Compare(Predicate):
    """left <op> right for one of != < <= > >=."""

    left: str
    op: str
    right: str

    def condition(self, left, right):
        a, b = left[self.left], right[self.right]
        return {"!=": a != b, "<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b}[self.op]


@dataclass(frozen=True)
class Ordered(Predicate):
    """Equal keys (an SQL expression of either side) and two comparisons by order. Its pairs can be counted without listing them."""

    equal: tuple[str, str]
    first: Compare
    second: Compare
    local = "band"

    def __post_init__(self):
        if "!=" in (self.first.op, self.second.op):
            raise ValueError("both comparisons must be by order")

    def condition(self, left, right):
        return (F.expr(self.equal[0]) == F.expr(self.equal[1])) & self.first.condition(left, right) & self.second.condition(left, right)

    def keys(self, left, right):
        return left.withColumn("_k0", F.expr(self.equal[0])), right.withColumn("_k0", F.expr(self.equal[1])), ["_k0"]


@dataclass(frozen=True)
class Custom(Predicate):
    """Any function of the two sides that gives a boolean column; a UDF will do."""

    build: Callable[[DataFrame, DataFrame], Column]

    def condition(self, left, right):
        return self.build(left, right)
