"""Routing to cells (M06) and the local joins inside them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridjoin.functions.mapping import GridMapping
from gridjoin.functions.tickets import partition_of
from gridjoin.operators.predicates import Predicate


def cells_of(side: str, ticket: Column | str, mapping: GridMapping) -> Column:
    """Cells that a row goes to: a left row to a grid row's m cells, a right row to a column's n."""
    if side == "left":
        row = partition_of(ticket, mapping.n) * mapping.m
        cells = F.sequence(row, row + (mapping.m - 1))
    else:
        column = partition_of(ticket, mapping.m)
        cells = F.sequence(column, column + (mapping.n - 1) * mapping.m, F.lit(mapping.m).cast("bigint"))
    return cells.cast("array<int>")


def route(df: DataFrame, side: str, mapping: GridMapping, ticket: str = "ticket") -> DataFrame:
    """Copies of each row with the ``cell`` they go to."""
    return df.withColumn("cell", F.explode(cells_of(side, ticket, mapping)))


def join_cells(left: DataFrame, right: DataFrame, predicate: Predicate, on: tuple[str, ...] = ("cell",), local: str = "auto", build: str = "right") -> DataFrame:
    """Join rows of the same cell: ``hash`` (a table of the side ``build``) and ``band`` by key inside the cell, ``loop`` by the condition
    alone, ``sorted`` by merging. The cell columns of the left side stay."""
    local = predicate.local if local == "auto" else local
    keys: list[str] = []
    if local in ("hash", "band", "sorted"):
        left, right, keys = predicate.keys(left, right)
    names = [*on, *keys]
    renamed = right
    for c in names:
        renamed = renamed.withColumnRenamed(c, f"_r_{c}")
    same = F.lit(True)
    for c in names:
        same = same & (left[c] == renamed[f"_r_{c}"])
    condition = same & predicate.condition(left, renamed)
    if local == "hash" and build == "left":
        left = left.hint("shuffle_hash")
    elif local in ("hash", "sorted"):
        renamed = renamed.hint("shuffle_hash" if local == "hash" else "merge")
    joined = left.join(renamed, condition)
    return joined.drop(*keys, *(f"_r_{c}" for c in names))
