"""Joins whose pairs are counted and not listed: how many rows of the other side each row meets, cell by cell."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridjoin.operators.predicates import Ordered

COUNTED = "left boolean, id bigint, n bigint"


def _plain(column: pa.ChunkedArray) -> np.ndarray:
    """Values that sort as Spark's do; times as whole numbers."""
    if pa.types.is_temporal(column.type):
        column = column.cast(pa.int32() if pa.types.is_date32(column.type) else pa.int64())
    return column.to_numpy()


def codes(values: np.ndarray, left: np.ndarray, op: str) -> np.ndarray:
    """Whole numbers, so that left <op> right is: the left row's code is greater than the right row's."""
    rank = np.unique(values, return_inverse=True)[1].astype(np.int64)
    if op[0] == "<":
        rank = -rank
    out = 2 * rank + (left & (op[-1] == "="))
    return out - out.min()


def met_by_both(first: np.ndarray, second: np.ndarray, left: np.ndarray) -> np.ndarray:
    """For each row, the rows of the other side that it meets: of two codes, both are greater on the left.

    Rows stand by the first code (right rows after left ones of the same code). Bit by bit of the second, the halves of each block of
    equal higher bits are told apart: a left row of the upper half meets the right rows of the lower one that stand before it.
    """
    met = np.zeros(len(left), np.int64)
    place = np.lexsort((~left, first))
    every = np.arange(len(left))
    for bit in reversed(range(int(second.max()).bit_length())):
        block, upper, mine = second[place] >> (bit + 1), (second[place] >> bit & 1).astype(bool), left[place]
        edge = np.flatnonzero(np.diff(block)) + 1
        begin = np.zeros(len(left), np.int64)
        begin[edge] = edge
        begin = np.maximum.accumulate(begin)
        end = np.append(edge, len(left))[np.searchsorted(edge, every, "right")]
        low, high = ~upper & ~mine, upper & mine
        before, above = np.append(0, np.cumsum(low)), np.append(0, np.cumsum(high))
        met[place[high]] += (before[every] - before[begin])[high]
        met[place[low]] += (above[end] - above[every])[low]
        place = place[np.argsort(second[place] >> bit, kind="stable")]
    return met


def count_matches(left: DataFrame, right: DataFrame, predicate: Ordered, ids: tuple[str, str], on: tuple[str, ...] = ("cell",), fresh: tuple[str, str] | None = None) -> DataFrame:
    """(left, id, n): rows of copies that are in cells already, with the number of rows that they meet there, if any.

    A cell's rows of one key are sorted and counted in n log n steps, where listing them takes as many as there are pairs.
    Pairs without a row that is ``fresh`` (a column of either side) don't count.
    """
    a, b, keys = predicate.keys(left, right)
    one, two = predicate.first, predicate.second

    def side(rows: DataFrame, first: str, second: str, identity: str, is_left: bool) -> DataFrame:
        new = F.col(fresh[0 if is_left else 1]) if fresh else F.lit(True)
        picked = rows.select(*on, *keys, F.col(first).alias("_x"), F.col(second).alias("_y"), F.col(identity).cast("bigint").alias("id"), F.lit(is_left).alias("left"), new.alias("_new"))
        for c in (*keys, "_x", "_y"):  # no null meets anything; NaN does
            picked = picked.where(F.col(c).isNotNull())
        return picked

    def count(rows: pa.Table) -> pa.Table:
        is_left, new = (rows.column(c).to_numpy() for c in ("left", "_new"))
        first, second = codes(_plain(rows.column("_x")), is_left, one.op), codes(_plain(rows.column("_y")), is_left, two.op)
        met = met_by_both(first, second, is_left)
        if not new.all():
            met[~new] -= met_by_both(first[~new], second[~new], is_left[~new])
        found = pa.table({"left": is_left, "id": rows.column("id"), "n": met})
        return found.filter(pa.array(met > 0))

    both = side(a, one.left, two.left, ids[0], True).unionByName(side(b, one.right, two.right, ids[1], False))
    return both.groupBy(*on, *keys).applyInArrow(count, COUNTED)


def digest_of_counts(counts: DataFrame) -> DataFrame:
    """(pairs, left_sum, right_sum) as the pairs themselves would give."""
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("bigint")
    n, value = F.col("n"), F.col("n") * F.col("id")
    return counts.agg(total(F.when(F.col("left"), n)).alias("pairs"), total(F.when(F.col("left"), value)).alias("left_sum"), total(F.when(~F.col("left"), value)).alias("right_sum"))


def count_opaque(left: DataFrame, right: DataFrame, vectors: tuple[str, str], ids: tuple[str, str], holds: Callable[[np.ndarray, np.ndarray], np.ndarray], joiners: int, rows: int = 1024) -> DataFrame:
    """(left, id, n) of the pairs with left id < right id for which Python says so; both sides are in cells already.

    ``holds`` tells it for a block of left vectors against a block of right ones, as a matrix. So a cell takes each of its
    rows once, and no pair is ever shipped.
    """

    def matrix(column: pa.ChunkedArray) -> np.ndarray:
        values, n = column.combine_chunks().flatten().to_numpy(zero_copy_only=False), len(column)
        if n and (len(values) % n or pc.count_distinct(pc.list_value_length(column)).as_py() > 1):
            raise ValueError("vectors of different lengths")
        return values.reshape(n, -1)

    def count(a: pa.Table, b: pa.Table) -> pa.Table:
        if not (a.num_rows and b.num_rows):
            return pa.table({"left": pa.array([], pa.bool_()), "id": pa.array([], pa.int64()), "n": pa.array([], pa.int64())})
        a, b = a.sort_by("id"), b.sort_by("id")
        x, y, xs, ys = a.column("id").to_numpy(), b.column("id").to_numpy(), matrix(a.column("v")), matrix(b.column("v"))
        met_x, met_y = np.zeros(len(x), np.int64), np.zeros(len(y), np.int64)
        for i in range(0, len(x), rows):
            # From the first right row that is above the block's first left one.
            for j in range(int(np.searchsorted(y, x[i], "right")), len(y), rows):
                p, q = slice(i, i + rows), slice(j, j + rows)
                hit = holds(xs[p], ys[q]) & (x[p, None] < y[None, q])
                met_x[p] += hit.sum(1)
                met_y[q] += hit.sum(0)
        found = pa.table({"left": np.repeat([True, False], [len(x), len(y)]), "id": np.concatenate([x, y]), "n": np.concatenate([met_x, met_y])})
        return found.filter(pc.greater(found.column("n"), 0))

    def side(df: DataFrame, identity: str, vector: str):
        picked = df.select("cell", F.col(identity).cast("bigint").alias("id"), F.col(vector).alias("v")).where("id is not null and v is not null")
        # A few cells are little data but much work: they are kept apart.
        return picked.repartition(4 * joiners, "cell").groupBy("cell")

    return side(left, ids[0], vectors[0]).cogroup(side(right, ids[1], vectors[1])).applyInArrow(count, COUNTED)
