"""Arrival orders: one sequence 0 .. T-1 over both sides.

An order is a ``Schedule``: parts in which so many rows of either side come, evenly mixed (or of one side alone). A side's rows
come in the order of a hash of their identity. Given a row's ordinal in its side, its place in the whole order is arithmetic;
so are the lookups that the controller needs, and no sort over both sides is made.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gridjoin.functions.tickets import assign_sequence

BUCKET_BITS = 16


@dataclass(frozen=True)
class Schedule:
    """``parts``: (left rows, right rows) that come next, evenly mixed; a tie gives the left row first."""

    parts: tuple[tuple[int, int], ...]

    @property
    def total(self) -> int:
        return sum(a + b for a, b in self.parts)

    def _starts(self) -> list[tuple[int, int, int, int, int]]:
        """(first place, first left ordinal, first right ordinal, left rows, right rows) of each part."""
        out, at, left, right = [], 0, 0, 0
        for a, b in self.parts:
            out.append((at, left, right, a, b))
            at, left, right = at + a + b, left + a, right + b
        return out

    @staticmethod
    def _before(side: str, k: int, left: int, right: int) -> int:
        """Rows of the other side that come before the side's k-th (from 0) of a part."""
        if side == "R":
            return max(0, -(-((2 * k + 1) * right - left) // (2 * left)))
        return max(0, ((2 * k + 1) * left - right) // (2 * right) + 1)

    def seq_of(self, side: str, k: int) -> int | None:
        """Place of the side's k-th row (from 1), if there is one."""
        for at, left, right, a, b in self._starts():
            first, n = (left, a) if side == "R" else (right, b)
            if first < k <= first + n:
                return at + k - 1 - first + self._before(side, k - 1 - first, a, b)
        return None

    def counts_at(self, seq: int) -> tuple[int, int]:
        """Rows of each side up to and with a place."""
        for at, left, right, a, b in self._starts():
            if seq < at + a + b:
                n = seq + 1 - at
                low, high = 0, min(a, n)
                while low < high:  # the left rows among the first n of the part
                    mid = (low + high + 1) // 2
                    if mid - 1 + self._before("R", mid - 1, a, b) < n:
                        low = mid
                    else:
                        high = mid - 1
                return left + low, right + n - low
        return sum(a for a, _ in self.parts), sum(b for _, b in self.parts)

    def place(self, side: str, ordinal: Column) -> Column:
        """The same from a column of ordinals (from 0)."""
        out = F.lit(None).cast("bigint")
        for at, left, right, a, b in reversed(self._starts()):
            first, n = (left, a) if side == "R" else (right, b)
            if n:
                wide = "decimal(38,0)" if 4 * a * max(b, 1) >= 1 << 62 else "bigint"
                k = (ordinal - first).cast(wide)
                own, other = (a, b) if side == "R" else (b, a)
                x = (2 * k + 1) * F.lit(other).cast(wide) - own
                whole = lambda v: F.call_function("div", v, F.lit(2 * own).cast(wide))  # noqa: B023, E731
                ahead = F.when(x > 0, whole(x + (2 * own - 1))).otherwise(0) if side == "R" else F.when(x >= 0, whole(x) + 1).otherwise(0)
                ahead = ahead if other else F.lit(0)
                out = F.when(ordinal < first + n, (F.lit(at) + k + ahead).cast("bigint")).otherwise(out)
        return out


@dataclass(frozen=True)
class Arrivals:
    """Both sides with ``seq``, and the lookups on their order."""

    left: DataFrame
    right: DataFrame
    schedule: Schedule


def with_ordinal(df: DataFrame, identity: str, name: str = "_o", seed: int = 3) -> DataFrame:
    """Number the rows 0, 1, ... by a hash of ``identity``: offsets of 65,536 hash buckets, then numbers within a bucket."""
    hashed = df.withColumn("_h", F.xxhash64(identity, F.lit(seed))).withColumn("_b", F.shiftrightunsigned("_h", 64 - BUCKET_BITS).cast("int"))
    counts = hashed.groupBy("_b").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)  # a row for each bucket at most
    offsets = counts.select("_b", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    within = F.row_number().over(Window.partitionBy("_b").orderBy("_h", identity))
    return hashed.withColumn("_row", within).join(F.broadcast(offsets), "_b").withColumn(name, F.col("_before") + F.col("_row") - 1).drop("_h", "_b", "_row", "_before")


def with_rough_ordinal(df: DataFrame, identity: str, rows: int, name: str = "_o", seed: int = 3) -> DataFrame:
    """The same without counting or moving anything: a hash's share of its range, times the number of rows. Off by the spread of a
    sample (a root of the number), and some rows share a number, which an order within a side may."""
    share = F.shiftrightunsigned(F.xxhash64(identity, F.lit(seed)), 11) / float(1 << 53)
    return df.withColumn(name, F.least(F.floor(share * rows), F.lit(max(rows - 1, 0))))


def scheduled(left: DataFrame, right: DataFrame, identity: tuple[str, str], schedule: Schedule, seed: int = 3, exact: bool = True) -> Arrivals:
    """Both sides with ``seq`` by a schedule; ``exact`` gives each place of 0 .. T-1 to one row, else about so."""
    n = [sum(part[k] for part in schedule.parts) for k in (0, 1)]
    ordinal = lambda df, k: with_ordinal(df, identity[k], seed=seed + k) if exact else with_rough_ordinal(df, identity[k], n[k], seed=seed + k)
    a = ordinal(left, 0).withColumn("seq", schedule.place("R", F.col("_o"))).drop("_o")
    b = ordinal(right, 1).withColumn("seq", schedule.place("S", F.col("_o"))).drop("_o")
    return Arrivals(a, b, schedule)


def random_schedule(n_left: int, n_right: int) -> Schedule:
    return Schedule(((n_left, n_right),))


def fluctuating_schedule(n_left: int, n_right: int, k: int, warmup: int) -> Schedule:
    """Sides by turns, each until it is ``k`` times the other (W5); half of the warm-up comes from either side first."""
    w = max(1, warmup // 2)
    at = [min(w, n_left), min(w, n_right)]
    parts, mark, side, whole = [(at[0], at[1])], k * w, 0, (n_left, n_right)
    while at[0] < n_left or at[1] < n_right:
        more = min(mark, whole[side]) - at[side]
        if more > 0:
            parts.append((more, 0) if side == 0 else (0, more))
            at[side] += more
        side, mark = 1 - side, mark * k
    return Schedule(tuple(parts))


def random_arrivals(left: DataFrame, right: DataFrame, identity: tuple[str, str], seed: int = 3) -> tuple[DataFrame, DataFrame]:
    """Both sides shuffled (by hash of the identity) and evenly mixed."""
    run = scheduled(left, right, identity, random_schedule(left.count(), right.count()), seed)
    return run.left, run.right


def left_then_right(left: DataFrame, right: DataFrame, identity: tuple[str, str]) -> tuple[DataFrame, DataFrame]:
    run = scheduled(left, right, identity, Schedule(((left.count(), 0), (0, right.count()))))
    return run.left, run.right


def fluctuating_arrivals(left: DataFrame, right: DataFrame, identity: tuple[str, str], k: int, warmup: int) -> tuple[DataFrame, DataFrame]:
    run = scheduled(left, right, identity, fluctuating_schedule(left.count(), right.count(), k, warmup))
    return run.left, run.right


def merged_by_time(left: DataFrame, right: DataFrame, identity: tuple[str, str], times: tuple[str, str]) -> tuple[DataFrame, DataFrame]:
    """By a time of either side; this one is a sort over both."""
    a = left.select(F.unix_micros(times[0]).alias("at"), F.lit(0).alias("side"), F.col(identity[0]).alias("id"))
    b = right.select(F.unix_micros(times[1]).alias("at"), F.lit(1).alias("side"), F.col(identity[1]).alias("id"))
    placed = assign_sequence(a.unionByName(b), ["at", "side", "id"])
    mine = lambda side, name: placed.where(F.col("side") == side).select(F.col("id").alias(name), "seq")
    return left.join(mine(0, identity[0]), identity[0]), right.join(mine(1, identity[1]), identity[1])
