"""Grid mappings: the join matrix cut into n x m equal cells, their loads, and the best one. Driver-side and pure.

"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def is_power_of_two(x: int) -> bool:
    return x > 0 and x & (x - 1) == 0


@dataclass(frozen=True, order=True)
class GridMapping:
    """n partitions of the left side by m of the right; cell (i, j) has the number i * m + j."""

    n: int
    m: int

    def __post_init__(self):
        if not (is_power_of_two(self.n) and is_power_of_two(self.m)):
            raise ValueError(f"({self.n}, {self.m}): both must be powers of two")

    @property
    def joiners(self) -> int:
        return self.n * self.m

    def cell_of(self, i: int, j: int) -> int:
        return i * self.m + j

    def place_of(self, cell: int) -> tuple[int, int]:
        return divmod(cell, self.m)

    def cells(self) -> list[tuple[int, int]]:
        return [(i, j) for i in range(self.n) for j in range(self.m)]

    def copies(self, side: str) -> int:
        """Cells that a row of a side goes to."""
        return self.m if side == "left" else self.n


def mappings(joiners: int) -> list[GridMapping]:
    """All mappings of a power of two, from (1, J) to (J, 1)."""
    if not is_power_of_two(joiners):
        raise ValueError(f"{joiners} joiners: a power of two is needed; see decompose_joiners")
    return [GridMapping(1 << a, joiners >> a) for a in range(joiners.bit_length())]


def square_mapping(joiners: int) -> GridMapping:
    """The static guess of equal sides (B1); an odd power of two gets the larger factor on the right."""
    half = (joiners.bit_length() - 1) // 2
    return GridMapping(1 << half, joiners >> half)


def input_load(left: float, right: float, mapping: GridMapping, left_size: float = 1, right_size: float = 1) -> float:
    """Input-load factor of every joiner."""
    return left_size * left / mapping.n + right_size * right / mapping.m


def replicated_volume(left: float, right: float, mapping: GridMapping, left_size: float = 1, right_size: float = 1) -> float:
    """Rows (or bytes) over all joiners, which is also what is sent."""
    return mapping.joiners * input_load(left, right, mapping, left_size, right_size)


def cell_area(left: float, right: float, joiners: int) -> float:
    """Pairs that each joiner looks at, whatever the mapping."""
    return left * right / joiners


def best_mapping(left: float, right: float, joiners: int, left_size: float = 1, right_size: float = 1, current: GridMapping | None = None, among: list[GridMapping] | None = None) -> GridMapping:
    """Least load (M11). A tie keeps the current mapping, else takes the squarer one, then the smaller n."""

    def rank(g: GridMapping):
        return input_load(left, right, g, left_size, right_size), g != current, abs(math.log2(g.n / g.m)), g.n

    return min(among or mappings(joiners), key=rank)


def least_load(left: float, right: float, joiners: int, left_size: float = 1, right_size: float = 1) -> float:
    """The load that an operator with free migrations would have."""
    return input_load(left, right, best_mapping(left, right, joiners, left_size, right_size), left_size, right_size)


def neighbour_mappings(mapping: GridMapping) -> list[GridMapping]:
    """The mapping and those one step away."""
    found = [mapping]
    if mapping.n > 1:
        found.append(GridMapping(mapping.n // 2, mapping.m * 2))
    if mapping.m > 1:
        found.append(GridMapping(mapping.n * 2, mapping.m // 2))
    return found


def is_balanced(left: float, right: float, mapping: GridMapping) -> bool:
    """The two terms of the load lie within a factor of two of each other."""
    a, b = left / mapping.n, right / mapping.m
    return max(a, b) <= 2 * min(a, b)


def clamp_ratio(left: float, right: float, joiners: int) -> tuple[float, float]:
    """Counts with the smaller raised to a J-th of the larger: padding that exists in the decision only."""
    return max(left, right / joiners), max(right, left / joiners)


def decompose_joiners(joiners: int) -> list[int]:
    """Any number of joiners as groups of powers of two, largest first."""
    if joiners < 1:
        raise ValueError("at least one joiner")
    return [1 << k for k in range(joiners.bit_length() - 1, -1, -1) if joiners >> k & 1]


def migration_path(old: GridMapping, new: GridMapping) -> list[GridMapping]:
    """The one-step mappings from ``old`` (not included) to ``new``."""
    if old.joiners != new.joiners:
        raise ValueError("the number of joiners changes by expansion, not migration")
    path, here = [], old
    while here != new:
        here = GridMapping(here.n // 2, here.m * 2) if here.n > new.n else GridMapping(here.n * 2, here.m // 2)
        path.append(here)
    return path


def migration_cost(left: float, right: float, old: GridMapping, new: GridMapping) -> float:
    """Time units per joiner (a unit sends or receives a row): twice what is sent, over all steps."""
    cost, here = 0.0, old
    for step in migration_path(old, new):
        cost += 2 * left / here.n if step.n < here.n else 2 * right / here.m
        here = step
    return cost


def naive_migration_volume(left: float, right: float, new: GridMapping) -> float:
    """Rows shipped if the whole state is dealt out anew."""
    return replicated_volume(left, right, new)


def competitive_bound(eps: float = 1.0, padded: bool = False, groups: bool = False) -> float:
    """Proven ratio to the least load: (3 + 2 eps) / (3 + eps), times 1.5 with padding, times 2 with groups (M17, M25, M27e)."""
    return (3 + 2 * eps) / (3 + eps) * (1.5 if padded or groups else 1) * (2 if groups else 1)


def load_spectrum(spark: SparkSession, counts: DataFrame, joiners: int) -> DataFrame:
    """(counts..., n, m, ilf, total) for all mappings of each row of ``counts`` (r, s): the DataFrame twin of ``input_load``."""
    grid = spark.range(joiners.bit_length()).select(F.expr("cast(power(2, id) as bigint)").alias("n")).withColumn("m", (F.lit(joiners) / F.col("n")).cast("bigint"))
    # At most log2(J) + 1 mappings beside a handful of counts.
    loads = counts.crossJoin(F.broadcast(grid)).withColumn("ilf", F.col("r") / F.col("n") + F.col("s") / F.col("m"))
    return loads.withColumn("total", F.col("ilf") * joiners)


def best_mapping_df(spark: SparkSession, counts: DataFrame, joiners: int, keys: tuple[str, ...] = ()) -> DataFrame:
    """The least loaded mapping per row of ``counts`` by an aggregation; a tie takes the smaller n."""
    loads = load_spectrum(spark, counts, joiners)
    best = F.min(F.struct("ilf", "n", "m")).alias("best")
    return loads.groupBy(*keys, "r", "s").agg(best).select(*keys, "r", "s", "best.n", "best.m", "best.ilf")
