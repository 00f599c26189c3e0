"""Locality-aware migration (M19-M23), expansion (M28) and their plans. State rows carry (side, ticket, cell)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.functions.mapping import GridMapping, migration_path
from gridjoin.functions.tickets import partition_of


def _one_step(old: GridMapping, new: GridMapping) -> bool:
    """True if the left side's partitions are halved, False if they are doubled."""
    if new.n * 2 == old.n and new.m == old.m * 2:
        return True
    if new.n == old.n * 2 and new.m * 2 == old.m:
        return False
    raise ValueError(f"{old} to {new} isn't one step")


def new_cell(cell: Column, old: GridMapping, new: GridMapping) -> Column:
    """The cell that a joiner takes over: it keeps its place and the lost coordinate's last bit goes to the other one."""
    i, j = F.floor(cell / old.m).cast("int"), F.pmod(cell, F.lit(old.m)).cast("int")
    if _one_step(old, new):
        return (F.shiftright(i, 1) * new.m + 2 * j + i % 2).cast("int")
    return ((2 * i + j % 2) * new.m + F.shiftright(j, 1)).cast("int")


def partner_cell(cell: Column, old: GridMapping, new: GridMapping) -> Column:
    """The joiner (by its old cell) with which one exchanges: the neighbour whose partition is merged with the own."""
    i, j = F.floor(cell / old.m).cast("int"), F.pmod(cell, F.lit(old.m)).cast("int")
    if _one_step(old, new):
        return (i.bitwiseXOR(F.lit(1)) * old.m + j).cast("int")
    return (i * old.m + j.bitwiseXOR(F.lit(1))).cast("int")


def migration_plan(spark: SparkSession, old: GridMapping, new: GridMapping) -> DataFrame:
    """(cell_old, cell_new, partner, moved_side): a row for each joiner, made by ``range`` however many there are."""
    cell = F.col("cell_old")
    cells = spark.range(old.joiners).select(F.col("id").cast("int").alias("cell_old"))
    return cells.select("cell_old", new_cell(cell, old, new).alias("cell_new"), partner_cell(cell, old, new).alias("partner"), F.lit("left" if _one_step(old, new) else "right").alias("moved_side"))


def own_place(side: str, ticket: Column, cell: Column, mapping: GridMapping) -> Column:
    """Whether a row of a side belongs to a cell under a mapping."""
    if side == "left":
        return partition_of(ticket, mapping.n) == F.floor(cell / mapping.m)
    return partition_of(ticket, mapping.m) == F.pmod(cell, F.lit(mapping.m))


def classify(state: DataFrame, side: str, old: GridMapping, new: GridMapping, ticket: str = "ticket") -> DataFrame:
    """State of one side with ``cell_new``, ``keep`` and ``send``: what stays at the joiner, and what its partner needs too.

    Of the side whose partitions merge every row stays and is sent; of the other one a ticket bit tells what stays, and
    nothing is sent. Both follow from comparing the row's new partition with the joiner's new place.
    """
    moved = "left" if _one_step(old, new) else "right"
    placed = state.withColumn("cell_new", new_cell(F.col("cell"), old, new))
    keep = own_place(side, F.col(ticket), F.col("cell_new"), new)
    return placed.withColumns({"keep": keep, "send": F.lit(side == moved)})


def apply_step(state: DataFrame, side: str, old: GridMapping, new: GridMapping, ticket: str = "ticket") -> DataFrame:
    """State of one side after one step: kept rows change their label only; sent rows go to the partner's new cell."""
    place = F.col("cell")
    own = new_cell(place, old, new)
    if side == ("left" if _one_step(old, new) else "right"):
        both = F.array(own, new_cell(partner_cell(place, old, new), old, new))
        return state.withColumn("cell", F.explode(both))
    relabelled = state.withColumn("cell", own)
    return relabelled.where(own_place(side, F.col(ticket), F.col("cell"), new))


def cells_after_step(cells: Column, side: str, old: GridMapping, new: GridMapping, ticket: Column) -> Column:
    """The same on an array of the cells that hold a row: one expression, for state that is still part of a plan."""
    if side == ("left" if _one_step(old, new) else "right"):
        return F.flatten(F.transform(cells, lambda c: F.array(new_cell(c, old, new), new_cell(partner_cell(c, old, new), old, new))))
    return F.filter(F.transform(cells, lambda c: new_cell(c, old, new)), lambda c: own_place(side, ticket, c, new))


def cells_after_expansion(cells: Column, side: str, mapping: GridMapping, ticket: Column) -> Column:
    """``apply_expansion`` on an array of cells."""

    def four(c: Column) -> Column:
        i, j = F.floor(c / mapping.m), F.pmod(c, F.lit(mapping.m))
        if side == "left":
            first = partition_of(ticket, 2 * mapping.n) * (2 * mapping.m) + 2 * j
            return F.array(first, first + 1).cast("array<int>")
        first = (2 * i) * (2 * mapping.m) + partition_of(ticket, 2 * mapping.m)
        return F.array(first, first + 2 * mapping.m).cast("array<int>")

    return F.flatten(F.transform(cells, four))


def apply_migration(state: DataFrame, side: str, old: GridMapping, new: GridMapping, ticket: str = "ticket", relocation: str = "local") -> DataFrame:
    """State after a migration of any length (M21). ``reshuffle`` deals everything out anew instead."""
    if relocation == "reshuffle":
        from gridjoin.operators.routing import route

        home = state.where(_first_copy(side, old)).drop("cell")
        return route(home, side, new, ticket)
    here = old
    for step in migration_path(old, new):
        state = apply_step(state, side, here, step, ticket)
        here = step
    return state


def _first_copy(side: str, mapping: GridMapping) -> Column:
    """One of the copies of each row: those in the first column (left side) or the first grid row (right side)."""
    return F.pmod(F.col("cell"), F.lit(mapping.m)) == 0 if side == "left" else F.col("cell") < mapping.m


def migration_rows(state: DataFrame, side: str, old: GridMapping, new: GridMapping, ticket: str = "ticket") -> DataFrame:
    """(cell, side, kept, sent, dropped) for each joiner, counted on the real state (Lemma 4.4)."""
    marked = classify(state, side, old, new, ticket)
    count = lambda c: F.count(F.when(c, 1))
    return marked.groupBy("cell").agg(count(F.col("keep")).alias("kept"), count(F.col("send")).alias("sent"), count(~F.col("keep")).alias("dropped")).withColumn("side", F.lit(side))


def expansion_plan(spark: SparkSession, mapping: GridMapping) -> DataFrame:
    """(cell_old, cell_new, stays): each joiner keeps a quarter of its cell and feeds three new ones."""
    m = mapping.m
    cells = spark.range(mapping.joiners * 4).select(F.expr("cast(id div 4 as int)").alias("cell_old"), F.expr("cast((id div 2) % 2 as int)").alias("a"), F.expr("cast(id % 2 as int)").alias("b"))
    i, j = F.floor(F.col("cell_old") / m), F.pmod("cell_old", F.lit(m))
    return cells.select("cell_old", ((2 * i + F.col("a")) * (2 * m) + 2 * j + F.col("b")).cast("int").alias("cell_new"), ((F.col("a") == 0) & (F.col("b") == 0)).alias("stays"))


def apply_expansion(state: DataFrame, side: str, mapping: GridMapping, ticket: str = "ticket") -> DataFrame:
    """State of one side on four times the joiners: the next ticket bit picks the half, and two cells need each copy."""
    n, m = mapping.n, mapping.m
    i, j = F.floor(F.col("cell") / m), F.pmod("cell", F.lit(m))
    if side == "left":
        row = partition_of(ticket, 2 * n)
        first = row * (2 * m) + 2 * j
        cells = F.array(first, first + 1)
    else:
        column = partition_of(ticket, 2 * m)
        first = (2 * i) * (2 * m) + column
        cells = F.array(first, first + 2 * m)
    return state.withColumn("cell", F.explode(cells.cast("array<int>")))


def migration_slices(state: DataFrame, rounds: int, ticket: str = "ticket") -> DataFrame:
    """``state`` with ``round``: what is moved is cut into ranges of tickets, one for each round, without a sort."""
    return state.withColumn("round", F.shiftright(F.col(ticket) * rounds, 32).cast("int"))


def migration_budget(new_rows: int, rate: float = 2.0) -> int:
    """Moved rows that may be worked on beside so many new ones."""
    return int(rate * new_rows)


def rounds_of_migration(to_move: int, new_per_round: int, rate: float = 2.0) -> tuple[int, int]:
    """(rounds, new rows that arrive meanwhile) until everything has moved; the second is at most what was there."""
    per = max(1, migration_budget(new_per_round, rate))
    rounds = -(-to_move // per)
    return rounds, rounds * new_per_round
