"""The grid theta join in batch form: route, ship, join inside the cells; the static operators built on it, and the common entry."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridjoin.functions.mapping import GridMapping, best_mapping, clamp_ratio, decompose_joiners, input_load, mappings, square_mapping
from gridjoin.functions.tickets import BITS, partition_of, ticket_of
from gridjoin.operators.config import JoinConfig
from gridjoin.operators.predicates import Predicate
from gridjoin.operators.routing import cells_of, join_cells, route
from gridjoin.sources.materialise import materialise

__all__ = ["JoinConfig", "cells_of", "grid_join", "join", "join_cells", "route", "static_grid_join"]


def grid_join(left: DataFrame, right: DataFrame, predicate: Predicate, mapping: GridMapping | JoinConfig, local: str = "auto", through_files: bool = False, build: str = "right") -> DataFrame:
    """Inner join under a given mapping (or any operator that a ``JoinConfig`` describes, see ``join``). Both sides carry ``ticket``;
    every pair of rows meets in exactly one cell.

    ``through_files`` puts the copies on secondary storage first, as joiners do whose memory does not hold them (M37).
    """
    if isinstance(mapping, JoinConfig):
        return join(left, right, predicate, mapping)
    a = route(left.withColumnRenamed("ticket", "_lt"), "left", mapping, "_lt")
    b = route(right.withColumnRenamed("ticket", "_rt"), "right", mapping, "_rt")
    if through_files:
        a, b = materialise(a, "left-copies"), materialise(b, "right-copies")
    return join_cells(a, b, predicate, local=local, build=build).drop("_lt", "_rt", "cell")


def join(left: DataFrame, right: DataFrame, predicate: Predicate, config: JoinConfig = JoinConfig(), how: str = "inner", identity: tuple[str, str] | None = None) -> DataFrame:
    """The common entry: any operator that ``config`` describes. Both sides carry ``ticket``.

    ``mapping='adaptive'`` and groups of joiners need an arrival order: the column ``seq`` on both sides, or ``identity`` (a unique
    column of each side) from which an order is drawn. Outer, semi and anti joins need the left identity and a known mapping.
    """
    from gridjoin.operators.replay import adaptive_replay
    from gridjoin.sources.arrivals import random_schedule, scheduled

    if config.groups == "largest":
        config = replace(config, joiners=decompose_joiners(config.joiners)[0], groups="single")
    if how != "inner":
        mapping = static_mapping(left, right, config.joiners, "optimal" if config.mapping == "adaptive" else config.mapping, config.left_size, config.right_size)
        return outer_grid_join(left, right, predicate, mapping, how, identity[0])
    order = None
    if "seq" not in left.columns and (config.mapping == "adaptive" or config.groups == "binary"):
        if identity is None:
            raise ValueError("an arrival order is needed: seq on both sides, or identity")
        run = scheduled(left, right, identity, random_schedule(left.count(), right.count()), config.seed, exact=False)
        left, right, order = run.left, run.right, run.schedule
    if config.pad == "stored":
        if order is not None or "seq" in left.columns:
            raise ValueError("stored padding is for joins without an arrival order")
        left, right = padded_sides(left, right, config.joiners)
    if config.groups == "binary":
        second = lambda df, c: df.withColumn("group_ticket", ticket_of([c], 99))
        return group_grid_join(second(left, identity[0]), second(right, identity[1]), predicate, config.joiners)
    if config.mapping == "adaptive":
        return adaptive_replay(left, right, predicate, config, order).output
    mapping = static_mapping(left, right, config.joiners, config.mapping, config.left_size, config.right_size)
    over = config.memory_budget is not None and input_load(*side_sizes(left, right), mapping) > config.memory_budget
    out = grid_join(left, right, predicate, mapping, config.local, over)
    return out.where("not _l_dummy and not _r_dummy").drop("_l_dummy", "_r_dummy") if config.pad == "stored" else out


def padded_sides(left: DataFrame, right: DataFrame, joiners: int) -> tuple[DataFrame, DataFrame]:
    """Sides with ``_l_dummy`` and ``_r_dummy``: the smaller one gets rows without values until it has a J-th of the larger one's."""
    r, s = side_sizes(left, right)
    want = clamp_ratio(r, s, joiners)

    def pad(df: DataFrame, have: int, wanted: float, name: str) -> DataFrame:
        more = df.sparkSession.range(max(0, -int(-wanted // 1) - have)).select(ticket_of(["id"], 5).alias("ticket"), F.lit(True).alias(name))
        return df.withColumn(name, F.lit(False)).unionByName(more, allowMissingColumns=True)

    return pad(left, r, want[0], "_l_dummy"), pad(right, s, want[1], "_r_dummy")


def side_sizes(left: DataFrame, right: DataFrame) -> tuple[int, int]:
    return left.count(), right.count()


def static_mapping(left: DataFrame, right: DataFrame, joiners: int, kind: str | GridMapping, left_size: float = 1, right_size: float = 1) -> GridMapping:
    """``square`` guesses (B1), ``optimal`` counts first (B2), a mapping is taken as it is."""
    if isinstance(kind, GridMapping):
        return kind
    if kind == "square":
        return square_mapping(joiners)
    if kind == "optimal":
        return best_mapping(*side_sizes(left, right), joiners, left_size, right_size)
    raise ValueError(f"unknown mapping {kind!r}")


def static_grid_join(left: DataFrame, right: DataFrame, predicate: Predicate, joiners: int = 16, kind: str | GridMapping = "square", local: str = "auto") -> DataFrame:
    if kind == "optimal":
        r, s = side_sizes(left, right)
        mapping = best_mapping(r, s, joiners)
        return grid_join(left, right, predicate, mapping, local, build="left" if r * mapping.m < s * mapping.n else "right")
    return grid_join(left, right, predicate, static_mapping(left, right, joiners, kind), local)


def explain_cost(left: DataFrame, right: DataFrame, joiners: int, left_size: float = 1, right_size: float = 1) -> DataFrame:
    """(n, m, ilf, volume, chosen) before anything runs."""
    r, s = side_sizes(left, right)
    best = best_mapping(*clamp_ratio(r, s, joiners), joiners, left_size, right_size)
    rows = [(g.n, g.m, float(left_size * r / g.n + right_size * s / g.m), float(joiners * (left_size * r / g.n + right_size * s / g.m)), g == best) for g in mappings(joiners)]
    return left.sparkSession.createDataFrame(rows, "n int, m int, ilf double, volume double, chosen boolean")


def outer_grid_join(left: DataFrame, right: DataFrame, predicate: Predicate, mapping: GridMapping, how: str, identity: str) -> DataFrame:
    """Left outer, semi and anti joins on the grid: whether a left row met anything is known only over all its m cells, so the
    matches are reduced by the row's ``identity`` (a unique column)."""
    pairs = grid_join(left, right, predicate, mapping)
    met = pairs.select(F.col(identity).alias("_met")).distinct()
    keyed = left.drop("ticket")
    if how == "semi":
        return keyed.join(met, F.col(identity) == F.col("_met"), "left_semi")
    unmatched = keyed.join(met, F.col(identity) == F.col("_met"), "left_anti")
    if how == "anti":
        return unmatched
    if how == "left":
        return pairs.unionByName(unmatched, allowMissingColumns=True)
    raise ValueError(f"unknown join {how!r}")


# ---- any number of joiners (M27) ----------------------------------------------------------------------------------


def group_bounds(joiners: int) -> list[tuple[int, int, int, int]]:
    """(group, size, first and last ticket) of the groups: shares in proportion to their sizes."""
    out, done = [], 0
    for k, size in enumerate(decompose_joiners(joiners)):
        begin, end = (done << BITS) // joiners, ((done + size) << BITS) // joiners
        out.append((k, size, begin, end - 1))
        done += size
    return out


def route_groups(df: DataFrame, side: str, joiners: int, chosen: list[GridMapping], ticket: str = "ticket", second: str = "group_ticket") -> DataFrame:
    """Copies of each row in all groups, with (group, cell, stored): it probes everywhere and is stored in one group."""
    parts = []
    for (group, _, first, last), mapping in zip(group_bounds(joiners), chosen, strict=True):
        row = partition_of(ticket, mapping.n) * mapping.m if side == "left" else partition_of(ticket, mapping.m)
        step = 1 if side == "left" else mapping.m
        cells = F.sequence(row, row + (mapping.copies(side) - 1) * step, F.lit(step).cast("bigint"))
        stored = F.col(second).between(first, last)
        parts.append(F.transform(cells, lambda c: F.struct(F.lit(group).alias("group"), c.cast("int").alias("cell"), stored.alias("stored"))))  # noqa: B023
    return df.withColumn("_to", F.explode(F.concat(*parts))).select("*", "_to.*").drop("_to")


def group_grid_join(left: DataFrame, right: DataFrame, predicate: Predicate, joiners: int, chosen: list[GridMapping] | None = None) -> DataFrame:
    """Join with any number of joiners (M27b). Both sides carry ``ticket``, ``group_ticket`` and a common order ``seq``; a pair is
    told by the group that stores the earlier of its two rows, which is exactly one."""
    if chosen is None:
        r, s = side_sizes(left, right)
        chosen = [best_mapping(r, s, size) for size in decompose_joiners(joiners)]
    a = route_groups(left, "left", joiners, chosen).withColumnsRenamed({"seq": "_l_seq", "stored": "_l_stored", "ticket": "_lt", "group_ticket": "_lg"})
    b = route_groups(right, "right", joiners, chosen).withColumnsRenamed({"seq": "_r_seq", "stored": "_r_stored", "ticket": "_rt", "group_ticket": "_rg"})
    pairs = join_cells(a, b, predicate, on=("group", "cell"))
    told = F.when(F.col("_r_seq") >= F.col("_l_seq"), F.col("_l_stored")).otherwise(F.col("_r_stored"))
    return pairs.where(told).drop("group", "cell", "_l_seq", "_l_stored", "_lt", "_lg", "_r_seq", "_r_stored", "_rt", "_rg")


def forwarding_blocks(joiners: int) -> list[tuple[int, int, int]]:
    """(group, cell, parent cell of the group before): a block of a larger group feeds one joiner of the next."""
    sizes, out = decompose_joiners(joiners), []
    for k, size in enumerate(sizes):
        for cell in range(size):
            out.append((k, cell, -1 if k == 0 else cell * (sizes[k - 1] // size)))
    return out


# ---- the content-sensitive baseline (B3) --------------------------------------------------------------------------


def key_hash_join(left: DataFrame, right: DataFrame, predicate, joiners: int) -> DataFrame:
    """Both sides partitioned by the join key, no replication; a hot key lands on one joiner."""
    a = left.drop("ticket").repartition(joiners, predicate.left)
    b = right.drop("ticket").repartition(joiners, predicate.right)
    return a.join(b.hint("shuffle_hash"), predicate.condition(a, b))


def key_hash_load(left: DataFrame, right: DataFrame, predicate, joiners: int) -> DataFrame:
    """(joiner, rows) that the baseline gives each joiner (keys dealt by remainder)."""
    keys = left.select(F.col(predicate.left).alias("k")).unionByName(right.select(F.col(predicate.right).alias("k")))
    return keys.where("k is not null").groupBy(F.pmod("k", F.lit(joiners)).cast("int").alias("joiner")).agg(F.count(F.lit(1)).alias("rows"))
