"""Non-blocking migration (M29-M36): rows by epoch and role, and the seven disjoint joins that make the whole output."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridjoin.functions.mapping import GridMapping, migration_path
from gridjoin.operators.migration import apply_migration, new_cell, own_place
from gridjoin.operators.predicates import Predicate
from gridjoin.operators.routing import cells_of, join_cells, route


def router_of(routers: int, seq: str = "seq") -> Column:
    return F.pmod(F.xxhash64(seq, F.lit(11)), F.lit(routers)).cast("int")


def classify_roles(rows: DataFrame, switch: int, lags: Sequence[int], seq: str = "seq") -> DataFrame:
    """``role`` of each row around a decision at ``switch``: ``base`` came before, ``late`` after it but through a router that had
    not heard of it yet (it hears ``lags[router]`` arrivals later), ``fresh`` under the new mapping."""
    heard = F.element_at(F.array(*(F.lit(switch + int(x)) for x in lags)), router_of(len(lags), seq) + 1)
    return rows.withColumn("role", F.when(F.col(seq) < switch, "base").when(F.col(seq) < heard, "late").otherwise("fresh"))


def tag_epoch(rows: DataFrame, switches: Sequence[int], lags: Sequence[int] = (0,), seq: str = "seq") -> DataFrame:
    """``epoch`` that the row's router knew when it sent it."""
    lag = F.element_at(F.array(*(F.lit(int(x)) for x in lags)), router_of(len(lags), seq) + 1)
    epoch = F.lit(0)
    for s in switches:
        epoch = epoch + (F.col(seq) >= F.lit(int(s)) + lag).cast("int")
    return rows.withColumn("epoch", epoch)


def second_phase(rows: DataFrame, switch: int, lags: Sequence[int], seq: str = "seq") -> DataFrame:
    """(role, rows) of what comes when every router has told of the decision: fresh rows only, so a joiner needs but two of the seven
    joins then (M32). A late row here would mean that a router's order is broken."""
    after = classify_roles(rows, switch, lags, seq).where(F.col(seq) >= switch + max(int(x) for x in lags))
    return after.groupBy("role").agg(F.count(F.lit(1)).alias("rows"))


def _moved_state(old_state: DataFrame, side: str, old: GridMapping, new: GridMapping, ticket: str) -> tuple[DataFrame, DataFrame]:
    """What stays (with the joiner's new cell) and what arrives by migration, of rows tagged with the old epoch.

    A joiner that keeps a row knows it from its own place; what else the new mapping needs there has come from others.
    """
    all_new = apply_migration(old_state, side, old, new, ticket)
    here, label, places = old, F.col("cell"), cells_of(side, ticket, old)

    for step in migration_path(old, new):
        label, places = new_cell(label, here, step), F.transform(places, lambda c: new_cell(c, here, step))  # noqa: B023
        here = step
    kept = old_state.withColumn("cell", label).where(own_place(side, F.col(ticket), F.col("cell"), new))
    # Which joiners keep a copy follows from the ticket alone. ``seq`` would not tell: rows of a rough order may share it.
    stays = F.exists(places, lambda c: (c == F.col("cell")) & own_place(side, F.col(ticket), c, new))
    return kept, all_new.where(~stays)


def seven_part_join(left: DataFrame, right: DataFrame, predicate: Predicate, old: GridMapping, new: GridMapping, switch: int, lags: Sequence[int]) -> DataFrame:
    """Pairs with ``part`` 1 to 7 for one migration: base x base, late x late, base x late (old cells); fresh x moved, fresh x kept
    late, fresh x kept base, fresh x fresh (new cells). Every pair of arrivals comes out once.

    Both sides carry ``seq`` (one order over both) and ``ticket``. The left's are renamed ``_l...``, the right's ``_r...``.
    """
    a = classify_roles(left, switch, lags)
    b = classify_roles(right, switch, lags)
    rename = lambda df, p: df.withColumnsRenamed({"seq": f"_{p}seq", "ticket": f"_{p}ticket", "role": f"_{p}role"})

    def pairs(x: DataFrame, y: DataFrame, part: int) -> DataFrame:
        return join_cells(rename(x, "l"), rename(y, "r"), predicate).withColumn("part", F.lit(part)).drop("cell")

    old_l, old_r = route(a.where("role <> 'fresh'"), "left", old), route(b.where("role <> 'fresh'"), "right", old)
    is_base, is_late = F.col("role") == "base", F.col("role") == "late"
    parts = [pairs(old_l.where(is_base), old_r.where(is_base), 1), pairs(old_l.where(is_late), old_r.where(is_late), 2), pairs(old_l.where(is_base), old_r.where(is_late), 3), pairs(old_l.where(is_late), old_r.where(is_base), 3)]
    new_l, new_r = route(a.where("role = 'fresh'"), "left", new), route(b.where("role = 'fresh'"), "right", new)
    kept_l, moved_l = _moved_state(old_l, "left", old, new, "ticket")
    kept_r, moved_r = _moved_state(old_r, "right", old, new, "ticket")
    parts += [pairs(moved_l, new_r, 4), pairs(new_l, moved_r, 4)]
    parts += [pairs(kept_l.where(is_late), new_r, 5), pairs(new_l, kept_r.where(is_late), 5)]
    parts += [pairs(kept_l.where(is_base), new_r, 6), pairs(new_l, kept_r.where(is_base), 6)]
    parts.append(pairs(new_l, new_r, 7))
    out = parts[0]
    for more in parts[1:]:
        out = out.unionByName(more)
    return out


def settled_state(rows: DataFrame, side: str, old: GridMapping, new: GridMapping, switch: int, lags: Sequence[int]) -> DataFrame:
    """State at the end of the migration: kept and moved rows of the old epoch, and the fresh ones."""
    marked = classify_roles(rows, switch, lags)
    before = apply_migration(route(marked.where("role <> 'fresh'"), side, old), side, old, new)
    return before.unionByName(route(marked.where("role = 'fresh'"), side, new))
