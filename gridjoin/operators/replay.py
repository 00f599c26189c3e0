"""Bounded replay of the online operator on an arrival order (M15-M36): its output, its decisions, its loads and its clock."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace
from typing import Protocol

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gridjoin.functions.mapping import GridMapping, migration_cost, migration_path, square_mapping
from gridjoin.operators.config import JoinConfig
from gridjoin.operators.controller import Epoch, decision_timeline, expanded, must_expand, sampled
from gridjoin.operators.epochs import seven_part_join
from gridjoin.operators.migration import cells_after_expansion, cells_after_step
from gridjoin.operators.predicates import Predicate
from gridjoin.operators.routing import cells_of, join_cells, route
from gridjoin.sources.materialise import materialise


class Order(Protocol):
    """Lookups on an arrival order; ``Schedule`` has them in closed form, ``DataOrder`` counts."""

    total: int

    def seq_of(self, side: str, k: int) -> int | None: ...

    def counts_at(self, seq: int) -> tuple[int, int]: ...


class DataOrder:
    """Lookups by counting: the order is cut into ``ways`` spans, and the one that a lookup falls in is cut again, until a span is
    one arrival. A lookup costs a few aggregations of ``ways`` rows at most; no row comes to the driver."""

    def __init__(self, left: DataFrame, right: DataFrame, ways: int = 1 << 14):
        self.rows = left.select("seq", F.lit(0).alias("side")).unionByName(right.select("seq", F.lit(1).alias("side")))
        self.total = self.rows.count()
        self.ways, self.known = ways, {}

    def _load(self, spans: list[tuple[int, int]]) -> None:
        """Counts of either side in the sub-spans of each span (begin, width), in one pass for all."""
        new = [x for x in dict.fromkeys(spans) if x not in self.known]
        if not new:
            return
        inside, part, number = F.lit(False), F.lit(None).cast("bigint"), F.lit(None).cast("int")
        for k, (begin, width) in enumerate(new):
            fine = max(1, -(-width // self.ways))
            self.known[begin, width] = fine, [[0, 0] for _ in range(-(-width // fine))]
            mine = (F.col("seq") >= begin) & (F.col("seq") < begin + width)
            inside, part, number = inside | mine, F.when(mine, F.floor((F.col("seq") - begin) / fine)).otherwise(part), F.when(mine, k).otherwise(number)
        counts = self.rows.where(inside).groupBy(number.alias("k"), part.alias("b"), "side").agg(F.count(F.lit(1)).alias("n")).toPandas()
        for k, b, side, n in counts.itertuples(index=False):
            self.known[new[int(k)]][1][int(b)][int(side)] = int(n)

    def _spans(self, begin: int, width: int) -> tuple[int, list[list[int]]]:
        """Width of the sub-spans of [begin, begin + width), and their counts of either side."""
        self._load([(begin, width)])
        return self.known[begin, width]

    def prepare(self, marks: list[tuple[str, int]]) -> None:
        """Read what the lookups of several (side, k) need first, together."""
        fine, counts = self._spans(0, self.total)
        wanted = []
        for side, k in marks:
            for b, n in enumerate(counts):
                if k <= n["RS".index(side)]:
                    wanted.append((b * fine, fine))
                    break
                k -= n["RS".index(side)]
        if fine > 1:
            self._load(wanted)

    def seq_of(self, side: str, k: int) -> int | None:
        begin, width, which = 0, self.total, "RS".index(side)
        while True:
            fine, counts = self._spans(begin, width)
            for b, n in enumerate(counts):
                if k <= n[which]:
                    break
                k -= n[which]
            else:
                return None
            if fine == 1:
                return begin + b
            begin, width = begin + b * fine, fine

    def counts_at(self, seq: int) -> tuple[int, int]:
        begin, width, out = 0, self.total, [0, 0]
        while True:
            fine, counts = self._spans(begin, width)
            b = min((seq - begin) // fine, len(counts) - 1)
            for n in counts[:b]:
                out = [out[0] + n[0], out[1] + n[1]]
            if fine == 1:
                return out[0] + counts[b][0], out[1] + counts[b][1]
            begin, width = begin + b * fine, fine


@dataclass(frozen=True)
class Span:
    """Arrivals ``begin`` .. ``end`` - 1 are routed under ``mapping``; ``moves`` bring the state there from the span before."""

    begin: int
    end: int
    mapping: GridMapping
    moves: tuple[tuple[str, GridMapping, GridMapping], ...] = ()


@dataclass
class ReplayResult:
    output: DataFrame
    timeline: list[Epoch]
    spans: list[Span]
    total: int
    expansions: int = 0
    copies: tuple[DataFrame, DataFrame] | None = None  # of both sides by epoch and cell, before they meet

    @property
    def segments(self) -> list[tuple[int, int, GridMapping]]:
        return [(s.begin, s.end, s.mapping) for s in self.spans]


def timeline_of(left: DataFrame, right: DataFrame, config: JoinConfig, order: Order | None = None) -> tuple[list[Epoch], int]:
    """Decisions over the arrival order of the sides (each with ``seq``, together 0 .. T-1)."""
    order = order or DataOrder(left, right)
    total = order.total
    if config.stats == "sampled":
        order = sampled(left, right, order, config)
    initial = config.initial if isinstance(config.initial, GridMapping) else square_mapping(config.joiners)
    return decision_timeline(order.seq_of, order.counts_at, total, config.joiners, config.eps, config.warmup_rows(total), initial, config.search, config.pad != "off", config.left_size, config.right_size, config.policy, config.every, getattr(order, "prepare", None)), total


def spans_of(timeline: list[Epoch], total: int, config: JoinConfig) -> tuple[list[Span], int]:
    """The mappings that hold one after the other, with the steps between them; and the number of expansions."""
    out, grown, factor = [], 0, 1
    for k, known in enumerate(timeline):
        end = timeline[k + 1].seq if k + 1 < len(timeline) else total
        target = GridMapping(known.mapping.n * factor, known.mapping.m * factor)
        moves = []
        if out:
            here = out[-1].mapping
            for step in migration_path(here, target):
                moves.append(("step", here, step))
                here = step
        while config.capacity and must_expand(known.left, known.right, target, config.capacity):
            moves.append(("expand", target, expanded(target)))
            target, grown, factor = expanded(target), grown + 1, factor * 2
        if out and not moves:
            out[-1] = replace(out[-1], end=end)
        elif end > known.seq or not out:
            out.append(Span(known.seq, end, target, tuple(moves)))
    return out, grown


def copies_by_epoch(rows: DataFrame, side: str, spans: list[Span], relocation: str = "local") -> DataFrame:
    """Every copy of every row with (epoch, cell, fresh): in the span of its arrival under the mapping that holds (fresh), and in
    all later ones as state, where the migrations have brought it. The steps are array expressions, so nothing is shipped but
    the copies themselves, all spans at once."""
    seq, ticket = F.col("seq"), F.col("ticket")
    for e, span in enumerate(spans):
        routed = cells_of(side, ticket, span.mapping)
        if e:
            state = F.col(f"_c{e - 1}")
            for kind, old, new in span.moves if relocation == "local" else ():
                state = cells_after_step(state, side, old, new, ticket) if kind == "step" else cells_after_expansion(state, side, old, ticket)
            routed = F.when(seq >= span.begin, routed).otherwise(state if relocation == "local" else routed)
        # Most rows come late: what lies before them costs them nothing.
        rows = rows.withColumn(f"_c{e}", F.when(seq < span.end, routed))
    own = [c for c in rows.columns if not (c.startswith("_c") and c[2:].isdigit())]
    spread = rows.select(*own, F.posexplode(F.array(*(F.col(f"_c{e}") for e in range(len(spans))))).alias("epoch", "_cells"))
    begins = F.array(*(F.lit(s.begin) for s in spans))
    return spread.select(*own, "epoch", F.explode("_cells").alias("cell")).withColumn("fresh", seq >= F.get(begins, F.col("epoch")))


def adaptive_replay(left: DataFrame, right: DataFrame, predicate: Predicate, config: JoinConfig = JoinConfig(), order: Order | None = None, stamps: bool = False) -> ReplayResult:
    """Run the online operator over the arrivals (columns ``seq`` and ``ticket`` on both sides).

    In each span between two migrations new rows are routed under the mapping that holds and join the state and each other; the
    state gets there by migrations. All spans are one plan with one join on (epoch, cell) and the predicate's keys: a pair
    is told in the span of its later row. ``order`` has the lookups (else they are counted); ``stamps`` adds
    ``arrived_at`` and ``emitted_at`` to the output (see ``Clock``). With ``signal_lag`` each router hears of a decision so many
    arrivals late, and the rows around it are joined by roles. ``capacity`` lets the grid grow to four times the joiners.
    """
    timeline, total = timeline_of(left, right, config, order)
    spans, grown = spans_of(timeline, total, config)
    if config.protocol == "nonblocking" and any(config.signal_lag) and len(spans) > 1:
        left, right = materialise(left, "arrived-left"), materialise(right, "arrived-right")
        return ReplayResult(_lagged_output(left, right, predicate, [(s.begin, s.end, s.mapping) for s in spans], config), timeline, spans, total)
    a = copies_by_epoch(left, "left", spans, config.relocation).withColumnsRenamed({"seq": "_lseq", "ticket": "_lticket", "fresh": "_lfresh"})
    b = copies_by_epoch(right, "right", spans, config.relocation).withColumnsRenamed({"seq": "_rseq", "ticket": "_rticket", "fresh": "_rfresh"})
    # The side with fewer copies is the one to hash.
    counts = [order.counts_at(s.end - 1) for s in spans] if order else []
    fewer = "left" if counts and sum(r * s.mapping.m for (r, _), s in zip(counts, spans, strict=True)) < sum(k * s.mapping.n for (_, k), s in zip(counts, spans, strict=True)) else "right"
    pairs = join_cells(a, b, predicate, on=("epoch", "cell"), local=config.local, build=fewer).where("_lfresh or _rfresh")
    if stamps:
        later = F.greatest("_lseq", "_rseq")
        pairs = pairs.withColumns({"arrived_at": later.cast("double"), "emitted_at": Clock(timeline, spans, config).emitted(later)})
    return ReplayResult(pairs.drop("epoch", "cell", "_lseq", "_rseq", "_lticket", "_rticket", "_lfresh", "_rfresh"), timeline, spans, total, grown, (a, b))


class Clock:
    """When the operator is done with an arrival, in units of the time between two arrivals.

    A joiner takes ``service`` units for a new row or a migrated one. ``blocking`` (M29, B5): at a decision the input stalls; the rows on
    the way are worked off, the state is relocated, and the rows that came meanwhile wait in a buffer, which is emptied as fast as
    service goes. ``nonblocking`` (M36): for each new row ``move_rate`` migrated rows are worked on beside it, and one more hop is made,
    until all have moved.
    """

    def __init__(self, timeline: list[Epoch], spans: list[Span], config: JoinConfig):
        self.config, self.stalls = config, []
        for before, span in zip(spans, spans[1:], strict=False):
            known = next(e for e in reversed(timeline) if e.seq <= span.begin)
            work = migration_cost(known.left, known.right, before.mapping, span.mapping) if span.mapping.joiners == before.mapping.joiners else 2 * (known.left / before.mapping.n + known.right / before.mapping.m)
            begin = span.begin
            if config.protocol == "blocking":
                drained = max([float(begin), *(end + (begin - at) * config.service for at, end, _ in self.stalls)])
                self.stalls.append((begin, drained + work * config.service, work))
            else:
                self.stalls.append((begin, begin + math.ceil(work / 2 / config.move_rate), work))

    def emitted(self, seq: Column) -> Column:
        at, service = seq.cast("double"), float(self.config.service)
        if self.config.protocol == "blocking":
            return F.greatest(at + service, F.lit(0.0), *(F.when(seq >= begin, F.lit(float(end)) + (at - begin + 1) * service).otherwise(0.0) for begin, end, _ in self.stalls))
        busy = F.lit(False)
        for begin, end, _ in self.stalls:
            busy = busy | ((seq >= begin) & (seq < end))
        return at + F.when(busy, service * (2 + float(self.config.move_rate))).otherwise(service)

    def waiting(self, total: int) -> list[tuple[int, int, float, int]]:
        """(migration, begins at, length, rows buffered) of each stall; a nonblocking migration buffers none."""
        out = []
        for k, (begin, end, _) in enumerate(self.stalls, 1):
            held = min(total - begin, math.ceil(end - begin)) if self.config.protocol == "blocking" else 0
            out.append((k, begin, float(end - begin), int(held)))
        return out


def _lagged_output(left: DataFrame, right: DataFrame, predicate: Predicate, parts: list, config: JoinConfig) -> DataFrame:
    """Migrations one after the other, each by the seven joins over what had arrived when the next one starts.

    Pairs of rows that both belong to an earlier migration's span were told then; base x base is told by the first only.
    """
    out = None
    for k in range(1, len(parts)):
        begin, end, new = parts[k]
        old, last = parts[k - 1][2], parts[k][1]
        seen = F.col("seq") < last
        # The controller waits for all acknowledgements, so no lag reaches into the next migration.
        lags = [min(int(x), end - begin) for x in config.signal_lag]
        told = seven_part_join(left.where(seen), right.where(seen), predicate, old, new, begin, lags)
        if k > 1:
            told = told.where("part <> 1")
        told = told.drop("part", "_lseq", "_rseq", "_lticket", "_rticket", "_lrole", "_rrole")
        out = told if out is None else out.unionByName(told)
    return out


def routed_under(left: DataFrame, right: DataFrame, mapping: GridMapping) -> DataFrame:
    """(cell, side, seq) of every copy under one mapping; the measures count these."""
    a = route(left, "left", mapping).select("cell", F.lit("R").alias("side"), "seq")
    return a.unionByName(route(right, "right", mapping).select("cell", F.lit("S").alias("side"), "seq"))


def counts_at_points(left: DataFrame, right: DataFrame, points: int = 100) -> DataFrame:
    """(point, seq, r, s): rows of each side that have arrived at each of ``points`` places of the order."""
    both = left.select("seq", F.lit(1).alias("r"), F.lit(0).alias("s")).unionByName(right.select("seq", F.lit(0).alias("r"), F.lit(1).alias("s")))
    total = both.agg(F.count(F.lit(1)).alias("t"))  # one row
    placed = both.crossJoin(F.broadcast(total)).withColumn("point", F.expr(f"cast(seq * {points} div t as int) + 1"))
    sums = placed.groupBy("point").agg(F.sum("r").alias("r"), F.sum("s").alias("s"), F.max("seq").alias("seq"))
    upto = Window.orderBy("point").rowsBetween(Window.unboundedPreceding, 0)  # as many rows as points
    return sums.select("point", "seq", F.sum("r").over(upto).alias("r"), F.sum("s").over(upto).alias("s"))
