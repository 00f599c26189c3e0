"""Structured Streaming runtimes of the grid join (S1-S3). Each takes streams with ``seq`` and ``ticket``."""

from __future__ import annotations

import json
from collections.abc import Iterator
from dataclasses import asdict

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery

from gridjoin.functions.mapping import GridMapping, migration_path, square_mapping
from gridjoin.operators.controller import ControllerState
from gridjoin.operators.config import JoinConfig
from gridjoin.operators.migration import apply_migration
from gridjoin.operators.predicates import Predicate
from gridjoin.operators.routing import cells_of, join_cells, route
from gridjoin.sources.materialise import new_folder


def static_stream(left: DataFrame, right: DataFrame, predicate: Predicate, mapping: GridMapping) -> DataFrame:
    """The built-in stream-stream join. It demands an equality; the cell supplies one, so any predicate becomes legal.

    There is no watermark, so the whole history is kept, as the operator is defined.
    """
    a = route(left.withColumnsRenamed({"ticket": "_lt"}), "left", mapping, "_lt").withColumnRenamed("cell", "_lcell")
    b = route(right.withColumnsRenamed({"ticket": "_rt"}), "right", mapping, "_rt").withColumnRenamed("cell", "_rcell")
    # The predicate's keys divide the state of a cell as well, so that a new row is held against its key's rows only.
    a, b, keys = predicate.keys(a, b)
    b = b.withColumnsRenamed({k: f"_r{k}" for k in keys})
    same = F.col("_lcell") == F.col("_rcell")
    for k in keys:
        same = same & (a[k] == b[f"_r{k}"])
    return a.join(b, same & predicate.condition(a, b)).drop("_lcell", "_rcell", "_lt", "_rt", *keys, *(f"_r{k}" for k in keys))


class AdaptiveStream:
    """The adaptive operator by micro-batches. State lies in files by (epoch, side); new rows join it and each other. It reads the
    whole state for each batch, which is for tests and short runs; ``StatefulGrid`` is the one whose work goes by new rows.

    The controller's counts come from the batches; on a better mapping the state is rewritten by the migration. What the
    controller knows is written after each batch: a restarted query goes on from it, and a batch that is delivered again starts
    from what was known before it and writes to the same place, so the output stays exact.
    """

    def __init__(self, predicate: Predicate, config: JoinConfig, left_schema, right_schema, sink: str, state_dir: str):
        initial = config.initial if isinstance(config.initial, GridMapping) else square_mapping(config.joiners)
        self.predicate, self.config, self.sink, self.state_dir = predicate, config, sink, state_dir
        self.control = ControllerState(config.joiners, initial, config.eps, config.warmup_rows(0), config.search, config.policy)
        self.schemas = {"left": left_schema, "right": right_schema}
        self.parts: dict[str, list[str]] = {"left": [], "right": []}
        self.migrations: list[tuple[int, GridMapping]] = []
        self.last: int | None = None

    def _save(self, spark, batch_id: int) -> None:
        known = {k: v for k, v in asdict(self.control).items() if k not in ("log", "mapping")} | {"n": self.control.mapping.n, "m": self.control.mapping.m}
        row = json.dumps({"control": known, "parts": self.parts})
        spark.createDataFrame([(row,)], "value string").coalesce(1).write.mode("overwrite").text(f"{self.state_dir}/controller/batch={batch_id}")
        self.last = batch_id

    def restore(self, spark, before: int | None = None) -> None:
        """Take up what was known after the last batch (before ``before``), if there was one."""
        from pyspark.errors import AnalysisException

        try:
            saved = spark.read.schema("value string, batch bigint").text(f"{self.state_dir}/controller")
            found = saved.where(F.lit(before is None) | (F.col("batch") < F.lit(before or 0))).orderBy(F.desc("batch")).first()
        except AnalysisException:
            found = None
        if found is None:
            return
        read = json.loads(found["value"])
        shape = GridMapping(read["control"].pop("n"), read["control"].pop("m"))
        self.control, self.parts, self.last = ControllerState(mapping=shape, **read["control"]), read["parts"], found["batch"]

    def _state(self, spark, side: str) -> DataFrame | None:
        return spark.read.parquet(*self.parts[side]) if self.parts[side] else None

    def on_batch(self, batch: DataFrame, batch_id: int) -> None:
        """``batch`` has ``side`` and the columns of both sides as structs ``l`` and ``r``."""
        spark = batch.sparkSession
        if self.last is not None and batch_id <= self.last:
            first = self.last
            self.restore(spark, batch_id)
            if self.last == first:  # nothing was known before this batch
                self.__init__(self.predicate, self.config, self.schemas["left"], self.schemas["right"], self.sink, self.state_dir)
        batch = batch.persist()
        counts = dict(batch.groupBy("side").count().collect())  # two rows
        new = {s: batch.where(F.col("side") == s).select(f"{s[0]}.*") for s in ("left", "right")}
        mapping = self.control.mapping
        routed = {s: route(new[s], s, mapping) for s in new}
        names = {"left": {"seq": "_lseq", "ticket": "_lticket"}, "right": {"seq": "_rseq", "ticket": "_rticket"}}
        state = {s: self._state(spark, s) for s in new}
        join = lambda a, b: join_cells(a.withColumnsRenamed(names["left"]), b.withColumnsRenamed(names["right"]), self.predicate).drop("cell", "_lseq", "_rseq", "_lticket", "_rticket")
        out = join(routed["left"], routed["right"])
        if state["right"] is not None:
            out = out.unionByName(join(routed["left"], state["right"]))
        if state["left"] is not None:
            out = out.unionByName(join(state["left"], routed["right"]))
        out.write.mode("overwrite").parquet(f"{self.sink}/batch={batch_id}")
        for s in new:
            path = f"{self.state_dir}/epoch={self.control.epoch}/{s}/batch={batch_id}"
            routed[s].write.mode("overwrite").parquet(path)
            if path not in self.parts[s]:
                self.parts[s].append(path)
        done = self.control.step(counts.get("left", 0), counts.get("right", 0))
        if done.migrated:
            for s in new:
                path = f"{self.state_dir}/epoch={done.epoch}/{s}/batch={batch_id}-moved"
                apply_migration(self._state(spark, s), s, mapping, done.mapping).write.mode("overwrite").parquet(path)
                self.parts[s] = [path]
            self.migrations.append((batch_id, done.mapping))
        self._save(spark, batch_id)
        batch.unpersist()

    def start(self, stream: DataFrame, checkpoint: str) -> StreamingQuery:
        self.restore(stream.sparkSession)
        return stream.writeStream.foreachBatch(self.on_batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def merged_stream(left: DataFrame, right: DataFrame) -> DataFrame:
    """One stream of both sides: ``side``, and the row as struct ``l`` or ``r``."""
    a = left.select(F.lit("left").alias("side"), F.struct("*").alias("l"), F.lit(None).cast(right.select(F.struct("*").alias("r")).schema["r"].dataType).alias("r"))
    b = right.select(F.lit("right").alias("side"), F.lit(None).cast(left.select(F.struct("*").alias("l")).schema["l"].dataType).alias("l"), F.struct("*").alias("r"))
    return a.unionByName(b)


# Rows of the stateful runtime, in and out: new and moved ones (which are stored at their joiner and slot), orders to move (one for each
# slot of a joiner; ``v`` and ``id`` are its cell and its partner's joiner, ``ticket`` the two mappings), and pairs (``v``, ``id``).
ROW = "kind int, joiner int, slot int, side int, v long, id long, ticket long"
NAMES = [f.split()[0] for f in ROW.split(", ")]
NEW, MOVED, MOVE, PAIR = range(4)
LEFT, RIGHT = range(2)
CHUNK = 1 << 20  # rows or pairs that are worked on at once


def step_code(old: GridMapping, new: GridMapping) -> int:
    return sum((x.bit_length() - 1) << (8 * k) for k, x in enumerate((old.n, old.m, new.n, new.m)))


def step_of(code: int) -> tuple[GridMapping, GridMapping]:
    n, m, n2, m2 = (1 << (code >> (8 * k) & 255) for k in range(4))
    return GridMapping(n, m), GridMapping(n2, m2)


class JoinerProcessor(StatefulProcessor):
    """S3: a joiner as a stateful operator, cut into slots by the join value. A key is a joiner's slot; for each side a list state holds its
    rows, packed. A delivery reads a slot's state once and appends what is new, so nothing is written twice (M07).

    It serves predicates on one numeric value a side: ``width`` is the band (0 for equality). On an order to move it sends and drops
    what the new mapping asks for (M19).
    """

    def __init__(self, width: int = 0, chunk: int = CHUNK):
        self.width, self.chunk = width, chunk

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.sides = [handle.getListState(s, "rows binary") for s in ("left", "right")]

    def _rows(self, side: int) -> np.ndarray:
        """(value, id, ticket) of what is stored."""
        parts = [np.frombuffer(packed, np.int64).reshape(-1, 3) for (packed,) in self.sides[side].get()] if self.sides[side].exists() else []
        return np.concatenate([np.zeros((0, 3), np.int64), *parts])

    def _store(self, side: int, rows: np.ndarray) -> None:
        for k in range(0, len(rows), self.chunk):
            self.sides[side].appendValue((rows[k : k + self.chunk].tobytes(),))

    def _told(self, key, kind: int, side: int, columns: np.ndarray, joiner: int | None = None) -> Iterator[pd.DataFrame]:
        for k in range(0, len(columns), self.chunk):
            part = columns[k : k + self.chunk]
            yield pd.DataFrame({"kind": np.full(len(part), kind, np.int32), "joiner": np.int32(key[0] if joiner is None else joiner), "slot": np.int32(key[1]), "side": np.int32(side), "v": part[:, 0], "id": part[:, 1], "ticket": part[:, 2]})

    def _probe(self, rows: np.ndarray, known: np.ndarray) -> Iterator[np.ndarray]:
        """(own id, met id, 0) of the pairs of new rows with known ones of the other side, which are in order; in bounded pieces."""
        rows = rows[np.argsort(rows[:, 0], kind="stable")]
        first, last = np.searchsorted(known[:, 0], rows[:, 0] - self.width, "left"), np.searchsorted(known[:, 0], rows[:, 0] + self.width, "right")
        upto = np.cumsum(last - first)
        total = int(upto[-1]) if len(upto) else 0
        for begin in range(0, total, self.chunk):
            pair = np.arange(begin, min(begin + self.chunk, total))
            own = np.searchsorted(upto, pair, "right")
            yield np.stack([rows[own, 1], known[last[own] - (upto[own] - pair), 1], np.zeros_like(pair)], 1)

    def _move(self, key, cell: int, target: int, old: GridMapping, new: GridMapping) -> Iterator[pd.DataFrame]:
        """The moved side stays and goes to the partner as well; of the other side what isn't the new cell's any more is dropped."""
        halved = new.n < old.n
        i, j = divmod(cell, old.m)
        row, column = (i >> 1, 2 * j + i % 2) if halved else (2 * i + j % 2, j >> 1)
        for side in (LEFT, RIGHT):
            parts, place = (new.n, row) if side == LEFT else (new.m, column)
            rows = self._rows(side)
            if (side == LEFT) == halved:
                yield from self._told(key, MOVED, side, rows, target)
            elif len(rows):
                self.sides[side].clear()
                self._store(side, rows[rows[:, 2] >> (32 - (parts.bit_length() - 1)) == place])

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        known: dict[int, np.ndarray] = {}
        held, n = [], 0
        for frame in rows:
            held.append(frame[["kind", "side", "v", "id", "ticket"]].to_numpy(np.int64))
            n += len(frame)
            if n >= self.chunk:
                yield from self._take(key, np.concatenate(held), known)
                held, n = [], 0
        if held:
            yield from self._take(key, np.concatenate(held), known)

    def _take(self, key, rows: np.ndarray, known: dict[int, np.ndarray]) -> Iterator[pd.DataFrame]:
        """Work on rows of one key; ``known`` is the state in order, as far as this delivery has read or made it."""
        for _, _, cell, target, code in rows[rows[:, 0] == MOVE]:
            yield from self._move(key, int(cell), int(target), *step_of(int(code)))
        for kind in (MOVED, NEW):
            for side in (LEFT, RIGHT):
                mine = rows[(rows[:, 0] == kind) & (rows[:, 1] == side)][:, 2:]
                if not len(mine):
                    continue
                if kind == NEW:
                    if 1 - side not in known:
                        stored = self._rows(1 - side)
                        known[1 - side] = stored[np.argsort(stored[:, 0], kind="stable")]
                    for met in self._probe(mine, known[1 - side]):
                        yield from self._told(key, PAIR, side, met if side == LEFT else met[:, [1, 0, 2]])
                self._store(side, mine)
                if side in known:
                    both = np.concatenate([known[side], mine])
                    known[side] = both[np.argsort(both[:, 0], kind="stable")]

    def close(self) -> None:
        pass


class StatefulGrid:
    """S3 as a whole: joiners with keyed state in the state store, a controller on the driver, and a folder that feeds the stream.

    New rows are written to the folder and a run of the query takes them in. At a migration each joiner gets orders to move; what it
    sends goes back into the folder (the loop-back) and is taken in before the next new rows. Only new and moved rows are ever
    shipped. A joiner keeps its number and its state; which cell it stands for is the controller's table of J numbers.

    Values are dealt to ``slots`` by ``bucket``. A right row has the slot of its own value, a left row those of all values that its
    band can meet, so a pair meets in one slot.
    """

    def __init__(self, spark: SparkSession, folder: str, config: JoinConfig, width: int = 0, bucket: int = 256, slots: int = 16, chunk: int = CHUNK):
        self.spark, self.folder, self.config, self.width, self.bucket, self.slots, self.chunk = spark, folder, config, width, max(bucket, width, 1), slots, chunk
        initial = config.initial if isinstance(config.initial, GridMapping) else square_mapping(config.joiners)
        self.control = ControllerState(config.joiners, initial, config.eps, config.warmup_rows(0), config.search, config.policy)
        self.joiner_of = list(range(config.joiners))  # by cell
        self.migrations: list[GridMapping] = []
        self.runs, self.last = 0, -1

    def _write(self, rows: DataFrame) -> None:
        rows.select(*NAMES).write.mode("append").parquet(f"{self.folder}/input")

    def _routed(self, stream: DataFrame) -> DataFrame:
        joiners = F.array(*(F.lit(x) for x in self.joiner_of))
        own = lambda side: F.transform(cells_of(side, "ticket", self.control.mapping), lambda c: F.get(joiners, c))
        bucket = lambda v: F.floor(v / self.bucket)
        slot = lambda b: F.pmod(b, F.lit(self.slots)).cast("int")
        near = F.array_distinct(F.transform(F.sequence(bucket(F.col("v") - self.width), bucket(F.col("v") + self.width)), slot))
        new, left = F.col("kind") == NEW, F.col("side") == LEFT
        slots = F.when(~new, F.array("slot")).when(left, near).otherwise(F.array(slot(bucket(F.col("v")))))
        to = F.when(~new, F.array("joiner")).when(left, own("left")).otherwise(own("right"))
        return stream.withColumn("slot", F.explode(slots)).withColumn("joiner", F.explode(to))

    def _sink(self, batch: DataFrame, batch_id: int) -> None:
        # A folder of the batch's own: a batch that is delivered again finds its rows there.
        batch.write.mode("overwrite").partitionBy("kind").parquet(f"{self.folder}/told/batch={batch_id}")
        self.last = batch_id

    def _told(self, kind: int) -> DataFrame:
        return self.spark.read.schema(f"{ROW}, batch long").parquet(f"{self.folder}/told").where(F.col("kind") == kind)

    def _run(self) -> None:
        stream = self.spark.readStream.schema(ROW).parquet(f"{self.folder}/input")
        told = self._routed(stream).groupBy("joiner", "slot").transformWithStateInPandas(JoinerProcessor(self.width, self.chunk), ROW, "Append", "None")
        told.writeStream.foreachBatch(self._sink).option("checkpointLocation", f"{self.folder}/checkpoint").trigger(availableNow=True).start().awaitTermination()
        self.runs += 1

    def feed(self, rows: DataFrame) -> None:
        """Take in ``rows`` (side, v, id, ticket), then decide and migrate if it pays. A row without a value meets nothing."""
        counts = dict(rows.groupBy("side").count().collect())  # two rows
        side = F.when(F.col("side") == "left", LEFT).otherwise(RIGHT)
        self._write(rows.where("v is not null").select(F.lit(NEW).alias("kind"), F.lit(-1).alias("joiner"), F.lit(-1).alias("slot"), side.alias("side"), F.col("v").cast("long").alias("v"), F.col("id").cast("long").alias("id"), "ticket"))
        self._run()
        before = self.control.mapping
        if self.control.step(counts.get("left", 0), counts.get("right", 0)).migrated:
            after, here = self.control.mapping, before
            for step in migration_path(before, after):
                self._migrate(here, step)
                here = step
            self.control.mapping = after

    def _migrate(self, old: GridMapping, new: GridMapping) -> None:
        cells = list(range(old.joiners))
        halved = new.n < old.n
        place = lambda c: divmod(c, old.m)
        partner = [(i ^ 1) * old.m + j if halved else i * old.m + (j ^ 1) for i, j in map(place, cells)]
        becomes = [(i >> 1) * new.m + 2 * j + i % 2 if halved else (2 * i + j % 2) * new.m + (j >> 1) for i, j in map(place, cells)]
        orders = [(MOVE, self.joiner_of[c], slot, LEFT, c, self.joiner_of[partner[c]], step_code(old, new)) for c in cells for slot in range(self.slots)]
        self._write(self.spark.createDataFrame(orders, ROW))
        self._run()
        self._write(self._told(MOVED).where(F.col("batch") == self.last))
        self._run()
        moved = [0] * old.joiners
        for c in cells:
            moved[becomes[c]] = self.joiner_of[c]
        self.joiner_of = moved
        self.migrations.append(new)

    def pairs(self) -> DataFrame:
        return self._told(PAIR).select(F.col("v").alias("lid"), F.col("id").alias("rid"))


def batch_dir(df: DataFrame, order: str, files: int) -> str:
    """``df`` as Parquet files in ``order``, one for each micro-batch, to be read as a stream."""
    path = new_folder(df.sparkSession, "stream-input")
    df.repartitionByRange(files, order).sortWithinPartitions(order).write.parquet(path)
    return path


