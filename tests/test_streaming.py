"""The adaptive stream: restart from its checkpoint, a batch delivered again, migrations on the way."""

import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from gridjoin.functions.mapping import GridMapping
from gridjoin.functions.tickets import with_ticket
from gridjoin.operators.grid_join import JoinConfig
from gridjoin.operators.measures import compare_to_exact
from gridjoin.operators.predicates import Band
from gridjoin.streaming.runtimes import LEFT, NEW, PAIR, RIGHT, AdaptiveStream, JoinerProcessor, StatefulGrid, merged_stream, static_stream


def test_static_stream_joins_by_the_band_too(spark):
    """The cell alone would be a loop over all rows of a cell."""
    left = with_ticket(spark.range(60).select(F.col("id").alias("lid"), (F.col("id") * 9 % 20).alias("x")), ["lid"])
    right = with_ticket(spark.range(90).select(F.col("id").alias("rid"), (F.col("id") * 7 % 50).alias("y")), ["rid"])
    found = static_stream(left, right, Band("x", "y", 2), GridMapping(2, 4))
    row = compare_to_exact(found.select("lid", "rid"), left.join(right, F.abs(left["x"] - right["y"]) <= 2).select("lid", "rid")).first()
    assert row["missing"] == 0 and row["extra"] == 0
    assert found.columns == ["lid", "x", "rid", "y"]
    assert "_k0" in next(line for line in found._jdf.queryExecution().optimizedPlan().toString().splitlines() if "Join Inner" in line)


def test_restart_goes_on(spark, tmp_path):
    left = with_ticket(spark.range(12).select(F.col("id").alias("lid"), (F.col("id") * 9 % 20).alias("x")), ["lid"]).withColumn("seq", F.lit(0).cast("long"))
    right = with_ticket(spark.range(300).select(F.col("id").alias("rid"), (F.col("id") * 7 % 50).alias("y")), ["rid"]).withColumn("seq", F.lit(0).cast("long"))
    folders = [str(tmp_path / x) for x in ("left", "right", "out", "state", "checkpoint")]
    predicate, config = Band("x", "y", 1), JoinConfig(joiners=16, warmup=20)

    def run():
        read = lambda df, p: spark.readStream.schema(df.schema).parquet(p)
        stream = AdaptiveStream(predicate, config, left.schema, right.schema, folders[2], folders[3])
        stream.start(merged_stream(read(left, folders[0]), read(right, folders[1])), folders[4]).awaitTermination()
        return stream

    left.where("lid < 6").write.parquet(folders[0])
    right.where("rid < 100").write.parquet(folders[1])
    run()
    left.where("lid >= 6").write.mode("append").parquet(folders[0])
    right.where("rid >= 100").write.mode("append").parquet(folders[1])
    second = run()
    assert second.last == 1 and second.control.mapping == GridMapping(1, 16) and second.control.left + second.control.d_left == 12
    expected = left.join(right, predicate.condition(left, right)).select("lid", "rid")
    row = compare_to_exact(spark.read.parquet(folders[2]), expected).first()
    assert (row["missing"], row["extra"]) == (0, 0)
    # The last batch once more: nothing is told twice.
    again = merged_rows(left.where("lid >= 6"), right.where("rid >= 100"))
    second.on_batch(again, 1)
    row = compare_to_exact(spark.read.parquet(folders[2]), expected).first()
    assert (row["missing"], row["extra"]) == (0, 0)


def merged_rows(left, right):
    return merged_stream(left, right)


def test_stateful_joiners_migrate(spark, tmp_path):
    """Bands over three deliveries, with a migration and its loop-back between them."""
    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    left = spark.range(20).select(F.lit("left").alias("side"), (F.col("id") * 9 % 40).alias("v"), "id")
    right = spark.range(200).select(F.lit("right").alias("side"), (F.col("id") * 7 % 50).alias("v"), "id")
    rows = with_ticket(left.unionByName(right), ["side", "id"]).withColumn("turn", F.pmod(F.xxhash64("id", F.lit(5)), F.lit(3)))
    try:
        grid = StatefulGrid(spark, str(tmp_path / "grid"), JoinConfig(joiners=4, warmup=1), width=1, bucket=8)
        for turn in range(3):
            grid.feed(rows.where(F.col("turn") == turn))
        expected = left.select(F.col("id").alias("lid"), F.col("v").alias("x")).join(right.select(F.col("id").alias("rid"), F.col("v").alias("y")), F.expr("abs(x - y) <= 1")).select("lid", "rid")
        row = compare_to_exact(grid.pairs(), expected).first()
    finally:
        spark.conf.set(key, before)
    assert (row["missing"], row["extra"]) == (0, 0) and grid.migrations == [GridMapping(1, 4)]


class KeptRows:
    """A list state that counts what goes in and out."""

    def __init__(self):
        self.values, self.reads, self.written = [], 0, 0

    def exists(self):
        return bool(self.values)

    def get(self):
        self.reads += 1
        return iter(self.values)

    def appendValue(self, value):
        self.written += len(value[0]) // 24
        self.values.append(value)

    def clear(self):
        self.values = []


def test_a_delivery_reads_state_once_and_writes_new_rows_only():
    """Many batches of rows of one slot: rewriting a bucket for each of them grows with the square of the rows."""
    processor, states = JoinerProcessor(chunk=200), {"left": KeptRows(), "right": KeptRows()}
    processor.init(type("Handle", (), {"getListState": lambda self, name, schema: states[name]})())

    def deliver(first, count):
        ids = np.arange(first, first + count)
        frame = pd.DataFrame({"kind": NEW, "joiner": 0, "slot": 0, "side": ids % 2, "v": ids // 2 % 50, "id": ids, "ticket": ids})
        return pd.concat(processor.handleInputRows((0, 0), (frame[k : k + 10] for k in range(0, count, 10)), None))

    found = pd.concat([deliver(0, 1000), deliver(1000, 500)])
    assert len(found) == 50 * 15 * 15 and (found["kind"] == PAIR).all() and not found.duplicated(["v", "id"]).any()
    assert (found["v"] // 2 % 50 == found["id"] // 2 % 50).all() and (found["v"] % 2 == LEFT).all() and (found["id"] % 2 == RIGHT).all()
    assert all(s.written == 750 and s.reads <= 2 for s in states.values())


def test_stateful_band_over_slots(spark, tmp_path):
    """A band wider than a bucket, fewer slots than buckets, chunks that end anywhere, a row without value, a first delivery of one side."""
    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    left = spark.range(20).select(F.lit("left").alias("side"), F.when(F.col("id") != 7, F.col("id") * 9 % 40 - 10).alias("v"), "id")
    right = spark.range(150).select(F.lit("right").alias("side"), (F.col("id") * 7 % 50 - 12).alias("v"), "id")
    try:
        grid = StatefulGrid(spark, str(tmp_path / "grid"), JoinConfig(joiners=4, warmup=1), width=3, bucket=2, slots=3, chunk=7)
        grid.feed(with_ticket(right, ["side", "id"]))
        grid.feed(with_ticket(left, ["side", "id"]))
        expected = left.select(F.col("id").alias("lid"), F.col("v").alias("x")).join(right.select(F.col("id").alias("rid"), F.col("v").alias("y")), F.expr("abs(x - y) <= 3")).select("lid", "rid")
        row = compare_to_exact(grid.pairs(), expected).first()
    finally:
        spark.conf.set(key, before)
    assert (row["missing"], row["extra"]) == (0, 0) and grid.migrations == [GridMapping(1, 4)]
