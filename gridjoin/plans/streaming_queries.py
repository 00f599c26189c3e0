"""Streaming operators on the given tables. Streams read Parquet files with ``availableNow``, so batch SQL checks them.

A sink folder (or memory table) of its own holds each query's result, which is read back as a batch.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.functions.mapping import GridMapping
from gridjoin.functions.tickets import with_ticket
from gridjoin.operators.grid_join import JoinConfig

from gridjoin.sources.materialise import new_folder
from gridjoin.sources.tables import table
from gridjoin.sources.workloads import WORKLOADS, digest, digest_sql
from gridjoin.streaming.runtimes import AdaptiveStream, StatefulGrid, batch_dir, merged_stream, static_stream

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def q(oracle: str | None = None):
    def add(run):
        QUERIES[run.__name__] = run
        if oracle:
            ORACLES[run.__name__] = oracle
        return run

    return add


def run_to_files(stream: DataFrame, spark: SparkSession, mode: str = "append") -> DataFrame:
    out = new_folder(spark, "stream-output")
    stream.writeStream.format("parquet").outputMode(mode).option("checkpointLocation", f"{out}-state").option("path", out).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def run_complete(stream: DataFrame, spark: SparkSession) -> DataFrame:
    """The last complete result, by a batch function that overwrites it."""
    out = new_folder(spark, "stream-output")
    stream.writeStream.outputMode("complete").foreachBatch(lambda df, _: df.write.mode("overwrite").parquet(out)).option("checkpointLocation", f"{out}-state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def event_stream(spark: SparkSession, sf_dir: str, per_batch: int = 1, files: int = 4) -> DataFrame:
    """Events in the order of their time, a file for each micro-batch; times as instants, which watermarks need."""
    events = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", per_batch).parquet(batch_dir(events, "event_id", files))


WINDOW = "select cast(epoch(time_bucket(interval {0}, ts)) as bigint) begins, event_type, count(*) n from events group by 1, 2"


@q(WINDOW.format("1 hour"))
def stream_tumbling(spark, sf_dir):
    s = event_stream(spark, sf_dir).groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return run_complete(s.select(F.unix_timestamp("window.start").alias("begins"), "event_type", "n"), spark)


@q("select cast(epoch(time_bucket(interval 1 hour, ts)) as bigint) - 3600 * k begins, count(*) n from events, (select unnest([0, 1]) k) group by 1")
def stream_sliding(spark, sf_dir):
    s = event_stream(spark, sf_dir).groupBy(F.window("ts", "2 hours", "1 hour")).agg(F.count(F.lit(1)).alias("n"))
    return run_complete(s.select(F.unix_timestamp("window.start").alias("begins"), "n"), spark)


@q("with g as (select *, case when ts - lag(ts) over (partition by user_id order by ts) < interval 10 minute then 0 else 1 end fresh from events), s as (select *, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) session from g) select user_id, cast(floor(epoch(min(ts))) as bigint) begins, count(*) n from s group by user_id, session")
def stream_session(spark, sf_dir):
    s = event_stream(spark, sf_dir).groupBy(F.session_window("ts", "10 minutes"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return run_complete(s.select("user_id", F.unix_timestamp("session_window.start").alias("begins"), "n"), spark)


@q()
def stream_watermark_late(spark, sf_dir):
    """Files in a wrong order: what comes later than the watermark is dropped."""
    events = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    wrong = events.withColumn("turn", F.pmod("event_id", F.lit(4)) * -1)
    source = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(batch_dir(wrong.drop("turn").withColumn("event_id", -F.col("event_id")), "event_id", 4))
    s = source.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour")).agg(F.count(F.lit(1)).alias("n"))
    return run_to_files(s.select(F.unix_timestamp("window.start").alias("begins"), "n"), spark)


@q("select distinct user_id, event_type from events")
def stream_dedup(spark, sf_dir):
    s = event_stream(spark, sf_dir).withWatermark("ts", "3650 days").dropDuplicatesWithinWatermark(["user_id", "event_type"])
    return run_to_files(s.select("user_id", "event_type"), spark)


@q("select a.event_id p, b.event_id c from events a join events b on a.user_id = b.user_id and b.ts between a.ts - interval 1 hour and a.ts where a.event_type = 'purchase' and b.event_type = 'click'")
def stream_join_interval(spark, sf_dir):
    p = event_stream(spark, sf_dir).where("event_type = 'purchase'").select(F.col("event_id").alias("p"), F.col("user_id").alias("pu"), F.col("ts").alias("pt")).withWatermark("pt", "3650 days")
    c = event_stream(spark, sf_dir).where("event_type = 'click'").select(F.col("event_id").alias("c"), F.col("user_id").alias("cu"), F.col("ts").alias("ct")).withWatermark("ct", "3650 days")
    return run_to_files(p.join(c, F.expr("pu = cu and ct between pt - interval 1 hour and pt")).select("p", "c"), spark)


@q("select event_id, n_name from events join nation on user_id % 25 = n_nationkey")
def stream_join_static_dims(spark, sf_dir):
    nation = F.broadcast(table(spark, sf_dir, "nation").select("n_nationkey", "n_name"))
    s = event_stream(spark, sf_dir).join(nation, F.col("user_id") % 25 == F.col("n_nationkey")).select("event_id", "n_name")
    return run_to_files(s, spark)


@q("select event_type, count(*) n from events group by 1")
def stream_counters(spark, sf_dir):
    """The controller's counts as a stateful aggregation."""
    return run_complete(event_stream(spark, sf_dir).groupBy("event_type").agg(F.count(F.lit(1)).alias("n")), spark)


@q("select event_id, user_id from events")
def source_file_stream(spark, sf_dir):
    return run_to_files(event_stream(spark, sf_dir).select("event_id", "user_id"), spark)


@q("select unnest(range(50)) as value")
def source_rate_stream(spark, sf_dir):
    s = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", 50).load().select("value")
    name = f"gj_rate_{uuid.uuid4().hex[:10]}"
    query = s.writeStream.format("memory").queryName(name).trigger(once=True).start()
    query.awaitTermination()
    return spark.table(name)


@q("select user_id, count(*) n from events group by 1")
def sink_foreach_batch(spark, sf_dir):
    out = new_folder(spark, "foreach")
    s = event_stream(spark, sf_dir).select("user_id")
    s.writeStream.foreachBatch(lambda df, k: df.groupBy("user_id").agg(F.count(F.lit(1)).alias("n")).write.mode("overwrite").parquet(f"{out}/batch={k}")).option("checkpointLocation", f"{out}-state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(out).groupBy("user_id").agg(F.sum("n").alias("n"))


@q("select event_type, count(*) n from events group by 1")
def sink_memory(spark, sf_dir):
    name = f"gj_memory_{uuid.uuid4().hex[:10]}"
    s = event_stream(spark, sf_dir).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))
    s.writeStream.format("memory").queryName(name).outputMode("complete").trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


def _side_streams(w, spark, sf_dir, files=3):
    left, right = w.sides(spark, sf_dir)
    a = left.withColumn("seq", F.lit(0).cast("bigint"))
    b = right.withColumn("seq", F.lit(0).cast("bigint"))
    read = lambda df, order: spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(batch_dir(df, order, files))
    return read(a, "ticket"), read(b, "ticket")


@q(digest_sql(WORKLOADS["w3"]))
def stream_grid_static(spark, sf_dir):
    """S1 on the band join."""
    w = WORKLOADS["w3"]
    left, right = _side_streams(w, spark, sf_dir)
    out = static_stream(left.drop("seq"), right.drop("seq"), w.predicate, GridMapping(2, 4))
    return digest(run_to_files(out.select("a_orderkey", "b_orderkey"), spark), w)


@q(digest_sql(WORKLOADS["w1"]))
def stream_grid_adaptive(spark, sf_dir):
    """S2 on W1: starts square and moves to one grid row as it learns that the dimension is small."""
    w = WORKLOADS["w1"]
    left, right = _side_streams(w, spark, sf_dir)
    sink = new_folder(spark, "adaptive")
    run = AdaptiveStream(w.predicate, JoinConfig(joiners=16, warmup=100), left.schema, right.schema, f"{sink}/out", f"{sink}/state")
    run.start(merged_stream(left, right), f"{sink}/checkpoint").awaitTermination()
    return digest(spark.read.parquet(f"{sink}/out"), w)


@q("select count(*) as pairs, cast(coalesce(sum(o_orderkey), 0) as bigint) as left_sum, cast(coalesce(sum(l_partkey), 0) as bigint) as right_sum, true migrated from orders join lineitem on o_orderkey = l_orderkey")
def stream_grid_stateful(spark, sf_dir):
    """S3: joiners as keyed state, on the RocksDB store; the lines outgrow the orders, so the grid migrates on the way."""
    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key)
    orders = table(spark, sf_dir, "orders").select(F.lit("left").alias("side"), F.col("o_orderkey").alias("v"), F.col("o_orderkey").alias("id"))
    lines = table(spark, sf_dir, "lineitem").select(F.lit("right").alias("side"), F.col("l_orderkey").alias("v"), F.col("l_partkey").alias("id"))
    both = with_ticket(orders.unionByName(lines), ["side", "v", "id"])
    span = max(256, table(spark, sf_dir, "orders").count() // 64)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        grid = StatefulGrid(spark, new_folder(spark, "stateful"), JoinConfig(joiners=4, warmup=1), bucket=span)
        half = F.pmod(F.xxhash64("v"), F.lit(2)) == 0
        grid.feed(both.where(half))
        grid.feed(both.where(~half))
        pairs = grid.pairs()
    finally:
        spark.conf.set(key, before)
    sums = pairs.agg(F.count(F.lit(1)).alias("pairs"), F.coalesce(F.sum("lid"), F.lit(0)).cast("bigint").alias("left_sum"), F.coalesce(F.sum("rid"), F.lit(0)).cast("bigint").alias("right_sum"))
    return sums.withColumn("migrated", F.lit(bool(grid.migrations)))
