"""Cost measures (C1-C19). ``routed`` has (cell, seq) and maybe ``bytes``, a row for each copy of a row."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def cell_loads(routed: DataFrame) -> DataFrame:
    return routed.groupBy("cell").agg(F.count(F.lit(1)).alias("rows"))


def final_load(routed: DataFrame, joiners: int) -> DataFrame:
    """(max_rows, avg_rows, total_rows) over all joiners, those without rows too."""
    return cell_loads(routed).agg(F.max("rows").alias("max_rows"), (F.sum("rows") / joiners).alias("avg_rows"), F.sum("rows").alias("total_rows"))


def imbalance(routed: DataFrame, joiners: int) -> DataFrame:
    """Largest load by mean load."""
    return final_load(routed, joiners).select((F.col("max_rows") / F.col("avg_rows")).alias("imbalance"))


def load_curve(routed: DataFrame, total: int, points: int = 100) -> DataFrame:
    """(pct, max_ilf, avg_ilf): load of the joiners after each part of the input."""
    joiners = routed.select("cell").distinct()
    grid = routed.sparkSession.range(1, points + 1).select(F.col("id").cast("int").alias("pct"))
    counted = routed.groupBy("cell", F.expr(f"cast(seq * {points} div {total} as int) + 1").alias("pct")).agg(F.count(F.lit(1)).alias("n"))
    # A row for each joiner and point, so a joiner that gets nothing for a while still counts.
    full = joiners.crossJoin(F.broadcast(grid)).join(counted, ["cell", "pct"], "left")
    upto = Window.partitionBy("cell").orderBy("pct").rowsBetween(Window.unboundedPreceding, 0)
    summed = full.withColumn("load", F.sum(F.coalesce("n", F.lit(0))).over(upto))
    return summed.groupBy("pct").agg(F.max("load").alias("max_ilf"), F.avg("load").alias("avg_ilf"))


def load_slope(curve: DataFrame) -> DataFrame:
    """Growth of the largest load with each part of the input."""
    return curve.agg(F.regr_slope("max_ilf", "pct").alias("slope"))


def overflow_report(routed: DataFrame, capacity: int) -> DataFrame:
    """Joiners that hold more than they can."""
    return cell_loads(routed).where(F.col("rows") > capacity)


def selectivity(output_rows: int, left_rows: int, right_rows: int) -> float:
    """Output by input."""
    return output_rows / max(1, left_rows + right_rows)


def latency(pairs: DataFrame) -> DataFrame:
    """(pairs, avg, p50, p99, longest) of emission less the arrival of the later row, from the stamps of a replay."""
    wait = F.col("emitted_at") - F.col("arrived_at")
    return pairs.agg(F.count(F.lit(1)).alias("pairs"), F.avg(wait).alias("avg"), F.percentile_approx(wait, 0.5).alias("p50"), F.percentile_approx(wait, 0.99).alias("p99"), F.max(wait).alias("longest"))


def latency_delta(run: DataFrame, base: DataFrame) -> DataFrame:
    """(avg_more, p99_more, longest_more) of one run's latency over another's (C17)."""
    a, b = (latency(x).select(F.struct("avg", "p99", "longest").alias(n)) for x, n in ((run, "a"), (base, "b")))  # one row each
    return a.crossJoin(b).select(*((F.col(f"a.{c}") - F.col(f"b.{c}")).alias(f"{c}_more") for c in ("avg", "p99", "longest")))


def progress_curve(pairs: DataFrame, total: int, points: int = 100) -> DataFrame:
    """(pct, pairs, done_at): output and time by the part of the input."""
    pct = F.least(F.floor(F.col("arrived_at") * points / total).cast("int") + 1, F.lit(points))
    per = pairs.groupBy(pct.alias("pct")).agg(F.count(F.lit(1)).alias("n"), F.max("emitted_at").alias("last"))
    upto = Window.orderBy("pct").rowsBetween(Window.unboundedPreceding, 0)  # as many rows as points
    return per.select("pct", F.sum("n").over(upto).alias("pairs"), F.max("last").over(upto).alias("done_at"))


def total_storage(routed: DataFrame) -> DataFrame:
    """(joiners, rows, bytes) of all copies; ``routed`` has (cell, bytes) (C4)."""
    return routed.agg(F.countDistinct("cell").alias("joiners"), F.count(F.lit(1)).alias("rows"), F.sum("bytes").alias("bytes"))


def compare_to_exact(found: DataFrame, exact: DataFrame) -> DataFrame:
    """(missing, extra) as bags."""
    found = found.select(*exact.columns)
    missing = exact.exceptAll(found).agg(F.count(F.lit(1)).alias("missing"))
    return missing.crossJoin(F.broadcast(found.exceptAll(exact).agg(F.count(F.lit(1)).alias("extra"))))


def estimate_error(estimates: DataFrame, true: int) -> DataFrame:
    """Relative error of scaled samples."""
    return estimates.withColumn("error", F.abs(F.col("estimate") - true) / true)


def run_timed(run: Callable[[], DataFrame]) -> tuple[float, int]:
    """Seconds and rows of a run."""
    began = time.perf_counter()
    rows = run().count()
    return time.perf_counter() - began, rows


def throughput(input_rows: int, seconds: float) -> float:
    """Input rows a second over the whole operator."""
    return input_rows / max(seconds, 1e-9)
