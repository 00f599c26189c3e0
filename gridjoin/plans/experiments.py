"""The experiments as tables: ``python -m gridjoin.plans.experiments [sf_dir]`` prints one for each figure or table.

Loads are exact counts of rows; seconds are this machine's and say little beyond their order.
"""

from __future__ import annotations

import sys
import tempfile
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.functions.mapping import best_mapping, input_load, naive_migration_volume, square_mapping
from gridjoin.functions.tickets import with_ticket
from gridjoin.operators import controller, measures
from gridjoin.operators.grid_join import JoinConfig, grid_join, key_hash_join, route
from gridjoin.operators.migration import migration_rows
from gridjoin.operators.predicates import Equi, Predicate
from gridjoin.operators.replay import adaptive_replay, counts_at_points, timeline_of
from gridjoin.plans.grid_queries import arrivals_of, with_identity
from gridjoin.sources.arrivals import fluctuating_schedule, random_schedule, scheduled
from gridjoin.sources.materialise import materialise
from gridjoin.sources.skew import EXPONENTS, with_zipf_key
from gridjoin.sources.tables import table
from gridjoin.sources.workloads import LINE_ID, WORKLOADS


def seconds(df: DataFrame) -> float:
    began = time.perf_counter()
    df.agg(F.count(F.lit(1))).collect()
    return round(time.perf_counter() - began, 2)


def sides_by_skew(spark: SparkSession, sf_dir: str, key: str, z: str) -> tuple[DataFrame, DataFrame, Predicate]:
    """Both sides of W1 or W2 with the foreign key skewed; W3 and W4 as they are."""
    w = WORKLOADS[key]
    left, right = w.sides(spark, sf_dir)
    if key in ("w1", "w2"):
        skewed = with_zipf_key(right.drop("ticket"), table(spark, sf_dir, "supplier"), EXPONENTS[z], LINE_ID)
        return left, with_ticket(skewed, LINE_ID), Equi("s_suppkey", "l_suppkey_z")
    return left, right, w.predicate


def run_operators(left: DataFrame, right: DataFrame, predicate: Predicate, joiners: int) -> dict:
    """Seconds and largest joiner of each operator; ``*`` marks who holds more than an eighth of the input (Tab. 2, C15)."""
    left, right = materialise(left), materialise(right)
    r, s = left.count(), right.count()
    ident = lambda df, c: df.withColumn(c, F.xxhash64(*(x for x in df.columns if x != "ticket")))
    order = random_schedule(r, s)
    run = scheduled(ident(left, "lid"), ident(right, "rid"), ("lid", "rid"), order)
    best, square = best_mapping(r, s, joiners), square_mapping(joiners)
    timeline, _ = timeline_of(None, None, JoinConfig(joiners=joiners), order)
    out, capacity = {}, (r + s) / 8
    mark = lambda load: f"{round(load)}{'*' if load > capacity else ''}"
    if isinstance(predicate, Equi):
        keys = left.select(F.col(predicate.left).alias("k")).unionByName(right.select(F.col(predicate.right).alias("k")))
        hot = keys.groupBy(F.pmod("k", F.lit(joiners)).alias("j")).count().agg(F.max("count")).first()[0] or 0
        out |= {"hash_s": seconds(key_hash_join(left, right, predicate, joiners)), "hash_load": mark(hot)}
    else:
        out |= {"hash_s": "-", "hash_load": "-"}
    out |= {"adaptive_s": seconds(adaptive_replay(run.left, run.right, predicate, JoinConfig(joiners=joiners), order).output), "adaptive_load": mark(input_load(r, s, timeline[-1].mapping))}
    out |= {"square_s": seconds(grid_join(left, right, predicate, square)), "square_load": mark(input_load(r, s, square))}
    out |= {"optimal_s": seconds(grid_join(left, right, predicate, best)), "optimal_load": mark(input_load(r, s, best))}
    out["rows_per_s_adaptive"] = round(measures.throughput(r + s, out["adaptive_s"]))
    out["rows_per_s_square"] = round(measures.throughput(r + s, out["square_s"]))
    return out


def skew_table(spark: SparkSession, sf_dir: str) -> list[dict]:
    """All operators by skew with 16 joiners (Tab. 2, W6)."""
    return [{"join": key, "skew": z} | run_operators(*sides_by_skew(spark, sf_dir, key, z), 16) for key in ("w1", "w2") for z in EXPONENTS]


def joiners_table(spark: SparkSession, sf_dir: str) -> list[dict]:
    """All operators with 16 and 64 joiners: W1, W2 under the greatest skew, W3 and W4 without (Fig. 5c, 5d, 5e; W7)."""
    return [{"join": key, "joiners": j} | run_operators(*sides_by_skew(spark, sf_dir, key, "z4"), j) for key in ("w1", "w2", "w3", "w4") for j in (16, 64)]


def optimum_table(spark: SparkSession, sf_dir: str) -> list[dict]:
    """The smaller side grows until the square is best (Fig. 5g, 5h; W8): the lines joined with a part of themselves by order key."""
    lines = with_ticket(table(spark, sf_dir, "lineitem").select(*LINE_ID), LINE_ID)
    half, out = 1 << 31, []
    right = lines.where(F.col("ticket") < half).select(*(F.col(c).alias("b_" + c[2:]) for c in LINE_ID))
    right = with_ticket(right, ["b_" + c[2:] for c in LINE_ID])
    for q in (64, 16, 4, 1):
        left = lines.where((F.col("ticket") >= half) & (F.col("ticket") < half + half // q)).drop("ticket").select(*(F.col(c).alias("a_" + c[2:]) for c in LINE_ID))
        left = with_ticket(left, ["a_" + c[2:] for c in LINE_ID])
        r, s = left.count(), right.count()
        best = best_mapping(r, s, 64)
        out.append({"ratio": q, "optimum": f"{best.n}x{best.m}"} | run_operators(left, right, Equi("a_orderkey", "b_orderkey"), 64))
    return out


def latency_rows(spark: SparkSession, sf_dir: str) -> list[dict]:
    """Latency of W5's pairs by protocol, in units of the time between two arrivals (Fig. 5f)."""
    from gridjoin.plans.grid_queries import QUERIES

    return [r.asDict() for r in QUERIES["latency_figures_w5"](spark, sf_dir).collect()]


def progress_rows(spark: SparkSession, sf_dir: str) -> list[dict]:
    """When each tenth of the fluctuating input is worked off (Fig. 5l): linear for each k."""
    out = []
    for k in (2, 4, 6, 8):
        run = arrivals_of(WORKLOADS["w5"], spark, sf_dir, k)
        result = adaptive_replay(run.left, run.right, WORKLOADS["w5"].predicate, JoinConfig(joiners=64), run.schedule, True)
        done = {r["pct"]: r["done_at"] for r in measures.progress_curve(result.output, result.total, 10).collect()}
        out.append({"k": k} | {f"{10 * p} %": round(done[p] / result.total, 3) for p in sorted(done)})
    return out


def load_table(spark: SparkSession, sf_dir: str) -> list[dict]:
    """Final load of square and best grid with 16 and 64 joiners (Fig. 5a, 5b), and the whole volume."""
    out = []
    for key in ("w1", "w2", "w3", "w4"):
        r, s = (x.count() for x in WORKLOADS[key].sides(spark, sf_dir))
        for j in (16, 64):
            best, square = best_mapping(r, s, j), square_mapping(j)
            a, b = input_load(r, s, square), input_load(r, s, best)
            out.append({"workload": key, "joiners": j, "best": f"{best.n}x{best.m}", "square_load": round(a), "best_load": round(b), "ratio": round(a / max(b, 1e-9), 2), "best_volume": round(b * j)})
    return out


def fluctuation_table(spark: SparkSession, sf_dir: str, joiners: int = 64) -> list[dict]:
    """Largest ratio to the least load, migrations and their rows, by how far the sides diverge and by eps (Fig. 5k)."""
    left, right = with_identity(WORKLOADS["w5"], spark, sf_dir)
    r, s = left.count(), right.count()
    out = []
    for k in (2, 4, 6, 8):
        order = fluctuating_schedule(r, s, k, (r + s) // 100)
        run = scheduled(left.select("lid"), right.select("rid"), ("lid", "rid"), order)
        a, b = materialise(run.left), materialise(run.right)
        counts = [(x["seq"], x["r"], x["s"]) for x in counts_at_points(a, b).orderBy("point").collect()]
        for eps in (1.0, 0.25):
            timeline, _ = timeline_of(a, b, JoinConfig(joiners=joiners, eps=eps))
            ratio = max(x for _, x in controller.ratio_points(timeline, counts, joiners)[1:])
            moves = [e for e in timeline if e.migrated]
            before = [timeline[timeline.index(e) - 1].mapping for e in moves]
            moved = sum(e.left * e.mapping.m / 2 if e.mapping.n < g.n else e.right * e.mapping.n / 2 for e, g in zip(moves, before, strict=True))
            naive = sum(naive_migration_volume(e.left, e.right, e.mapping) for e in moves)
            out.append({"k": k, "eps": eps, "max_ratio": round(ratio, 4), "bound": round((3 + 2 * eps) / (3 + eps), 4), "migrations": len(moves), "rows_if_dealt_anew": round(naive), "rows_sent": round(moved)})
    return out


def migration_table(spark: SparkSession, sf_dir: str) -> list[dict]:
    """Rows kept, sent and dropped by one step on the real state, against dealing all out anew (Lemma 4.4)."""
    from gridjoin.functions.mapping import GridMapping

    left, right = WORKLOADS["w5"].sides(spark, sf_dir)
    old, new = GridMapping(8, 2), GridMapping(4, 4)
    rows = [migration_rows(route(x, side, old), side, old, new).agg(F.sum("kept").alias("kept"), F.sum("sent").alias("sent"), F.sum("dropped").alias("dropped")).first() for x, side in ((left, "left"), (right, "right"))]
    anew = naive_migration_volume(left.count(), right.count(), new)
    return [{"side": side, **row.asDict(), "all_anew": round(anew)} for side, row in zip(("left", "right"), rows, strict=True)]


def scaling_table(spark: SparkSession, sf_dir: str) -> list[dict]:
    """Data and joiners doubled together: load of a joiner, seconds and rows a second, in memory and through files (Fig. 5i, 5j;
    W9, W10)."""
    from gridjoin.functions.tickets import ticket_range

    out = []
    for key in ("w1", "w2", "w3"):
        w = WORKLOADS[key]
        left, right = w.sides(spark, sf_dir)
        for share, j in ((1 / 8, 8), (1 / 4, 16), (1 / 2, 32), (1.0, 64)):
            part = lambda df, x=share: df.where(ticket_range("ticket", 0, x)).withColumn("ticket", (F.col("ticket") / x).cast("bigint"))
            # Tickets of a slice fill a share of the range only; they are spread again. Dimensions stay whole.
            a, b = materialise(part(left) if key == "w3" else left), materialise(part(right))
            r, s = a.count(), b.count()
            best = best_mapping(r, s, j)
            took = seconds(grid_join(a, b, w.predicate, best))
            out.append({"join": key, "share": share, "joiners": j, "load": round(input_load(r, s, best)), "seconds": took, "rows_per_s": round(measures.throughput(r + s, took)), "through_files_s": seconds(grid_join(a, b, w.predicate, best, through_files=True))})
    return out


TABLES = {"skew": skew_table, "joiners": joiners_table, "loads": load_table, "optimum": optimum_table, "latency": latency_rows, "progress": progress_rows, "fluctuation": fluctuation_table, "migration": migration_table, "scaling": scaling_table}


def main(sf_dir: str) -> None:
    spark = SparkSession.builder.master("local[*]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "8g").config("spark.checkpoint.dir", tempfile.mkdtemp(prefix="experiments-")).getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    for name, build in TABLES.items():
        rows = build(spark, sf_dir)
        print(f"\n### {name}\n\n| " + " | ".join(rows[0]) + " |\n|" + "---|" * len(rows[0]))
        for r in rows:
            print("| " + " | ".join(str(v) for v in r.values()) + " |")
    spark.stop()


if __name__ == "__main__":
    main(sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.1")
