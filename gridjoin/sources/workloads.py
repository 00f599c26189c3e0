"""The experiments' joins on the given tables (W1-W5, W11, W13): two sides with ``ticket``, and the predicate."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.functions.tickets import prefixed, with_ticket
from gridjoin.operators.predicates import Band, Compare, Equi, Ordered, Predicate
from gridjoin.sources.tables import table

# lineitem has no key; these six columns are unique in it.
LINE_ID = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_shipdate"]
NATIONS = ("NATION_9", "NATION_11")


@dataclass(frozen=True)
class Workload:
    name: str
    left: Callable[[SparkSession, str], DataFrame]
    right: Callable[[SparkSession, str], DataFrame]
    predicate: Predicate
    left_key: str
    right_key: str
    left_sql: str
    right_sql: str
    on_sql: str

    def sides(self, spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
        return self.left(spark, sf_dir), self.right(spark, sf_dir)


def lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem")


def _w1_dims(spark, sf_dir):
    region = table(spark, sf_dir, "region").where("r_name = 'ASIA'")
    nation = table(spark, sf_dir, "nation").join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey"))
    dims = table(spark, sf_dir, "supplier").join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey"))
    return with_ticket(dims.select("s_suppkey", "n_name", "r_name"), ["s_suppkey"])


def _w2_dims(spark, sf_dir):
    nation = table(spark, sf_dir, "nation").where(F.col("n_name").isin(*NATIONS))
    dims = table(spark, sf_dir, "supplier").join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey"))
    return with_ticket(dims.select("s_suppkey", "n_name"), ["s_suppkey"])


def _w1_lines(spark, sf_dir):
    return with_ticket(lines(spark, sf_dir).select(*LINE_ID), LINE_ID)


def _w2_lines(spark, sf_dir):
    dated = lines(spark, sf_dir).where("l_shipdate >= timestamp'1995-01-01' and l_shipdate < timestamp'1997-01-01'")
    return with_ticket(dated.select(*LINE_ID), LINE_ID)


def _band_side(prefix: str, condition: str):
    def build(spark, sf_dir):
        side = lines(spark, sf_dir).where(condition).select(*LINE_ID)
        ticketed = with_ticket(side, LINE_ID)
        named = prefixed(ticketed.drop("ticket"), prefix).withColumn(f"{prefix}day", F.unix_date(F.to_date(F.col(f"{prefix}shipdate"))))
        return with_ticket(named, [prefix + c.partition("_")[2] for c in LINE_ID])

    return build


BAND_A, BAND_B = "l_quantity >= 49 and l_returnflag = 'A' and l_linestatus = 'F'", "l_returnflag = 'N' and l_quantity <= 37"


def _orders(spark, sf_dir):
    return with_ticket(table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_totalprice"), ["o_orderkey"])


def _regions(spark, sf_dir):
    return with_ticket(table(spark, sf_dir, "region"), ["r_regionkey"])


def _nations(spark, sf_dir):
    return with_ticket(table(spark, sf_dir, "nation"), ["n_nationkey"])


def _events(prefix: str, kind: str):
    def build(spark, sf_dir):
        side = table(spark, sf_dir, "events").where(F.col("event_type") == kind)
        return with_ticket(side.select(*(F.col(c).alias(prefix + c) for c in ("event_id", "ts", "user_id", "value"))), [f"{prefix}event_id"])

    return build


DIMS1_SQL = "(select s_suppkey, n_name, r_name from region join nation on n_regionkey = r_regionkey join supplier on s_nationkey = n_nationkey where r_name = 'ASIA')"
DIMS2_SQL = "(select s_suppkey, n_name from nation join supplier on s_nationkey = n_nationkey where n_name in ('NATION_9', 'NATION_11'))"
LINES2_SQL = "(select * from lineitem where l_shipdate >= timestamp '1995-01-01' and l_shipdate < timestamp '1997-01-01')"
A_SQL = f"(select l_orderkey a_orderkey, l_partkey a_partkey, l_shipdate a_shipdate from lineitem where {BAND_A})"
B_SQL = f"(select l_orderkey b_orderkey, l_partkey b_partkey, l_shipdate b_shipdate from lineitem where {BAND_B})"


def band_date(days: int) -> Workload:
    return Workload("w4", _band_side("a_", BAND_A), _band_side("b_", BAND_B), Band("a_day", "b_day", days), "a_orderkey", "b_orderkey", A_SQL, B_SQL, f"abs(date_diff('day', a_shipdate, b_shipdate)) <= {days}")


WORKLOADS = {
    "w1": Workload("w1", _w1_dims, _w1_lines, Equi("s_suppkey", "l_suppkey"), "s_suppkey", "l_orderkey", DIMS1_SQL, "lineitem", "s_suppkey = l_suppkey"),
    "w2": Workload("w2", _w2_dims, _w2_lines, Equi("s_suppkey", "l_suppkey"), "s_suppkey", "l_orderkey", DIMS2_SQL, LINES2_SQL, "s_suppkey = l_suppkey"),
    "w3": Workload("w3", _band_side("a_", BAND_A), _band_side("b_", BAND_B), Band("a_orderkey", "b_orderkey", 1), "a_orderkey", "b_orderkey", A_SQL, B_SQL, "abs(a_orderkey - b_orderkey) <= 1"),
    "w4": band_date(30),
    "w5": Workload("w5", _orders, _w1_lines, Equi("o_orderkey", "l_orderkey"), "o_orderkey", "l_partkey", "orders", "lineitem", "o_orderkey = l_orderkey"),
    "w11": Workload("w11", _regions, _nations, Compare("r_regionkey", "!=", "n_regionkey"), "r_regionkey", "n_nationkey", "region", "nation", "r_regionkey <> n_regionkey"),
    "w13": Workload("w13", _events("p_", "purchase"), _events("c_", "click"), Ordered(("p_user_id % 2", "c_user_id % 2"), Compare("p_value", ">=", "c_value"), Compare("p_ts", ">", "c_ts")), "p_event_id", "c_event_id", "(select event_id p_event_id, ts p_ts, user_id p_user_id, value p_value from events where event_type = 'purchase')", "(select event_id c_event_id, ts c_ts, user_id c_user_id, value c_value from events where event_type = 'click')", "p_user_id % 2 = c_user_id % 2 and p_value >= c_value and p_ts > c_ts"),
}


def digest(pairs: DataFrame, workload: Workload) -> DataFrame:
    """(pairs, left_sum, right_sum): a join of any size as one row that tells it from others."""
    return pairs.agg(F.count(F.lit(1)).alias("pairs"), F.coalesce(F.sum(workload.left_key), F.lit(0)).cast("bigint").alias("left_sum"), F.coalesce(F.sum(workload.right_key), F.lit(0)).cast("bigint").alias("right_sum"))


def digest_sql(w: Workload) -> str:
    return f"select count(*) as pairs, cast(coalesce(sum({w.left_key}), 0) as bigint) as left_sum, cast(coalesce(sum({w.right_key}), 0) as bigint) as right_sum from {w.left_sql} a join {w.right_sql} b on {w.on_sql}"
