"""Skewed foreign keys (W6): zipf-distributed suppliers for lineitem rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridjoin.functions.tickets import ticket_of

EXPONENTS = {"z0": 0.0, "z1": 0.25, "z2": 0.5, "z3": 0.75, "z4": 1.0}


def zipf_shares(suppliers: DataFrame, z: float) -> DataFrame:
    """(s_suppkey, low, high): cumulative share of weight 1 / rank^z, ranks by key. A dimension: as small as the suppliers."""
    ranked = suppliers.select("s_suppkey").withColumn("rank", F.row_number().over(Window.orderBy("s_suppkey")))
    upto = Window.orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    weighed = ranked.withColumn("w", F.lit(1.0) / F.pow(F.col("rank"), F.lit(z)))
    summed = weighed.withColumns({"c": F.sum("w").over(upto), "t": F.sum("w").over(Window.partitionBy())})
    return summed.select("s_suppkey", "rank", F.coalesce(F.lag("c").over(Window.orderBy("rank")) / F.col("t"), F.lit(0.0)).alias("low"), (F.col("c") / F.col("t")).alias("high"))


def with_zipf_key(lines: DataFrame, suppliers: DataFrame, z: float, columns: list[str], name: str = "l_suppkey_z", mix: str = "xxhash64") -> DataFrame:
    """``lines`` with a supplier key by the inverse of the cumulative shares at the row's own uniform number.

    A range join with bucketed shares: each share is listed in every thousandth of [0, 1) it touches, so rows meet few shares.
    """
    shares = zipf_shares(suppliers, z)
    bucket = lambda c: F.floor(c * 1000).cast("int")
    listed = shares.withColumn("_b", F.explode(F.sequence(bucket(F.col("low")), F.least(bucket(F.col("high")), F.lit(999)))))
    u = (ticket_of(columns, 77, mix) + 0.5) / float(1 << 32)
    placed = lines.withColumn("_u", u).withColumn("_b2", bucket(F.col("_u")))
    joined = placed.join(listed, (F.col("_b2") == F.col("_b")) & (F.col("_u") >= F.col("low")) & (F.col("_u") < F.col("high")))
    return joined.withColumn(name, F.col("s_suppkey")).drop("_u", "_b", "_b2", "low", "high", "rank", "s_suppkey")


def with_zipf_keys(lines: DataFrame, suppliers: DataFrame, exponents: dict[str, float], columns: list[str], name: str = "l_suppkey_z", mix: str = "xxhash64") -> DataFrame:
    """``lines`` once for each exponent (``z`` has its name), with the skewed key: one scan and one range join for all."""
    shares = None
    bucket = lambda c: F.floor(c * 1000).cast("int")
    for label, z in exponents.items():
        own = zipf_shares(suppliers, z).select(F.lit(label).alias("z"), "s_suppkey", "low", "high")
        shares = own if shares is None else shares.unionByName(own)
    listed = shares.withColumn("_b", F.explode(F.sequence(bucket(F.col("low")), F.least(bucket(F.col("high")), F.lit(999))))).withColumnRenamed("z", "_z")
    placed = lines.withColumn("_u", (ticket_of(columns, 77, mix) + 0.5) / float(1 << 32)).withColumn("z", F.explode(F.array(*(F.lit(x) for x in exponents))))
    met = (F.col("z") == F.col("_z")) & (bucket(F.col("_u")) == F.col("_b")) & (F.col("_u") >= F.col("low")) & (F.col("_u") < F.col("high"))
    return placed.join(listed, met).withColumn(name, F.col("s_suppkey")).drop("_u", "_b", "_z", "low", "high", "s_suppkey")
