"""Row identity, tickets (the random choice of a partition) and arrival order."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gridjoin.sources.materialise import materialise

BITS = 32


def ticket_of(columns: Sequence[str], seed: int = 42, mix: str = "xxhash64") -> Column:
    """A 32-bit number from the row's identity alone (M04), so every retry and every copy of a row draws the same.

    ``xxhash64`` hashes any columns. ``weyl`` is a linear congruence of one integer column, which plain SQL can repeat.
    """
    if mix == "xxhash64":
        return F.shiftrightunsigned(F.xxhash64(*columns, F.lit(seed)), 64 - BITS)
    if mix == "weyl":
        # Modulus 2^31, multiplier 1103515245.
        return F.expr(f"pmod(pmod(`{columns[0]}`, 2147483648) * 1103515245 + {seed}, 4294967296)")
    raise ValueError(f"unknown mix {mix!r}")


def with_ticket(df: DataFrame, columns: Sequence[str], seed: int = 42, mix: str = "xxhash64", name: str = "ticket") -> DataFrame:
    return df.withColumn(name, ticket_of(columns, seed, mix))


def partition_of(ticket: Column | str, parts: int) -> Column:
    """Nested partitions (M05): the leading bits, so halving the number merges neighbours and doubling splits each."""
    column = F.col(ticket) if isinstance(ticket, str) else ticket
    return F.shiftright(column, BITS - (parts.bit_length() - 1))


def ticket_range(ticket: Column | str, begin: float, end: float) -> Column:
    """Rows whose ticket lies in a share of the whole range: a sample that nests."""
    column = F.col(ticket) if isinstance(ticket, str) else ticket
    return (column >= int(begin * (1 << BITS))) & (column < int(end * (1 << BITS)))


# Bytes of the types of fixed size.
WIDTHS = {"boolean": 1, "tinyint": 1, "smallint": 2, "int": 4, "float": 4, "date": 4, "bigint": 8, "double": 8, "timestamp": 8, "timestamp_ntz": 8}


def row_bytes(df: DataFrame, without: Sequence[str] = ("ticket", "seq", "cell")) -> Column:
    """Size of a row in bytes: fixed widths, and the bytes of strings."""
    out = F.lit(0).cast("bigint")
    for f in df.schema.fields:
        if f.name not in without:
            kind = f.dataType.simpleString()
            out = out + (F.lit(WIDTHS[kind]) if kind in WIDTHS else F.coalesce(F.octet_length(F.col(f.name).cast("string")), F.lit(0)))
    return out


def assign_sequence(df: DataFrame, order: Sequence[str], name: str = "seq") -> DataFrame:
    """Number rows 0, 1, ... by ``order`` without a window over everything.

    Rows are range-partitioned and numbered within; the partitions' counts (a row each) give the offsets. The partitioned
    rows are written once, as another run of the same plan may draw other bounds.
    """
    sorted_parts = materialise(df.repartitionByRange(*order).withColumn("_part", F.spark_partition_id()), "sequence")
    local = sorted_parts.withColumn("_row", F.row_number().over(Window.partitionBy("_part").orderBy(*order)))
    sizes = local.groupBy("_part").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sizes.select("_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    return local.join(F.broadcast(offsets), "_part").withColumn(name, F.col("_before") + F.col("_row") - 1).drop("_part", "_row", "_before")


def prefixed(df: DataFrame, prefix: str) -> DataFrame:
    """All columns renamed ``l_x`` to ``<prefix>x``: the two sides of a self-join get names of their own."""
    return df.select(*(F.col(c).alias(prefix + c.partition("_")[2]) for c in df.columns))
