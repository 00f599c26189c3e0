"""Connected components of a table of links; nothing is collected by the driver or by one task.

First the links are dealt to one task for about each ``SLICE`` of them, which shrinks them to stars (union-find in memory, a
slice at a time). Then alternating star steps over the distributed table go on until nothing changes. The steps are the same at
every size.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridjoin.llm.storage import stored

SLICE = 20_000


def _stars(links: list[tuple[int, int]]) -> pa.RecordBatch:
    root: dict[int, int] = {}

    def find(x: int) -> int:
        path = []
        while root.get(x, x) != x:
            path.append(x)
            x = root[x]
        for y in path:
            root[y] = x
        return x

    for a, b in links:
        a, b = find(a), find(b)
        if a != b:
            root[max(a, b)] = min(a, b)
    nodes = list(root)
    return pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array([find(x) for x in nodes], pa.int64())], names=["u", "v"])


def _shrink(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: list[tuple[int, int]] = []
    for batch in batches:
        held += zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)
        if len(held) >= SLICE:
            yield _stars(held)
            held = []
    if held:
        yield _stars(held)


def _both_ways(links: DataFrame) -> DataFrame:
    return links.select("u", "v").unionByName(links.select(F.col("v").alias("u"), F.col("u").alias("v")))


def _large_star(links: DataFrame) -> DataFrame:
    """Every node's larger neighbours are linked with its smallest neighbour (or itself)."""
    both = _both_ways(links)
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))


def _small_star(links: DataFrame) -> DataFrame:
    """Every node and its smaller neighbours are linked with the smallest of them; links are (larger, smaller) here.

    A link may come twice; only the table that is written is made distinct.
    """
    least = links.groupBy("u").agg(F.min("v").alias("m"))
    moved = links.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.unionByName(least.select("u", F.col("m").alias("v")))


def _unsettled(edges: DataFrame) -> DataFrame:
    """Nodes that have two smaller neighbours, or a smaller and a larger one. A table of stars has none."""
    ends = edges.select(F.col("u").alias("x"), F.col("v").alias("up")).unionByName(edges.select(F.col("v").alias("x"), F.lit(None).cast("long").alias("up")))
    seen = ends.groupBy("x").agg(F.min("up").alias("lo"), F.max("up").alias("hi"), F.count(F.when(F.col("up").isNull(), 1)).alias("below"))
    return seen.where("lo < hi or (lo is not null and below > 0)")


def components(links: DataFrame) -> DataFrame:
    """(node, root) for each node of ``links`` (a, b) that is not its component's smallest; roots are the smallest nodes."""
    links = links.where("a <> b").select("a", "b")
    edges = stored(links.coalesce(max(1, -(-links.count() // SLICE))).mapInArrow(_shrink, "u long, v long"), "links")
    while not _unsettled(edges).isEmpty():
        edges = stored(_small_star(_large_star(edges)).distinct(), "links")
    return edges.select(F.col("u").alias("node"), F.col("v").alias("root")).distinct()
