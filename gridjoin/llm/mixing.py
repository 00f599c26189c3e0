"""Mixing sources to target weights by weighted fair queueing.

Every source is a queue of its documents in a shuffled order (by hash of the id) that starts anew when it ends, up to
``most`` times. A copy's virtual finish time is the words its queue has served with it, divided by the source's target. All
copies are range-sorted by finish time, less half of the copy's own service, and the mix ends where the total budget is
used up. (With the plain finish time a queue stops up to a whole document short of its target; the half makes that the
nearest document, which matters where single documents are large beside a source's target.)

Running sums are made in two steps: sums of buckets, then sums within a bucket. A source of n documents has about sqrt(n)
buckets, and the finish times of N copies about sqrt(N), so neither step has a large task even if one source holds a third
of all rows (fair queueing itself spreads words evenly over finish time).

What a source gives to the mix is a prefix of its shuffled order, pass by pass. So the documents themselves need not meet the
ranked list: a row per source, with the last document taken in each pass, tells of every document how often it is taken.

A null text has size 0; documents of size 0 are taken 0 times; null is a source of its own, the last; repeated rows are
documents of their own (rows equal in id and text at the very end of a pass are numbered, all of them in one task); an empty
table gives an empty result; other columns are not touched, whatever their names.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridjoin.llm.storage import stored

WORD = r"[^\x20\x09-\x0D]+"


def size_of(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def source_targets(sized: DataFrame, weights: Sequence[int], most: int) -> DataFrame:
    """(source, place, n_docs, source_size, target): the budget is shared by weight, no target above ``most`` x its source.

    A level is sought at which min(limit, level x weight) sums to the budget: sources in order of limit / weight reach their
    limits one after the other, so the level follows from running sums over the sources (a row for each).
    """
    per = sized.groupBy("source").agg(F.count(F.lit(1)).alias("n_docs"), F.sum("size").alias("source_size"))
    ordered = per.withColumn("place", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1)
    weight = F.element_at(F.array(*(F.lit(float(w)) for w in weights)), (F.col("place") % len(weights) + 1).cast("int"))
    limits = ordered.withColumn("weight", F.when(F.col("source_size") > 0, weight).otherwise(0.0)).withColumn("limit", (F.col("source_size") * most).cast("double"))
    by_level = Window.orderBy(F.try_divide("limit", "weight").asc_nulls_first(), "place")
    everything = Window.partitionBy()
    steps = limits.withColumns({"full": F.sum("limit").over(by_level) - F.col("limit"), "open": F.sum("weight").over(everything) - F.sum("weight").over(by_level) + F.col("weight"), "budget": F.sum("source_size").over(everything).cast("double")})
    # The first candidate "all sources before this one are at their limits, this one isn't" that is true.
    steps = steps.withColumn("try", F.try_divide(F.col("budget") - F.col("full"), "open"))
    holds = F.when(F.col("try") <= F.try_divide("limit", "weight"), F.col("try"))
    level = F.first(holds, ignorenulls=True).over(by_level.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    return steps.withColumn("level", level).select("source", "place", "n_docs", "source_size", F.coalesce(F.least("limit", F.col("level") * F.col("weight")), F.lit(0.0)).alias("target"))


def _share(key: str) -> Column:
    """The first 52 bits of a hex digest as a number in [0, 1)."""
    return F.conv(F.substring(key, 1, 13), 16, 10).cast("double") / float(1 << 52)


def _running(df: DataFrame, group: list[str], bucket: str, order: list, value: str, name: str) -> DataFrame:
    """Running sum of ``value`` within ``group`` by (bucket, order), by way of the buckets' sums."""
    sums = df.groupBy(*group, bucket).agg(F.sum(value).alias("_b"))
    before = Window.partitionBy(*group).orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select(*(F.col(g).alias(f"_{g}") for g in [*group, bucket]), F.coalesce(F.sum("_b").over(before), F.lit(0)).alias("_before"))
    joined = df.join(offsets, [F.col(g) == F.col(f"_{g}") for g in [*group, bucket]])
    inner = Window.partitionBy(*group, bucket).orderBy(*order)
    return joined.withColumns({name: F.col("_before") + F.sum(value).over(inner.rowsBetween(Window.unboundedPreceding, 0)), "_row": F.row_number().over(inner)}).drop("_before", *(f"_{g}" for g in [*group, bucket]))


def order_key(seed: int) -> Column:
    return F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("doc_id").cast("string")))


def ranked_sources(docs: DataFrame, weights: Sequence[int], most: int, seed: int) -> DataFrame:
    """(doc_id, source, size, mark, key, source_size, target, times): a source's order is (key, doc_id, size, mark)."""
    sized = stored(docs.select("doc_id", "source", size_of(F.col("text")).alias("size"), F.xxhash64("text").alias("mark")), "mix-sizes")
    targets = stored(source_targets(sized, weights, most), "mix-targets")
    # A row for each source: small beside the documents; the join picks its way by size.
    queued = sized.join(targets, sized["source"].eqNullSafe(targets["source"])).drop(targets["source"])
    queued = queued.withColumn("key", order_key(seed))
    queued = queued.withColumn("bucket", F.floor(_share("key") * F.ceil(F.sqrt("n_docs"))))
    served = _running(queued, ["place"], "bucket", ["key", "doc_id", "size", "mark"], "size", "served").withColumnRenamed("_row", "row")
    served = stored(served.select("doc_id", "source", "size", "mark", "key", "source_size", "target", "place", "bucket", "row", "served"), "mix-served")
    n = served.count()
    # Passes whose middle comes by virtual time 1.
    begun = F.expr(f"filter(sequence(0, {most} - 1), k -> k * source_size + served - size / 2 <= target and size > 0)")
    copies = served.withColumn("pass", F.explode(begun)).withColumn("finish", (F.col("pass") * F.col("source_size") + F.col("served") - F.col("size") / 2) / F.col("target"))
    copies = copies.select("place", "bucket", "row", "pass", "finish", F.col("size").alias("words"))
    copies = copies.withColumn("slot", F.floor(F.col("finish") * max(1, int(n**0.5))))
    line = _running(copies.withColumn("all", F.lit(1)), ["all"], "slot", ["finish", "place", "bucket", "row", "pass"], "words", "position").drop("_row")
    budget = served.agg(F.sum("size").alias("budget"))  # one row
    taken = line.crossJoin(F.broadcast(budget)).where("position - words / 2 <= budget").groupBy("place", "bucket", "row").agg(F.count(F.lit(1)).alias("times"))
    joined = served.join(taken, ["place", "bucket", "row"], "left")
    return joined.select("doc_id", "source", "size", "mark", "key", "source_size", "target", F.coalesce("times", F.lit(0)).alias("times"))


def mix_sources(docs: DataFrame, weights: Sequence[int] = (5, 2, 1), most: int = 3, seed: int = 7) -> DataFrame:
    """(doc_id, source, size, source_size, target, times): how often the mix takes every document."""
    return ranked_sources(docs, weights, most, seed).drop("mark", "key")


def mixed_documents(docs: DataFrame, weights: Sequence[int] = (5, 2, 1), most: int = 3, seed: int = 7) -> DataFrame:
    """The rows of ``docs`` as often as the mix takes them."""
    ranked = stored(ranked_sources(docs.select("doc_id", "source", "text"), weights, most, seed).where("times > 0"), "mix-taken")
    passes, place = range(most), F.struct("key", "doc_id", "size", "mark")
    ends = ranked.groupBy("source").agg(*(F.max(F.when(F.col("times") > k, place)).alias(f"end{k}") for k in passes))
    ends = stored(ends.withColumnRenamed("source", "e_source"), "mix-ends")
    at_end = ranked.join(ends, F.col("source").eqNullSafe(F.col("e_source"))).where(" or ".join(f"struct(key, doc_id, size, mark) = end{k}" for k in passes))
    # Rows that equal the end of a pass, of which that pass takes so many.
    ties = stored(at_end.groupBy("e_source").agg(*(F.count(F.when(F.expr(f"struct(key, doc_id, size, mark) = end{k} and times > {k}"), 1)).alias(f"tie{k}") for k in passes), F.count(F.lit(1)).alias("rows")).withColumnRenamed("e_source", "t_source"), "mix-ties")
    own = [F.col(f"`{c}`").alias(f"_own_{k}") for k, c in enumerate(docs.columns)]
    rows = docs.select("doc_id", "source", size_of(F.col("text")).alias("size"), F.xxhash64("text").alias("mark"), *own).withColumn("key", order_key(seed)).where("size > 0")
    met = rows.join(ends, F.col("source").eqNullSafe(F.col("e_source")))
    before = " + ".join(f"cast(coalesce(struct(key, doc_id, size, mark) < end{k}, false) as int)" for k in passes)
    ended = " or ".join(f"coalesce(struct(key, doc_id, size, mark) = end{k}, false)" for k in passes)
    inside = met.where(f"not ({ended})").withColumn("times", F.expr(before))
    nth = F.row_number().over(Window.partitionBy("source", "key", "doc_id", "size", "mark").orderBy("key"))
    last = met.where(ended).withColumn("nth", nth).join(ties, F.col("source").eqNullSafe(F.col("t_source")))
    here = " + ".join(f"cast(coalesce(struct(key, doc_id, size, mark) = end{k} and nth <= tie{k}, false) as int)" for k in passes)
    last = last.withColumn("times", F.expr(f"{before} + {here}"))
    names = [f"_own_{k}" for k in range(len(docs.columns))]
    both = inside.select(*names, "times").unionByName(last.select(*names, "times")).where("times > 0")
    return both.withColumn("copy", F.explode(F.expr("sequence(1, times)"))).select(*(F.col(f"_own_{k}").alias(c) for k, c in enumerate(docs.columns)))


def op6_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "source", "text")
    return mix_sources(docs).select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("times")).alias("taken"))
