"""Line dedup by winnowing over line hashes. DataFrame operations only.

Lines without a word don't count. The gram of a line is the hash of the fewest lines from it on that hold ``least`` words. A
window is the grams of the lines that begin within ``least`` words from a line on; its smallest gram is a fingerprint. So a
repeated line of ``least`` words is always a fingerprint itself (its window holds nothing else), and a repeated run of shorter
lines shares one as soon as it has twice ``least`` words. Occurrences of a fingerprint are joined with its first one (by
document id, then line), and with the first one that has the same next or the same previous line, never with each other;
matches are extended both ways over equal lines as far as the next fingerprints can be. The runs so found repeat an earlier
run of ``least`` words or more and are deleted; the first occurrence of a gram always stays. All of a repeated run that its
fingerprints' grams hold goes (they follow each other without a gap); fewer than ``least`` words at either end may stay if
they come with more than one context.

Texts are moved for the documents alone that lose lines: a bit table of fixed size tells which those may be.

Defined cases: null text or id: the row is returned as it is; empty text: no lines; a repeated row (same id) counts as the
same occurrence, so both stay; ties in hash go to the later line; an empty table gives an empty result; extra columns pass,
whatever their names (a column ``n_dropped`` is replaced).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridjoin.llm.storage import free_name, stored

LEAST_WORDS = 13
FILTER_BITS = 1 << 23
WORD = r"[^\x20\x09-\x0D]+"


def _agreeing(a: str, b: str) -> Column:
    """How many leading elements of two arrays of hashes are equal."""
    same = F.zip_with(a, b, lambda x, y: F.coalesce(x == y, F.lit(False)))
    first = F.array_position(same, F.lit(False))
    return F.when(first > 0, first - 1).otherwise(F.size(same)).cast("int")


def line_table(docs: DataFrame) -> DataFrame:
    """(doc_id, p, h, w): the lines with a word, by place, with hash and number of words."""
    listed = docs.where("doc_id is not null and text is not null").select("doc_id", F.posexplode(F.split("text", "\n")).alias("p", "line"))
    lines = listed.select("doc_id", "p", F.xxhash64("line").alias("h"), F.regexp_count("line", F.lit(WORD)).alias("w")).where("w > 0")
    return lines.repartition("doc_id").dropDuplicates(["doc_id", "p"])


def marked_lines(docs: DataFrame, least: int) -> DataFrame:
    """(doc_id, p, s, h, n, g, chosen): each line with its gram (hash and number of lines) and whether that is a fingerprint.

    Lines are put on an axis of words: a line begins at ``s``. The fewest lines from one on that hold ``least`` words are just
    those that begin within ``least`` words of it, so grams and windows are range frames on that axis.
    """
    by_place, by_word = Window.partitionBy("doc_id").orderBy("p"), Window.partitionBy("doc_id").orderBy("s")
    lines = line_table(docs).withColumns({"s": F.sum("w").over(by_place) - F.col("w"), "total": F.sum("w").over(Window.partitionBy("doc_id"))})
    frame = by_word.rangeBetween(0, least - 1)
    grams = lines.withColumn("gram", F.collect_list("h").over(frame))
    grams = grams.withColumns({"g": F.when(F.col("total") - F.col("s") >= least, F.xxhash64("gram")), "n": F.size("gram")}).drop("gram", "total", "w")
    # A line is a fingerprint if a window that begins up to `least` words before it picks its gram.
    picked = grams.withColumn("pick", F.min("g").over(frame)).withColumn("picks", F.collect_set("pick").over(by_word.rangeBetween(-(least - 1), 0)))
    return picked.select("doc_id", "p", "s", "h", "n", "g", F.coalesce(F.array_contains("picks", F.col("g")), F.lit(False)).alias("chosen"))


def repeated_lines(docs: DataFrame, least: int = LEAST_WORDS) -> DataFrame:
    """(doc_id, dropped): ascending positions of the lines to delete, for every document that has some."""
    lines = stored(marked_lines(docs, least), "marked-lines")
    by_place = Window.partitionBy("doc_id").orderBy("p")
    place = F.struct("doc_id", "p")
    seeds = lines.where("chosen").select("doc_id", "p", "g")
    # Fingerprints that occur again, counted map-side first; what else there is is left behind here.
    again = seeds.groupBy("g").agg(F.min(place).alias("lo"), F.max(place).alias("hi")).where("lo < hi").select(F.col("g").alias("f_g"))
    hits = seeds.join(again, F.col("g") == F.col("f_g"), "left_semi").select("doc_id", "p", F.lit(True).alias("hit"))
    touched = hits.select(F.col("doc_id").alias("t_doc")).distinct()
    list_of = lambda c, low, high: F.collect_list(c).over(by_place.rowsBetween(low, high))
    around = {"ahead_p": list_of("p", 0, 3 * least), "ahead_h": list_of("h", 0, 3 * least), "back": F.reverse(list_of("p", -least, -1)), "back_h": F.reverse(list_of("h", -least, -1))}
    near = lines.join(touched, F.col("doc_id") == F.col("t_doc"), "left_semi").join(hits, ["doc_id", "p"], "left").withColumns(around).where("hit")
    cut = lambda c: F.slice(c, F.col("n") + 1, F.lit(2 * least))
    found = stored(near.select("doc_id", "p", "g", F.slice("ahead_p", F.lit(1), F.col("n")).alias("own"), "back", "back_h", cut("ahead_p").alias("ahead"), cut("ahead_h").alias("ahead_h")), "line-fingerprints")
    # The names of an occurrence: its gram, and its gram with the line after or before it.
    names = F.array(F.col("g"), F.xxhash64("g", F.get("ahead_h", F.lit(0)), F.lit(1)), F.xxhash64("g", F.get("back_h", F.lit(0)), F.lit(2)))
    named = found.select("doc_id", "p", F.explode(names).alias("name"))
    first = named.groupBy("name").agg(F.min(place).alias("lo"), F.max(place).alias("hi")).where("lo < hi").select(F.col("name").alias("f_name"), F.col("lo.doc_id").alias("f_doc"), F.col("lo.p").alias("f_p"))
    pairs = named.join(first, F.col("name") == F.col("f_name")).where("doc_id > f_doc or (doc_id = f_doc and p > f_p)").select("doc_id", "p", "f_doc", "f_p").distinct()
    origin = found.join(pairs.select(F.col("f_doc").alias("doc_id"), F.col("f_p").alias("p")).distinct(), ["doc_id", "p"], "left_semi").select(F.col("doc_id").alias("f_doc"), F.col("p").alias("f_p"), F.col("back_h").alias("o_back"), F.col("ahead_h").alias("o_ahead"))
    met = found.join(pairs, ["doc_id", "p"]).join(origin, ["f_doc", "f_p"])
    run = F.concat("own", F.slice("back", F.lit(1), _agreeing("back_h", "o_back")), F.slice("ahead", F.lit(1), _agreeing("ahead_h", "o_ahead")))
    return met.select("doc_id", F.explode(run).alias("line")).distinct().groupBy("doc_id").agg(F.sort_array(F.collect_list("line")).alias("dropped"))


def without_lines(text: Column, dropped: Column) -> Column:
    """``text`` less the lines at the ascending positions ``dropped``.

    What stays is put together from the stretches between them. Text and positions pass through a lambda's variable, so the
    text is split once, not again for each stretch.
    """

    def stretch(s: Column, k: Column) -> Column:
        begin = F.coalesce(F.get(s["cut"], k - 1) + 1, F.lit(0))
        end = F.coalesce(F.get(s["cut"], k), F.size(s["lines"]))
        return F.slice(s["lines"], begin + 1, end - begin)

    both = F.array(F.struct(F.split(text, "\n").alias("lines"), dropped.alias("cut")))
    return F.get(F.transform(both, lambda s: F.array_join(F.flatten(F.transform(F.sequence(F.lit(0), F.size(s["cut"])), lambda k: stretch(s, k))), "\n")), F.lit(0))


def _maybe_among(docs: DataFrame, ids: DataFrame, name: str) -> DataFrame:
    """``docs`` with a boolean ``name`` that is true for all ids of ``ids`` (doc_id) and few others, by a table of bits: at most
    ``FILTER_BITS`` / 64 rows, whatever the number of ids, so it may be broadcast."""
    spot = lambda c: F.pmod(F.xxhash64(c), F.lit(FILTER_BITS))
    word, bit = free_name(docs, "_word"), free_name(docs, "_bits")
    bits = ids.groupBy(F.floor(spot("doc_id") / 64).alias(word)).agg(F.bit_or(F.expr("shiftleft(1L, cast(pmod(xxhash64(doc_id), 64) as int))")).alias(bit))
    met = docs.join(F.broadcast(bits), F.floor(spot(docs["doc_id"].cast(ids.schema["doc_id"].dataType)) / 64) == F.col(word), "left")
    held = F.getbit(F.coalesce(bit, F.lit(0).cast("long")), F.pmod(F.xxhash64(docs["doc_id"].cast(ids.schema["doc_id"].dataType)), F.lit(64)).cast("int")) == 1
    return met.withColumn(name, F.coalesce(held, F.lit(False))).drop(word, bit)


def drop_repeated_lines(docs: DataFrame, least: int = LEAST_WORDS) -> DataFrame:
    """``docs`` with the later repeats cut out of ``text``, and ``n_dropped``, the number of lines cut."""
    docs = docs.drop("n_dropped")
    d_id, cut, maybe = (free_name(docs, c) for c in ("_d_id", "_cut", "_maybe"))
    dropped = stored(repeated_lines(docs.select("doc_id", "text"), least), "dropped-lines")
    marked = _maybe_among(docs, dropped, maybe)
    still = marked.where(~F.col(maybe)).drop(maybe).withColumn("n_dropped", F.lit(0).cast("long"))
    touched = marked.where(maybe).drop(maybe).join(dropped.select(F.col("doc_id").alias(d_id), F.col("dropped").alias(cut)), F.col("doc_id") == F.col(d_id), "left")
    n = F.coalesce(F.size(F.col(cut)), F.lit(0)).cast("long")
    less = touched.withColumns({"n_dropped": F.when(F.col(cut).isNull(), F.lit(0)).otherwise(n).cast("long"), "text": F.when(F.col(cut).isNull(), F.col("text")).otherwise(without_lines(F.col("text"), F.col(cut)))})
    return less.select(*still.columns).unionByName(still)


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return drop_repeated_lines(docs.select("doc_id", "text")).select("doc_id", "n_dropped", "text")
