"""Quality classifier: an interpolated modified Kneser-Ney n-gram model of trusted text, and perplexity cutoffs.

The model is one per language, over UTF-8 bytes (A-Z lower-cased, white space as space) with n-grams of ``ORDER`` = 5. Bytes
rather than words keep its tables small on a corpus in which most words are rare; five of them span the ends of words.

1. A fifth of the trusted documents (by hash of the id) is held out. The n-grams of the others are counted, in each task first. Discounts, continuation counts and backoff weights
   follow by aggregations; the lower orders come from the distinct n-grams above them.
2. The documents are read in blocks of some megabytes. A block asks for the scores of its distinct n-grams, sorted into
   ``SHARDS`` shards by the two bytes before the last; the model's tables are sharded the same way, so that an n-gram, its
   context and all their shorter forms are in one shard. A shard answers each block with 16-bit scores in the order asked.
   Orders one and two have at most 65,792 entries for each language and go everywhere.
3. The block's texts, packed, meet the answers, and each document's perplexity is summed.
4. A document is kept if its perplexity is at most the ``QUANTILE`` of the held-out trusted documents' of its language (of all its
   trusted ones, if none is held out): text that the model was made from would seem better than its like.

The documents are read three times and must read alike each time, as files do: a block's name is a hash of its content, and
one that finds no answers is an error, never a silent loss.

Defined cases: null or empty text: no perplexity, not kept; null language: the language ``und``; a language without trusted
text: no perplexity, kept; repeated rows are scored each; null ids are scored and never trusted; an empty table gives an
empty result; extra columns are not read.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.llm.storage import stored
from gridjoin.llm.textbatch import LOWER, SPACE, by_bytes, raw, trim

ORDER, QUANTILE, HOLDOUT = 5, 0.99, 5
BLOCK_BYTES = 6 << 20
SHARDS = 512
STEP = 1024  # a score is a logarithm in steps of 1 / STEP
# Trusted ids up to this number are broadcast (8 bytes each); beyond, the documents are joined with them by id.
BROADCAST_IDS = 4_000_000
FOLD = np.where(SPACE, np.uint8(32), LOWER).astype(np.uint8)
# Places are looked up so many at a time, so that a text of any length needs little beside itself.
SLICE = 1 << 21


def padded(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The folded bytes of the texts with ``ORDER`` - 1 spaces before each, and the place of each text's first byte."""
    pad, size = ORDER - 1, np.diff(off)
    wide = np.full(len(data) + pad * len(size), 32, np.uint8)
    first = off[:-1] + pad * (1 + np.arange(len(size)))
    wide[np.arange(len(data)) + np.repeat(first - off[:-1], size)] = FOLD[data]
    return wide, first


def grams_at(wide: np.ndarray, begin: int, end: int) -> np.ndarray:
    """The n-gram that ends at each place from ``begin`` (at least ``ORDER`` - 1) on; its last byte is the lowest."""
    out = wide[begin:end].astype(np.int64)
    for k in range(1, ORDER):
        out |= wide[begin - k : end - k].astype(np.int64) << 8 * k
    return out


def distinct_grams(wide: np.ndarray, first: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ascending n-grams of the texts and how often each occurs."""
    found, times = np.zeros(0, np.int64), np.zeros(0, np.int64)
    real = np.zeros(len(wide) + 1, np.int8)
    np.add.at(real, first, 1)
    np.add.at(real, first + size, -1)
    real = np.cumsum(real[:-1], dtype=np.int8).astype(bool)
    for begin in range(ORDER - 1, len(wide), SLICE):
        end = min(begin + SLICE, len(wide))
        part, n = np.unique(grams_at(wide, begin, end)[real[begin:end]], return_counts=True)
        if not len(found):
            found, times = part, n
        elif len(part):
            found, back = np.unique(np.concatenate([found, part]), return_inverse=True)
            times = np.bincount(back, np.concatenate([times, n])).astype(np.int64)
    return found, times


def shard_of(gram: np.ndarray, lang: str) -> np.ndarray:
    return ((gram >> 8 & 0xFFFF) * 40503 + zlib.crc32(lang.encode())) % SHARDS


def spark_shard(context: str):
    """The same from a column ``lang`` and a context (the n-gram without its last byte)."""
    return F.expr(f"cast(pmod(({context} & 65535L) * 40503 + crc32(lang), {SHARDS}) as int)")


def language_parts(batch: pa.RecordBatch) -> Iterator[tuple[str, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(language, rows, padded bytes, places of the first bytes, sizes) for each language of a block, in order."""
    langs = np.array(batch.column("lang").to_pylist(), object)
    for lang in sorted(set(langs)):
        rows = np.flatnonzero(langs == lang)
        data, off = raw(batch.column("text").take(pa.array(rows)))
        yield lang, rows, *padded(data, off), np.diff(off)


def trusted_counts(docs: DataFrame) -> DataFrame:
    """(lang, gram, n) over ``docs`` (lang, text)."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, tuple[np.ndarray, np.ndarray]] = {}

        def rows(lang: str, grams: np.ndarray, n: np.ndarray) -> Iterator[pa.RecordBatch]:
            for a in range(0, len(grams), 50_000):
                g = grams[a : a + 50_000]
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(g), pa.string()), pa.array(g), pa.array(n[a : a + 50_000])], names=["lang", "gram", "n"])

        for batch in by_bytes(batches, limit=BLOCK_BYTES):
            for lang, _, wide, first, size in language_parts(batch):
                grams, n = distinct_grams(wide, first, size)
                if lang in held:
                    grams, back = np.unique(np.concatenate([held[lang][0], grams]), return_inverse=True)
                    n = np.bincount(back, np.concatenate([held[lang][1], n]), len(grams)).astype(np.int64)
                held[lang] = grams, n
            if sum(len(g) for g, _ in held.values()) > 4 * SLICE:  # a task holds so many n-grams at most
                for lang, (grams, n) in held.items():
                    yield from rows(lang, grams, n)
                held = {}
        for lang, (grams, n) in held.items():
            yield from rows(lang, grams, n)

    return docs.select("lang", "text").mapInArrow(run, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))


def order_tables(counts: DataFrame) -> list[tuple[DataFrame, DataFrame]]:
    """For orders 1 to ``ORDER``: (lang, gram, value) and (lang, context, value), from (lang, gram, n): what is left of a
    n-gram's share after its discount, and the share that its context hands to the order below."""
    by_order, table = {}, counts
    for order in range(ORDER, 0, -1):
        by_order[order] = table
        if order > 1:
            table = stored(table.groupBy("lang", F.expr(f"gram & {(1 << 8 * (order - 1)) - 1}L").alias("gram")).agg(F.count(F.lit(1)).alias("n")), "gram-counts")
    out = []
    for order in range(1, ORDER + 1):
        known = by_order[order].withColumn("context", F.expr("shiftright(gram, 8)"))
        times = known.groupBy("lang").agg(*(F.count(F.when(F.col("n") == k, 1)).alias(f"t{k}") for k in (1, 2, 3, 4)))
        # Discounts of one, two, and three or more, from the counts of counts; kept within their range on small tables.
        y = F.coalesce(F.try_divide("t1", F.col("t1") + 2 * F.col("t2")), F.lit(0.5))
        d = [F.greatest(F.lit(0.1), F.least(F.lit(k - 0.05), F.coalesce(k - (k + 1) * y * F.try_divide(f"t{k + 1}", f"t{k}"), F.lit(0.5 * k)))) for k in (1, 2, 3)]
        cut = times.select("lang", *(x.alias(f"d{k}") for k, x in zip((1, 2, 3), d, strict=True)))
        marked = known.join(F.broadcast(cut), "lang")  # a row for each language
        off = F.when(F.col("n") == 1, F.col("d1")).when(F.col("n") == 2, F.col("d2")).otherwise(F.col("d3"))
        sums = marked.groupBy("lang", "context").agg(F.sum("n").alias("total"), F.sum(off).alias("left"))
        term = marked.join(sums, ["lang", "context"]).select("lang", "gram", ((F.col("n") - off) / F.col("total")).alias("value"))
        out.append((term, sums.select("lang", "context", (F.col("left") / F.col("total")).alias("value"))))
    return out


class LowOrders:
    """Orders one and two as dense tables for each language: 66,048 numbers each."""

    def __init__(self, tables: list[tuple[DataFrame, DataFrame]]):
        self.tables: dict[str, list[np.ndarray]] = {}
        for order, pair in enumerate(tables[:2], 1):
            for which, df in enumerate(pair):
                for lang, part in df.toPandas().groupby("lang"):
                    own = self.tables.setdefault(lang, [np.zeros(256), np.ones(1), np.zeros(1 << 16), np.ones(256)])
                    own[2 * (order - 1) + which][part["context" if which else "gram"].to_numpy(np.int64)] = part["value"].to_numpy()

    def __contains__(self, lang: str) -> bool:
        return lang in self.tables

    def share(self, lang: str, gram: np.ndarray) -> np.ndarray:
        one, back_one, two, back_two = self.tables[lang]
        share = one[gram & 0xFF] + back_one[0] / 256
        return two[gram & 0xFFFF] + back_two[gram >> 8 & 0xFF] * share


def log_shares(gram: np.ndarray, lang: str, low: LowOrders, high: dict[int, tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    """Logarithms of the n-grams' shares. ``high`` has ascending keys and values by kind: 2 x order for n-grams, and one more
    for contexts; what isn't there has no share of its own, or hands everything down."""

    def at(kind: int, key: np.ndarray, missing: float) -> np.ndarray:
        known, value = high.get(kind, (np.zeros(0, np.int64), np.zeros(0)))
        if not len(known):
            return np.full(len(key), missing)
        spot = np.minimum(np.searchsorted(known, key), len(known) - 1)
        return np.where(known[spot] == key, value[spot], missing)

    share = low.share(lang, gram)
    for order in range(3, ORDER + 1):
        part = gram & ((1 << 8 * order) - 1)
        share = at(2 * order, part, 0.0) + at(2 * order + 1, part >> 8, 1.0) * share
    return np.log(share)


DOCS = ("doc_id", "lang", "text")
ASKED = "shard int, lang string, kind int, gram long, value double, block binary, asked binary"
ANSWERED = "block binary, kind int, lang string, shard int, payload binary"
LAST = 1000  # the kind of rows that ask; they sort after the model's


def block_name(batch: pa.RecordBatch) -> bytes:
    data, off = raw(batch.column("text"))
    hashed = xxhash.xxh3_128(data.tobytes())
    hashed.update(off.tobytes())
    hashed.update(repr((batch.column("doc_id").to_pylist(), batch.column("lang").to_pylist())).encode())
    return hashed.digest()


def asked_grams(docs: DataFrame, low) -> DataFrame:
    """A row for each (block, language, shard): the ascending n-grams whose scores it needs."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [f.split()[0] for f in ASKED.split(", ")]
        for batch in by_bytes(batches, limit=BLOCK_BYTES):
            name = block_name(batch)
            for lang, _, wide, first, size in language_parts(batch):
                grams, _ = distinct_grams(wide, first, size)
                if lang not in low.value or not len(grams):
                    continue
                shard = shard_of(grams, lang)
                order = np.argsort(shard, kind="stable")
                shards, head = np.unique(shard[order], return_index=True)
                packed, ends = pack_grams(grams[order]), np.append(head, len(grams))[1:]
                asked = [b"".join(p[a:z].tobytes() for p in packed) for a, z in zip(head, ends, strict=True)]
                n = len(shards)
                given = {"shard": pa.array(shards, pa.int32()), "lang": pa.array([lang] * n, pa.string()), "kind": pa.array([LAST] * n, pa.int32()), "gram": pa.nulls(n, pa.int64()), "value": pa.nulls(n, pa.float64()), "block": pa.array([name] * n, pa.binary()), "asked": pa.array(asked, pa.binary())}
                yield pa.RecordBatch.from_arrays([given[c] for c in names], names=names)

    return docs.select(*DOCS).mapInArrow(run, ASKED)


def pack_grams(grams: np.ndarray) -> list[np.ndarray]:
    """Bytes of the n-grams by position, oldest first: equal ones stand together, which packs well."""
    return [(grams >> 8 * k & 0xFF).astype(np.uint8) for k in range(ORDER - 1, -1, -1)]


def unpack_grams(packed: bytes) -> np.ndarray:
    rows = np.frombuffer(packed, np.uint8).reshape(ORDER, -1).astype(np.int64)
    return sum(rows[k] << 8 * (ORDER - 1 - k) for k in range(ORDER))


def answers(asked: DataFrame, tables: list[tuple[DataFrame, DataFrame]], low) -> DataFrame:
    """(block, lang, shard, payload): the scores a block asked for. A task holds one shard of one language at a time."""
    rows = asked
    for order in range(3, ORDER + 1):
        for which, df in enumerate(tables[order - 1]):
            key = "context" if which else "shiftright(gram, 8)"
            rows = rows.unionByName(df.select(spark_shard(key).alias("shard"), "lang", F.lit(2 * order + which).alias("kind"), F.col("context" if which else "gram").alias("gram"), "value", F.lit(None).cast("binary").alias("block"), F.lit(None).cast("binary").alias("asked")))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, parts, ready = None, [], {}
        for batch in batches:
            kind, gram, value = (np.nan_to_num(batch.column(c).to_numpy(zero_copy_only=False)) for c in ("kind", "gram", "value"))
            shard, lang = batch.column("shard").to_numpy(), batch.column("lang").dictionary_encode()
            code, names = lang.indices.to_numpy(), lang.dictionary.to_pylist()
            cut = np.flatnonzero(np.append(True, (shard[1:] != shard[:-1]) | (code[1:] != code[:-1]) | ((kind[1:] == LAST) != (kind[:-1] == LAST))))
            out = []
            for a, z in zip(cut, np.append(cut[1:], len(shard)), strict=True):
                here = int(shard[a]), names[code[a]]
                if here != now:
                    now, parts, ready = here, [], None
                if kind[a] != LAST:
                    parts.append((kind[a:z].astype(int), gram[a:z].astype(np.int64), value[a:z]))
                    continue
                if ready is None:
                    k, g, v = (np.concatenate(x) for x in zip(*parts, strict=True)) if parts else (np.zeros(0, int),) * 3
                    ready, parts = {i: (g[k == i], v[k == i]) for i in np.unique(k)}, []
                for row in range(a, z):
                    score = log_shares(unpack_grams(batch.column("asked")[row].as_py()), here[1], low.value, ready)
                    out.append((batch.column("block")[row].as_py(), 0, here[1], here[0], np.round(score * STEP).astype("<i2").tobytes()))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*out, strict=True), (pa.binary(), pa.int32(), pa.string(), pa.int32(), pa.binary()), strict=True)], names=[f.split()[0] for f in ANSWERED.split(", ")])

    return rows.repartition("shard").sortWithinPartitions("shard", "lang", "kind", "gram").mapInArrow(run, ANSWERED)


def packed_blocks(docs: DataFrame) -> DataFrame:
    """The blocks themselves, as rows like the answers' but later in order."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in by_bytes(batches, limit=BLOCK_BYTES):
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, batch.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
                out.write_batch(batch)
            yield pa.RecordBatch.from_arrays([pa.array([block_name(batch)], pa.binary()), pa.array([1], pa.int32()), pa.nulls(1, pa.string()), pa.nulls(1, pa.int32()), pa.array([sink.getvalue().to_pybytes()], pa.binary())], names=[f.split()[0] for f in ANSWERED.split(", ")])

    return docs.select(*DOCS).mapInArrow(run, ANSWERED)


def perplexities(docs: DataFrame, answered: DataFrame, low) -> DataFrame:
    """(doc_id, lang, n_bytes, perplexity) of every row of ``docs``; perplexity is null without a model or text."""

    def rate(batch: pa.RecordBatch, given: dict) -> pa.RecordBatch:
        total, sizes = np.zeros(batch.num_rows), np.zeros(batch.num_rows, np.int64)
        for lang, rows, wide, first, size in language_parts(batch):
            sizes[rows] = size
            if lang not in low.value or not size.any():
                total[rows] = np.nan
                continue
            grams, _ = distinct_grams(wide, first, size)
            shard = shard_of(grams, lang)
            order = np.argsort(shard, kind="stable")
            try:
                values = np.concatenate([np.frombuffer(given[lang, s], "<i2") for s in np.unique(shard).tolist()])
            except KeyError:
                raise RuntimeError("the documents don't read alike twice; store them first") from None
            score = np.zeros(len(grams), np.int64)
            score[order] = values
            upto = np.zeros(len(wide) + 1, np.int64)
            for begin in range(ORDER - 1, len(wide), SLICE):
                end = min(begin + SLICE, len(wide))
                # Places before a text's first byte find some n-gram or other; no text's sum holds them.
                upto[begin + 1 : end + 1] = score[np.minimum(np.searchsorted(grams, grams_at(wide, begin, end)), len(grams) - 1)]
            np.cumsum(upto, out=upto)
            total[rows] = (upto[first + size] - upto[first]) / STEP
        value = np.exp(-total / np.maximum(sizes, 1))
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("lang"), pa.array(sizes), pa.array(value, pa.float64(), mask=(sizes == 0) | np.isnan(value))], names=["doc_id", "lang", "n_bytes", "perplexity"])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, given = None, {}
        for batch in batches:
            for row in range(batch.num_rows):
                name = batch.column("block")[row].as_py()
                if name != now:
                    now, given = name, {}
                payload = batch.column("payload")[row]
                if batch.column("kind")[row].as_py() == 0:
                    given[batch.column("lang")[row].as_py(), batch.column("shard")[row].as_py()] = payload.as_py()
                else:
                    for part in pa.ipc.open_stream(payload.as_buffer()):
                        yield rate(part, given)
                        trim()

    rows = answered.unionByName(packed_blocks(docs))
    return rows.repartition("block").sortWithinPartitions("block", "kind").mapInArrow(run, "doc_id long, lang string, n_bytes long, perplexity double")


def rate_documents(docs: DataFrame, trusted: DataFrame, quantile: float = QUANTILE) -> DataFrame:
    """(doc_id, lang, n_bytes, trusted, perplexity, cutoff, kept) of ``docs`` (doc_id, lang, text); ``trusted``: (doc_id)."""
    spark = docs.sparkSession
    good = trusted.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("g_id")).distinct()
    good = stored(good.withColumn("held_out", F.pmod(F.xxhash64("g_id"), F.lit(HOLDOUT)) == 0), "trusted")
    few = good.count() <= BROADCAST_IDS
    named = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("lang").cast("string"), F.lit("und")).alias("lang"), F.col("text").cast("string").alias("text"))
    fit = good.where("not held_out")
    known = named.join(F.broadcast(fit) if few else fit, F.col("doc_id") == F.col("g_id"), "left_semi")
    counts = stored(trusted_counts(known), "gram-counts")
    tables = [tuple(stored(t, "gram-shares") for t in pair) for pair in order_tables(counts)]
    low = spark.sparkContext.broadcast(LowOrders(tables))  # half a megabyte for each language
    answered = answers(asked_grams(named, low), tables, low)
    rated = stored(perplexities(named, answered, low), "perplexities")
    flagged = stored(rated.join(good, F.col("doc_id") == F.col("g_id"), "left").withColumn("trusted", F.col("g_id").isNotNull()).drop("g_id"), "rated")
    at = lambda c: F.percentile_approx(c, quantile, 10_000)
    cuts = flagged.where("trusted and perplexity is not null").groupBy("lang").agg(F.coalesce(at(F.when(F.col("held_out"), F.col("perplexity"))), at(F.col("perplexity"))).alias("cutoff"))
    judged = flagged.join(F.broadcast(cuts), "lang", "left")  # a row for each language
    return judged.select("doc_id", "lang", "n_bytes", "trusted", "perplexity", "cutoff", F.when(F.col("n_bytes") == 0, F.lit(False)).otherwise(F.coalesce(F.col("perplexity") <= F.col("cutoff"), F.lit(True))).alias("kept"))


def op5_quality_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").where("quality = 1 and coalesce(toxic, 0) = 0")
    return rate_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"), labels.select("doc_id"))
