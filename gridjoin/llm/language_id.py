"""Language identification with bit-sliced Bloom filters of character n-grams.

Every language has a Bloom filter, all of one size and with the same hashes. They are stored across: slot i is a bitmask
with a bit per language (64 languages a word, as many words as it takes), so the AND of an n-gram's few slots is the set of all languages whose filter holds it. The
per-language counts of a document, less the hits expected from each filter's false positive rate, decide.

N-grams are four UTF-8 bytes of lower-cased words with a space around. A language's filter takes those whose relative
frequency in it is at least ``least`` and at least ``share`` of the highest in any language. As relative frequencies sum to
one, a filter has at most 1 / ``least`` members whatever the corpus: that bounds what is collected and broadcast.

Text that is null or has no letter: ``und``, score 0. Text with letters but no hit: the commonest learned language, score 0.
With nothing to learn from (an empty table, or no languages), every prediction is ``und``. Repeated rows are judged each; an
empty table gives an empty result. Other columns pass; ``lang_pred`` and ``score`` are replaced.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.llm.textbatch import by_bytes, mix, raw, words

LEAST, SHARE, HASHES = 1e-5, 0.5, 4
WIDTH = 4


def letter_words(texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """Lower-cased runs of letters of each text, and their number."""
    return words(pc.utf8_lower(pc.replace_substring_regex(pc.fill_null(texts, ""), r"[^\p{L}]+", " ")))


def grams(found: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """N-grams of the words as numbers, word by word, and how many each word has."""
    data, off = raw(pc.binary_join_element_wise(" ", found, "  ", ""))
    if not len(data):
        return np.zeros(0, np.uint32), np.zeros(len(found), np.int64)
    wide = np.append(data, np.zeros(WIDTH - 1, np.uint8)).astype(np.uint32)
    value = sum(wide[k : k + len(data)] << np.uint32(8 * k) for k in range(WIDTH))
    n = np.diff(off) - WIDTH + 1
    start = np.repeat(off[:-1], n)
    within = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    return value[start + within], n


@dataclass(frozen=True)
class LanguageFilters:
    names: tuple[str, ...]
    prior: int
    slots: np.ndarray
    false_rate: np.ndarray

    def masks(self, values: np.ndarray) -> np.ndarray:
        """Words of bits (rows) for each n-gram: the languages whose filter holds it."""
        out = np.full((len(values), self.slots.shape[1]), np.uint64(2**64 - 1))
        for place in slot_numbers(values, len(self.slots)):
            out &= self.slots[place]
        return out


def has_bit(masks: np.ndarray, language: int) -> np.ndarray:
    return (masks[:, language // 64] >> np.uint64(language % 64) & np.uint64(1)).astype(np.int64)


def slot_numbers(values: np.ndarray, size: int) -> list[np.ndarray]:
    """The slots of each n-gram: a first and a step from one 64-bit hash."""
    h = mix(values.astype(np.uint64) + np.uint64(0x9E3779B97F4A7C15))
    first, step = h & np.uint64(0xFFFFFFFF), (h >> np.uint64(32)) | np.uint64(1)
    return [((first + np.uint64(k) * step) & np.uint64(size - 1)).astype(np.int64) for k in range(HASHES)]


def count_grams(df: DataFrame, text_col: str, lang_col: str) -> DataFrame:
    """(lang, gram, n) of all rows, counted in each task before anything is shuffled."""

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names: dict[str, int] = {}
        keys, sums = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        for batch in by_bytes(batches):
            found, per = letter_words(batch.column("text"))
            if not len(found):
                continue
            langs = np.array([names.setdefault(x, len(names)) for x in batch.column("lang").to_pylist()], np.int64)
            coded = found.dictionary_encode()
            pairs, times = np.unique(np.repeat(langs, per) * len(coded.dictionary) + coded.indices.to_numpy(), return_counts=True)
            value, n = grams(coded.dictionary)
            head, which = np.cumsum(n) - n, pairs % len(coded.dictionary)
            long = n[which]
            spot = np.repeat(head[which] - (np.cumsum(long) - long), long) + np.arange(long.sum())
            fresh = value[spot].astype(np.uint64) | (np.repeat(pairs // len(coded.dictionary), long).astype(np.uint64) << np.uint64(32))
            keys, back = np.unique(np.concatenate([keys, fresh]), return_inverse=True)
            sums = np.bincount(back, np.concatenate([sums, np.repeat(times, long)]), len(keys)).astype(np.int64)
        if len(keys):
            listed = list(names)
            yield pa.RecordBatch.from_arrays([pa.array([listed[i] for i in (keys >> np.uint64(32)).astype(int)], pa.string()), pa.array((keys & np.uint64(0xFFFFFFFF)).astype(np.int64)), pa.array(sums)], names=["lang", "gram", "n"])

    narrow = df.select(F.col(text_col).cast("string").alias("text"), F.col(lang_col).cast("string").alias("lang")).where("text is not null and lang is not null")
    return narrow.mapInArrow(count, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))


def learn_filters(df: DataFrame, text_col: str = "text", lang_col: str = "lang", least: float = LEAST, share: float = SHARE) -> LanguageFilters | None:
    """Filters from the labelled rows of ``df``; None if there are none."""
    counted = count_grams(df, text_col, lang_col)
    # A row for each (n-gram, language) that is frequent enough: at most 1 / least for each language.
    totals = counted.groupBy("lang").agg(F.sum("n").alias("total"))
    frequent = counted.join(F.broadcast(totals), "lang").where(F.col("n") >= least * F.col("total")).select("lang", "gram", "total", (F.col("n") / F.col("total")).alias("f")).toPandas()
    if frequent.empty:
        return None
    total = frequent.groupby("lang")["total"].first().sort_index()
    names = tuple(total.index)
    frequent = frequent[frequent["f"] >= share * frequent.groupby("gram")["f"].transform("max")]
    most = int(frequent.groupby("lang").size().max())
    slots = np.zeros((1 << max(10, int(np.ceil(np.log2(12 * most)))), -(-len(names) // 64)), np.uint64)
    for i, name in enumerate(names):
        for place in slot_numbers(frequent.loc[frequent["lang"] == name, "gram"].to_numpy(np.uint64), len(slots)):
            slots[place, i // 64] |= np.uint64(1 << i % 64)
    filled = np.array([has_bit(slots, i).mean() for i in range(len(names))])
    return LanguageFilters(names, int(np.argmax(total.to_numpy())), slots, filled**HASHES)


def predict(df: DataFrame, filters: LanguageFilters | None, text_col: str = "text") -> DataFrame:
    """``df`` without its text, with ``lang_pred`` and ``score``."""
    spark = df.sparkSession
    df = df.drop("lang_pred", "score")
    kept = [f for f in df.schema.fields if f.name != text_col]
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in kept), "lang_pred string", "score double"])
    shared = spark.sparkContext.broadcast(filters)  # a few megabytes: 8 bytes x slots, bounded by 1 / least

    def judge(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        for batch in by_bytes(batches, text_col):
            found, per = letter_words(batch.column(text_col))
            pred, score = np.full(batch.num_rows, "und", object), np.zeros(batch.num_rows)
            if model is not None and len(found):
                coded = found.dictionary_encode()
                value, n = grams(coded.dictionary)
                mask, head = model.masks(value), np.cumsum(n) - n
                used, ends = coded.indices.to_numpy(), np.cumsum(per)
                of = lambda by_word: np.diff(np.concatenate([[0], np.cumsum(by_word[used])])[np.concatenate([[0], ends])])
                total, true = of(n), np.zeros((batch.num_rows, len(model.names)))
                for i, p in enumerate(model.false_rate):
                    hits = of(np.add.reduceat(has_bit(mask, i), head))
                    true[:, i] = np.maximum(0, (hits - total * p) / (1 - p))
                best, whole = true.argmax(1), true.sum(1)
                best[whole == 0] = model.prior
                score = np.where(whole > 0, true.max(1) / np.maximum(whole, 1e-300), 0.0)
                pred = np.where(per > 0, np.array(model.names, object)[best], "und")
                score = np.where(per > 0, score, 0.0)
            yield pa.RecordBatch.from_arrays([*(batch.column(f.name) for f in kept), pa.array(pred.tolist(), pa.string()), pa.array(score, pa.float64())], names=[*(f.name for f in kept), "lang_pred", "score"])

    return df.mapInArrow(judge, schema)


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, F.lit(False))
    filters = learn_filters(docs.where(~held).select("text", "lang"))
    return predict(docs.select("doc_id", held.alias("held_out"), "text"), filters)
