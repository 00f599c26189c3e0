"""Benchmark decontamination: n-gram seeds, then local alignment of words.

1. One pass over the documents looks up every word 3-gram in the benchmark's. ``NEED`` different hits (all, if the item has
   fewer) that lie near one diagonal (document place less item place) of one item make a candidate passage. Every n-gram of
   an item is a seed, however rare or common it is: which ones an edited copy has left, other copies do not tell. A passage
   with too few of the item's words for the least score is passed over where it is found, before anything is written; that
   changes no result, and common phrases bring no rows.
2. The words of the passage are aligned with the item's (Smith-Waterman: match 2, mismatch -1, gap -1). The score is the best
   local alignment's, divided by that of a full copy.

Edits so dense that fewer than ``NEED`` 3-grams are left near one diagonal leave no seeds and are not found; the tests hold
recall against the alignment of whole documents at 20, 30 and 40 % of edited words.

The benchmark is taken in parts of bounded size (``PART_GRAMS`` n-grams, 32 MB); each part is one pass over the documents,
so nothing that grows is broadcast. A benchmark of usual size (millions of words) is one part.

Defined cases: null texts have no words and match nothing; items with fewer than three words have one n-gram of all their
words, which must occur as such; repeated rows are found each (one result row per id and item); an empty table on either side
gives an empty result; extra columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.llm.storage import free_name, stored
from gridjoin.llm.textbatch import by_bytes, hash_words, mix, runs, words

SIZE, NEED, BAND, MARGIN = 3, 2, 32, 10
LEAST_SCORE = 0.5
PART_GRAMS = 4_000_000
MATCH, MISMATCH, GAP = 2, -1, -1
TABLE = 1 << 22


def _ngrams(h: np.ndarray, counts: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hash, row and place of every n-gram of ``size`` words."""
    row = runs(counts)
    at = np.flatnonzero(row[: len(h) - size + 1] == row[size - 1 :]) if len(h) >= size else np.zeros(0, np.int64)
    out = np.full(len(at), size, np.uint64)
    for k in range(size):
        out = mix(out * np.uint64(0x9E3779B97F4A7C15) + h[at + k])
    head = np.cumsum(counts) - counts
    return out, row[at], at - head[row[at]]


def item_table(benchmark: DataFrame, id_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """(item_id, words, grams): hashes of words and of n-grams in order, as bytes."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in by_bytes(batches, limit=1 << 20):
            found, counts = words(batch.column("text"), lower=True)
            h, ends = hash_words(found), np.concatenate([[0], np.cumsum(counts)])
            grams = []
            for a, b in zip(ends[:-1], ends[1:], strict=True):
                grams.append(_ngrams(h[a:b], np.array([b - a]), min(SIZE, int(b - a)))[0].astype(np.int64) if b > a else np.zeros(0, np.int64))
            yield pa.RecordBatch.from_arrays([batch.column("item_id"), pa.array([h[a:b].tobytes() for a, b in zip(ends[:-1], ends[1:], strict=True)], pa.binary()), pa.array([g.tobytes() for g in grams], pa.binary())], names=["item_id", "words", "grams"])

    return benchmark.select(F.col(id_col).cast("long").alias("item_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "item_id long, words binary, grams binary")


class _Part:
    """A bounded part of the benchmark's n-grams, as sorted arrays."""

    def __init__(self, rows):
        grams = [np.frombuffer(r["grams"], np.uint64) for r in rows]
        size = [len(g) for g in grams]
        gram = np.concatenate(grams) if rows else np.zeros(0, np.uint64)
        item = np.repeat(np.arange(len(rows)), size)
        place = np.concatenate([np.arange(n) for n in size]) if rows else np.zeros(0, np.int64)
        order = np.argsort(gram, kind="stable")
        gram, self.item, self.place = gram[order], item[order], place[order]
        self.gram, self.head, self.times = np.unique(gram, return_index=True, return_counts=True)
        self.ids = np.array([r["item_id"] for r in rows], np.int64)
        self.text = [np.frombuffer(r["words"], np.uint64) for r in rows]
        self.words = np.array([len(w) for w in self.text], np.int64)
        self.grams = np.array([len(np.unique(g)) for g in grams], np.int64)
        self.seen = np.zeros(TABLE, bool)
        self.seen[(self.gram & np.uint64(TABLE - 1)).astype(np.int64)] = True
        self.sizes = sorted({min(SIZE, int(n)) for n in self.words if n})

    def find(self, grams: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places in ``grams`` that are in the part, and their numbers in it."""
        maybe = np.flatnonzero(self.seen[(grams & np.uint64(TABLE - 1)).astype(np.int64)])
        at = np.minimum(np.searchsorted(self.gram, grams[maybe]), max(len(self.gram) - 1, 0))
        good = self.gram[at] == grams[maybe]
        return maybe[good], at[good]


SCAN = "doc_id long, item_id long, begin long, n_seeds int, passage binary"


def _scan(docs: DataFrame, part: _Part, least: float) -> DataFrame:
    """Candidate passages, with the number of different n-grams each shares with its item."""
    shared = docs.sparkSession.sparkContext.broadcast(part)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bench = shared.value
        for batch in by_bytes(batches, limit=8 << 20):
            ids = batch.column("doc_id").to_pylist()
            found, counts = words(batch.column("text"), lower=True)
            h, head = hash_words(found), np.cumsum(counts) - counts
            docs_, items, begins, seeds, passages = [], [], [], [], []
            hit = []
            for size in bench.sizes:
                gram, row, place = _ngrams(h, counts, size)
                spot, which = bench.find(gram)
                times = bench.times[which]
                slot = np.repeat(bench.head[which], times) + np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)
                hit.append((np.repeat(row[spot], times), bench.item[slot], np.repeat(place[spot], times) - bench.place[slot], np.repeat(which, times)))
            row, item, diagonal, which = (np.concatenate(x) for x in zip(*hit, strict=True)) if hit else (np.zeros(0, np.int64),) * 4
            told = set()
            for shift in (0, BAND // 2) if len(row) else ():
                band = (diagonal + shift) // BAND
                order = np.lexsort((which, band, item, row))
                r, i, b, w, d = row[order], item[order], band[order], which[order], diagonal[order]
                group = np.ones(len(r), bool)
                group[1:] = (r[1:] != r[:-1]) | (i[1:] != i[:-1]) | (b[1:] != b[:-1])
                fresh = group.copy()
                fresh[1:] |= w[1:] != w[:-1]
                cut = np.flatnonzero(group)
                distinct = np.add.reduceat(fresh.astype(np.int64), cut)
                ends = np.append(cut[1:], len(r))
                for g in np.flatnonzero(distinct >= np.minimum(NEED, bench.grams[i[cut]])):
                    a, z = cut[g], ends[g]
                    low, high = int(d[a:z].min()), int(d[a:z].max())
                    if (r[a], i[a], low, high) in told:
                        continue
                    told.add((r[a], i[a], low, high))
                    first = max(0, low - MARGIN)
                    last = min(int(counts[r[a]]), high + int(bench.words[i[a]]) + MARGIN)
                    passage = h[head[r[a]] + first : head[r[a]] + last]
                    text = bench.text[i[a]]
                    # A match gives MATCH at most, and a word of the item matches once.
                    if np.isin(text, passage).sum() < least * len(text):
                        continue
                    docs_.append(ids[r[a]])
                    items.append(int(bench.ids[i[a]]))
                    begins.append(first)
                    seeds.append(int(distinct[g]))
                    passages.append(passage.tobytes())
            if docs_:
                yield pa.RecordBatch.from_arrays([pa.array(docs_, pa.int64()), pa.array(items, pa.int64()), pa.array(begins, pa.int64()), pa.array(seeds, pa.int32()), pa.array(passages, pa.binary())], names=[f.split()[0] for f in SCAN.split(", ")])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, SCAN)


def align(item: np.ndarray, passage: np.ndarray) -> tuple[int, int]:
    """Best local alignment score and the place in ``passage`` where it ends; one vector step for each word of ``item``."""
    n = len(passage)
    slope = np.arange(n + 1) * -GAP
    row, best, end = np.zeros(n + 1, np.int64), 0, 0
    for word in item:
        step = np.maximum(row[:-1] + np.where(passage == word, MATCH, MISMATCH), row[1:] + GAP)
        start = np.concatenate([[0], np.maximum(step, 0)])
        # Gaps along the passage: the best start to the left, less a gap for each step.
        row = np.maximum.accumulate(start + slope) - slope
        at = int(row.argmax())
        if row[at] > best:
            best, end = int(row[at]), at
    return best, end


def contaminated(docs: DataFrame, benchmark: DataFrame, least: float = LEAST_SCORE) -> DataFrame:
    """(doc_id, item_id, score, n_seeds, ends_at): every document that holds a copy of an item, edited or not."""
    items = stored(item_table(benchmark).where("octet_length(grams) > 0 and item_id is not null"), "items")
    sized = items.select("item_id", F.expr("octet_length(grams) div 8").alias("n"))
    parts = max(1, -(-(sized.agg(F.sum("n")).first()[0] or 0) // PART_GRAMS))
    found = None
    for k in range(parts):
        part = _Part(items.where(F.pmod(F.xxhash64("item_id"), F.lit(parts)) == k).collect())  # PART_GRAMS at about
        scanned = stored(_scan(docs, part, least), "scan")
        found = scanned if found is None else found.unionByName(scanned)
    candidates = found.join(items.select("item_id", "words"), "item_id")

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            pairs = [(np.frombuffer(w, np.uint64), np.frombuffer(p, np.uint64)) for w, p in zip(batch.column("words").to_pylist(), batch.column("passage").to_pylist(), strict=True)]
            told: dict = {}
            done = []
            for (w, p), key in zip(pairs, zip(batch.column("words").to_pylist(), batch.column("passage").to_pylist(), strict=True), strict=True):
                if key not in told:
                    told[key] = align(w, p)
                done.append((told[key][0] / (MATCH * len(w)), told[key][1]))
            begin = batch.column("begin").to_numpy()
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("item_id"), batch.column("n_seeds"), pa.array([s for s, _ in done], pa.float64()), pa.array(begin + np.array([e for _, e in done], np.int64), pa.int64())], names=["doc_id", "item_id", "n_seeds", "score", "ends_at"])

    aligned = candidates.select("doc_id", "item_id", "n_seeds", "begin", "words", "passage").mapInArrow(run, "doc_id long, item_id long, n_seeds int, score double, ends_at long")
    best = F.max(F.struct("score", "n_seeds", "ends_at")).alias("best")
    return aligned.where(F.col("score") >= least).groupBy("doc_id", "item_id").agg(best).select("doc_id", "item_id", "best.*")


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, least: float = LEAST_SCORE) -> DataFrame:
    """The rows of ``docs`` without a copy of a benchmark item; rows without an id stay."""
    name = free_name(docs, "_bad")
    bad = stored(contaminated(docs.select("doc_id", "text"), benchmark, least).select(F.col("doc_id").alias(name)).distinct(), "contaminated")
    return docs.join(bad, F.col("doc_id").cast("long") == F.col(name), "left_anti")


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
