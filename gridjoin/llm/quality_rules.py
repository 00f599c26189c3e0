"""Quality rules with risk-controlled cutoffs.

Signals of the text are compared with cutoffs that are chosen per stratum (language). The rules form one sequence of ever
stricter cutoffs: each step lowers one signal's cutoff to another value of a fixed grid. Which step comes next is read from
documents labelled bad and unlabelled ones alone (the step that rejects most bad ones beside few others; steps of which less
than half seem bad are left out). The labelled good documents are the holdout: along the sequence, each stratum tests whether
the rules up to a step reject more than ``rate`` of its good documents. The exact binomial tail P(at most k rejected | rate)
must not exceed the stratum's error level; the first step that fails ends its sequence, so a stratum's steps need no
correction among themselves. The whole error level is divided among the strata; one that passes every step hands its share to
the others. Strata with too few labels to pass even without a rejection are tested together, as one. A stratum without
labelled good documents rejects nothing.

Null texts have no words; a null stratum is the stratum ``und``; repeated rows are judged each; a document labelled
several times is good if no label says otherwise; an empty table gives an empty result, empty labels reject nothing; extra
columns pass through ``filter_documents`` untouched, whatever their names.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.llm.storage import stored
from gridjoin.llm.textbatch import SPACE, by_bytes, raw, runs, strings, words

# The symbols that count.
SYMBOLS = np.zeros(256, bool)
SYMBOLS[list(b"#*$%&|<>")] = True

BASE = "n_words < 50 or 100 * n_repeat_words > 50 * n_words"

# Signal: SQL over the counts, then the grid of cutoffs, most severe first. A document is rejected above the cutoff.
RULES: dict[str, tuple[str, tuple[float, ...]]] = {
    "symbols": ("n_symbols / word_chars", (0.02, 0.03, 0.05, 0.08, 0.12, 0.2, 0.3)),
    "dup_lines": ("n_dup_lines / n_lines", (0.1, 0.15, 0.2, 0.3, 0.4, 0.5, 0.7)),
    "repeats": ("n_repeat_words / n_words", (0.1, 0.15, 0.2, 0.25, 0.3, 0.4)),
    "long_words": ("word_chars / n_words", (8.0, 9.0, 10.0, 12.0, 15.0, 20.0)),
    "short_words": ("n_words / word_chars", (0.26, 0.28, 0.3, 0.35, 0.4, 0.5)),
}
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines")


@dataclass(frozen=True)
class Risk:
    """At most ``rate`` of a stratum's good documents rejected, with confidence 1 - ``error`` for all strata together."""

    rate: float = 0.05
    error: float = 0.05


def line_counts(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Lines with a word, and those of them that equal an earlier line of their text."""
    data, off = raw(texts)
    feed = data == 10
    at = np.flatnonzero(feed)
    per = np.diff(np.searchsorted(at, off)) + 1
    starts = np.sort(np.concatenate([off[:-1], at + 1]))
    upto = np.concatenate([[0], np.cumsum(~SPACE[data])])
    live = upto[np.append(starts[1:], len(data))] > upto[starts]
    dropped = np.concatenate([[0], np.cumsum(feed)])
    lines = strings(data[~feed], starts - dropped[starts]).dictionary_encode().indices.to_numpy()
    doc = runs(per)
    doc, lines = doc[live], lines[live]
    order = np.lexsort((lines, doc))
    again = np.zeros(len(order), bool)
    again[1:] = (lines[order][1:] == lines[order][:-1]) & (doc[order][1:] == doc[order][:-1])
    return np.bincount(doc, minlength=len(per)), np.bincount(doc[order][again], minlength=len(per))


def repeated_words(found: pa.Array, counts: np.ndarray) -> np.ndarray:
    """Words of each text that lie in a three-word window found at least twice in it."""
    n = len(found)
    if n < 3:
        return np.zeros(len(counts), np.int64)
    coded = found.dictionary_encode()
    w, span = coded.indices.to_numpy().astype(np.int64), len(coded.dictionary) + 1
    doc = runs(counts)
    pair = w[:-1] * span + w[1:]
    if span >= 1 << 21:
        pair = np.unique(pair, return_inverse=True)[1]
    key = pair[:-1] * span + w[2:]
    whole = np.flatnonzero(doc[2:] == doc[:-2])
    key, owner = key[whole], doc[whole]
    order = np.lexsort((key, owner))
    same = (key[order][1:] == key[order][:-1]) & (owner[order][1:] == owner[order][:-1])
    twice = np.zeros(len(order), bool)
    twice[1:] |= same
    twice[:-1] |= same
    hit = whole[order[twice]]
    covered = np.zeros(n, bool)
    for k in range(3):
        covered[hit + k] = True
    return np.bincount(doc[covered], minlength=len(counts))


def text_counts(texts: pa.Array) -> dict[str, np.ndarray]:
    data, off = raw(texts)
    sums = lambda mask: np.diff(np.concatenate([[0], np.cumsum(mask)])[off])
    found, counts = words(texts)
    lines, dup = line_counts(texts)
    return {"n_words": counts, "word_chars": sums(~SPACE[data] & ((data & 0xC0) != 0x80)), "n_symbols": sums(SYMBOLS[data]), "n_dup_lines": dup, "n_repeat_words": repeated_words(found, counts), "n_lines": lines}


def with_counts(df: DataFrame, text_col: str = "text", keep_text: bool = True) -> DataFrame:
    """``df`` with the counts as further columns (named ``_q_...``), whole texts in slices of some megabytes."""
    kept = df if keep_text else df.drop(text_col)
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema.fields), *(f"_q_{c} long" for c in COUNTS)])

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in by_bytes(batches, text_col):
            found = text_counts(batch.column(text_col))
            own = [(n, c) for n, c in zip(batch.schema.names, batch.columns, strict=True) if keep_text or n != text_col]
            yield pa.RecordBatch.from_arrays([*(c for _, c in own), *(pa.array(found[c], pa.int64()) for c in COUNTS)], names=[*(n for n, _ in own), *(f"_q_{c}" for c in COUNTS)])

    return df.mapInArrow(count, schema)


def _signal(name: str) -> str:
    """SQL of a signal; 0 where it has no meaning (no words or lines)."""
    sql = RULES[name][0]
    for c in sorted(COUNTS, key=len, reverse=True):
        sql = sql.replace(c, f"@{COUNTS.index(c)}@")
    for i, c in enumerate(COUNTS):
        sql = sql.replace(f"@{i}@", f"_q_{c}")
    return f"coalesce(try_divide({sql.split(' / ')[0]}, {sql.split(' / ')[1]}), 0D)"


def _base() -> str:
    return BASE.replace("n_words", "_q_n_words").replace("n_repeat_words", "_q_n_repeat_words")


def log_tail(k: int, n: int, rate: float) -> float:
    """Log of the exact probability of at most ``k`` of ``n`` at ``rate``."""
    i = np.arange(k + 1)
    lf = np.vectorize(math.lgamma, otypes=[float])
    terms = math.lgamma(n + 1) - lf(i + 1.0) - lf(n - i + 1.0) + i * math.log(rate) + (n - i) * math.log1p(-rate)
    top = terms.max()
    return float(top + math.log(np.exp(terms - top).sum()))


def _steps(signal: str) -> str:
    """SQL of the number of a signal's cutoffs, mildest first, that a document survives: the first step that rejects it."""
    return " + ".join(f"cast({_signal(signal)} <= {c}D as int)" for c in RULES[signal][1])


def rule_sequence(tallies: list[tuple[tuple[int, ...], int, int]], unlabelled_by_labelled: float) -> list[tuple[int, int]]:
    """Steps (signal, number of its cutoffs in force, mildest first), from (steps survived by signal, bad, unlabelled) counts."""
    at = np.array([t[0] for t in tallies], int).reshape(len(tallies), len(RULES))
    bad, other = (np.array([t[k] for t in tallies], float) for k in (1, 2))
    now, out = [0] * len(RULES), []
    alive = np.ones(len(tallies), bool)
    while True:
        best = None
        for r, (_, grid) in enumerate(RULES.values()):
            for step in range(now[r] + 1, len(grid) + 1):
                new = alive & (at[:, r] < step)
                hit, rest = bad[new].sum(), other[new].sum()
                expected = hit * unlabelled_by_labelled
                if hit and 2 * expected >= rest and (best is None or ((expected + 1) / (rest + 1), hit) > best[0]):
                    best = ((expected + 1) / (rest + 1), hit), r, step, new
        if best is None:
            return out
        _, r, step, new = best
        now[r] = step
        alive &= ~new
        out.append((r, step))


def certified_steps(rejected: dict[str, list[int]], steps: int, risk: Risk) -> dict[str, int]:
    """How many steps each stratum may take. ``rejected``: for each step the good documents that it is the first to reject,
    then those that none does."""
    total = {s: sum(n) for s, n in rejected.items() if sum(n)}
    floor = lambda n, families: n * math.log1p(-risk.rate) <= math.log(risk.error / families)
    # Who is tested alone hangs on the numbers of labels only, never on what is rejected.
    alone = [s for s, n in total.items() if floor(n, len(total))]
    families = {(s,): rejected[s] for s in alone}
    if few := tuple(sorted(s for s in total if s not in alone)):
        families[few] = [sum(x) for x in zip(*(rejected[s] for s in few), strict=True)]
    level, passed = {f: risk.error / len(families) for f in families}, dict.fromkeys(families, 0)
    changed = True
    while changed:
        changed = False
        for f, counts in families.items():
            n = sum(counts)
            while passed[f] < steps and log_tail(sum(counts[: passed[f] + 1]), n, risk.rate) <= math.log(level[f]):
                passed[f], changed = passed[f] + 1, True
        ended = [f for f in families if passed[f] == steps and level[f]]
        going = [f for f in families if passed[f] < steps]
        if ended and going:
            for f in going:
                level[f] += sum(level[e] for e in ended) / len(going)
            for e in ended:
                level[e] = 0.0
            changed = True
    return {s: passed[f] for f in families for s in f}


def fit_cutoffs(counted: DataFrame, labels: DataFrame, risk: Risk = Risk()) -> DataFrame:
    """(stratum, one cutoff column per signal or null): a row per stratum with labelled good documents.

    ``counted`` has doc_id, ``_q_stratum`` and the counts; ``labels`` has doc_id and quality (1 is good). The driver sees counts
    by steps survived (at most 21,952 rows, whatever the corpus) and by stratum and step.
    """
    spark = counted.sparkSession
    known = labels.where("doc_id is not null").groupBy(F.col("doc_id").alias("_q_id")).agg(F.min("quality").alias("_q_good"))
    stepped = counted.where(f"not ({_base()})").select("doc_id", "_q_stratum", *(F.expr(_steps(r)).alias(f"_q_at_{r}") for r in RULES))
    passed = stored(stepped.join(known, F.col("doc_id") == F.col("_q_id"), "left").drop("doc_id", "_q_id"), "quality-steps")
    names = [f"_q_at_{r}" for r in RULES]
    count = lambda c: F.count(F.when(F.expr(c), 1))
    rows = passed.groupBy(*names).agg(count("_q_good = 0").alias("bad"), count("_q_good is null").alias("other"), count("_q_good is not null").alias("labelled")).collect()
    ratio = sum(r["other"] for r in rows) / max(1, sum(r["labelled"] for r in rows))
    sequence = rule_sequence([(tuple(r[c] for c in names), r["bad"], r["other"]) for r in rows], ratio)
    first = F.lit(len(sequence))
    for k in range(len(sequence) - 1, -1, -1):
        r, step = sequence[k]
        first = F.when(F.col(names[r]) < step, k).otherwise(first)
    rejected: dict[str, list[int]] = {}
    for row in passed.where("_q_good = 1").groupBy("_q_stratum", first.alias("step")).agg(F.count(F.lit(1)).alias("n")).collect():
        rejected.setdefault(row["_q_stratum"], [0] * (len(sequence) + 1))[row["step"]] = row["n"]
    out = []
    for stratum, taken in sorted(certified_steps(rejected, len(sequence), risk).items()):
        cut: list[float | None] = [None] * len(RULES)
        for r, step in sequence[:taken]:
            cut[r] = sorted(list(RULES.values())[r][1], reverse=True)[step - 1]
        out.append((stratum, *cut))
    return spark.createDataFrame(out, "_q_stratum string, " + ", ".join(f"_q_cut_{r} double" for r in RULES))


def judge(counted: DataFrame, cutoffs: DataFrame) -> DataFrame:
    """``counted`` with ``_q_base_failed`` and ``_q_kept``.

    The cutoffs are broadcast: one row of five numbers per stratum; strata are languages, so they don't grow with rows.
    """
    hit = " or ".join(f"coalesce({_signal(r)} > _q_cut_{r}, false)" for r in RULES)
    joined = counted.join(F.broadcast(cutoffs), "_q_stratum", "left").withColumn("_q_base_failed", F.expr(_base()))
    return joined.withColumn("_q_kept", F.expr(f"not _q_base_failed and not ({hit})"))


def filter_documents(docs: DataFrame, labels: DataFrame, risk: Risk = Risk(), stratum: str = "lang") -> DataFrame:
    """The rows of ``docs`` that pass, with their own columns. Counts are made twice rather than shuffling texts."""
    named = F.coalesce(F.col(stratum).cast("string"), F.lit("und")).alias("_q_stratum")
    narrow = stored(with_counts(docs.select("doc_id", named, "text"), keep_text=False), "quality-counts")
    cutoffs = fit_cutoffs(narrow, labels, risk)
    # Own columns go under numbers meanwhile, so that none can clash with the counts'.
    numbered = docs.select(named, *(F.col(f"`{c}`").alias(f"_own_{k}") for k, c in enumerate(docs.columns)))
    kept = judge(with_counts(numbered, f"_own_{docs.columns.index('text')}"), cutoffs).where("_q_kept")
    return kept.select(*(F.col(f"_own_{k}").alias(c) for k, c in enumerate(docs.columns)))


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", F.coalesce("lang", F.lit("und")).alias("_q_stratum"), "text")
    counted = stored(with_counts(docs, keep_text=False), "quality-counts")
    cutoffs = fit_cutoffs(counted, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return judge(counted, cutoffs).select("doc_id", *(F.col(f"_q_{c}").alias(c) for c in COUNTS), F.col("_q_base_failed").alias("base_failed"), F.col("_q_kept").alias("kept"))
