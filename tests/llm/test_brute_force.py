"""Operators against plain Python versions of the same method, and recall on planted cases."""

import math
import random
from collections import Counter, defaultdict
from math import comb

import numpy as np
import pytest
from pyspark.sql import functions as F

from gridjoin.llm import decontamination, language_id, line_dedup, mixing, near_dedup, quality_model, quality_rules, url_filters


def fake(rng, n):
    return " ".join("".join(rng.choice("abdeilmnorstu") for _ in range(rng.randint(2, 8))) for _ in range(n))


# ---- language model -----------------------------------------------------------------------------------------------------


def kneser_ney(texts, order):
    """The textbook's interpolated modified model over bytes, with dictionaries."""
    fold = [quality_model.FOLD[np.frombuffer(t.encode(), np.uint8)].tobytes() for t in texts]
    counts = {order: Counter(g for t in fold for g in (lambda w: [w[i : i + order] for i in range(len(w) - order + 1)])(b" " * (order - 1) + t))}
    for k in range(order - 1, 0, -1):
        counts[k] = Counter(g[1:] for g in counts[k + 1])
    share = {}
    for k in range(1, order + 1):
        t = Counter(counts[k].values())
        y = t[1] / (t[1] + 2 * t[2]) if t[1] + 2 * t[2] else 0.5
        cut = [max(0.1, min(j - 0.05, j - (j + 1) * y * t[j + 1] / t[j] if t[j] else 0.5 * j)) for j in (1, 2, 3)]
        total, left = Counter(), Counter()
        for g, n in counts[k].items():
            total[g[:-1]] += n
            left[g[:-1]] += cut[min(n, 3) - 1]
        share[k] = cut, total, left

    def score(g):
        p = 1 / 256
        for k in range(1, order + 1):
            cut, total, left = share[k]
            part = g[-k:]
            n, whole = counts[k][part], total[part[:-1]]
            if whole:
                p = (n - cut[min(n, 3) - 1] if n else 0) / whole + left[part[:-1]] / whole * p
        return p

    def perplexity(text):
        w = b" " * (order - 1) + quality_model.FOLD[np.frombuffer(text.encode(), np.uint8)].tobytes()
        return math.exp(-sum(math.log(score(w[i : i + order])) for i in range(len(w) - order + 1)) / (len(w) - order + 1))

    return score, perplexity


def test_quality_model_is_kneser_ney(spark, monkeypatch):
    monkeypatch.setattr(quality_model, "BLOCK_BYTES", 3000)  # several blocks
    monkeypatch.setattr(quality_model, "SLICE", 500)
    rng = random.Random(3)
    texts = [fake(rng, rng.randint(1, 90)) for _ in range(60)] + ["x", "\u00e9\u00e8 \u65e5\u672c", "A\tB\nC"]
    rows = [(k, "en" if k % 3 else "de", t) for k, t in enumerate(texts)]
    labelled = [k for k in range(60) if k % 2]
    held = {r[0] for r in spark.createDataFrame([(k,) for k in labelled], "id long").where(F.pmod(F.xxhash64("id"), F.lit(quality_model.HOLDOUT)) == 0).collect()}
    good = [k for k in labelled if k not in held]
    score, _ = kneser_ney([t for k, lang, t in rows if lang == "en" and k in good], quality_model.ORDER)
    assert sum(score(b"the " + bytes([c])) for c in range(256)) == pytest.approx(1)  # the check itself
    found = {r["doc_id"]: r for r in quality_model.rate_documents(spark.createDataFrame(rows, "doc_id long, lang string, text string"), spark.createDataFrame([(k,) for k in labelled], "doc_id long")).collect()}
    for lang in ("en", "de"):
        _, perplexity = kneser_ney([t for k, la, t in rows if la == lang and k in good], quality_model.ORDER)
        values = []
        for k, la, t in rows:
            if la == lang:
                assert found[k]["perplexity"] == pytest.approx(perplexity(t), rel=1e-3)
                values.append((k, perplexity(t)))
        cut = max(v for k, v in values if k in held)  # the 0.99 quantile of so few
        assert all(found[k]["kept"] == (v <= cut * (1 + 1e-3)) for k, v in values)


# ---- language identification --------------------------------------------------------------------------------------------


def test_language_filters_by_hand(spark):
    rng = random.Random(5)
    styles = {f"l{k:02d}": "".join(rng.sample("abcdefghijklmnopqrstuvwxyz", 9)) for k in range(70)}  # more than a word of bits
    text = lambda lang, n: " ".join("".join(rng.choice(styles[lang]) for _ in range(rng.randint(2, 6))) for _ in range(n))
    train = [(text(lang, 60), lang) for lang in styles for _ in range(2)]
    model = language_id.learn_filters(spark.createDataFrame(train, "text string, lang string"), least=1e-3)
    grams_of = lambda t: [(b" " + w.encode() + b"  ")[i : i + 4] for w in t.split() for i in range(len(w.encode()))]
    freq = {}
    for lang in styles:
        n = Counter(g for t, la in train if la == lang for g in grams_of(t))
        freq[lang] = {g: c / sum(n.values()) for g, c in n.items() if c >= 1e-3 * sum(n.values())}
    top = defaultdict(float)
    for f in freq.values():
        for g, x in f.items():
            top[g] = max(top[g], x)
    slots_of = lambda g: [int(s[0]) for s in language_id.slot_numbers(np.array([int.from_bytes(g, "little")], np.uint64), len(model.slots))]
    filters = {lang: {s for g, x in f.items() if x >= 0.5 * top[g] for s in slots_of(g)} for lang, f in freq.items()}
    tests = [(k, text(lang, 25), lang) for k, lang in enumerate(styles)]
    out = {r["doc_id"]: r for r in language_id.predict(spark.createDataFrame(tests, "doc_id long, text string, lang string"), model).collect()}
    for k, t, _ in tests:
        grams = grams_of(t)
        true = {}
        for lang, own in filters.items():
            p = (len(own) / len(model.slots)) ** language_id.HASHES
            true[lang] = max(0, (sum(all(s in own for s in slots_of(g)) for g in grams) - len(grams) * p) / (1 - p))
        best = max(true.values())
        assert true[out[k]["lang_pred"]] == pytest.approx(best) and out[k]["score"] == pytest.approx(best / sum(true.values()))
    assert sum(out[k]["lang_pred"] == lang for k, _, lang in tests) >= 60  # 70 languages of nine letters each


# ---- line dedup ---------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("seed", [1, 2])
def test_repeated_runs(spark, seed):
    """Planted passages of several lines go from all but the first document; nothing else does."""
    rng = random.Random(seed)
    least = line_dedup.LEAST_WORDS
    hot = fake(rng, 20)  # stands before everything, with any line after it
    passages = [[fake(rng, rng.randint(1, 12)) for _ in range(9)] + [fake(rng, 2 * least)] for _ in range(6)]
    docs, planted = [], []
    for k in range(60):
        lines, marks = [], []
        for _ in range(rng.randint(1, 3)):
            for _ in range(rng.randint(0, 4)):
                lines.append(fake(rng, rng.randint(1, 30)))
            which = rng.randrange(6)
            if rng.random() < 0.5:
                lines.append(hot)
            marks.append((which, len(lines)))
            lines += passages[which]
            lines.append("")
        docs.append((k, "\n".join(lines)))
        planted.append(marks)
    out = {r["doc_id"]: r["dropped"] for r in line_dedup.repeated_lines(spark.createDataFrame(docs, "doc_id long, text string"), least).collect()}
    seen, runs = set(), defaultdict(list)
    for k, t in docs:
        lines = t.split("\n")
        for p in range(len(lines)):
            runs[lines[p]].append((k, p))
    for k, t in docs:
        lines, dropped = t.split("\n"), set(out.get(k, []))
        for which, p in planted[k]:
            own = set(range(p, p + len(passages[which])))
            if which in seen:
                assert own <= dropped
            seen.add(which)
        assert all(runs[lines[p]][0] < (k, p) for p in dropped)  # what goes stands somewhere before


def test_one_long_text(spark):
    rng = random.Random(9)
    head = [fake(rng, 14) for _ in range(50)]
    own = [fake(rng, 6) for _ in range(20_000)]
    rows = [(1, "\n".join(head)), (2, "\n".join(head + own))]
    r = line_dedup.drop_repeated_lines(spark.createDataFrame(rows, "doc_id long, text string")).where("doc_id = 2").first()
    assert r["n_dropped"] == 50 and r["text"] == "\n".join(own)


def test_hot_line_before_repeats(spark):
    rng = random.Random(11)
    hot, q = fake(rng, 20), fake(rng, 10)
    rows = [(1, f"{hot}\n{fake(rng, 9)}"), (5, f"{hot}\n{q}\n{fake(rng, 9)}"), (9, f"{hot}\n{q}\nlast own words")]
    out = {r["doc_id"]: r["text"] for r in line_dedup.drop_repeated_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert out[9] == "last own words" and out[5].startswith(q)


# ---- decontamination ------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("rate", [0.2, 0.3, 0.4])
def test_recall_on_edited_copies(spark, rate):
    """Against the alignment of the whole documents."""
    rng = random.Random(int(rate * 100))
    items = [fake(rng, 40).split() for _ in range(100)]
    docs = []
    for item in items:
        edited = []
        for w in item:
            x = rng.random()
            edited += [w] if x >= rate else [fake(rng, 1)] if x < rate / 2 else [] if x < 0.75 * rate else [w, fake(rng, 1)]
        docs.append(fake(rng, 40).split() + edited + fake(rng, 40).split())
    frame = lambda rows, c: spark.createDataFrame([(k, " ".join(x)) for k, x in enumerate(rows)], f"{c} long, text string")
    found = {(r["doc_id"], r["item_id"]): r["score"] for r in decontamination.contaminated(frame(docs, "doc_id"), frame(items, "item_id")).collect()}
    number = {}
    code = lambda ws: np.array([number.setdefault(w, len(number)) for w in ws])
    truth = {(k, k): decontamination.align(code(item), code(doc))[0] / (2 * len(item)) for k, (item, doc) in enumerate(zip(items, docs, strict=True))}
    truth = {k: s for k, s in truth.items() if s >= decontamination.LEAST_SCORE}
    assert set(found) <= set(truth) and len(found) >= 0.9 * len(truth)
    assert all(s == pytest.approx(truth[k], abs=0.08) for k, s in found.items())


def test_seeds_by_hand(spark):
    """All documents aligned with all items, against the operator, on the given tables' smallest size."""
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    bench = spark.read.parquet("/root/testdata/sf0.001/benchmark.parquet")
    found = {(r["doc_id"], r["item_id"]) for r in decontamination.contaminated(docs, bench).collect()}
    number, truth = {}, set()
    code = lambda t: np.array([number.setdefault(w, len(number)) for w in (t or "").lower().split()], np.int64)
    items = [(r["item_id"], code(r["text"])) for r in bench.collect()]
    for r in docs.collect():
        words = code(r["text"])
        for i, item in items:
            if len(item) and np.isin(item, words).sum() >= 0.5 * len(item) and decontamination.align(item, words)[0] >= 0.5 * 2 * len(item):
                truth.add((r["doc_id"], i))
    assert found <= truth and len(found) >= 0.9 * len(truth)


# ---- near duplicates ------------------------------------------------------------------------------------------------------


def test_rare_shingles_bring_links_together(spark):
    """Any two sets at the threshold share one of their first shingles."""
    rng = np.random.default_rng(4)
    base = rng.integers(0, 2**63, 200).astype(np.uint64)
    rows, sets = [], []
    for k in range(80):
        own = base.copy()
        own[rng.permutation(200)[: rng.integers(0, 25)]] = rng.integers(0, 2**63, 1).astype(np.uint64) + np.uint64(k)
        own = np.unique(own)
        sets.append(set(own.tolist()))
        rows.append((k, own.tobytes()))
    df = spark.createDataFrame(rows, "rep long, members binary")
    first, short = defaultdict(set), defaultdict(set)
    for r in near_dedup.rare_shingles(df, near_dedup.shingle_cells(df), 85).collect():
        first[r["rep"]].add(r["region"])
        if r["short"]:
            short[r["rep"]].add(r["region"])
    links = [(a, b) for a in range(80) for b in range(a) if 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b])]
    assert links and all(short[min(x, key=lambda k: len(sets[k]))] & first[max(x[::-1], key=lambda k: len(sets[k]))] for x in links)


# ---- quality rules --------------------------------------------------------------------------------------------------------


def tail(k, n, p):
    return sum(comb(n, i) * p**i * (1 - p) ** (n - i) for i in range(k + 1))


def test_certified_steps_by_hand():
    risk = quality_rules.Risk(0.05, 0.05)
    rng = random.Random(2)
    for _ in range(200):
        steps = rng.randint(1, 5)
        rejected = {s: [rng.choice([0, 0, 0, 1, 3]) for _ in range(steps)] + [rng.choice([5, 40, 90, 150, 400])] for s in "abcd"[: rng.randint(1, 4)]}
        total = {s: sum(n) for s, n in rejected.items()}
        alone = [s for s in total if tail(0, total[s], 0.05) <= 0.05 / len(total)]
        groups = [[s] for s in alone] + ([[s for s in total if s not in alone]] if len(alone) < len(total) else [])
        counts = [[sum(rejected[s][k] for s in g) for k in range(steps + 1)] for g in groups]
        level, passed = [0.05 / len(groups)] * len(groups), [0] * len(groups)
        for _ in range(20):
            for g, c in enumerate(counts):
                while passed[g] < steps and tail(sum(c[: passed[g] + 1]), sum(c), 0.05) <= level[g] * (1 + 1e-12):
                    passed[g] += 1
            ended, going = [g for g in range(len(groups)) if passed[g] == steps], [g for g in range(len(groups)) if passed[g] < steps]
            spare = sum(level[g] for g in ended)
            for g in going:
                level[g] += spare / len(going)
            for g in ended:
                level[g] = 0
        assert quality_rules.certified_steps(rejected, steps, risk) == {s: passed[g] for g, own in enumerate(groups) for s in own}


def test_rules_bite_on_the_given_table(spark):
    """At sf0.01 cutoffs are certified: more goes than the base rule rejects, mostly junk, and the holdout bears the rate."""
    sf = "/root/testdata/sf0.01"
    out = quality_rules.op10_quality_rules(spark, sf)
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    judged = out.join(labels, "doc_id").where("not base_failed").groupBy("quality").agg(F.avg(F.col("kept").cast("int")).alias("kept"), F.count(F.lit(1)).alias("n")).collect()
    kept = {r["quality"]: r["kept"] for r in judged}
    assert out.where("not base_failed and not kept").count() > 0 and kept[1] >= 0.95 and kept[0] < 0.7


# ---- URLs -------------------------------------------------------------------------------------------------------------------


def test_trees_on_held_out_urls(spark):
    rng = random.Random(6)
    urls = []
    for k in range(1500):
        bad = rng.random() < 0.5
        host = f"{fake(rng, 1)}{rng.randint(0, 9999) if bad else ''}.{rng.choice(['spam', 'shop', 'site']) if bad else rng.choice(['site', 'news', 'blog'])}.{'com' if bad else 'net'}"
        path = ("/en/" if bad else "/de/") + ("?".join([fake(rng, 1), "a=1&b=2&c=3"]) if bad else fake(rng, 1))
        urls.append((k, f"http://{host}{path}", bad))
    rules = [("com/en/", "block"), ("net/de/", "allow")]
    # The rules know one half; the other half's paths are beyond them.
    df = spark.createDataFrame([(k, u if k % 2 else u.replace("/en/", "/x/").replace("/de/", "/x/")) for k, u, _ in urls], "page_id long, url string")
    out = {r["page_id"]: r for r in url_filters.judge_urls(df, rules).collect()}
    right = [(out[k]["verdict"] == "block") == bad for k, _, bad in urls if k % 2 == 0]
    assert all(out[k]["rule"] is None for k, _, _ in urls if k % 2 == 0) and sum(right) >= 0.9 * len(right)


def test_own_label_is_left_out(spark):
    labelled = spark.createDataFrame([("a.com", 7, "block"), ("a.com", 8, "allow"), ("a.com", 8, "allow"), ("b.com", 3, "block")], "suffix string, h long, by_rule string")
    found = {r["suffix"]: (r["s_n"], r["s_block"]) for r in url_filters.suffix_counts(labelled).collect()}
    assert found == {"a.com": ([0, 0, 1, 2, 0, 3], [0, 0, 1, 0, 0, 1]), "b.com": ([0, 0, 0, 1, 0, 1], [0, 0, 0, 1, 0, 1])}


# ---- mixing -----------------------------------------------------------------------------------------------------------------


def test_documents_as_often_as_ranked(spark):
    rng = random.Random(8)
    rows = [(k if k % 4 else None, fake(rng, rng.randint(0, 9)) if k % 9 else None, "en", f"s{k % 3}" if k % 5 else None, k) for k in range(300)]
    rows += [(7, "the same row again", "en", "s1", 0)] * 9
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    ranked = Counter()
    for r in mixing.ranked_sources(df, (5, 2, 1), 3, 7).collect():
        ranked[r["doc_id"], r["source"], r["mark"]] += r["times"]
    taken = Counter()
    for r in mixing.mixed_documents(df).withColumn("mark", F.xxhash64("text")).collect():
        taken[r["doc_id"], r["source"], r["mark"]] += 1
    assert taken == +ranked


