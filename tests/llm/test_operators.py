"""Operators on small fixtures: brute force, round trips, edges (nulls, empty, long, repeated rows, no rows, odd columns)."""

import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
from gridjoin import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from gridjoin.llm import components, decontamination, encoding, language_id, line_dedup, mixing, near_dedup, quality_model, quality_rules, token_counts, token_files, url_filters
from gridjoin.llm.queries import ORACLES, QUERIES

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def words_of(text):
    return WORD.findall(text or "")


def prose(seed, n, words="alpha beta gamma delta epsilon zeta eta theta iota kappa lamda mu nu xi omikron pi rho sigma tau ypsilon".split()):
    rng = np.random.default_rng(seed)
    return " ".join(words[k] + str(rng.integers(40)) for k in rng.integers(0, len(words), n))


@pytest.fixture(scope="module")
def odd(spark):
    """Documents of every awkward kind."""
    long = prose(1, 30_000)
    base = prose(2, 120)
    near = base.split()
    near[60] = "changed"
    rows = [(0, base), (1, base), (2, " ".join(near)), (3, None), (4, ""), (5, " \n\t "), (6, "one"), (7, "one"), (8, long), (9, long + " end"), (10, "Zażółć gęślą jaźń 日本語 é́ \x1c"), (11, "a  b\n\nc <|endoftext|> d"), (12, "é" * 5000), (None, "no id here"), (13, base.upper())]
    df = spark.createDataFrame([(i, t, None if i == 3 else "en", None if i == 5 else f"s{(i or 0) % 3}", len(t or "")) for i, t in rows], DOCS)
    return df.unionByName(df.where("doc_id = 6")).persist()  # a repeated row


@pytest.fixture(scope="module")
def none(odd):
    return odd.where("false")


@pytest.fixture(scope="module")
def documents(spark):
    return spark.read.parquet("/root/testdata/sf0.001/documents.parquet").persist()


# ---- tokens -----------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
@settings(max_examples=60, deadline=None)
@given(st.lists(st.text(alphabet="abcé İßΣς'’.,!0９ \n\t\u0308\u0301日ÀÅ\x1c\x85ﬁǅ<|endoftext|>", max_size=60), min_size=1, max_size=6))
def test_pieces_give_the_whole_texts_ids(name, texts):
    path = _tokenizer_assets.path(name)
    ids, n = encoding.encoder(path).ids(pa.array(texts))
    whole = Tokenizer.from_file(path).encode_batch(texts, add_special_tokens=False)
    assert [list(x) for x in np.split(ids, np.cumsum(n)[:-1])] == [x.ids for x in whole]


def test_store_of_pieces_is_bounded():
    tool = encoding.PieceEncoder(_tokenizer_assets.path("word_bpe_49k.json"))
    tool.store.limit = 40_000
    whole = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    for seed in range(12):
        texts = [f"again and again word{seed * 100 + k} x{k * k}y" for k in range(300)]
        ids, n = tool.ids(pa.array(texts))
        assert [list(x) for x in np.split(ids, np.cumsum(n)[:-1])] == [x.ids for x in whole.encode_batch(texts, add_special_tokens=False)]
        assert tool.store.n_bytes() < 80_000  # what was asked for again, and the last batch


def test_token_counts(odd, none):
    tool = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    rows = odd.select("doc_id", "text").collect()
    expected = sorted(((r[0], len((r[1] or "").encode()), len(tool.encode(r[1] or "", add_special_tokens=False).ids)) for r in rows), key=str)
    found = token_counts.count_tokens(odd, "byte_bpe_50k.json").collect()
    assert sorted(((r[0], r[1], r[2]) for r in found), key=str) == expected and all(r[3] == (r[2] > 512) for r in found)
    assert token_counts.count_tokens(none, "byte_bpe_50k.json").count() == 0


@given(st.lists(st.integers(0, 2**32 - 1), max_size=50))
def test_codec_round_trip(values):
    control, data = token_files.encode_values(np.array(values, np.uint32))
    assert list(token_files.decode_values(control, data, len(values))) == values


@given(st.lists(st.tuples(st.integers(-3, 3), st.integers(0, 2**32 - 1)), min_size=1, max_size=60), st.lists(st.integers(-3, 3), max_size=12))
def test_lanes_ascend(rows, bounds):
    rows = sorted(rows)
    key, tie = (np.array(x, np.int64) for x in zip(*rows, strict=True))
    lane = token_files.lanes_of(key, tie, np.array(sorted(bounds), np.int64))
    assert (np.diff(lane) >= 0).all() and 0 <= lane.min() and lane.max() <= len(bounds)


def test_token_files(spark, odd, none):
    tool = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    clean = odd.where("doc_id is not null").dropDuplicates(["doc_id"])
    start, expected = 0, []
    for r in clean.orderBy("doc_id").collect():
        ids = [*tool.encode(r["text"] or "", add_special_tokens=False).ids, 2]
        expected.append((r["doc_id"], start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    found = token_files.token_output(spark, clean)
    assert sorted(tuple(r) for r in found.collect()) == expected
    everything = token_files.token_output(spark, odd)
    assert everything.count() == odd.count() and everything.where("doc_id is null").count() == 1
    assert token_files.token_output(spark, none).count() == 0


# ---- language, quality ------------------------------------------------------------------------------------------------


def test_language_on_held_out(spark, odd, none, documents):
    found = language_id.predict(documents.select("doc_id", "lang", "text"), language_id.learn_filters(documents.where("doc_id % 5 <> 0").select("text", "lang")))
    assert found.where("doc_id % 5 = 0").agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int"))).first()[0] > 0.95
    model = language_id.learn_filters(documents.select("text", "lang"))
    out = {r["doc_id"]: r for r in language_id.predict(odd.select("doc_id", "text"), model).collect()}
    assert out[3]["lang_pred"] == out[4]["lang_pred"] == out[5]["lang_pred"] == "und" and out[3]["score"] == 0
    assert all(r["lang_pred"] in (*model.names, "und") and 0 <= r["score"] <= 1 for r in out.values())
    assert language_id.predict(odd.withColumns({"score": F.lit("x"), "lang_pred": F.lit(1)}), model).columns.count("score") == 1
    assert language_id.predict(none, model).count() == 0 and language_id.learn_filters(none) is None
    assert {r["lang_pred"] for r in language_id.predict(odd.select("doc_id", "text"), None).collect()} == {"und"}


def test_filters_hold_what_was_put_in(documents):
    model = language_id.learn_filters(documents.select("text", "lang"))
    values, _ = language_id.grams(pa.array(["the", "und", "que"]))
    assert (model.masks(values) > 0).any() and (model.false_rate < 0.2).all()


def brute_counts(text):
    w, seen, dup, live = words_of(text), set(), 0, 0
    for line in (text or "").split("\n"):
        if words_of(line):
            live += 1
            dup += line in seen
            seen.add(line)
    windows = Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
    covered = {i + k for i in range(len(w) - 2) if windows[tuple(w[i : i + 3])] > 1 for k in range(3)}
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text or ""), dup, len(covered), live


def test_quality_counts(odd, none, documents):
    for df in (odd, documents):
        rows = quality_rules.with_counts(df.select("doc_id", "text")).collect()
        assert all(tuple(r[f"_q_{c}"] for c in quality_rules.COUNTS) == brute_counts(r["text"]) for r in rows)
    assert quality_rules.with_counts(none.select("doc_id", "text")).count() == 0


def test_exact_binomial_tail():
    from math import comb, exp

    for k, n, p in ((0, 10, 0.1), (3, 40, 0.05), (40, 40, 0.5)):
        assert exp(quality_rules.log_tail(k, n, p)) == pytest.approx(sum(comb(n, i) * p**i * (1 - p) ** (n - i) for i in range(k + 1)))


def test_cutoffs_are_certified(spark):
    rows = [(i, "en", 100, 500, 200 if i % 10 == 0 else 0, 0, 0, 5) for i in range(6000)]
    counted = spark.createDataFrame(rows, "doc_id long, _q_stratum string, " + ", ".join(f"_q_{c} long" for c in quality_rules.COUNTS))
    labels = spark.createDataFrame([(i, int(i % 10 != 0)) for i in range(6000)], "doc_id long, quality int")
    kept = quality_rules.judge(counted, quality_rules.fit_cutoffs(counted, labels))
    assert kept.where("_q_kept").count() == 5400
    nothing = quality_rules.fit_cutoffs(counted, labels.where("false"))
    assert quality_rules.judge(counted, nothing).where("_q_kept").count() == 6000
    few = quality_rules.fit_cutoffs(counted, labels.where("doc_id < 20"))  # 18 good ones certify nothing
    assert quality_rules.judge(counted, few).where("_q_kept").count() == 6000


def test_quality_filter_keeps_columns(odd, none, spark):
    labels = spark.createDataFrame([(0, 1)], "doc_id long, quality int")
    extra = odd.withColumns({"n_words": F.lit("clash"), "_q_kept": F.lit(1), "_q_stratum": F.lit("x"), "_own_0": F.lit(2)})
    out = quality_rules.filter_documents(extra, labels)
    assert out.columns == extra.columns and {r["doc_id"] for r in out.collect()} >= {0, 1, 2, 13}
    assert quality_rules.filter_documents(none, labels).count() == 0


def test_perplexity_separates(spark, odd, none):
    good = [(i, prose(i, 80), "en", "s", 0) for i in range(60)]
    bad = [(100 + i, "".join(chr(33 + (i * 7 + k * k) % 90) for k in range(400)), "en", "s", 0) for i in range(10)]
    df = spark.createDataFrame(good + bad, DOCS)
    rated = quality_model.rate_documents(df, spark.createDataFrame([(i,) for i in range(40)], "doc_id long")).collect()
    worst = max(r["perplexity"] for r in rated if r["doc_id"] < 100)
    assert worst < min(r["perplexity"] for r in rated if r["doc_id"] >= 100)
    # The cutoff is the largest of a few held-out ones, so some of their like are above it; no junk is below.
    assert sum(r["kept"] for r in rated if r["doc_id"] < 100) >= 45 and not any(r["kept"] for r in rated if r["doc_id"] >= 100)
    out = {r["doc_id"]: r for r in quality_model.rate_documents(odd, spark.createDataFrame([(0,), (1,)], "doc_id long")).collect()}
    assert not out[3]["kept"] and not out[4]["kept"] and out[0]["kept"] and len(out) == 15
    assert quality_model.rate_documents(none, spark.createDataFrame([(0,)], "doc_id long")).count() == 0


# ---- duplicates, decontamination --------------------------------------------------------------------------------------


def brute_components(rows, threshold, size=5):
    fold = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    sets = {}
    for i, t in rows:
        w = words_of((t or "").translate(fold))
        sets[i] = {tuple(w[k : k + size]) for k in range(max(1, len(w) - size + 1))} if w else set()
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= threshold * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in sets}


def test_near_duplicates(spark, odd, none):
    rows = []
    for g in range(12):
        base = prose(100 + g, 60 + 10 * g).split()
        for c in range(6):
            w = list(base)
            for k in range(c):
                w[(17 * k + 5 * c) % len(w)] = f"edit{g}{c}{k}"
            rows.append((100 * g + c, " ".join(w)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for threshold in (80, 85):
        found = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_dedup.near_duplicates(df, threshold).collect()}
        assert found == brute_components(rows, threshold)
    pairs = [(r["doc_id"], r["text"]) for r in odd.where("doc_id is not null").dropDuplicates(["doc_id"]).collect()]
    out = near_dedup.near_duplicates(odd, 85).collect()
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in out if r["doc_id"] is not None} == brute_components(pairs, 85)
    assert len(out) == odd.count() and all(r["kept"] for r in out if r["doc_id"] is None)
    assert near_dedup.near_duplicates(none, 85).count() == 0
    kept = near_dedup.drop_near_duplicates(odd)
    assert kept.columns == odd.columns and 1 not in {r["doc_id"] for r in kept.collect()}
    assert near_dedup.drop_near_duplicates(odd.withColumns({"_gone": F.lit(0), "rep": F.lit(1), "node": F.lit(2)})).count() == kept.count()


def test_crowded_regions(spark, monkeypatch):
    monkeypatch.setattr(near_dedup, "REGION", 8)
    base = prose(7, 200).split()
    rows = [(i, " ".join(base[:i] + [f"x{i}"] + base[i + 1 :])) for i in range(60)] + [(100 + i, " ".join(base[: 190 + i % 3])) for i in range(9)]
    found = {r["doc_id"]: r["component_id"] for r in near_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 85).collect()}
    assert found == {i: c for i, (_, c) in brute_components(rows, 85).items()}


def test_crowded_family_with_sparse_links(spark, monkeypatch):
    monkeypatch.setattr(near_dedup, "REGION", 32)
    monkeypatch.setattr(near_dedup, "DEPTHS", (2, 16))  # all that is crowded goes to the depth that loses most
    base, rng, rows = prose(8, 200).split(), np.random.default_rng(8), []
    for k in range(140):
        spots = rng.permutation(27)[:6] * 7 + 5
        first = [f"own{k}" if p in spots[:3] else w for p, w in enumerate(base)]
        rows += [(2 * k, " ".join(first)), (2 * k + 1, " ".join(f"more{k}" if p in spots[3:] else w for p, w in enumerate(first)))]
    expected = {i: c for i, (_, c) in brute_components(rows, 85).items()}
    assert len(set(expected.values())) > 100  # many small components in one crowd
    found = {r["doc_id"]: r["component_id"] for r in near_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 85).collect()}
    assert found == expected


@pytest.mark.parametrize("slice_", [3, 100_000])
def test_components(spark, monkeypatch, slice_):
    monkeypatch.setattr(components, "SLICE", slice_)
    links = [(k, k + 1) for k in range(30)] + [(50, 52), (52, 51), (60, 60)] + [(100, 101 + k) for k in range(40)] + [(140, 200)]
    found = components.components(spark.createDataFrame(links, "a long, b long").repartition(5))
    expected = {k: 0 for k in range(1, 31)} | {51: 50, 52: 50, 200: 100} | {101 + k: 100 for k in range(40)}
    assert {r["node"]: r["root"] for r in found.collect()} == expected
    assert components.components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_line_dedup(spark, odd, none):
    a, b, c = (prose(s, 60) for s in (21, 22, 23))
    short = "\n".join(f"item {k} of the list" for k in range(20))
    df = spark.createDataFrame([(1, f"{a}\n{b}"), (2, f"{c}\nunique words here\n{b}"), (3, f"all new {c} at all"), (4, f"start\n{short}\nend"), (5, f"{prose(24, 30)}\n{short}"), (6, f"{a}\n\n{b}\n{a}"), (7, "All rights reserved."), (8, "All rights reserved.")], "doc_id long, text string")
    out = {r["doc_id"]: (r["n_dropped"], r["text"]) for r in line_dedup.drop_repeated_lines(df).collect()}
    assert out[1] == (0, f"{a}\n{b}") and out[2] == (1, f"{c}\nunique words here") and out[3][0] == 0
    assert out[4][0] == 0 and out[5] == (20, prose(24, 30)) and out[6] == (3, "") and out[8][0] == 0
    kept = line_dedup.drop_repeated_lines(odd.withColumns({"p": F.lit(1), "dropped": F.lit(2), "_d_id": F.lit(3), "_maybe": F.lit(4), "f_doc": F.lit(5)}))
    assert kept.count() == odd.count() and set(odd.columns) < set(kept.columns)
    assert kept.where("doc_id = 6 and n_dropped > 0").count() == 0
    assert line_dedup.drop_repeated_lines(none).count() == 0


def smith_waterman(x, y):
    best, last = 0, [0] * (len(y) + 1)
    for a in x:
        row = [0]
        for j, b in enumerate(y, 1):
            row.append(max(0, last[j - 1] + (2 if a == b else -1), last[j] - 1, row[-1] - 1))
        best, last = max(best, *row), row
    return best


@settings(max_examples=80, deadline=None)
@given(st.lists(st.integers(0, 4), min_size=1, max_size=20), st.lists(st.integers(0, 4), min_size=1, max_size=25))
def test_alignment(x, y):
    assert decontamination.align(np.array(x), np.array(y))[0] == smith_waterman(x, y)


def test_decontamination(spark, odd, none):
    item = prose(31, 30)
    edited = item.split()
    edited[7], edited[19] = "other", "words"
    del edited[12]
    bench = spark.createDataFrame([(1, item), (2, prose(32, 25)), (3, None), (4, ""), (5, "two words")], "item_id long, text string")
    docs = spark.createDataFrame([(1, f"{prose(41, 300)} {item.upper()} {prose(42, 50)}"), (2, f"{prose(43, 90)} {' '.join(edited)} tail"), (3, prose(44, 400)), (4, " ".join(item.split()[:6])), (5, None)], "doc_id long, text string")
    out = {(r["doc_id"], r["item_id"]): r["score"] for r in decontamination.contaminated(docs, bench).collect()}
    assert set(out) == {(1, 1), (2, 1)} and out[1, 1] == 1 and 0.8 < out[2, 1] < 1
    assert {r["doc_id"] for r in decontamination.drop_contaminated(docs.withColumns({"_bad": F.lit(1), "item_id": F.lit(2)}), bench).collect()} == {3, 4, 5}
    assert decontamination.contaminated(odd, bench.where("false")).count() == 0 and decontamination.contaminated(none, bench).count() == 0
    copies = spark.createDataFrame([(i, f"{prose(i, 20)} {item}") for i in range(200)], "doc_id long, text string")
    assert decontamination.contaminated(copies, bench).where("item_id = 1").count() == 200


def test_lone_edited_copies(spark):
    item = prose(51, 40).split()
    paraphrase = [f"other{k}" if k % 6 == 5 else w for k, w in enumerate(item)]
    bench = spark.createDataFrame([(1, " ".join(item))], "item_id long, text string")
    part, whole = f"{prose(52, 60)} {' '.join(item[:22])} {prose(53, 60)}", f"{prose(54, 60)} {' '.join(item)}"
    edited = f"{prose(55, 60)} {' '.join(paraphrase)} {prose(56, 60)}"
    for texts in ([part], [edited], [part, edited, whole], [part] + [edited] * 9, [part] * 9 + [whole]):  # alone, and beside copies that keep other n-grams
        docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
        out = {r["doc_id"]: r["score"] for r in decontamination.contaminated(docs, bench).collect()}
        assert out == {k: pytest.approx(smith_waterman(item, t.split()) / 80) for k, t in enumerate(texts)}
        assert min(out.values()) >= decontamination.LEAST_SCORE


# ---- URLs, mixing -----------------------------------------------------------------------------------------------------


def test_urls(spark):
    urls = [None, "", "no scheme/en/", "http://A.Example.COM/en/7x?q=1#f", "https://x.com/en/1", "https://sub.example.net/de/81", "ftp://de.net/de/?a=b", "http://org/es/", "http://host#frag/en/", "http://example.com", "a://b://c/en/"] + [f"http://{'bad' if k % 2 else 'ok'}{k}.{'com' if k % 2 else 'net'}/{'en' if k % 2 else 'de'}/{k}" for k in range(60)]
    df = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    out = {r["page_id"]: r for r in url_filters.judge_urls(df, url_filters.RULES).collect()}
    assert [(out[k]["host"], out[k]["path"]) for k in (0, 1, 2, 3, 8, 9, 10)] == [("", ""), ("", ""), ("", ""), ("a.example.com", "/en/7x"), ("host", ""), ("example.com", ""), ("b:", "//c/en/")]
    assert [(out[k]["rule"], out[k]["verdict"]) for k in (3, 4, 5, 6, 7)] == [("example.com/en/7", "allow"), ("com/en/", "block"), ("example.net/de/8", "block"), ("net/de/", "allow"), ("org/es/", "block")]
    assert all(r["verdict"] in ("allow", "block") and (r["rule"] is None) == (r["score"] is not None) for r in out.values())
    assert url_filters.judge_urls(df.where("false"), url_filters.RULES).count() == 0
    rules = spark.createDataFrame(list(url_filters.RULES), "rule string, verdict string")
    pages = spark.createDataFrame([(k, r["host"], r["path"]) for k, r in out.items()], "page_id long, host string, path string")
    assert {r["page_id"]: r["rule"] for r in url_filters.join_rules(pages, rules).collect()} == {k: r["rule"] for k, r in out.items()}


def water_levels(sizes, weights, most):
    left, target, open_ = float(sum(sizes)), {}, {k for k, s in enumerate(sizes) if s}
    while open_:
        level = left / sum(weights[k] for k in open_)
        full = {k for k in open_ if level * weights[k] > most * sizes[k]}
        if not full:
            return [target.get(k, level * weights[k] if k in open_ else 0.0) for k in range(len(sizes))]
        for k in full:
            target[k] = float(most * sizes[k])
            left -= target[k]
        open_ -= full
    return [target.get(k, 0.0) for k in range(len(sizes))]


@pytest.mark.parametrize("counts", [(1, 200, 300, 5), (400, 1, 1), (50, 50, 50, 50, 50, 50)])
def test_mixing(spark, counts):
    rows = [(1000 * s + k, prose(k, 5 + k % 9), "en", None if s == len(counts) - 1 else f"s{s}", 0) for s, n in enumerate(counts) for k in range(n)]
    out = mixing.mix_sources(spark.createDataFrame(rows, DOCS)).collect()
    sizes = [sum(5 + k % 9 for k in range(n)) for n in counts]
    levels = water_levels(sizes, [(5, 2, 1)[s % 3] for s in range(len(counts))], 3)
    for s, n in enumerate(counts):
        mine = [r for r in out if r["doc_id"] // 1000 == s]
        assert len(mine) == n and all(r["target"] == pytest.approx(levels[s]) and r["source_size"] == sizes[s] and r["times"] <= 3 for r in mine)
        assert abs(sum(r["times"] * r["size"] for r in mine) - levels[s]) <= 13


def test_mixing_edges(odd, none):
    out = mixing.mix_sources(odd)
    assert out.count() == odd.count() and sorted(map(str, out.collect())) == sorted(map(str, mixing.mix_sources(odd.repartition(5)).collect()))
    copies = mixing.mixed_documents(odd)
    assert copies.columns == odd.columns and copies.count() == out.agg(F.sum("times")).first()[0]
    clash = odd.withColumns({"times": F.lit("x"), "copy": F.lit(1), "key": F.lit(2), "_own_0": F.lit(3), "size": F.lit(4)})
    assert mixing.mixed_documents(clash).columns == clash.columns and mixing.mixed_documents(clash).count() == copies.count()
    assert mixing.mix_sources(none).count() == 0 and mixing.mixed_documents(none).count() == 0


# ---- queries and pipeline ---------------------------------------------------------------------------------------------


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_registered_queries_run(spark, name):
    rows = QUERIES[name](spark, "/root/testdata/sf0.001").count()
    assert rows > 0 and set(ORACLES) <= set(QUERIES)


def test_pipeline(spark, odd, tmp_path):
    import corpus_pipeline

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, before = docs.columns, docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = corpus_pipeline.stored(stage(spark, docs, sf), name)
        assert docs.columns == columns
        if name != "mixing":
            assert 0 < docs.count() <= before
            before = docs.count()
    assert corpus_pipeline.STAGES[-1][1](spark, docs, sf).count() == docs.count()
    for _, stage in corpus_pipeline.STAGES:
        stage(spark, odd, sf).count()
        assert stage(spark, odd.where("false"), sf).count() == 0
