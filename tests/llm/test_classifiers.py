import zlib

import numpy as np
import pytest
import zstandard
from pyspark.sql import functions as F

from braidstream.llm import cross_parse, dictionary_toxicity, quality_qda
from braidstream.llm.catalog import QUERIES
from braidstream.llm.labelled import sample


def labels_frame(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, quality int, toxic int")


def auc(score, label):
    score, label = np.array(score), np.array(label)
    order = score.argsort().argsort()
    pos, neg = (label == 1).sum(), (label == 0).sum()
    return (order[label == 1].sum() - pos * (pos - 1) / 2) / (pos * neg)


def test_automaton_equals_longest_match():
    """The completed table parses like a search for the longest match in the learned text."""
    text = "banana bandana ananas"
    parser = cross_parse.Parser({"x": text})
    folded = "".join(chr(c) if c else " " for c in cross_parse.folded(text))

    def phrases(s):
        n = i = 0
        while i < len(s):
            k = 1
            while i + k <= len(s) and s[i : i + k] in folded:
                k += 1
            i += max(1, k - 1)
            n += 1
        return n

    for probe in ("banana", "ananab", "zebra", "dan dan", "a", "bandanas nab"):
        counts, _ = parser.phrases([probe])
        assert counts[0, 0] == phrases(probe)


def test_language_of_odd_texts(spark, docs, odd):
    texts = (("en", "the words of this are english " * 30), ("fr", "les mots de ceci sont le français " * 30))
    rows = {r["doc_id"]: r for r in cross_parse.identify(docs([*odd, "this are words", "mots sont les"]), texts).collect()}
    assert len(rows) == len(odd) + 2
    assert [rows[i]["lang_pred"] for i in range(3)] == ["und"] * 3
    assert rows[len(odd)]["lang_pred"] == "en" and rows[len(odd) + 1]["lang_pred"] == "fr"
    assert all(0 <= r["score"] <= 1 for r in rows.values())
    assert rows[2]["held_out"] == (zlib.crc32(b"2") % 4 == 2)
    assert cross_parse.identify(docs([]), texts).count() == 0
    assert cross_parse.identify(docs(["text"]), ()).first()["lang_pred"] == "und"


def test_language_of_long_text_is_of_all_of_it():
    """Blocks: a text that turns English after its first block is English."""
    parser = cross_parse.Parser({"en": "the words of this are english " * 20, "fr": "les mots de ceci sont le français " * 20})
    text = "les mots de ceci " * 70 + "the words of this are " * 400
    assert parser.predict([text])[0] == ["en"]


def test_languages_held_out(spark):
    d = "/root/testdata/sf0.01"
    truth = {r["doc_id"]: r["lang"] for r in spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "lang").collect()}
    rows = [r for r in QUERIES["op2_cross_parse"](spark, d).collect() if r["held_out"]]
    assert np.mean([truth[r["doc_id"]] == r["lang_pred"] for r in rows]) > 0.97


def test_language_never_learns_from_the_held_fold(spark, docs):
    held = [i for i in range(60) if zlib.crc32(str(i).encode()) % 4 == 2]
    langs = ["zz" if i in held else "en" for i in range(60)]
    texts = cross_parse.train(docs(["some words here"] * 60, langs=langs))
    assert dict(texts).keys() == {"en"}


def test_language_of_long_or_null_texts_is_learned(spark, docs):
    """Long texts give pieces, null ones do not count, and all drawn documents share the characters."""
    free = [i for i in range(400) if zlib.crc32(str(i).encode()) % 4 != 2]
    long = ["langer wortlaut " * 2000, "anderer inhalt " * 2000]
    frame = docs([*long, *[None] * 300], ids=free[:302] if len(free) >= 302 else [*free, *range(1000, 1302 - len(free))], langs=["de"] * 302)
    learned = dict(cross_parse.train(frame))["de"]
    assert "langer wortlaut" in learned and "anderer inhalt" in learned and len(learned) <= cross_parse.SAMPLE_CHARS + 2


def test_quality_held_out(spark):
    d = "/root/testdata/sf0.01"
    truth = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{d}/labels.parquet").collect()}
    rows = [r for r in QUERIES["op4_quality_qda"](spark, d).collect() if r["held_out"] and r["doc_id"] in truth]
    assert auc([r["score"] for r in rows], [truth[r["doc_id"]] for r in rows]) > 0.95
    assert all(r["predicted"] == (r["score"] >= 0.7) for r in rows)


def test_quality_edge_cases(spark, docs, odd):
    frame = docs(odd)
    assert quality_qda.train(frame, labels_frame(spark, [])) == 0.5
    assert quality_qda.train(frame, labels_frame(spark, [(3, 1, 0), (4, 1, 0), (5, None, None), (None, 0, 0)])) == 1.0
    model = quality_qda.fit(np.random.default_rng(0).normal(size=(50, quality_qda.WIDTH)), np.arange(50) % 2)
    rows = quality_qda.score(frame, model).collect()
    assert len(rows) == len(odd) and all(0 <= r["score"] <= 1 for r in rows)
    assert rows[8]["score"] == rows[9]["score"]
    assert quality_qda.score(docs([]), model).count() == 0
    assert quality_qda.keep_good(frame, 1.0).count() == len(odd) and quality_qda.keep_good(frame, 0.0).count() == 0


def test_quality_is_the_same_on_a_capped_sample():
    """A sample with an equal number of either class, weighted back, predicts like all rows at 6 to 1."""
    rng = np.random.default_rng(2)
    x = np.r_[rng.normal(0, 1, (2000, 3)), rng.normal(1, 1, (12000, 3))]
    y = np.repeat([0, 1], [2000, 12000])
    whole = quality_qda.fit(x, y).score(x)
    some = np.r_[np.arange(2000), 2000 + rng.permutation(12000)[:2000]]
    capped = quality_qda.fit(x[some], y[some], np.where(y[some] == 1, 6.0, 1.0)).score(x)
    assert np.abs(whole - capped).mean() < 0.02
    assert np.mean((whole >= quality_qda.GOOD_FROM) == (capped >= quality_qda.GOOD_FROM)) > 0.98


def test_discriminant_equals_densities():
    """The cached factors give the same as the densities written out."""
    rng = np.random.default_rng(1)
    x = np.r_[rng.normal(0, 1, (80, 3)), rng.normal(2, 2, (80, 3))]
    y = np.repeat([0, 1], 80)
    model = quality_qda.fit(x, y)
    covariances = [np.linalg.inv(r) @ np.linalg.inv(r).T for r in model.roots]
    z = x / model.scale
    logs = [-0.5 * (np.einsum("ij,jk,ik->i", z - m, np.linalg.inv(c), z - m) + np.linalg.slogdet(c)[1]) for m, c in zip(model.means, covariances)]
    assert np.allclose(model.difference(x), logs[1] - logs[0], atol=1e-5)


def test_toxicity_held_out(spark):
    d = "/root/testdata/sf0.01"
    truth = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{d}/labels.parquet").collect()}
    rows = [r for r in QUERIES["op5_dictionary_toxicity"](spark, d).collect() if r["doc_id"] in truth]
    clean = [r for r in rows if truth[r["doc_id"]] == 0]
    assert np.mean([r["predicted"] for r in clean]) < 0.01
    assert np.mean([r["predicted"] for r in rows if truth[r["doc_id"]] == 1]) > 0.6


def toxic_sample():
    bad, good = ["you awfulword there", "such an awfulword you", "the awfulword is"], ["you there are such", "such an apple you", "the tree is awfully nice"]
    texts = [f"{p} {b} number {i}" for i in range(20) for p, b in zip(("one", "two", "red"), bad)] + [f"{p} {g} number {i}" for i in range(20) for p, g in zip(("one", "two", "red"), good)]
    return texts, [1] * 60 + [0] * 60


def test_toxicity_small_model(spark, docs, odd):
    texts, labels = toxic_sample()
    model = dictionary_toxicity.fit(texts, labels)
    assert dictionary_toxicity.toxicity("what an AwfulWord!", model) >= 0.5
    assert dictionary_toxicity.toxicity("what a nice tree", model) < 0.5
    assert dictionary_toxicity.toxicity("tree " * 20_000 + "awfulword", model) >= 0.5
    rows = dictionary_toxicity.score(docs(odd), model).collect()
    assert len(rows) == len(odd) and all(0 <= r["score"] < 0.5 for r in rows)
    assert dictionary_toxicity.score(docs([]), model).count() == 0
    assert dictionary_toxicity.fit([], []) is None and dictionary_toxicity.toxicity("x", None) == 0.0


def test_rare_kinds_of_toxic_text_are_kept():
    """A kind of toxic text that is a twelfth of another is learned, too."""
    some = ["red", "old", "new", "tall", "small", "warm", "cold"]
    bad = [f"{some[i % 7]} awfulword {some[i % 5]} house" for i in range(120)] + [f"{some[i % 7]} grausling {some[i % 3]} haus" for i in range(10)]
    good = [f"{some[i % 7]} garden {some[i % 5]} house" for i in range(120)] + [f"{some[i % 7]} garten {some[i % 3]} haus" for i in range(120)]
    model = dictionary_toxicity.fit(bad + good, [1] * len(bad) + [0] * len(good))
    assert dictionary_toxicity.toxicity("such an awfulword here", model) >= 0.5
    assert dictionary_toxicity.toxicity("ein grausling hier", model) >= 0.5
    assert dictionary_toxicity.toxicity("ein garten hier", model) < 0.5


def test_toxicity_held_out_by_language(spark):
    d = "/root/testdata/sf0.1"
    truth = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{d}/labels.parquet").collect()}
    langs = {r["doc_id"]: r["lang"] for r in spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "lang").collect()}
    rows = [r for r in QUERIES["op5_dictionary_toxicity"](spark, d).collect() if r["held_out"] and r["doc_id"] in truth]
    assert np.mean([r["predicted"] for r in rows if truth[r["doc_id"]] == 0]) < 0.03
    for lang in ("en", "de", "fr", "es"):
        assert np.mean([r["predicted"] for r in rows if truth[r["doc_id"]] == 1 and langs[r["doc_id"]] == lang]) > 0.6, lang


def test_threshold_has_the_best_f1():
    cut = dictionary_toxicity.best_threshold([1.0, 2.0, 3.0, 4.0], [0, 0, 1, 1], [1, 1, 1, 1])
    assert 2 < cut < 3


def test_samples_are_bounded_and_weighted(spark, docs):
    frame = docs(["text"] * 500)
    labels = labels_frame(spark, [(i, i % 2, 0) for i in range(500)] + [(1, 1, 0), (None, 1, 1)])
    rows = sample(frame, labels, "quality", 50, F.lit(True)).toArrow()
    assert 20 <= rows.num_rows <= 200
    assert rows["weight"].to_pylist()[0] == pytest.approx(5, rel=0.05)
    assert len(set(rows["doc_id"].to_pylist())) == rows.num_rows


def plain_toxicity(text, model):
    """The score without tables: every window of every word compressed by fresh compressors."""
    import re

    t = dictionary_toxicity
    if model is None:
        return 0.0
    parameters = [zstandard.ZstdCompressionParameters.from_level(t.LEVEL, source_size=64, dict_size=len(d), strategy=zstandard.STRATEGY_LAZY, min_match=4, search_log=5, write_checksum=0, write_content_size=0, write_dict_id=0) for d in (model.ordinary, model.toxic + model.ordinary)]
    dictionaries = [zstandard.ZstdCompressionDict(d, dict_type=zstandard.DICT_TYPE_RAWCONTENT) for d in (model.ordinary, model.toxic + model.ordinary)]
    for d, p in zip(dictionaries, parameters):
        d.precompute_compress(compression_params=p)
    ordinary, toxic = (zstandard.ZstdCompressor(dict_data=d, compression_params=p).compress for d, p in zip(dictionaries, parameters))
    margins = []
    for word in re.findall(r"[^\W\d_]{1,64}", (text or "").lower()):
        best = t.NOTHING
        if len(toxic(f" {word[:4]}".encode() + model.ordinary[-16 - t.TAILS[0] : -16])) > model.least[0]:
            margins.append(best)
            continue
        for unit in [f"{word} ", *(f"{word[:k]}*" for k in range(4, 11) if k <= len(word))]:
            sizes = [(len(ordinary(w)), len(toxic(w))) for w in (f" {unit}".encode() + model.ordinary[-16 - n : -16] for n in t.TAILS)]
            if sizes[0][1] <= model.least[0]:
                best = max(best, sum(o - x - 2 * max(0, x - full) for (o, x), full in zip(sizes, model.least)) / len(sizes))
        margins.append(best)
    over = max(margins, default=t.NOTHING) - model.threshold
    return 1 / (1 + np.exp(-np.clip(over + np.log(max(sum(m >= model.threshold for m in margins), 1)), -30, 30)))


def test_toxicity_query_equals_brute_force(spark, small):
    docs, labels = (spark.read.parquet(f"{small}/{t}.parquet") for t in ("documents", "labels"))
    model = dictionary_toxicity.train(docs, labels) or dictionary_toxicity.fit(*toxic_sample())
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    got = {r["doc_id"]: r for r in dictionary_toxicity.score(docs, model).collect()}
    assert got.keys() == texts.keys()
    for i, text in texts.items():
        assert got[i]["score"] == pytest.approx(plain_toxicity(text, model), abs=1e-12)
        assert got[i]["held_out"] == (zlib.crc32(str(i).encode()) % 5 == 0) and got[i]["predicted"] == (got[i]["score"] >= 0.5)
    same = {r["doc_id"]: r["score"] for r in QUERIES["op5_dictionary_toxicity"](spark, small).collect()}
    assert same.keys() == texts.keys() and all(0 <= s <= 1 for s in same.values())


def test_language_query_equals_brute_force(spark, small):
    """Phrase counts of the query's documents by searching the learned texts, block by block."""
    docs = spark.read.parquet(f"{small}/documents.parquet")
    learned = cross_parse.train(docs)
    held = {lang: "".join(chr(c) if c else " " for c in cross_parse.folded(text)) for lang, text in learned}
    letters = set("".join(held.values()))

    def phrases(s, text):
        n = at = 0
        while at < len(s):
            k = 1
            while at + k <= len(s) and s[at : at + k] in text:
                k += 1
            at += max(1, k - 1)
            n += 1
        return n

    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    got = {r["doc_id"]: r for r in QUERIES["op2_cross_parse"](spark, small).collect()}
    assert got.keys() == texts.keys()
    for i in sorted(texts, key=lambda i: len(texts[i] or ""))[:60]:
        s = "".join(chr(c) if not c or chr(c) in letters else "\x01" for c in cross_parse.folded(texts[i] or "")).replace("\x00", " ")
        blocks = [s[b : b + cross_parse.BLOCK] for b in range(0, len(s), cross_parse.BLOCK)]
        if not any(map(str.isalpha, texts[i] or "")):
            assert got[i]["lang_pred"] == "und" and got[i]["score"] == 0
            continue
        rates = sorted((sum(phrases(b, text) for b in blocks) / len(s), lang) for lang, text in held.items())
        assert got[i]["lang_pred"] == rates[0][1]
        assert got[i]["score"] == pytest.approx(min(1, max(0, 1 - rates[0][0] / rates[1][0])))


def test_quality_query_equals_brute_force(spark, small):
    """Scores of the query from the densities written out, on statistics recomputed here."""
    docs, labels = (spark.read.parquet(f"{small}/{t}.parquet") for t in ("documents", "labels"))
    model = quality_qda.train(docs, labels)
    got = {r["doc_id"]: r for r in quality_qda.score(docs, model).collect()}
    same = {r["doc_id"]: r["score"] for r in QUERIES["op4_quality_qda"](spark, small).collect()}
    covariances = [np.linalg.inv(r) @ np.linalg.inv(r).T for r in model.roots]
    for row in docs.collect():
        z = np.array(quality_qda.describe(row["text"])) / model.scale
        logs = [-0.5 * ((z - m) @ np.linalg.inv(c) @ (z - m) + np.linalg.slogdet(c)[1]) for m, c in zip(model.means, covariances)]
        d = np.sign(logs[1] - logs[0]) * np.log1p(abs(logs[1] - logs[0]))
        want = 1 / (1 + np.exp(-np.clip(model.curve[0] * d + model.curve[1], -30, 30)))
        assert got[row["doc_id"]]["score"] == pytest.approx(want, abs=1e-6) == same[row["doc_id"]]
        assert got[row["doc_id"]]["held_out"] == (zlib.crc32(str(row["doc_id"]).encode()) % 4 == 2)
