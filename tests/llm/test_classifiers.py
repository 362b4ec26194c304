import math
import random
import zlib

import numpy as np
import pytest
import zstandard
from pyspark.sql import functions as F

from ruletune.llm import langid, site_quality, toxicity
from ruletune.llm.shared import held_out

LABELS = "doc_id long, quality int, toxic int"


def test_held_out_is_crc32(spark):
    rows = spark.range(200).select(F.col("id").alias("doc_id")).withColumn("h", held_out()).collect()
    assert all(r["h"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in rows)


def test_language_accuracy_and_mixtures(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    model = langid.train(docs)
    found = langid.identify(docs, model).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert sum(r["lang"] == r["lang_pred"] for r in found) >= 0.97 * len(found)
    assert all(0 <= r["score"] <= 1 for r in found)
    long = {r["lang"]: r["text"] for r in docs.where("n_chars > 3000 AND NOT text RLIKE '[#*$|]'").collect()}
    shares, _ = model.mixture(long["en"][:3000] + " " + long["fr"][:1500])
    assert set(shares) == {"en", "fr"} and shares["en"] == pytest.approx(0.67, abs=0.12)


def test_language_learns_from_training_rows_only(spark):
    rows = [(i, "aaa bbb aaa", "x") for i in range(30)] + [(i, "ccc ddd", "y") for i in range(30, 60)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    changed = docs.withColumn("lang", F.when(held_out(), F.lit("z")).otherwise(F.col("lang")))
    a, b = langid.train(docs), langid.train(changed)
    assert a.langs == b.langs == ("x", "y") and np.array_equal(a.logp, b.logp)


def test_language_odd_rows(spark, odd_docs, no_docs):
    found = langid.identify(odd_docs, langid.train(odd_docs)).collect()
    assert len(found) == odd_docs.count()
    by = {r["doc_id"]: r for r in found}
    assert all(by[i]["lang_pred"] == "und" and by[i]["score"] == 0 for i in (1, 2, 3, 8))
    assert langid.identify(no_docs, langid.train(no_docs)).count() == 0
    assert langid.LanguageModel((), np.zeros((1 << langid.BUCKET_BITS, 0))).predict("abc")[0] == "und"


def test_toxicity_accuracy(spark, small):
    docs, labels = spark.read.parquet(f"{small}/documents.parquet"), spark.read.parquet(f"{small}/labels.parquet")
    model = toxicity.train(docs, labels)
    assert toxicity.train(docs.repartition(5), labels) == model, "the sample does not depend on the order of tasks"
    found = toxicity.score(docs, model).join(labels, "doc_id").where("held_out").collect()
    assert sum(r["toxic"] == r["predicted"] for r in found) >= 0.93 * len(found)
    assert sum(r["predicted"] for r in found if not r["toxic"]) <= 0.02 * len(found)
    assert all((r["score"] >= 0.5) == (r["predicted"] == 1) and 0 <= r["score"] <= 1 for r in found)


def _toy_corpus(seed, n):
    rng = random.Random(seed)
    sound = lambda: "".join(rng.choice(["ra", "to", "mi", "lun", "ker", "so"]) for _ in range(rng.randint(1, 4)))
    rows = []
    for i in range(n):
        words = [sound() for _ in range(80)]
        for at in rng.sample(range(80), 8 * (i % 2)):
            words[at] = rng.choice(["dimwit", "blockhead"])
        rows.append((" ".join(words).encode(), i % 2))
    return rows


def test_scores_equal_direct_compression_of_each_window():
    model = toxicity.fit(_toy_corpus(1, 200), (900, 100))
    params = zstandard.ZstdCompressionParameters(compression_level=1, format=zstandard.FORMAT_ZSTD1_MAGICLESS, strategy=zstandard.STRATEGY_FAST, min_match=toxicity.MATCH, target_length=1, hash_log=17, window_log=20, write_content_size=0, write_dict_id=0, write_checksum=0)
    frame = b"{<[(/&%$"
    under = [zstandard.ZstdCompressor(dict_data=zstandard.ZstdCompressionDict(frame + c + frame, dict_type=zstandard.DICT_TYPE_RAWCONTENT), compression_params=params) for c in (model.ordinary, model.ordinary + model.toxic)]
    texts = [t for t, _ in _toy_corpus(2, 60)] + [b"", None, b"dimwit", ("ÄÖ, " * 90 + "x" * 300).encode()]
    for (score, speaking, total), text in zip(model.reader()(texts), texts, strict=True):
        words = (text or b"").lower().replace(b",", b" ").split()
        units = []
        for w in words:  # a run of more than 64 bytes, its blank before it included, is several words
            whole = b" " + w
            units += [whole[i : i + 64] for i in range(0, len(whole), 64)] if len(whole) > 64 else [whole]
        parts = []
        for i in range(0, max(1, len(units) - toxicity.WIDTH + toxicity.STEP), toxicity.STEP) if units else ():
            end = min(i + toxicity.WIDTH, len(units))
            parts.append(b"".join(units[i:end]) + (units[end][:1] if end < len(units) else b" "))
        saved = {p: len(under[0].compress(frame + p)) - len(under[1].compress(frame + p)) for p in parts}
        loud = [min(d, 7) for d in saved.values() if d >= 3]
        assert (speaking, total) == (len(loud), len(parts))
        evidence = sum(model.weights[d - 3] for d in loud) + model.silent * (total - len(loud))
        assert score == pytest.approx(1 / (1 + math.exp(min(40, max(-40, model.cut - evidence)))))
    judged = [s >= 0.5 for s, _, _ in model.reader()([t for t, _ in _toy_corpus(3, 60)])]
    assert judged == [i % 2 == 1 for i in range(60)]
    assert all(s < 0.5 for s, _, _ in model.reader()([None, b"", b"...", b"rato lunker"]))


def test_both_dictionaries_are_trained_on_text():
    model = toxicity.fit(_toy_corpus(1, 200), (900, 100))
    assert b"dimwit" in model.toxic and b"blockhead" in model.toxic and b"dimwit" not in model.ordinary
    assert len(model.ordinary) > 1000 and b"lunker" in model.ordinary
    assert not toxicity.fit([(t, 0) for t, _ in _toy_corpus(1, 50)], (50, 0)).toxic and not toxicity.fit([], (0, 0)).toxic
    rng = random.Random(4)
    shuffled = [(t, rng.randint(0, 1)) for t, _ in _toy_corpus(1, 100)]
    assert all(s < 0.5 for s, _, _ in toxicity.fit(shuffled, (900, 100)).reader()([b"", b"rato"]))


def test_every_byte_lies_in_a_window():
    for text in ("é".encode() * 500 + b" end", b"one", b"a b c d e f g h i j k", b"x" * 64 + b" y"):
        said = toxicity.plain(text)
        spans = toxicity.windows(said)
        assert set(range(len(said))) == {i for a, n in spans.tolist() for i in range(a, a + n)}
        assert spans[:, 1].max() <= toxicity.WIDTH * (toxicity.LONGEST + 1) + 1
    assert len(toxicity.windows(toxicity.plain(b"12 !!"))) == 0


def test_long_texts_go_through_in_slabs(monkeypatch):
    model = toxicity.fit(_toy_corpus(1, 200), (900, 100))
    text = b" ".join(t for t, _ in _toy_corpus(5, 40))
    whole = model.reader()([text])
    monkeypatch.setattr(toxicity, "SLAB", 7)
    assert model.reader()([text]) == whole


def test_toxicity_odd_rows(spark, odd_docs, no_docs):
    none = spark.createDataFrame([], LABELS)
    some = spark.createDataFrame([(6, 1, 1), (9, 0, 0), (None, 1, 1), (4, None, None), (6, 1, 1)], LABELS)
    for labels in (none, some):
        model = toxicity.train(odd_docs, labels)
        found = toxicity.score(odd_docs, model).collect()
        assert len(found) == odd_docs.count() and all(0 <= r["score"] <= 1 for r in found)
        kept = toxicity.keep_ordinary(odd_docs, model)
        assert kept.columns == odd_docs.columns and kept.count() == odd_docs.count()
    assert toxicity.score(no_docs, toxicity.train(no_docs, none)).count() == 0


def test_quality_shrinks_sparse_sites(spark):
    rows = [(i, False, "good", "p", 0.9) for i in range(100)] + [(i, False, "bad", "p", 0.1) for i in range(100, 200)] + [(200, False, "new", "p", 0.05), (201, False, None, None, 0.5)]
    frame = spark.createDataFrame(rows, "doc_id long, held_out boolean, host string, path string, doc_score double")
    found = {r["doc_id"]: r for r in site_quality.shrink(frame).collect()}
    mean = sum(r[4] for r in rows) / len(rows)
    assert len(found) == len(rows)
    assert found[0]["host_post"] > 0.85 and found[150]["host_post"] < 0.15
    assert 0.05 < found[200]["host_post"] < mean  # one document moves its host only part of the way
    assert found[0]["score"] > 0.9 > found[201]["score"]


def test_quality_accuracy_and_odd_rows(spark, small, odd_docs, no_docs):
    docs, labels = spark.read.parquet(f"{small}/documents.parquet"), spark.read.parquet(f"{small}/labels.parquet")
    found = site_quality.classify(docs, labels).join(labels, "doc_id").where("held_out").collect()
    assert sum((r["quality"] == 1) == r["kept"] for r in found) >= 0.95 * len(found)
    none = spark.createDataFrame([], LABELS)
    assert site_quality.classify(odd_docs, none).count() == odd_docs.count()
    assert site_quality.classify(no_docs, none).count() == 0


def test_url_parts(spark):
    host, path = site_quality.url_parts(F.col("u"))
    rows = spark.createDataFrame([("http://www.Site.org/a/b?c",), ("https://m.x.com",), (None,), ("junk",)], "u string").select(host.alias("h"), path.alias("p")).collect()
    assert [(r["h"], r["p"]) for r in rows] == [("site.org", "a"), ("x.com", ""), (None, None), (None, "")]
