import hashlib
import random

import numpy as np
import pytest

from ruletune.llm import licences, repetition, token_counts, winnowing

SMALL = {"▁": -20_000, "▁a": -30_000, "a": -10_000, "b": -15_000, "ab": -22_000, "▁ab": -60_000, "aab": -29_000, "ba": -24_000}


def plain_cover(words, window):
    seen = {}
    for i in range(len(words) - window + 1):
        seen.setdefault(tuple(words[i : i + window]), []).append(i)
    return len({i + k for at in seen.values() if len(at) > 1 for i in at for k in range(window)})


def plain_maximal(words, least):
    found = {}
    for size in range(least, len(words)):
        for i in range(len(words) - size + 1):
            found.setdefault(tuple(words[i : i + size]), []).append(i)
    grows = lambda at, step: len({words[i + step] if 0 <= i + step < len(words) else (i,) for i in at}) == 1
    return {run: at for run, at in found.items() if len(at) > 1 and not grows(at, -1) and not grows(at, len(run))}


@pytest.mark.parametrize("seed", range(60))
def test_suffix_array_equals_brute_force(seed):
    rng = random.Random(seed)
    words = [rng.choice("abcdefgh"[: rng.randint(1, 8)]) for _ in range(rng.randint(0, 70))]
    if seed % 3 == 0 and words:
        words += words[: rng.randint(0, len(words))]
    found = repetition.measure(" ".join(words).encode())
    longest = max((k for k in range(1, len(words)) if len({tuple(words[i : i + k]) for i in range(len(words) - k + 1)}) < len(words) - k + 1), default=0)
    assert found[4:] == (plain_cover(words, 8), plain_cover(words, 4), longest)
    for least in (1, 2, 4):
        said = repetition.repeats(np.array([ord(w) for w in words], dtype=np.int64), least)
        assert {tuple(words[at[0] : at[0] + n]): at for n, at in said.listed()} == plain_maximal(words, least)


def test_base_measures():
    text = "One  #two\n\nOne  #two\nß*漢 |<\n \t\n \t\nOne  #two"
    n_words, chars, symbols, dup, *_ = repetition.measure(text.encode())
    assert (n_words, chars, symbols, dup) == (8, sum(len(w) for w in text.split()), 6, 2)
    assert repetition.measure(None) == (0,) * 7


def test_verdict_and_odd_rows(spark, odd_docs, no_docs):
    found = {r["doc_id"]: r for r in repetition.judge(odd_docs).collect()}
    assert found[9]["base_failed"] and found[9]["n_repeat_words"] == 30_000 and not found[9]["kept"] and found[9]["longest_repeat"] == 29_999
    assert found[1]["n_words"] == 0 and found[1]["base_failed"]
    assert repetition.judge(odd_docs).count() == odd_docs.count() and repetition.judge(no_docs).count() == 0
    prose = [f"w{i}" for i in range(1000)]
    short = [x for i in range(20) for x in ("as", "he", "said", "so", f"v{i}")]  # four-word repeats alone
    texts = [prose, prose + prose[:60], prose[:300] + prose[:40], prose[:100] + prose[:12], short, prose[:80] + short[:15]]
    rows = repetition.judge(spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(texts)], "doc_id long, text string")).orderBy("doc_id").collect()
    assert [r["kept"] for r in rows] == [True, False, False, False, False, True]
    assert not any(r["base_failed"] for r in rows), "the method's verdict decides where the base rule lets a document pass"
    assert [r["longest_repeat"] for r in rows] == [0, 60, 40, 12, 4, 4] and rows[4]["n_repeat_words"] == 0 and rows[4]["n_covered_words"] == 80


def test_verdict_decides_on_real_rows(spark, small):
    found = repetition.judge(spark.read.parquet(f"{small}/documents.parquet")).where("NOT base_failed")
    assert 0 < found.where("NOT kept").count() < 0.02 * found.count()


def plain_hits(doc, items, span=13):
    words, hit, found = winnowing.words_of(doc), set(), set()
    for item, text in items:
        said = winnowing.words_of(text)
        n = min(span, len(said))
        for i in range(len(said) - n + 1) if said else []:
            for p in range(len(words) - n + 1):
                if words[p : p + n] == said[i : i + n]:
                    hit.update(range(p, p + n))
                    found.add(item)
    return len(words), len(hit), sorted(map(str, found))


@pytest.mark.parametrize("seed,block", [(1, 1 << 20), (2, 1 << 20), (3, 200), (4, 90)])
def test_winnowing_equals_brute_force(spark, seed, block):
    rng = random.Random(seed)
    say = lambda n, k: " ".join(rng.choice("abcdefghijklmnop"[:k]) + rng.choice(["", ".", "É"]) for _ in range(n))
    items = [(i, say(rng.choice([1, 3, 12, 13, 14, 30, 60]), rng.choice([2, 16]))) for i in range(12)] + [(50, None), (51, " .. "), (5, say(20, 16))]
    docs = []
    for i in range(25):
        text = say(rng.randint(0, 80), rng.choice([2, 16]))
        for _ in range(rng.randint(0, 3)):
            piece = rng.choice(items)[1] or ""
            cut = piece.split()[rng.randint(0, 3) :]
            text += " " + " ".join(cut).upper() + " " + say(rng.randint(0, 10), 16)
        docs.append((i, text))
    docs += [(90, None), (91, ""), (0, docs[0][1])]
    found = winnowing.report(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"), block_bytes=block).collect()
    assert len(found) == len(docs)
    plain = [(i, (t or "").encode()) for i, t in items]
    for r in found:
        text = dict(docs)[r["doc_id"]]
        words, hit, ids = plain_hits((text or "").encode(), plain)
        assert (r["n_words"], r["n_hit"], r["n_items"]) == (words, hit, len(ids))
        assert r["items_sha256"] == hashlib.sha256(",".join(ids).encode()).hexdigest()
        assert r["contaminated"] == (hit > 0 and 20 * hit >= words)


def test_winnowing_odd_rows(spark, odd_docs, no_docs):
    bench = spark.createDataFrame([(1, "same words again and again"), (None, "one two")], "item_id long, text string")
    kept = winnowing.keep_uncontaminated(odd_docs, bench)
    assert kept.columns == odd_docs.columns
    ids = [r["doc_id"] for r in kept.collect()]
    assert 6 not in ids and 5 not in ids and 4 in ids and 9 in ids
    assert winnowing.report(no_docs, bench).count() == 0
    assert winnowing.report(odd_docs, bench.limit(0)).where("n_hit > 0 OR contaminated").count() == 0


def plain_tokens(word, vocabulary):
    word, best = token_counts.MARK + word, [(0, 0)]
    for i in range(1, len(word) + 1):
        size = len(word[i - 1].encode())
        options = [(best[i - 1][0] + size * vocabulary.byte_score, best[i - 1][1] - size)]
        options += [(best[j][0] + vocabulary.scores[word[j:i]], best[j][1] - 1) for j in range(i) if word[j:i] in vocabulary.scores]
        best.append(max(options))
    return -best[-1][1]


def test_trie_equals_plain_programming():
    vocabulary, rng = token_counts.Vocabulary(SMALL, -200_000), random.Random(5)
    words = ["".join(rng.choice("abcé") for _ in range(rng.randint(1, 12))) for _ in range(400)] + ["a" * 5000]
    trie = token_counts.Trie(vocabulary)
    expected = [plain_tokens(w, vocabulary) if len(w) < 100 else None for w in words]
    found = [trie.counts([[w]])[0] for w in words[:100]] + [n for n in trie.counts([[w] for w in words[100:]])]
    assert all(e is None or e == f for e, f in zip(expected, found, strict=True))
    shared = token_counts.Trie(vocabulary)
    shared.counts([["abab" + x for x in "abc"]])
    assert shared.computed == 1 + 4 + 3  # the mark, the shared prefix once, and three ends


def test_token_counts_of_public_vocabulary(spark, tiny, odd_docs, no_docs):
    vocabulary = token_counts.load()
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    rows = {r["doc_id"]: r for r in token_counts.count_tokens(docs, vocabulary).collect()}
    for r in docs.limit(5).collect():
        assert rows[r["doc_id"]]["n_tokens"] == sum(plain_tokens(w, vocabulary) for w in r["text"].split())
    found = {r["doc_id"]: r for r in token_counts.count_tokens(odd_docs, vocabulary).collect()}
    assert found[1]["n_tokens"] == found[3]["n_tokens"] == 0 and found[9]["n_pretokens"] == 30_000
    assert token_counts.count_tokens(no_docs, vocabulary).count() == 0


def test_licence_forms():
    mit = licences.LICENCES["MIT"]
    other = "The MIT text\n".replace("The MIT text\n", "") + "Copyright (c) 2001 Someone\nAll rights reserved.\n\n" + mit.replace("sublicense", "sub-licence").replace(" ", "\n  ").upper()
    assert licences.digest(other) == licences.digest(mit) != licences.digest(mit + " more")
    assert licences.digest(None) is licences.digest("  ...  ") is None


def test_notices_in_other_spellings(spark):
    docs = spark.createDataFrame([(1, "a\nLicenced under CC BY 4.0.\nb")], "doc_id long, text string")
    assert licences.scan(docs).first()["notices"] == "CC-BY-4.0"


def test_licence_scan(spark, odd_docs, no_docs):
    texts = [(1, licences.LICENCES["ISC"].lower()), (2, "Some prose.\nReleased under the  MIT Licence!\nMore."), (3, "Released under the MIT License. And more"), (4, None), (5, "Licensed under CC BY-NC 4.0.")]
    found = {r["doc_id"]: r for r in licences.scan(spark.createDataFrame(texts, "doc_id long, text string")).collect()}
    assert found[1]["licence"] == "ISC" and found[1]["notices"] == ""
    assert found[2]["licence"] is None and found[2]["notices"] == "MIT"
    assert found[3]["notices"] == "" and found[4]["digest"] is None
    assert found[5]["licence"] == "CC-BY-NC-4.0 (notice)" and found[5]["notices"] == "CC-BY-NC-4.0"
    assert licences.scan(odd_docs).count() == odd_docs.count() and licences.scan(no_docs).count() == 0
