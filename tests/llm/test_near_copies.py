import random
from collections import Counter

import xxhash
from pyspark.sql import functions as F

from ruletune.llm import copies, simhash
from ruletune.operators import clusters


def plain_fingerprint(text):
    words = [w for w in (text or "").translate({i: i + 32 for i in range(65, 91)}).replace("\t", " ").replace("\n", " ").split(" ") if w]
    shingles = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or ([" ".join(words)] if words else [])
    hashes = [xxhash.xxh64_intdigest(s.encode(), seed=42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes)) if hashes else 0


def plain_components(nodes, near):
    label = {n: n for n in nodes}

    def root(n):
        while label[n] != n:
            n = label[n]
        return n

    for i, a in enumerate(nodes):
        for b in nodes[i + 1 :]:
            if near(a, b):
                x, y = sorted((root(a), root(b)))
                label[y] = x
    return {n: root(n) for n in nodes}


def test_fingerprints_and_spark_hash_agree(spark):
    texts = ["Ab cD  ef gh", "x", "", None, "a b", "É ä b c d", "a b c " * 50]
    assert [simhash.fingerprint(t.encode() if t is not None else None) for t in texts] == [plain_fingerprint(t) for t in texts]
    assert spark.sql("SELECT xxhash64('ab cd ef') AS h").first()["h"] % 2**64 == xxhash.xxh64_intdigest(b"ab cd ef", seed=42)


def test_long_texts_go_through_in_blocks():
    text = " ".join(str(i % 977) for i in range(900_000)).encode()
    w = text.split()
    whole = [xxhash.xxh64_intdigest(b" ".join(x), seed=42) for x in zip(w, w[1:], w[2:])]
    counts = [sum(h >> b & 1 for h in whole) for b in (0, 17, 63)]
    found = simhash.fingerprint(text)
    assert [found >> b & 1 for b in (0, 17, 63)] == [int(2 * c > len(whole)) for c in counts]


def test_links_equal_brute_force(spark):
    rng = random.Random(3)
    base = [rng.getrandbits(64) for _ in range(12)]
    prints = set(base)
    for b in base:
        for _ in range(14):
            x = b
            for bit in rng.sample(range(64), rng.randint(1, 5)):
                x ^= 1 << bit
            prints.add(x)
    signed = [p - 2**64 if p >= 2**63 else p for p in prints]
    found = {(r["a"], r["b"]) for r in simhash.hamming_links(spark.createDataFrame([(s,) for s in signed], "fp long")).collect()}
    expected = {(a, b) for a in signed for b in signed if a < b and bin((a ^ b) & (2**64 - 1)).count("1") <= 3}
    assert found == expected and len(expected) > 100


def test_query_equals_brute_force(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    rows = {r["doc_id"]: r for r in simhash.near_duplicates(docs).collect()}
    prints = {r["doc_id"]: plain_fingerprint(r["text"]) for r in docs.collect()}
    assert {i: int(r["fingerprint"], 16) for i, r in rows.items()} == prints
    ids = sorted(prints)
    label = plain_components(ids, lambda a, b: bin(prints[a] ^ prints[b]).count("1") <= 3)
    assert {i: r["component_id"] for i, r in rows.items()} == label


def test_chain_of_components(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(200)] + [(1000, 1001)], "a long, b long")
    label = {r["node"]: r["label"] for r in simhash.components(links).collect()}
    assert set(label.values()) == {0, 1000} and len(label) == 203


def test_few_links_are_contracted_without_rounds_of_shuffles(spark, monkeypatch):
    rng, steps, settled = random.Random(3), [], clusters.settled
    monkeypatch.setattr(clusters, "settled", lambda df: steps.append(1) or settled(df))
    for n in (0, 60):
        pairs = sorted({tuple(sorted(rng.sample(range(-50, 50), 2))) for _ in range(n)})
        links = spark.createDataFrame(pairs, "a long, b long")
        few = sorted(map(tuple, clusters.components(links).collect()))
        assert len(steps) == 1
        assert few == sorted(map(tuple, clusters.components(links, local=-1).collect())) and len(steps) > 2
        assert dict(few) == {k: v for k, v in plain_components(range(-50, 50), lambda a, b: (a, b) in pairs).items() if any(k in p for p in pairs)}
        steps.clear()


def test_odd_rows(spark, odd_docs, no_docs):
    rows = simhash.near_duplicates(odd_docs).collect()
    assert len(rows) == odd_docs.count()
    zero = [r for r in rows if r["fingerprint"] == "0" * 16]
    assert {r["doc_id"] for r in zero} == {1, 2, 3, None} and {r["component_id"] for r in zero} == {1}
    kept = simhash.keep_one(odd_docs)
    assert kept.columns == odd_docs.columns
    ids = Counter(r["doc_id"] for r in kept.collect())
    assert ids[6] == 1 and ids[1] == 1 and ids[2] == 0 and ids[None] == 1
    assert simhash.near_duplicates(no_docs).count() == 0 and simhash.keep_one(no_docs).count() == 0


def test_keep_one_keeps_each_component_once(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    kept = {r["doc_id"] for r in simhash.keep_one(docs).collect()}
    assert kept == {r["c"] for r in simhash.near_duplicates(docs).select(F.col("component_id").alias("c")).distinct().collect()}


def test_rows_that_share_an_id_are_told_apart(spark):
    rows = [(5, "alpha beta gamma delta"), (5, "quite another text of words"), (3, "alpha beta gamma delta"), (None, "third text with no id at all"), (None, "third text with no id at all"), (None, "alpha beta gamma delta")]
    kept = sorted(map(str, [tuple(r) for r in simhash.keep_one(spark.createDataFrame(rows, "doc_id long, text string")).collect()]))
    assert kept == sorted(map(str, [rows[1], rows[2], rows[3]]))


def test_kept_copies_equal_brute_force(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet").select("doc_id", "text")
    rng, rows = random.Random(5), [(r["doc_id"], r["text"]) for r in docs.collect()]
    for i, n in enumerate((3, 6, 30, 60, 60, 120, 250)):
        words = [f"w{rng.randrange(900)}" for _ in range(n)]
        for j, edits in enumerate((0, 0, 1, 1, 1, 2, 2, 3, 4)):
            now = list(words)
            for _ in range(edits):
                now[rng.randrange(n)] = f"x{rng.randrange(9)}"
            rows.append((10_000 + 100 * i + j, " ".join(now)))
    sets = {}
    for i, text in rows:
        w = text.encode().lower().split()
        sets[i] = {b" ".join(w[j : j + 5]) for j in range(max(1, len(w) - 4))}
    alike = lambda a, b: 10 * len(sets[a] & sets[b]) >= 8 * len(sets[a] | sets[b])
    expected = set(plain_components(sorted(sets), alike).values())
    found = [r["doc_id"] for r in copies.keep_one(spark.createDataFrame(rows, docs.schema)).collect()]
    assert set(found) == expected and len(found) == len(expected) < len(rows) - 20
    by_bits = {r["doc_id"] for r in simhash.keep_one(spark.createDataFrame(rows, docs.schema)).collect()}
    assert by_bits - expected, "copies that fingerprints leave apart"


def test_kept_copies_on_odd_rows(spark, odd_docs, no_docs):
    kept = copies.keep_one(odd_docs)
    assert kept.columns == odd_docs.columns
    ids = Counter(r["doc_id"] for r in kept.collect())
    assert ids[6] == 1 and ids[1] == 1 and ids[2] == 0 and ids[None] == 1 and copies.keep_one(no_docs).count() == 0


def test_near_copies_come_through_fingerprints(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    rows = copies.prints(docs)
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    found = {r["doc_id"]: r for r in rows.collect()}
    assert all(r["sim"] % 2**64 == simhash.fingerprint((texts[i] or "").encode(), 5) for i, r in found.items())
    sims = {}
    for r in found.values():
        sims.setdefault(r["sim"] % 2**64, set()).add(r["fp"])
    near = lambda a, b: bin(a ^ b).count("1") <= 3
    chief = {s: min(f) for s, f in sims.items()}
    expected = {tuple(sorted(p)) for s, f in sims.items() for p in [(chief[s], x) for x in f] if p[0] != p[1]}
    expected |= {tuple(sorted((chief[a], chief[b]))) for a in sims for b in sims if a < b and near(a, b) and chief[a] != chief[b]}
    assert {(r["a"], r["b"]) for r in copies.print_pairs(rows).collect()} == expected
