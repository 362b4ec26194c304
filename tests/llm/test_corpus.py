import hashlib
import math
from collections import Counter

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from ruletune.llm import mixing, sharding
from ruletune.llm.shared import shared_folder


def plain_targets(sizes, weights=(5, 2, 1), share=1.5):
    names = sorted((s for s in sizes if s is not None)) + ([None] if None in sizes else [])
    w = {n: weights[i % len(weights)] for i, n in enumerate(names)}
    left, full, out = share * sum(sizes.values()), set(), {}
    while True:
        free = [n for n in names if n not in full]
        out = {n: 2.0 * sizes[n] if n in full else left_of(left, full, sizes) * w[n] / sum(w[x] for x in free) for n in names} if free else {n: 2.0 * sizes[n] for n in names}
        over = [n for n in free if out[n] > 2 * sizes[n] + 1e-9]
        if not over:
            return out
        full.update(over)


def left_of(total, full, sizes):
    return total - sum(2.0 * sizes[n] for n in full)


def test_targets_equal_step_by_step_sharing(spark):
    for sizes in ({"a": 100, "b": 10, "c": 50, None: 7}, {"z": 5}, {f"s{i}": (i * 37) % 91 + 1 for i in range(23)}, {"a": 0, "b": 40}):
        frame = spark.createDataFrame(list(sizes.items()), "source string, size long")
        found = {r["source"]: r["target"] for r in mixing.source_targets(frame).collect()}
        expected = plain_targets(sizes)
        assert found == pytest.approx(expected)
        assert sum(found.values()) == pytest.approx(1.5 * sum(sizes.values()))


def test_plan_and_mix_agree(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    plan = mixing.plan(docs).collect()
    again = {r["doc_id"]: r["taken"] for r in mixing.plan(docs.repartition(7)).collect()}
    assert {r["doc_id"]: r["taken"] for r in plan} == again
    copies = Counter(r["doc_id"] for r in mixing.mix(docs).collect())
    assert copies == Counter({r["doc_id"]: r["copies"] for r in plan if r["copies"]})
    assert all(0 <= r["taken"] <= 2 * r["size"] for r in plan)
    for source in {r["source"] for r in plan}:
        own = [r for r in plan if r["source"] == source]
        rate = own[0]["target"] / max(1, own[0]["source_size"])
        spread = math.sqrt((rate % 1) * (1 - rate % 1) * sum(r["size"] ** 2 for r in own))
        assert abs(sum(r["taken"] for r in own) - own[0]["target"]) <= 4 * spread + 1e-6  # four standard deviations of the sum of draws
    assert sum(r["taken"] for r in plan) == pytest.approx(1.5 * sum(r["size"] for r in plan), rel=0.08)


def test_draw_is_md5(spark):
    rows = spark.createDataFrame([(1,), (77,), (None,)], "doc_id long").withColumn("u", mixing.draw(7)).collect()
    for r in rows:
        text = f"7:{'' if r['doc_id'] is None else r['doc_id']}"
        assert r["u"] == int(hashlib.md5(text.encode()).hexdigest()[:13], 16) / 2**52


def test_mix_odd_rows(spark, odd_docs, no_docs):
    plan = mixing.plan(odd_docs).collect()
    assert len(plan) == odd_docs.count() and {r["size"] for r in plan if r["doc_id"] in (1, 2, 3)} == {0}
    assert mixing.mix(odd_docs).columns == odd_docs.columns
    assert mixing.plan(no_docs).count() == 0 and mixing.mix(no_docs).count() == 0


def test_main_path_is_native(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    plan = mixing.mix(docs)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "CartesianProduct" not in plan


def test_store_appends_compacts_and_keeps_every_row(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    store = sharding.ShardStore(spark, f"{shared_folder(spark)}/store", docs.schema, target_bytes=1 << 20, fanout=3, base_bytes=10_000)
    parts = docs.randomSplit([1.0] * 7, 3)
    for i, part in enumerate(parts):
        assert store.append(part) == i + 1
    before = sorted(map(str, store.read().collect()))
    version = store.compact()
    assert version > 7 and store.versions()[-1] == version
    _, runs = store.manifest()
    assert max(Counter(r.tier for r in runs).values()) < 3
    assert sorted(map(str, store.read().collect())) == before == sorted(map(str, docs.collect()))
    assert store.located().count() == docs.count()
    with pytest.raises(Exception, match="exist"):
        store.commit(version - 1, runs)  # another writer was first
    assert store.manifest()[0] == version


def test_shard_odd_rows(spark, odd_docs, no_docs):
    found = sharding.shard(odd_docs, arrivals=4)
    assert sorted(str(r["doc_id"]) for r in found.collect()) == sorted(str(r["doc_id"]) for r in odd_docs.collect())
    assert sharding.shard(no_docs).count() == 0


def test_stages_take_effect(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "near_copies", "decontamination", "mixing", "sharding"]
    frames, now = [], docs
    root = f"{shared_folder(spark)}/stages"
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, now, small).write.parquet(f"{root}/{k}")
        now = spark.read.parquet(f"{root}/{k}")
        frames.append(now)
        if name != "sharding":
            assert now.schema.names == docs.schema.names
    toxic, copies, clean, mixed, shards = frames
    labels = spark.read.parquet(f"{small}/labels.parquet")
    lost = docs.join(toxic, "doc_id", "left_anti").join(labels, "doc_id")
    assert lost.where("toxic = 0").count() == 0 < lost.where("toxic = 1").count()
    assert 0 < copies.count() < toxic.count() and copies.select("doc_id").distinct().count() == copies.count()
    assert 0 < clean.count() < copies.count()
    assert shards.count() == mixed.count() and mixed.join(clean, "doc_id", "left_anti").count() == 0


def test_stages_on_odd_rows(spark, odd_docs, no_docs, small):
    for docs in (odd_docs, no_docs):
        rows = Counter(map(str, docs.collect()))
        for name, stage in corpus_pipeline.STAGES[:4]:
            kept = stage(spark, docs, small)
            assert kept.columns == docs.columns, name
            assert set(map(str, kept.collect())) <= set(rows), name  # whole rows, columns of clashing names included
        assert corpus_pipeline.STAGES[4][1](spark, docs, small).count() == docs.count()


def test_shards_hold_whole_rows_of_any_names(spark, odd_docs):
    store = sharding.ShardStore(spark, f"{shared_folder(spark)}/odd", odd_docs.schema, fanout=3)
    store.append_all(odd_docs, 5)
    store.compact()
    assert Counter(map(str, store.read().collect())) == Counter(map(str, odd_docs.collect()))


def test_old_versions_are_readable_until_they_expire(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    store = sharding.ShardStore(spark, f"{shared_folder(spark)}/versions", docs.schema, fanout=2, base_bytes=1 << 30)
    for part in docs.randomSplit([1.0] * 4, 5):
        store.append(part)
    version, runs = store.manifest()
    store.compact()
    assert store.read(store.manifest(version)[1]).count() == docs.count(), "a reader of the version before the merge can finish"
    gone = store.expire()
    assert version in gone and store.versions() == [max(gone) + 1] and store.read().count() == docs.count()
    assert store.expire() == []


def test_many_sources_take_the_same_targets(spark):
    sizes = {f"s{i:03}": (i * 37) % 91 for i in range(300)} | {None: 5}
    frame = spark.createDataFrame(list(sizes.items()), "source string, size long")
    few, many = ({r["source"]: r["target"] for r in mixing.source_targets(frame, few=n).collect()} for n in (1000, 10))
    assert few == many == pytest.approx(plain_targets(sizes))
    docs = spark.createDataFrame([(i, "a b c " * (i % 7), f"s{i % 40}") for i in range(400)], "doc_id long, text string, source string")
    assert sorted(mixing.mix(docs, few=1000).collect()) == sorted(mixing.mix(docs, few=10).collect())


def plain_tiers(sizes, fanout, base):
    """Sizes by tier after merging the smallest of a crowded lowest tier again and again, if a merged run has the sum of its sizes."""
    tier = lambda n: max(0, math.floor(math.log(max(n, 1) / base, fanout)) + 1)
    runs = [(n, tier(n)) for n in sizes]
    while crowded := [t for t, c in sorted(Counter(t for _, t in runs).items()) if c >= fanout]:
        group = sorted(r for r in runs if r[1] == crowded[0])[:fanout]
        for r in group:
            runs.remove(r)
        runs.append((sum(n for n, _ in group), max(tier(sum(n for n, _ in group)), crowded[0] + 1)))
    return sorted(Counter(t for _, t in runs).items())


def test_tiers_equal_a_plain_simulation(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    store = sharding.ShardStore(spark, f"{shared_folder(spark)}/tiers", docs.schema, fanout=2, base_bytes=100)
    store._measure = lambda name: sharding.Run(name, n := store.spark.read.parquet(f"{store.root}/{name}").count(), 1, max(0, math.floor(math.log(max(n, 1) / 100, 2)) + 1))
    sizes = [7, 30, 90, 12, 40, 15]
    for n in sizes:
        store.append(docs.limit(n))
    store.compact()
    assert sorted(Counter(r.tier for r in store.manifest()[1]).items()) == plain_tiers(sizes, 2, 100)


def test_run(spark, tiny):
    found = corpus_pipeline.run(spark, tiny)
    assert found.count() > 0 and found.where(F.col("shard").isNull()).count() == 0
