"""Labelled pairs: positives from a hidden entity, negatives from neighbours in blocks, checks, blocking and folds."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.similarity import once
from ..operators import setjoin
from ..operators.relational import neighbour_pairs
from .dirty import digest, dirty_parts, dirty_people, docs_keys
from .tables import load, settled

SAMPLE, FREQUENT, TRAVEL = 10_000, 10_000, 1_000_000


def all_pairs(df: DataFrame, max_pairs: int = 5_000_000) -> DataFrame:
    """Every pair, refused beyond `max_pairs`; what a classifier has to score."""
    n = df.count()
    if n * (n - 1) // 2 > max_pairs:
        raise ValueError(f"{n * (n - 1) // 2} pairs; the limit is {max_pairs}")
    left, right = df.select(F.col("rid").alias("lid")), df.select("rid")
    return left.crossJoin(right).where("lid < rid")


def positive_pairs(df: DataFrame, eid: str = "eid") -> DataFrame:
    """(lid, rid) of the same entity."""
    side = df.select("rid", eid)
    # All records: a broadcast by the size of their file would fill the driver.
    return side.withColumnRenamed("rid", "lid").join(side.hint("merge"), eid).where("lid < rid").select("lid", "rid")


def block_pairs(df: DataFrame, keys: list[Column]) -> DataFrame:
    """(lid, rid) that agree on all keys; null agrees with nothing."""
    side = df.select("rid", *(k.alias(f"k{i}") for i, k in enumerate(keys)))
    names = [f"k{i}" for i in range(len(keys))]
    return side.withColumnRenamed("rid", "lid").join(side.hint("merge"), names).where("lid < rid").select("lid", "rid")


def blocking_recall(pairs: DataFrame, positives: DataFrame) -> DataFrame:
    """(n_pairs, n_pos, n_kept): how many positives the blocks keep."""
    kept = positives.join(pairs.withColumn("kept", F.lit(1)), ["lid", "rid"], "left")
    return kept.agg(F.count("*").alias("n_pos"), F.count("kept").alias("n_kept")).crossJoin(F.broadcast(pairs.agg(F.count("*").alias("n_pairs")))).select("n_pairs", "n_pos", "n_kept")


def canopy_pairs(df: DataFrame, attr: str, loose: float = 0.6) -> DataFrame:
    """(lid, rid) within the loose bound of the cheap similarity, token Jaccard: overlapping blocks, by the prefix join, which loses no pair and drops no token."""
    from ..operators.execute import match
    from ..plans.rules import BoundTest, MatchRule, RuleSet

    return match(df, RuleSet((MatchRule((BoundTest(attr, "jac_tok", loose),)),))).select("lid", "rid")


def sample_negatives(pairs: DataFrame, positives: DataFrame, keep: int, modulus: int) -> DataFrame:
    """Pairs that are no positives and that a fixed function of the ids keeps: `keep` of `modulus`."""
    chosen = F.pmod(F.col("lid") * 7919 + F.col("rid") * 104729, F.lit(modulus)) < keep
    return pairs.where(chosen).join(positives, ["lid", "rid"], "left_anti")


def label(positives: DataFrame, negatives: DataFrame) -> DataFrame:
    """(lid, rid, label) of both; a pair of both kinds is a positive."""
    rest = negatives.join(positives, ["lid", "rid"], "left_anti").distinct()
    return positives.withColumn("label", F.lit(True)).unionByName(rest.withColumn("label", F.lit(False)))


def check_examples(examples: DataFrame, df: DataFrame) -> DataFrame:
    """(n, n_null, n_self, n_flipped, n_duplicate, n_both, n_unknown): what is wrong with examples; all but n ought to be 0."""
    low, high = F.least("lid", "rid"), F.greatest("lid", "rid")
    grouped = examples.groupBy(low.alias("lid"), high.alias("rid")).agg(F.count("*").alias("c"), F.count_if("label").alias("p"), F.count_if(F.col("lid") > F.col("rid")).alias("f"), F.count_if(F.col("label").isNull() | F.col("lid").isNull() | F.col("rid").isNull()).alias("u"))
    ids = df.select(F.col("rid").alias("id")).distinct().withColumn("known", F.lit(True))
    told = grouped.join(ids.withColumnRenamed("known", "known_l"), F.col("lid") == F.col("id"), "left").drop("id").join(ids.withColumnRenamed("known", "known_r"), F.col("rid") == F.col("id"), "left")
    zero = F.lit(0)
    return told.agg(
        F.coalesce(F.sum("c"), zero).alias("n"), F.coalesce(F.sum("u"), zero).alias("n_null"), F.count_if(F.col("lid") == F.col("rid")).alias("n_self"), F.coalesce(F.sum("f"), zero).alias("n_flipped"),
        F.count_if(F.col("c") > 1).alias("n_duplicate"), F.count_if((F.col("p") > 0) & (F.col("p") < F.col("c"))).alias("n_both"), F.count_if(F.col("known_l").isNull() | F.col("known_r").isNull()).alias("n_unknown"),
    )


def require_clean(examples: DataFrame, df: DataFrame) -> None:
    row = check_examples(examples, df).first().asDict()
    if bad := {k: v for k, v in row.items() if k != "n" and v}:
        raise ValueError(f"examples are not clean: {bad}")


def fold_of(k: int, by: str = "pair") -> Column:
    """The fold of an example, 0 to k - 1: by the pair, or by the smaller id's entity block, so that its pairs stay together."""
    what = digest(F.col("lid"), F.col("rid")) if by == "pair" else digest(F.floor(F.least("lid", "rid") / 10), F.lit("e"))
    return F.conv(F.substring(what, 1, 4), 16, 10).cast("int") % k


def parts(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """The dirty parts and their examples: negatives are neighbours with one brand and size, and with one first title word."""
    df = dirty_parts(spark, sf_dir)
    first = F.substring_index("title", " ", 1)
    near = neighbour_pairs(df, [F.col("brand"), F.col("size")], 4, "bs", buckets=1).union(neighbour_pairs(df, [first], 3, "fw", buckets=16))
    return df, label(positive_pairs(df), near)


def people(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """The dirty people and their examples: negatives are neighbours of one street and gender, and with one first syllable."""
    df = dirty_people(spark, sf_dir)
    place = F.substring_index("addr", " ", 2)
    near = neighbour_pairs(df, [place, F.col("gender")], 3, "pl", buckets=4).union(neighbour_pairs(df, [F.substring("name", 1, 2)], 3, "sy", buckets=8))
    return df, label(positive_pairs(df), near)


def _shingle_sets(texts: DataFrame) -> DataFrame:
    """(rid, fp, s) of texts (rid, text): the sorted 64-bit hashes of a text's five-word shingles, and a digest of them."""
    docs = once(texts, "w", F.filter(F.split(F.lower("text"), r"\s+"), lambda x: x != "")).drop("text")
    # By single elements: a slice for each place would copy the array each time.
    every = F.transform("w", lambda x, i: F.xxhash64(F.concat_ws(" ", x, *(F.get("w", i + j) for j in range(1, 5)))))
    docs = once(docs, "every", every)
    # A text without words has one shingle too, the empty one.
    shingles = F.when(F.size("w") > 0, F.slice("every", F.lit(1), F.greatest(F.lit(1), F.size("w") - 4))).otherwise(F.array(F.xxhash64(F.lit(""))))
    return once(docs, "s", F.array_sort(F.array_distinct(shingles))).select("rid", F.xxhash64("s").alias("fp"), "s")


def _shared_shingles(sets: DataFrame, rows: int, share: float) -> DataFrame:
    """`setjoin.SHARED` of the sets (fp, s): a sample of them decides the order of shingles, never what is found."""
    sample = sets.where(F.pmod(F.xxhash64("rid"), F.lit(1 << 20)) < F.lit((1 << 20) * min(1.0, SAMPLE / max(1, rows))))
    counts = sample.select(F.explode("s").alias("t")).groupBy("t").agg(F.count("*").alias("c")).where("c > 2")
    often = np.array([r["t"] for r in reversed(counts.orderBy(F.desc("c"), "t").limit(FREQUENT).collect())], dtype=np.int64)
    bits = setjoin.bucket_bits(rows)

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        order = setjoin.Order(often)
        for batch in batches:
            for at in range(0, batch.num_rows, 1024):
                part = batch.slice(at, 1024)
                rows = setjoin.pack(part.column(0).to_numpy(), [x.values.to_numpy() for x in part.column(1)], share, order, bits)
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(rows, [pa.int32(), *[pa.binary()] * 5], strict=True)], names=[c.split()[0] for c in setjoin.PACKED.split(", ")])

    return setjoin.shared_hashes(sets.select("fp", "s").mapInArrow(packed, setjoin.PACKED))


def _slices(sets: DataFrame, share: float) -> DataFrame:
    """(fp, n, s): s is the slice of the set."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [x.values.to_numpy() for x in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(x) for x in found], pa.int32()), pa.array([setjoin.slice_of(x, share) for x in found], pa.list_(pa.int32()))], names=["fp", "n", "s"])

    return sets.select("fp", "s").mapInArrow(cut, "fp long, n int, s array<int>")


def copied_documents(spark: SparkSession, sf_dir: str, share: float = 0.5) -> DataFrame:
    """(lid, rid) of documents whose sets of all five-word shingles have a Jaccard similarity of `share` or more.

    A text of fewer words is one shingle, so it is a copy of equal texts only.  Equal sets are compared once; their pairs come back after.
    Sets are made again from the texts for each step; only those that still may match are stored and meet.
    """
    texts = load(spark, sf_dir, "documents").select(F.col("doc_id").alias("rid"), "text").where("text IS NOT NULL")
    keys = settled(_shingle_sets(texts).select("rid", "fp"))
    owners = settled(keys.groupBy("fp").agg(F.min("rid").alias("owner")))
    shared = settled(_shared_shingles(_shingle_sets(texts), keys.count(), share))
    a, b = (shared.select("t", F.col("fp").alias(x), F.col("n").alias(f"n{x}"), F.col("at").alias(f"i{x}")) for x in "ab")
    met = a.join(b, "t").where("a < b").where(setjoin.enough(F.col("na"), F.col("ia"), F.col("nb"), F.col("ib"), share))
    near = settled(met.select("a", "b").distinct())

    def paired(pairs: DataFrame, make: Callable[[DataFrame], DataFrame]) -> DataFrame:
        """(a, b, x, y): the pairs with what `make` takes from their sets; few pairs travel to the texts, more are joined by shuffles."""
        travels = F.broadcast if pairs.count() <= TRAVEL else lambda x: x
        asked = settled(pairs.select(F.explode(F.array("a", "b")).alias("fp")).distinct().join(owners, "fp").select(F.col("owner").alias("rid")))
        made = make(_shingle_sets(texts.join(travels(asked), "rid", "left_semi")))
        made = settled(made.select("fp", F.struct(*(c for c in made.columns if c != "fp")).alias("v")))
        return made.select(F.col("fp").alias("a"), F.col("v").alias("x")).join(travels(pairs), "a").join(made.select(F.col("fp").alias("b"), F.col("v").alias("y")), "b")

    left = paired(near, lambda sets: _slices(sets, share)).where(setjoin.may_reach(F.col("x.n"), F.col("x.s"), F.col("y.n"), F.col("y.s"), share))
    left = settled(left.select("a", "b").distinct())
    alike = paired(left, lambda sets: sets.select("fp", "s")).where(setjoin.alike(F.col("x.s"), F.col("y.s"), share)).select("a", "b")
    alike = settled(alike.distinct()).union(owners.select(F.col("fp").alias("a"), F.col("fp").alias("b")))
    both = alike.join(keys.select(F.col("fp").alias("a"), F.col("rid").alias("x")), "a").join(keys.select(F.col("fp").alias("b"), F.col("rid").alias("y")), "b")
    return settled(both.where("a <> b OR x < y").select(F.least("x", "y").alias("lid"), F.greatest("x", "y").alias("rid")))


def documents(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """The document keys and their examples: negatives are neighbours of one language, and of one language and length class."""
    df = docs_keys(spark, sf_dir)
    near = neighbour_pairs(df, [F.col("lang")], 3, "la", buckets=16).union(neighbour_pairs(df, [F.col("lang"), F.floor(F.log2(F.col("n_chars") + 1) * 2)], 3, "le", buckets=1))
    return df, label(copied_documents(spark, sf_dir), near)
