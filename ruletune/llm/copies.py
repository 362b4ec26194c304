"""Near copies by SimHash of five-word shingles with an exact Jaccard check, and a set join for the copies that no fingerprint finds.

First come the fingerprints: texts whose SimHashes differ in at most three bits are looked up by multi-index hashing and checked by their whole
shingle sets.  At a similarity of 0.8 two fingerprints differ in about ten bits, so what they leave apart goes through a join of sets.
Two sets of similarity `share` or more have one of their first (1 - share) n + 1 shingles in common, in any order that is the same for
all sets.  The order is from rare to frequent by a table of frequent shingles from a sample of the rows; the sample only decides
the order, never what is found.  Sets that meet under a shingle are first compared with one set of each meeting, first the one that meets most others, which joins the large
groups in few comparisons; what is still apart after that is compared pair by pair.

A text of fewer than five words is one shingle; null or wordless texts have the empty set and are copies of one another.  A set goes by a 64-bit
digest of its 64-bit shingle hashes.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import setjoin
from ..operators.clusters import components
from . import simhash
from .shared import as_bytes, map_columns, release, settle, unit_hash, word_blocks

WORDS, SHARE, SAMPLE, FREQUENT, ROUNDS, TRAVEL = 5, 0.8, 10_000, 10_000, 2, 1_000_000


def shingle_set(text: bytes | None, words: int = WORDS) -> np.ndarray:
    """The sorted distinct hashes of a text's shingles."""
    found, carry, digest = [], [], xxhash.xxh64_intdigest
    for block in word_blocks((text or b"").lower()):
        block = carry + block
        if len(block) >= words:
            found.append(np.unique(np.fromiter(map(digest, map(b" ".join, zip(*(block[i:] for i in range(words)), strict=False))), dtype=np.uint64, count=len(block) - words + 1)))
        carry = block[-(words - 1) :] if words > 1 else []
    if not found:
        return np.array([digest(b" ".join(carry))] if carry else [], dtype=np.uint64)
    return np.unique(np.concatenate(found)) if len(found) > 1 else found[0]


def set_print(text: bytes | None) -> int:
    return xxhash.xxh64_intdigest(shingle_set(text).tobytes())


def _signed(numbers: list[int]) -> np.ndarray:
    return np.array(numbers, dtype=np.uint64).view(np.int64)


def _sets(docs: DataFrame) -> DataFrame:
    """(fp, s) of every row."""

    def make() -> Callable[..., list]:
        def work(texts):
            sets = [shingle_set(t) for t in as_bytes(texts)]
            return [_signed([xxhash.xxh64_intdigest(s.tobytes()) for s in sets]), [s.view(np.int64) for s in sets]]

        return work

    return map_columns(docs, ["text"], "fp long, s array<long>", make, 256)


def _frequent(docs: DataFrame, rows: int) -> np.ndarray:
    """Hashes of shingles that several sampled texts have, from rare to frequent."""
    sample = docs.where(unit_hash(7, "doc_id", "text") < min(1.0, SAMPLE / max(1, rows)))
    counts = _sets(sample).select(F.explode("s").alias("t")).groupBy("t").agg(F.count("*").alias("c")).where("c > 2")
    top = counts.orderBy(F.desc("c"), "t").limit(FREQUENT).collect()
    return np.array([r["t"] for r in reversed(top)], dtype=np.int64)


def prints(docs: DataFrame) -> DataFrame:
    """(doc_id, fp, n, sim) of every row: the digest and size of its shingle set, and the SimHash of its shingles."""

    def make() -> Callable[..., list]:
        def work(ids, texts):
            texts = as_bytes(texts)
            sets = [shingle_set(t) for t in texts]
            return [ids, _signed([xxhash.xxh64_intdigest(s.tobytes()) for s in sets]), [len(s) for s in sets], _signed([simhash.fingerprint(t, WORDS) for t in texts])]

        return work

    return map_columns(docs, ["doc_id", "text"], "doc_id long, fp long, n int, sim long", make, 256)


def _met(docs: DataFrame, rows: int, share: float) -> DataFrame:
    """`setjoin.SHARED`: the shingles under which sets meet."""
    shared, bits = docs.sparkSession.sparkContext.broadcast(_frequent(docs, rows)), setjoin.bucket_bits(rows)

    def make() -> Callable[..., list]:
        order = setjoin.Order(shared.value)

        def work(texts):
            sets = [shingle_set(t) for t in as_bytes(texts)]
            return setjoin.pack(_signed([xxhash.xxh64_intdigest(s.tobytes()) for s in sets]), [s.view(np.int64) for s in sets], share, order, bits)

        return work

    return setjoin.shared_hashes(map_columns(docs, ["text"], setjoin.PACKED, make, 512))


def _slices(docs: DataFrame, share: float) -> DataFrame:
    """(fp, n, s) of every row: s is the slice of its set."""

    def make() -> Callable[..., list]:
        def work(texts):
            sets = [shingle_set(t) for t in as_bytes(texts)]
            return [_signed([xxhash.xxh64_intdigest(s.tobytes()) for s in sets]), [len(s) for s in sets], [setjoin.slice_of(s, share) for s in sets]]

        return work

    return map_columns(docs, ["text"], "fp long, n int, s array<int>", make, 256)


def _paired(pairs: DataFrame, docs: DataFrame, firsts: DataFrame, make: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """(a, b, x, y) of the `pairs` (a, b) of digests, with what `make` reads from their texts; texts are read again for these only.

    Up to `TRAVEL` pairs travel to the texts; more are joined by shuffles.
    """
    travels = F.broadcast if pairs.count() <= TRAVEL else lambda x: x
    asked = settle(pairs.select(F.explode(F.array("a", "b")).alias("fp")).distinct())
    owners = settle(travels(asked).join(firsts, "fp").select(F.col("first").alias("doc_id")).where("doc_id IS NOT NULL").distinct())
    texts = docs.select("doc_id", "text")
    # Of rows without an id one is enough for each set; rows of one id are seldom many.
    made = make(texts.join(travels(owners), "doc_id", "left_semi")).unionByName(make(texts.where("doc_id IS NULL")).dropDuplicates(["fp"]))
    made = made.join(travels(asked), "fp", "left_semi")
    made = made.select("fp", F.struct(*(c for c in made.columns if c != "fp")).alias("v"))
    some = made.select(F.col("fp").alias("a"), F.col("v").alias("x")).join(travels(pairs), "a")
    return some.join(made.select(F.col("fp").alias("b"), F.col("v").alias("y")), "b")


def _verified(pairs: DataFrame, docs: DataFrame, firsts: DataFrame, share: float) -> DataFrame:
    """The `pairs` (a, b) of digests whose whole sets are that similar; what slices of the sets rule out is not compared whole."""
    near = _paired(pairs, docs, firsts, lambda texts: _slices(texts, share))
    near = settle(near.where(setjoin.may_reach(F.col("x.n"), F.col("x.s"), F.col("y.n"), F.col("y.s"), share)).select("a", "b").distinct())
    return _paired(near, docs, firsts, _sets).where(setjoin.alike(F.col("x.s"), F.col("y.s"), share)).select("a", "b").distinct()


def print_pairs(rows: DataFrame) -> DataFrame:
    """(a, b), a < b, of digests in `rows` (`prints`) that SimHash brings together: one set of each fingerprint with the others of it, and with
    one set of each fingerprint at most three bits away."""
    kinds = settle(rows.select("sim", "fp").distinct())
    chief = settle(kinds.groupBy("sim").agg(F.min("fp").alias("chief")))
    own = kinds.join(chief, "sim").select(F.col("chief").alias("x"), F.col("fp").alias("y"))
    links = simhash.hamming_links(chief.select(F.col("sim").alias("fp")))
    far = links.join(chief.select(F.col("sim").alias("a"), F.col("chief").alias("x")), "a").join(chief.select(F.col("sim").alias("b"), F.col("chief").alias("y")), "b").select("x", "y")
    return own.unionByName(far).where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()


def set_links(docs: DataFrame, rows: DataFrame, share: float = SHARE) -> DataFrame:
    """(a, b), a < b, of digests in `rows` (`prints` of `docs`): links whose components are those of all pairs of similarity `share` or more."""
    firsts = settle(rows.groupBy("fp").agg(F.min("doc_id").alias("first")))
    tried = settle(print_pairs(rows))
    found = settle(_verified(tried, docs, firsts, share))
    enough = lambda n, i, m, j: setjoin.enough(F.col(n), F.col(i), F.col(m), F.col(j), share)
    labelled = lambda sides: sides.join(components(found).withColumnRenamed("node", "fp"), "fp", "left").withColumn("label", F.coalesce("label", "fp"))
    # Most shingles stand in one set; what is left is small.
    sides = _met(docs, rows.count(), share).withColumn("w", F.sum("c").over(Window.partitionBy("fp"))).drop("c")
    mixed = Window.partitionBy("t")

    def meetings(sides: DataFrame, turn: int) -> DataFrame:
        """Shingles under which sets of several labels meet, with the middle `m` of each; all by one shuffle."""
        # First the set that meets most others is the middle: the text that copies were made from is nearer to each than they are to
        # one another.  After that every meeting has a middle of its own, by hash.
        first = F.lit(0) if turn else -F.col("w")
        middle = F.min(F.struct(first.alias("w"), F.xxhash64("fp", "t", F.lit(turn)).alias("h"), "fp", "n", "at", "label")).over(mixed)
        sides = sides.select("t", "fp", "n", "at", "w", "label", F.min("label").over(mixed).alias("low"), F.max("label").over(mixed).alias("high"), middle.alias("m"))
        return settle(sides.where("low < high").drop("low", "high"))

    release(docs.sparkSession)
    sides = meetings(labelled(sides), 0)
    for turn in range(ROUNDS):
        release(docs.sparkSession)
        stars = sides.select("fp", "n", "at", "label", F.col("m.fp").alias("mid"), F.col("m.n").alias("size"), F.col("m.at").alias("place"), F.col("m.label").alias("other"))
        stars = stars.where("label <> other").where(enough("n", "at", "size", "place")).select(F.least("fp", "mid").alias("a"), F.greatest("fp", "mid").alias("b")).distinct()
        stars = settle(stars.join(tried, ["a", "b"], "left_anti"))
        new = settle(_verified(stars, docs, firsts, share))
        found, tried = found.unionByName(new), tried.unionByName(stars)
        sides = meetings(labelled(sides.drop("label", "m")), turn + 1)
    release(docs.sparkSession)
    sides = sides.drop("m")
    other = sides.select("t", F.col("fp").alias("b"), F.col("n").alias("m"), F.col("at").alias("j"), F.col("label").alias("other"))
    rest = sides.withColumnRenamed("fp", "a").join(other, "t").where((F.col("a") < F.col("b")) & (F.col("label") != F.col("other")) & enough("n", "at", "m", "j"))
    rest = settle(rest.select("a", "b").distinct().join(tried, ["a", "b"], "left_anti"))
    return found.unionByName(_verified(rest, docs, firsts, share))


def keep_one(docs: DataFrame, share: float = SHARE) -> DataFrame:
    """`docs` with one row of each component of near copies, chosen as `simhash.keep_one` does."""
    rows = settle(prints(docs))
    found = settle(simhash.labels_of(rows.select("doc_id", "fp"), lambda groups: set_links(docs, rows, share)))
    release(docs.sparkSession)
    return simhash.keep_first(docs, found, set_print)
