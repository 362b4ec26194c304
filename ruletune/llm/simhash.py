"""Near duplicates by 64-bit SimHash and multi-index hashing.

A fingerprint is cut into two 32-bit segments.  Two fingerprints that differ in at most three bits differ in at most one
bit in one of the segments, so each fingerprint probes, for each segment, its own value and the values one bit away, fetches
the table entries under those keys, and checks the whole distance.

Null or empty text: fingerprint zero, linked like any other.  Null id: kept, takes part in linking, never becomes a component id
unless its whole component has null ids (then null).  Repeated rows stay rows.  Ties do not occur: ids are minima.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from ..operators.clusters import components
from .shared import as_bytes, fresh, map_columns, settle, small_batches, word_blocks

SEED, MAX_BITS, SHINGLE, HOT, TRAVEL = 42, 3, 3, 1000, 2_000_000
_CHUNK = 1 << 15


def _bit_counts(hashes: list[int]) -> np.ndarray:
    raw = np.array(hashes, dtype="<u8")
    return np.unpackbits(raw.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)


def fingerprint(text: bytes | None, shingle: int = SHINGLE, seed: int = SEED) -> int:
    """The 64-bit fingerprint of a text: a bit is set if more than half of the shingle hashes have it."""
    counts, total, carry, digest = np.zeros(64, dtype=np.int64), 0, [], xxhash.xxh64_intdigest
    for words in word_blocks((text or b"").lower()):
        words = carry + words
        for start in range(0, max(0, len(words) - shingle + 1), _CHUNK):
            part = words[start : start + _CHUNK + shingle - 1]
            hashes = [digest(x, seed) for x in map(b" ".join, zip(*(part[i:] for i in range(shingle)), strict=False))]
            counts += _bit_counts(hashes)
            total += len(hashes)
        carry = words[-(shingle - 1) :] if shingle > 1 else []
    if not total:
        return digest(b" ".join(carry), seed) if carry else 0
    return int.from_bytes(np.packbits(2 * counts > total, bitorder="little").tobytes(), "little")


def fingerprints(docs: DataFrame, shingle: int = SHINGLE, seed: int = SEED) -> DataFrame:
    """(doc_id, fp) for every row; fp as a signed long with the fingerprint's bits."""

    def make() -> Callable[..., list]:
        return lambda ids, texts: [ids, np.array([fingerprint(t, shingle, seed) for t in as_bytes(texts)], dtype=np.uint64).view(np.int64)]

    return map_columns(docs, ["doc_id", "text"], "doc_id long, fp long", make)


def hamming_links(fps: DataFrame, max_bits: int = MAX_BITS) -> DataFrame:
    """(a, b) for distinct fingerprints `fp` that differ in at most `max_bits` (3 or fewer) bits."""
    if not 0 <= max_bits <= 3:
        raise ValueError("two segments with balls of radius one find differences of at most three bits")
    parts = F.explode(F.array(*(F.struct(F.lit(i).cast("tinyint").alias("part"), k.alias("key")) for i, k in enumerate((F.shiftrightunsigned("fp", 32), F.col("fp").bitwiseAND(F.lit(0xFFFFFFFF)))))))
    table = fps.select("fp", parts.alias("s")).select("s.part", "s.key", "fp")
    # Setting a zero bit is enough: of two segments one bit apart, one is reached from the other that way.
    ball = F.expr("concat(array(struct(key AS key, true AS same)), transform(filter(sequence(0, 31), i -> key & shiftleft(1L, i) = 0), i -> struct(key | shiftleft(1L, i) AS key, false AS same)))")
    probes = table.select("part", F.col("fp").alias("q"), F.explode(ball).alias("p")).select("part", "q", "p.key", "p.same")
    near = F.bit_count(F.col("fp").bitwiseXOR(F.col("q"))) <= max_bits
    found = probes.join(table, ["part", "key"]).where(near & (~F.col("same") | (F.col("q") < F.col("fp"))))
    return found.select(F.least("q", "fp").alias("a"), F.greatest("q", "fp").alias("b"))


def labelled(docs: DataFrame, max_bits: int = MAX_BITS) -> DataFrame:
    """(doc_id, fp, label, component_id) for every row: label is the component's smallest fingerprint, component_id its smallest id."""
    rows = settle(fingerprints(docs))
    return labels_of(rows, lambda groups: hamming_links(groups.select("fp"), max_bits))


def labels_of(rows: DataFrame, links: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """The same from rows (doc_id, fp) and a function from the distinct `fp` to their links (a, b)."""
    groups = settle(rows.groupBy("fp").agg(F.min("doc_id").alias("first"), F.count("*").alias("n")))
    found = components(links(groups)).withColumnRenamed("node", "fp")
    linked = groups.join(found, "fp")
    owners = linked.groupBy("label").agg(F.min("first").alias("owner"))
    moved = linked.join(owners, "label").select("fp", "label", "owner")
    own = groups.join(moved, "fp", "left").select("fp", F.coalesce("label", "fp").alias("label"), F.coalesce("owner", "first").alias("component_id"), "n")
    # A fingerprint with a thousandth of all rows or more is hot; there are at most HOT of them, so they travel and their rows stay.
    total = groups.agg(F.sum("n")).first()[0] or 0
    hot, cold = F.broadcast(own.where(F.col("n") * HOT >= total)), own.where(F.col("n") * HOT < total)
    found = rows.join(hot, "fp").unionByName(rows.join(F.broadcast(own.where(F.col("n") * HOT >= total).select("fp")), "fp", "left_anti").join(cold, "fp"))
    return found.select("doc_id", "fp", "label", "component_id")


def near_duplicates(docs: DataFrame, max_bits: int = MAX_BITS) -> DataFrame:
    """(doc_id, fingerprint, component_id) for every row of `docs` (doc_id, text)."""
    return labelled(docs, max_bits).select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def _with_fingerprint(docs: DataFrame, name: str, fp: Callable[[bytes | None], int]) -> DataFrame:
    at = docs.columns.index("text")

    def run(batches):
        for batch in small_batches(batches):
            prints = np.array([fp(t) for t in as_bytes(batch.column(at))], dtype=np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(prints)], names=[*batch.schema.names, name])

    return docs.mapInArrow(run, StructType([*docs.schema.fields, StructField(name, LongType())]))


def keep_one(docs: DataFrame, max_bits: int = MAX_BITS) -> DataFrame:
    """`docs` with one row of each component: that of the smallest id (null ids last), of equal ids the one of the smallest fingerprint.

    Ids that stand on one row each, nearly all, are joined alone; rows that share an id, or lack one, are told apart by their
    fingerprints, which are made anew for them.
    """
    return keep_first(docs, labelled(docs, max_bits), fingerprint)


def keep_first(docs: DataFrame, found: DataFrame, fp: Callable[[bytes | None], int]) -> DataFrame:
    """The same from the labels (doc_id, fp, label) of all rows; `fp` makes a text's fingerprint.

    Up to TRAVEL ids of rows to drop travel to the texts, which then stay where they are; more are joined by a shuffle.
    """
    found = settle(found)
    best = found.groupBy("label").agg(F.min(F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", "fp")).alias("k")).select("k.doc_id", "k.fp")
    shared = settle(found.groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1 OR doc_id IS NULL").select("doc_id"))
    dropped = settle(found.select("doc_id").where("doc_id IS NOT NULL").join(best.select("doc_id"), "doc_id", "left_anti").unionByName(shared).distinct())
    travels = F.broadcast if dropped.count() <= TRAVEL else lambda x: x
    kept = docs.where(F.col("doc_id").isNotNull()).join(travels(dropped), "doc_id", "left_anti").select(docs.columns)
    if not shared.limit(1).count():
        return kept
    name, own, key = (fresh(x, docs) for x in ("_fp", "_id", "_key"))
    ids, keys = shared.withColumnRenamed("doc_id", own), best.join(shared, best["doc_id"].eqNullSafe(shared["doc_id"]), "left_semi").toDF(own, key)
    rest = _with_fingerprint(docs.join(travels(ids), F.col("doc_id").eqNullSafe(F.col(own)), "left_semi"), name, fp)
    rest = rest.join(keys, F.col("doc_id").eqNullSafe(F.col(own)) & (F.col(name) == F.col(key)), "left_semi").dropDuplicates(["doc_id", name])
    return kept.unionByName(rest.drop(name))
