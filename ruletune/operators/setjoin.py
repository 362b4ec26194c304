"""Set similarity joins that send little between tasks: packed prefixes, and bounds from slices before whole sets meet.

A set is an array of 64-bit hashes and goes by a 64-bit print.  Two sets of Jaccard similarity `share` or more have one of their first
(1 - share) n + 1 hashes in common, in any order that is the same for all.  Most hashes stand in one set, so they travel packed, a few bytes
each, to the task of their bucket, and only those that several sets have become rows.  Pairs that meet are first compared by a slice of their
sets in half the width, which bounds what they have in common from above; only what the bound leaves is compared whole.  Nothing is lost.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

PACKED = "bucket int, fps binary, sizes binary, runs binary, places binary, hashes binary"
SHARED = "t long, fp long, n int, at int, c int"
_SLACK = 1e-9


def bucket_bits(rows: int) -> int:
    """Buckets, as a power of two: about 4000 sets for each, 64 at least and 1024 at most."""
    return min(10, max(6, math.ceil(math.log2(max(1, rows) / 4000))))


class Order:
    """The order of hashes in prefixes: those not among `often` first, then `often` from rare to frequent; ties by hash."""

    def __init__(self, often: np.ndarray):
        self.by_hash = np.argsort(often)
        self.known = often[self.by_hash]

    def prefix(self, s: np.ndarray, share: float) -> np.ndarray:
        keep = len(s) - int(np.ceil(len(s) * share - _SLACK)) + 1
        if not len(self.known):
            return np.sort(s)[:keep]
        at = np.minimum(np.searchsorted(self.known, s), len(self.known) - 1)
        rank = np.where(self.known[at] == s, self.by_hash[at] + 1, 0)
        return s[np.lexsort((s, rank))[:keep]]


def pack(prints: np.ndarray, sets: list[np.ndarray], share: float, order: Order, bits: int) -> list[list]:
    """Rows of PACKED: for each bucket the prints and sizes of the sets that have hashes there, how many, where in the prefix, and 32 bits of each."""
    heads = [order.prefix(s, share) for s in sets]
    lengths, sizes = np.array([len(h) for h in heads], dtype=np.int64), np.array([len(s) for s in sets], dtype=np.int64)
    if not lengths.sum():
        return [[] for _ in PACKED.split(",")]
    t = np.concatenate(heads).view(np.uint64)
    owner = np.repeat(np.arange(len(sets)), lengths)
    at = np.arange(len(t)) - np.repeat(np.cumsum(lengths) - lengths, lengths)
    places = (at * 255 // sizes[owner]).astype(np.uint8)
    bucket = (t >> np.uint64(64 - bits)).astype(np.int64)
    hashes = ((t >> np.uint64(32 - bits)) & np.uint64(0xFFFFFFFF)).astype("<u4")
    by = np.lexsort((owner, bucket))
    bucket, owner, places, hashes = bucket[by], owner[by], places[by], hashes[by]
    cuts = np.flatnonzero(np.diff(bucket)) + 1
    rows: list[list] = [[] for _ in PACKED.split(",")]
    for b, o, p, h in zip(bucket[np.r_[0, cuts]], np.split(owner, cuts), np.split(places, cuts), np.split(hashes, cuts), strict=True):
        who, runs = np.unique(o, return_counts=True)
        for column, value in zip(rows, (int(b), prints[who].tobytes(), sizes[who].astype("<u4").tobytes(), runs.astype("<u4").tobytes(), p.tobytes(), h.tobytes()), strict=True):
            column.append(value)
    return rows


def _unpacked(table: pa.Table, name: str, kind: str) -> np.ndarray:
    return np.concatenate([np.frombuffer(x, dtype=kind) for x in table.column(name).to_pylist()])


def _shared(table: pa.Table) -> pa.Table:
    fp, n, runs = _unpacked(table, "fps", "<i8"), _unpacked(table, "sizes", "<u4").astype(np.int64), _unpacked(table, "runs", "<u4")
    fp, n, h, p = np.repeat(fp, runs), np.repeat(n, runs), _unpacked(table, "hashes", "<u4"), _unpacked(table, "places", "u1").astype(np.int64)
    by = np.lexsort((p, fp, h))
    fp, n, h, p = fp[by], n[by], h[by], p[by]
    new = np.r_[True, (h[1:] != h[:-1]) | (fp[1:] != fp[:-1])]  # copies of a set are one set
    fp, n, h, p = fp[new], n[new], h[new], p[new]
    _, at, counts = np.unique(h, return_inverse=True, return_counts=True)
    c = counts[at]
    many = c > 1
    t = (np.int64(table.column("bucket")[0].as_py()) << np.int64(32)) | h.astype(np.int64)
    first = -(-p * n // 255)  # the place is at least that
    pa.default_memory_pool().release_unused()
    return pa.table({"t": t[many], "fp": fp[many], "n": n[many].astype(np.int32), "at": first[many].astype(np.int32), "c": c[many].astype(np.int32)})


def shared_hashes(packed: DataFrame) -> DataFrame:
    """(t, fp, n, at, c): hashes (`t`, cut short) that the prefixes of `c` > 1 sets have, the sets, their sizes, and a lower bound of the place."""
    return packed.groupBy("bucket").applyInArrow(_shared, SHARED)


def enough(n: Column, i: Column, m: Column, j: Column, share: float) -> Column:
    """What follows places i and j must suffice if these hold the first hash that both sets have."""
    return F.least(n - i, m - j) >= F.lit(share / (1 + share)) * (n + m) - F.lit(_SLACK)


def slice_of(s: np.ndarray, share: float) -> np.ndarray:
    """A quarter (below a share of 0.75 half) of a set by hash, each in 32 bits."""
    u = s.view(np.uint64)
    u = u[(u & np.uint64(3 if share >= 0.75 else 1)) == 0]
    return np.unique((u >> np.uint64(2)).astype(np.uint32)).view(np.int32)


def may_reach(n: Column, x: Column, m: Column, y: Column, share: float) -> Column:
    """Whether sets of sizes n and m with slices x and y can be that similar; true for all that are."""
    most = F.size(F.array_intersect(x, y)) + F.least(n - F.size(x), m - F.size(y))
    return most >= F.lit(share / (1 + share)) * (n + m) - F.lit(_SLACK)


def alike(x: Column, y: Column, share: float) -> Column:
    both = F.size(F.array_intersect(x, y))
    return both >= F.lit(share) * (F.size(x) + F.size(y) - both)
