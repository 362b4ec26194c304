"""Benchmark decontamination by winnowing.

Every k-gram of words is hashed; of each window of w neighbouring hashes the least is kept (the last of equal ones).  With
k + w - 1 = 13 any span of 13 shared words keeps a common hash on both sides, at matching places.  Document and benchmark fingerprints
are joined, and each hit is extended word by word to the whole shared run.  Items of fewer than 13 words are one window: their
grams of that very length are all kept, so none is missed.

Words are numbered by the benchmark's vocabulary, so extension compares words, not hashes.  The benchmark is taken in blocks of
at most `block_bytes` of text, each broadcast; documents are read once for each block and only narrow results move.

Null or wordless text: no words, no hits.  Null or wordless item: no window.  Null item id: its words count, its id is left out of the list and of
n_items.  Repeated rows stay rows; repeated item ids count once.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import ArrayType, LongType, StructField, StructType, _parse_datatype_string

from .shared import as_bytes, settle, small_batches

SPAN, GRAM, BLOCK = 13, 7, 32 << 20
_SPANS = ArrayType(StructType([StructField("a", LongType()), StructField("b", LongType())]))
#: Lower case for A-Z, a blank for any other ASCII byte that is neither a digit nor a lower-case letter.
_TABLE = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))
_MIX = np.uint64(0x9E3779B97F4A7C15)


def words_of(text: bytes | None) -> list[bytes]:
    return (text or b"").translate(_TABLE).split()


def gram_hashes(ids: np.ndarray, k: int) -> np.ndarray:
    """A 64-bit hash of each run of k word numbers."""
    mixed = (ids.astype(np.uint64) + np.uint64(1)) * _MIX
    mixed ^= mixed >> np.uint64(29)
    n = len(ids) - k + 1
    if n <= 0:
        return np.empty(0, dtype=np.uint64)
    out = mixed[:n].copy()
    for i in range(1, k):
        out *= np.uint64(0xD6E8FEB86659FD93)
        out += mixed[i : i + n]
    out ^= out >> np.uint64(32)
    return out * _MIX


def winnow(hashes: np.ndarray, window: int) -> np.ndarray:
    """Places of the hashes that are the least of some window, the last of equal ones."""
    n = len(hashes)
    if n <= window:
        return np.array([n - 1 - int(hashes[::-1].argmin())], dtype=np.int64) if n else np.empty(0, dtype=np.int64)
    views = np.lib.stride_tricks.sliding_window_view(hashes, window)[:, ::-1]
    return np.unique(np.arange(len(views)) + window - 1 - views.argmin(axis=1))


@dataclass
class _Block:
    """A block of benchmark items, ready for look-ups."""

    items: list[tuple[int | None, np.ndarray]]
    vocabulary: dict[bytes, int]
    span: int
    gram: int
    prints: np.ndarray = field(init=False)
    places: dict[int, list[tuple[int, int]]] = field(init=False)
    short: dict[int, dict[bytes, list[int]]] = field(init=False)
    short_prints: dict[int, np.ndarray] = field(init=False)

    def __post_init__(self) -> None:
        self.places, self.short, shorts = {}, {}, {}
        for i, (_, ids) in enumerate(self.items):
            if len(ids) < self.span:
                self.short.setdefault(len(ids), {}).setdefault(ids.tobytes(), []).append(i)
                shorts.setdefault(len(ids), []).append(gram_hashes(ids, len(ids)))
            else:
                hashes = gram_hashes(ids, self.gram)
                for p in winnow(hashes, self.span - self.gram + 1):
                    self.places.setdefault(int(hashes[p]), []).append((i, int(p)))
        self.prints = np.array(sorted(self.places), dtype=np.uint64)
        self.short_prints = {n: np.unique(np.concatenate(x)) for n, x in shorts.items()}

    def match(self, words: list[bytes]) -> tuple[list[tuple[int, int]], set[int]]:
        """Spans of document words inside occurrences of windows, and the items they belong to."""
        if not words or not self.items:
            return [], set()
        get = self.vocabulary.get
        ids = np.fromiter((get(w, -1) for w in words), dtype=np.int32, count=len(words))
        spans: list[tuple[int, int]] = []
        items: set[int] = set()
        if len(self.prints) and len(ids) >= self.span:
            hashes = gram_hashes(ids, self.gram)
            kept = winnow(hashes, self.span - self.gram + 1)
            done: dict[tuple[int, int], int] = {}  # item and shift: how far a run is known
            for p in kept[_among(hashes[kept], self.prints)]:
                for i, q in self.places[int(hashes[p])]:
                    if done.get((i, p - q), -1) > p:
                        continue
                    left, right = _extend(ids, self.items[i][1], int(p), q)
                    done[(i, p - q)] = right
                    if right - left >= self.span:
                        spans.append((left, right))
                        items.add(i)
        for n, known in self.short.items():
            hashes = gram_hashes(ids, n)
            for p in np.flatnonzero(_among(hashes, self.short_prints[n])):
                if found := known.get(ids[p : p + n].tobytes()):
                    spans.append((int(p), int(p) + n))
                    items.update(found)
        return spans, items


def _among(hashes: np.ndarray, known: np.ndarray) -> np.ndarray:
    if not len(known) or not len(hashes):
        return np.zeros(len(hashes), dtype=bool)
    at = np.searchsorted(known, hashes)
    return known[np.minimum(at, len(known) - 1)] == hashes


def _extend(doc: np.ndarray, item: np.ndarray, p: int, q: int) -> tuple[int, int]:
    """The longest shared run through document place p and item place q, as a span of the document; words beyond the vocabulary match nothing."""
    back = min(p, q)
    differ = np.flatnonzero(doc[p - back : p][::-1] != item[q - back : q][::-1])
    left = p - (int(differ[0]) if len(differ) else back)
    ahead = min(len(doc) - p, len(item) - q)
    differ = np.flatnonzero(doc[p : p + ahead] != item[q : q + ahead])
    return left, p + (int(differ[0]) if len(differ) else ahead)


def merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def _blocks(benchmark: DataFrame, block_bytes: int) -> tuple[int, Iterator[list[tuple[int | None, bytes]]]]:
    """The number of blocks, and the items of each; the number grows with the benchmark, what is held at a time does not."""
    items = benchmark.select("item_id", "text").where("text IS NOT NULL")
    total = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(1, -(-total // block_bytes))
    part = F.pmod(F.xxhash64("text"), F.lit(n))
    return n, ([(r["item_id"], r["text"].encode()) for r in (items if n == 1 else items.where(part == k)).toLocalIterator()] for k in range(n))


def _prepared(rows: list[tuple[int | None, bytes]], span: int, gram: int) -> tuple[list[tuple[int | None, np.ndarray]], dict[bytes, int], int, int]:
    vocabulary: dict[bytes, int] = {}
    items = []
    for item, text in sorted(rows, key=lambda r: (r[0] is None, r[0] or 0, r[1])):
        if words := words_of(text):
            items.append((item, np.array([vocabulary.setdefault(w, len(vocabulary)) for w in words], dtype=np.int32)))
    return items, vocabulary, span, gram


#: Gets the documents' columns, and for each document its number of words, its hit words and the items found; returns the output's columns.
Finish = Callable[[list[pa.Array], list[int], list[int], list[list[int]]], list]


def scan(docs: DataFrame, benchmark: DataFrame, finish: Finish, schema: StructType, span: int = SPAN, gram: int = GRAM, block_bytes: int = BLOCK) -> DataFrame:
    """`docs` against all blocks of the benchmark, one pass each; the last pass hands over to `finish`.

    Between passes the spans and items so far stand in front of the documents' columns.
    """
    n, blocks = _blocks(benchmark, block_bytes)
    text_at, so_far = docs.columns.index("text"), [StructField("_spans", _SPANS), StructField("_items", ArrayType(LongType()))]
    middle = StructType([*so_far, *(StructField(f"c{i}", f.dataType) for i, f in enumerate(docs.schema.fields))])
    between, out, found = to_arrow_schema(middle), to_arrow_schema(schema), docs
    for k, rows in enumerate(blocks):
        shared, first, last = docs.sparkSession.sparkContext.broadcast(_prepared(rows, span, gram)), k == 0, k == n - 1

        def run(batches, shared=shared, first=first, last=last):
            block = _Block(*shared.value)
            for batch in small_batches(batches):
                own = batch.columns if first else batch.columns[2:]
                old = [([], [])] * batch.num_rows if first else zip([[(x["a"], x["b"]) for x in s] for s in batch.column(0).to_pylist()], batch.column(1).to_pylist(), strict=True)
                counts, spans, items = [], [], []
                for (was, had), text in zip(old, as_bytes(own[text_at]), strict=True):
                    words = words_of(text)
                    new, which = block.match(words)
                    counts.append(len(words))
                    spans.append(merged(was + new))
                    items.append(sorted({*had, *(block.items[i][0] for i in which if block.items[i][0] is not None)}))
                if last:
                    made = finish(own, counts, [sum(b - a for a, b in s) for s in spans], items)
                    yield pa.RecordBatch.from_arrays([x if isinstance(x, pa.Array) else pa.array(x, f.type) for x, f in zip(made, out, strict=True)], schema=pa.schema([pa.field(f.name, x.type if isinstance(x, pa.Array) else f.type) for x, f in zip(made, out, strict=True)]))
                else:
                    said = [[{"a": a, "b": b} for a, b in s] for s in spans]
                    yield pa.RecordBatch.from_arrays([pa.array(said, between.field(0).type), pa.array(items, between.field(1).type), *own], names=between.names)

        found = found.mapInArrow(run, schema if last else middle)
        if not last:
            found = settle(found)  # so that one block is held at a time
    return found


def report(docs: DataFrame, benchmark: DataFrame, span: int = SPAN, gram: int = GRAM, block_bytes: int = BLOCK) -> DataFrame:
    """(doc_id, n_words, n_hit, n_items, items_sha256, contaminated) for every row of `docs` (doc_id, text)."""

    def finish(columns, words, hit, items):
        listed = [sorted(map(str, x)) for x in items]
        return [columns[0], words, hit, [len(x) for x in listed], [hashlib.sha256(",".join(x).encode()).hexdigest() for x in listed], [h > 0 and 20 * h >= w for h, w in zip(hit, words, strict=True)]]

    schema = "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean"
    return scan(docs.select("doc_id", "text"), benchmark, finish, _parse_datatype_string(schema), span, gram, block_bytes)


def keep_uncontaminated(docs: DataFrame, benchmark: DataFrame, span: int = SPAN, gram: int = GRAM, block_bytes: int = BLOCK) -> DataFrame:
    """`docs` without documents of which a twentieth or more of the words are hit; every column stays as it is."""

    def finish(columns, words, hit, items):
        keep = pa.array([not h or 20 * h < w for h, w in zip(hit, words, strict=True)], pa.bool_())
        return [c.filter(keep) for c in columns]

    return scan(docs, benchmark, finish, docs.schema, span, gram, block_bytes)
