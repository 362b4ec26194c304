"""Toxicity by compression distance: one zstandard dictionary trained on toxic text, one on ordinary text, windows of text under both.

A text is cut into overlapping windows of `WIDTH` words, `STEP` words apart.  A window is compressed under the ordinary dictionary and under
the toxic one, which has the ordinary one in front; what the second saves is the window's distance, and a window with a distance of LEAST or more speaks
for toxicity.  Most text of a toxic document is ordinary, and so is most of a dictionary trained on it; therefore the places of the trained toxic
dictionary stay whose `MATCH` bytes, the least that a match has, toxic training documents have beyond chance.  Each half of the training documents is
measured under dictionaries of the other half, so no window speaks in calibration because it was learned by heart.

A document's evidence is the log likelihood ratio of the distances of its windows, at the rates that toxic and ordinary training documents have of each
distance (a window that occurs again in its document speaks once); the cut above which it counts as toxic is calibrated on training rows too, and a score is
the logistic function of the evidence beyond it.

The classifier is fitted on a bounded hash sample of labelled rows that are not held out (`per_class` documents of each label in
expectation, whole texts of up to `longest` bytes; of near copies the one of the smallest id).  Scores cover whole texts.  Null or empty text: no window, the score of no evidence, below one half.
No label of a kind, or too little text to train on: every score is the smoothed base rate, below one half.  Null ids and repeated rows stay rows.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from dataclasses import astuple, dataclass

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import as_bytes, held_out, map_columns, small_batches, unit_hash

WIDTH, STEP, LONGEST = 6, 4, 64
DICTIONARY, SEGMENT, GRAM, MATCH = 32 << 10, 16, 6, 7
LEAST, MOST, CHANCE, CAUTION, SLAB = 3, 7, 1e-8, 4.0, 1 << 17
#: Opens every window and both dictionaries, so that windows of any length are long enough to be compressed; no text has these bytes.
_CARRIER = np.frombuffer(b"{<[(/&%$", dtype=np.uint8)
#: Lower case for A-Z; a blank for any other byte of ASCII that is no letter.
_TABLE = bytes(c | 32 if 65 <= c <= 90 else c if 97 <= c <= 122 or c >= 128 else 32 for c in range(256))

Spanned = tuple[bytes, np.ndarray]  # a plain text and its windows


def plain(text: bytes | None) -> bytes:
    """Lower-case runs of letters and of bytes beyond ASCII, a blank around each; empty without any."""
    words = (text or b"").translate(_TABLE).split()
    return b" " + b" ".join(words) + b" " if words else b""


def windows(text: bytes) -> np.ndarray:
    """(start, length) of the windows of a `plain` text; every byte lies in one.  A run of more than LONGEST bytes counts as several words."""
    if not text:
        return np.empty((0, 2), dtype=np.int64)
    cuts = np.flatnonzero(np.frombuffer(text, dtype=np.uint8) == 32)
    for i in np.flatnonzero(np.diff(cuts) > LONGEST)[::-1]:
        cuts = np.insert(cuts, i + 1, np.arange(cuts[i] + LONGEST, cuts[i + 1], LONGEST))
    n = len(cuts) - 1
    first = np.arange(0, max(1, n - WIDTH + STEP), STEP)
    return np.stack([cuts[first], cuts[np.minimum(first + WIDTH, n)] + 1 - cuts[first]], axis=1)


def framed(text: bytes, spans: np.ndarray) -> tuple[bytes, np.ndarray]:
    """The windows behind one another, the carrier before each, and where they are."""
    size, c = spans[:, 1], len(_CARRIER)
    ends = np.cumsum(size + c)
    starts = ends - size - c
    at = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)
    out = np.empty(int(ends[-1]), dtype=np.uint8)
    out[np.repeat(starts + c, size) + at] = np.frombuffer(text, dtype=np.uint8)[np.repeat(spans[:, 0], size) + at]
    out[starts[:, None] + np.arange(c)] = _CARRIER
    return out.tobytes(), np.stack([starts, size + c], axis=1).astype(np.uint64)


class Meter:
    """Compressed lengths of windows under one dictionary."""

    def __init__(self, content: bytes) -> None:
        # The fast strategy leaves literals as they are, so a byte that the dictionary does not have costs a whole byte.
        params = zstandard.ZstdCompressionParameters(
            compression_level=1, format=zstandard.FORMAT_ZSTD1_MAGICLESS, strategy=zstandard.STRATEGY_FAST, min_match=MATCH, target_length=1, hash_log=17, window_log=20, write_content_size=0, write_dict_id=0, write_checksum=0
        )
        words = zstandard.ZstdCompressionDict(_CARRIER.tobytes() + content + _CARRIER.tobytes(), dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        self._pack = zstandard.ZstdCompressor(dict_data=words, compression_params=params)

    def __call__(self, buffer: bytes, spans: np.ndarray) -> np.ndarray:
        made = self._pack.multi_compress_to_buffer(zstandard.BufferWithSegments(buffer, spans.tobytes()), threads=1)
        return np.fromiter((len(made[i]) for i in range(len(made))), dtype=np.int64, count=len(made))


class Distance:
    """What the toxic dictionary saves on each window."""

    def __init__(self, ordinary: bytes, toxic: bytes) -> None:
        self._ordinary, self._toxic = Meter(ordinary), Meter(ordinary + toxic)

    def __call__(self, text: bytes, spans: np.ndarray) -> np.ndarray:
        """Windows go through in slabs, so a huge text needs little more than itself."""
        parts = (framed(text, spans[i : i + SLAB]) for i in range(0, len(spans), SLAB))
        found = [self._ordinary(*p) - self._toxic(*p) for p in parts]
        return np.concatenate(found) if found else np.empty(0, dtype=np.int64)


def speaking(text: bytes, spans: np.ndarray, distances: np.ndarray) -> np.ndarray:
    """How many different windows have a distance of LEAST, LEAST + 1, ... MOST or more; windows of equal words count once."""
    loud = np.flatnonzero(distances >= LEAST)
    words = {text[a : a + n]: min(d, MOST) for (a, n), d in zip(spans[loud].tolist(), distances[loud].tolist(), strict=True)}
    return np.bincount(np.array(list(words.values()), dtype=np.int64) - LEAST, minlength=MOST - LEAST + 1)


@dataclass(frozen=True)
class ToxicityModel:
    ordinary: bytes
    toxic: bytes
    weights: tuple[float, ...]  # of a window of each distance from LEAST to MOST
    silent: float  # of any other window
    cut: float
    flat: float  # the score of every text if there is no toxic dictionary

    def evidence(self, heard: np.ndarray, total: int) -> float:
        return float(heard @ np.array(self.weights)) + self.silent * float(total - heard.sum())

    def score(self, heard: np.ndarray, total: int) -> float:
        return 1 / (1 + math.exp(max(-40.0, min(40.0, self.cut - self.evidence(heard, total)))))

    def reader(self) -> Callable[[list[bytes | None]], list[tuple[float, int, int]]]:
        """A function from texts to their scores and numbers of speaking and of all windows."""
        if not self.toxic:
            return lambda texts: [(self.flat, 0, len(windows(plain(t)))) for t in texts]
        distance = Distance(self.ordinary, self.toxic)

        def read(texts: list[bytes | None]) -> list[tuple[float, int, int]]:
            out: list[tuple[float, int, int]] = []
            for group, spans, sizes in _together(texts):
                distances, end = distance(group, spans), 0
                for n in sizes.tolist():
                    heard = speaking(group, spans[end : end + n], distances[end : end + n])
                    out.append((self.score(heard, n), int(heard.sum()), n))
                    end += n
            return out

        return read


def _together(texts: list[bytes | None], room: int = 1 << 20) -> Iterator[tuple[bytes, np.ndarray, np.ndarray]]:
    """Texts behind one another up to about `room` bytes, their windows, and how many each has."""
    held, spans, sizes, at = [], [], [], 0
    for text in texts:
        said = plain(text)
        held.append(said)
        spans.append(windows(said) + np.array([at, 0]))
        sizes.append(len(spans[-1]))
        at += len(said)
        if at >= room:
            yield b"".join(held), np.concatenate(spans), np.array(sizes)
            held, spans, sizes, at = [], [], [], 0
    if held:
        yield b"".join(held), np.concatenate(spans), np.array(sizes)


def _trained(part: list[Spanned], size: int = DICTIONARY) -> bytes:
    """A dictionary of about `size` bytes trained on the windows of some documents; empty if they are too few."""
    samples = [t[a : a + n] for t, spans in part for a, n in spans.tolist()]
    try:
        return zstandard.train_dictionary(max(256, min(size, sum(map(len, samples)) // 4)), samples, k=SEGMENT, d=GRAM).as_bytes()
    except zstandard.ZstdError:
        return b""


def _runs(text: bytes) -> np.ndarray:
    """The MATCH bytes from each place on, as numbers."""
    points = np.frombuffer(text, dtype=np.uint8).astype(np.uint64)
    out = np.zeros(max(0, len(points) - MATCH + 1), dtype=np.uint64)
    for i in range(MATCH):
        out = (out << np.uint64(8)) | points[i : i + len(out)]
    return out


def _contrast(content: bytes, ordinary: list[Spanned], toxic: list[Spanned]) -> bytes:
    """What of a trained dictionary toxic documents have beyond chance (a likelihood ratio test on numbers of documents), equal pieces once."""
    runs = _runs(content)
    known = np.unique(runs)
    if not len(known):
        return b""
    seen = np.zeros((2, len(known)))
    for k, part in enumerate((ordinary, toxic)):
        for text, _ in part:
            found = np.unique(_runs(text))
            at = np.minimum(np.searchsorted(known, found), len(known) - 1)
            seen[k][at[known[at] == found]] += 1
    share, total = len(toxic) / (len(toxic) + len(ordinary)), np.maximum(seen.sum(axis=0), 1)
    part = seen[1] / total
    with np.errstate(divide="ignore", invalid="ignore"):
        bits = np.where(part > 0, part * np.log(part / share), 0) + np.where(part < 1, (1 - part) * np.log((1 - part) / (1 - share)), 0)
    tells = (part > share) & (seen[1] >= 3) & (total * bits > -math.log(CHANCE))
    inside = np.zeros(len(content) + 1, dtype=np.int64)
    for at in np.flatnonzero(tells[np.searchsorted(known, runs)]):
        inside[at : at + MATCH] = 1
    edges = np.flatnonzero(np.diff(np.concatenate(([0], inside))))
    return b"\0".join(dict.fromkeys(content[a:b] for a, b in zip(edges[::2], edges[1::2], strict=True)))


def fit(rows: list[tuple[bytes, int]], base: tuple[int, int]) -> ToxicityModel:
    """A model from training documents (text, label) and the numbers of ordinary and toxic labels among all training rows."""
    rate = min((base[1] + 0.5) / (sum(base) + 1), 0.49)
    nothing = ToxicityModel(b"", b"", (), 0.0, 0.0, rate)
    docs = [[(t, windows(t)) for t in (plain(x) for x, y in rows if y == k) if t] for k in (0, 1)]
    if min(map(len, docs)) < 2:
        return nothing
    halves = [[docs[k][h::2] for h in (0, 1)] for k in (0, 1)]
    learn = lambda ordinary, toxic: (_trained(ordinary), _contrast(_trained(toxic), ordinary, toxic))
    measures = [Distance(*learn(halves[0][h], halves[1][h])) for h in (0, 1)]
    found = [[(speaking(t, spans, measures[1 - h](t, spans)), len(spans)) for h in (0, 1) for t, spans in halves[k][h]] for k in (0, 1)]
    judged, learned = _calibrated(found, (base[0] / len(docs[0]), base[1] / len(docs[1]))), learn(*docs)
    return ToxicityModel(*learned, *judged, rate) if judged and all(learned) else nothing


def _calibrated(found: list[list[tuple[np.ndarray, int]]], weight: tuple[float, float]) -> tuple[tuple[float, ...], float, float] | None:
    """The weights of distances and of silence, and the cut of least weighted error, an ordinary document that is taken for toxic counting CAUTION
    times.  None if no distance is commoner in toxic documents.
    """
    heard, total = np.array([h for x in found for h, _ in x]), np.array([n for x in found for _, n in x])
    label = np.repeat([0, 1], [len(found[0]), len(found[1])])
    # Rates are of a distance or more, so that great ones, which are rare, have whole numbers to tell from; a greater one is worth no less.
    low, high = ((heard[label == k][:, ::-1].cumsum(axis=1)[:, ::-1].sum(axis=0) + 0.5) / (total[label == k].sum() + 1) for k in (0, 1))
    weights = np.maximum.accumulate(np.maximum(0.0, np.log(high / low)))
    silent = math.log((1 - high[0]) / (1 - low[0]))
    if weights[-1] <= 0 or silent >= 0:
        return None
    evidence = heard @ weights + silent * (total - heard.sum(axis=1))
    price = np.where(label == 1, weight[1], CAUTION * weight[0])
    order = np.argsort(-evidence, kind="stable")
    value = evidence[order]
    wrong = price[label == 1].sum() + np.concatenate(([0.0], np.cumsum(np.where(label == 1, -price, price)[order])))
    # A cut lies between unequal evidence, nearer to the toxic side, and no text without a speaking window reaches it.
    cuts = np.concatenate(([max(value[0], 0.0) + 1], 0.75 * value[:-1] + 0.25 * value[1:]))
    possible = np.concatenate(([True], (value[1:] < value[:-1]) & (cuts[1:] > 0)))
    at = int(np.argmin(np.where(possible, wrong[:-1], np.inf)))
    return tuple(weights.tolist()), silent, float(cuts[at])


def train(docs: DataFrame, labels: DataFrame, per_class: int = 2000, longest: int = 1 << 20, seed: int = 29) -> ToxicityModel:
    """Fit on labelled rows of `docs` (doc_id, text) that are not held out.

    The bound: `per_class` documents of each label in expectation, of those whose text has at most `longest` bytes.
    """
    known = labels.where("toxic IN (0, 1) AND doc_id IS NOT NULL").where(~held_out()).groupBy("doc_id").agg(F.max("toxic").alias("label"))
    size = {r["label"]: r["n"] for r in known.groupBy("label").agg(F.count("*").alias("n")).collect()}
    base = (size.get(0, 0), size.get(1, 0))
    rate = F.when(F.col("label") == 1, F.lit(min(1.0, per_class / max(1, base[1])))).otherwise(F.lit(min(1.0, per_class / max(1, base[0]))))
    chosen = known.where(unit_hash(seed, "doc_id") < rate)

    def make() -> Callable[..., list]:
        def sign(text: bytes | None) -> int:
            words = plain(text).split()
            return min((xxhash.xxh64_intdigest(b" ".join(words[i : i + 5]), 1) for i in range(max(1, len(words) - 4))), default=0) - (1 << 63)

        return lambda ids, marks, texts: [ids, marks, [sign(t) for t in as_bytes(texts)], texts]

    # The sample's ids are bounded by `per_class` in expectation, so they travel and the texts stay.
    picked = docs.select("doc_id", "text").where(F.coalesce(F.octet_length("text"), F.lit(0)) <= longest).join(F.broadcast(chosen), "doc_id")
    found = map_columns(picked, ["doc_id", "label", "text"], "doc_id long, label int, sign long, text string", make)
    found = found.groupBy("sign", "label").agg(F.min(F.struct("doc_id", "text")).alias("one"))  # near copies share the least shingle hash
    rows = sorted((r["one"]["doc_id"], (r["one"]["text"] or "").encode(), r["label"]) for r in found.toLocalIterator())
    return fit([(text, y) for _, text, y in rows], base)


def score(docs: DataFrame, model: ToxicityModel) -> DataFrame:
    """(doc_id, held_out, score, predicted, n_toxic_windows, n_windows) for every row of `docs`."""
    shared = docs.sparkSession.sparkContext.broadcast(astuple(model))

    def make() -> Callable[..., list]:
        read = ToxicityModel(*shared.value).reader()

        def work(ids, held, texts):
            made = read(as_bytes(texts))
            return [ids, held, [s for s, _, _ in made], [int(s >= 0.5) for s, _, _ in made], [k for _, k, _ in made], [n for _, _, n in made]]

        return work

    return map_columns(docs.select("doc_id", held_out().alias("held_out"), "text"), ["doc_id", "held_out", "text"], "doc_id long, held_out boolean, score double, predicted int, n_toxic_windows long, n_windows long", make)


def keep_ordinary(docs: DataFrame, model: ToxicityModel) -> DataFrame:
    """`docs` without the documents that the model calls toxic; every column stays as it is."""
    shared, at = docs.sparkSession.sparkContext.broadcast(astuple(model)), docs.columns.index("text")

    def run(batches):
        read = ToxicityModel(*shared.value).reader()
        for batch in small_batches(batches):
            yield batch.filter(pa.array([s < 0.5 for s, _, _ in read(as_bytes(batch.column(at)))], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
