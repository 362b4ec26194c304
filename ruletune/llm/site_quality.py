"""Quality by hierarchical empirical Bayes: document evidence, host posterior, path posterior.

A logistic model on byte and word statistics gives each document a probability of good quality.  Hosts then get a posterior mean
of these probabilities, shrunk toward the global mean by as many pseudo-documents as the spread between hosts supports; paths
are shrunk toward their host the same way.  A document's score moves its own log odds by how far its path (without the document
itself) stands from the global mean.  Sums over hosts and paths are grouped aggregations with partial sums, so a hot host is no hot task.

The classifier is fitted on a bounded hash sample of labelled rows that are not held out (`bound` rows in expectation).
Null or empty text: features zero.  Null host or path: a host or path of its own.  No labels: probability one half.  Null ids and
repeated rows stay rows.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import as_bytes, held_out, map_columns, settle, unit_hash

SALTS = 16
_LETTER, _UPPER = bytes([*range(65, 91), *range(97, 123), *range(128, 256)]), bytes(range(65, 91))
_DIGIT, _SPACE, _SYMBOL = b"0123456789", b" \t\n\x0b\x0c\r", b"#*$%&|<>{}[]=@^~_\\/"


def features(text: bytes | None) -> list[float]:
    """Statistics of a text that tell prose from junk."""
    text = text or b""
    n = len(text)
    if not n:
        return [0.0] * 12
    count = lambda chars: n - len(text.translate(None, chars))
    words = text.split()
    w, lines = max(1, len(words)), [x for x in text.split(b"\n") if x and not x.isspace()]
    seen: dict[bytes, int] = {}
    for x in words:
        seen[x] = seen.get(x, 0) + 1
    stops = sum(text.count(x) for x in (b". ", b".\n", b", "))
    return [1.0, count(_LETTER) / n, count(_UPPER) / n, count(_DIGIT) / n, min(1.0, 10 * count(_SYMBOL) / n), min(1.0, 10 * text.count(b"!") / n), len(seen) / w, max(seen.values(), default=0) / w, min(2.0, n / w / 10), min(1.0, 5 * stops / w), np.log1p(w) / 10, len(set(lines)) / max(1, len(lines))]


@dataclass(frozen=True)
class EvidenceModel:
    weights: tuple[float, ...]
    centre: tuple[float, ...]
    scale: tuple[float, ...]

    def probability(self, rows: np.ndarray) -> np.ndarray:
        if not self.weights:
            return np.full(len(rows), 0.5)
        x = (rows - np.array(self.centre)) / np.array(self.scale)
        return np.clip(1 / (1 + np.exp(-np.clip(np.c_[np.ones(len(x)), x] @ np.array(self.weights), -30, 30))), 1e-4, 1 - 1e-4)


def fit(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, rounds: int = 30) -> EvidenceModel:
    """Ridge logistic regression by Newton steps."""
    if len(y) == 0 or y.min() == y.max():
        return EvidenceModel((), (), ())
    centre, scale = x.mean(axis=0), np.maximum(x.std(axis=0), 1e-6)
    z = np.c_[np.ones(len(x)), (x - centre) / scale]
    w, penalty = np.zeros(z.shape[1]), ridge * np.r_[1e-6, np.ones(z.shape[1] - 1)]
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        step = np.linalg.solve((z * (p * (1 - p) + 1e-9)[:, None]).T @ z + np.diag(penalty), z.T @ (y - p) - penalty * w)
        w = w + step
        if np.abs(step).max() < 1e-8:
            break
    return EvidenceModel(tuple(map(float, w)), tuple(map(float, centre)), tuple(map(float, scale)))


def train(docs: DataFrame, labels: DataFrame, bound: int = 20_000, seed: int = 31) -> EvidenceModel:
    known = labels.where("quality IN (0, 1) AND doc_id IS NOT NULL").where(~held_out()).groupBy("doc_id").agg(F.max("quality").alias("label"))
    chosen = known.where(unit_hash(seed, "doc_id") < F.lit(min(1.0, bound / max(1, known.count()))))

    # The sample's ids are bounded by `bound` in expectation, so they travel and the texts stay.
    def make() -> Callable[..., list]:
        return lambda ids, ys, texts: [ids, ys, [features(t) for t in as_bytes(texts)]]

    found = map_columns(docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id"), ["doc_id", "label", "text"], "doc_id long, label int, x array<double>", make)
    rows = sorted((r["doc_id"], r["label"], *r["x"]) for r in found.toLocalIterator())  # bounded by the sample
    if not rows:
        return EvidenceModel((), (), ())
    table = np.array(rows, dtype=float)
    return fit(table[:, 2:], table[:, 1])


def evidence(docs: DataFrame, model: EvidenceModel, host: Column, path: Column) -> DataFrame:
    """(doc_id, held_out, host, path, doc_score) for every row."""

    def make() -> Callable[..., list]:
        return lambda ids, held, hosts, paths, texts: [ids, held, hosts, paths, model.probability(np.array([features(t) for t in as_bytes(texts)], dtype=float))]

    rows = docs.select("doc_id", held_out().alias("held_out"), host.alias("host"), path.alias("path"), "text")
    return map_columns(rows, ["doc_id", "held_out", "host", "path", "text"], "doc_id long, held_out boolean, host string, path string, doc_score double", make)


def _strength(groups: DataFrame, parent_mean: Column) -> float:
    """Pseudo-documents of the prior: what is left of the spread between group means, after that within groups, by moments."""
    row = groups.where("n >= 2").agg(
        F.sum(F.col("n") * F.pow(F.col("s") / F.col("n") - parent_mean, 2)).alias("between"), F.sum(F.col("q") - F.col("s") * F.col("s") / F.col("n")).alias("within"), F.sum("n").alias("n"), F.count("*").alias("g")
    ).first()
    if not row["g"] or row["n"] <= row["g"]:
        return 50.0
    within = max(row["within"], 0.0) / (row["n"] - row["g"])
    spread = (row["between"] - row["g"] * within) / row["n"]
    return float(min(1000.0, max(1.0, within / spread))) if spread > 1e-9 and within > 0 else 1000.0


def shrink(rows: DataFrame) -> DataFrame:
    """`evidence` rows with host_post, path_post, score."""
    rows = settle(rows)
    paths = settle(rows.groupBy("host", "path").agg(F.count("*").alias("n"), F.sum("doc_score").alias("s"), F.sum(F.col("doc_score") * F.col("doc_score")).alias("q")))
    total = paths.agg(F.sum("n").alias("n"), F.sum("s").alias("s")).first()
    if not total["n"]:
        return rows.select("*", *(F.lit(None).cast("double").alias(x) for x in ("host_post", "path_post", "score")))
    mean = float(total["s"] / total["n"])
    hosts = paths.groupBy("host").agg(*(F.sum(x).alias(x) for x in ("n", "s", "q")))
    k_host = _strength(hosts, F.lit(mean))
    hosts = hosts.select("host", F.col("n").alias("hn"), F.col("s").alias("hs"), ((F.lit(k_host * mean) + F.col("s")) / (F.lit(k_host) + F.col("n"))).alias("host_post"))
    both = paths.join(hosts.withColumnRenamed("host", "_h"), F.col("host").eqNullSafe(F.col("_h"))).drop("_h")
    k_path = _strength(both, F.col("hs") / F.col("hn"))
    spread = both.select(F.col("host").alias("_h"), F.col("path").alias("_p"), "host_post", F.col("n").alias("_n"), F.col("s").alias("_s"), F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("_salt"))
    salted = rows.withColumn("_pick", F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int"))
    joined = salted.join(spread, F.col("host").eqNullSafe(F.col("_h")) & F.col("path").eqNullSafe(F.col("_p")) & (F.col("_pick") == F.col("_salt")))
    logit = lambda p: F.log(p / (1 - p))
    others = (F.lit(k_path) * F.col("host_post") + F.col("_s") - F.col("doc_score")) / (F.lit(k_path) + F.col("_n") - 1)
    safe = F.greatest(F.lit(1e-4), F.least(F.lit(1 - 1e-4), others))
    post = (F.lit(k_path) * F.col("host_post") + F.col("_s")) / (F.lit(k_path) + F.col("_n"))
    odds = logit(F.col("doc_score")) + logit(safe) - logit(F.lit(min(1 - 1e-4, max(1e-4, mean))))
    return joined.select("doc_id", "held_out", "host", "path", "doc_score", "host_post", post.alias("path_post"), (1 / (1 + F.exp(-odds))).alias("score"))


def classify(docs: DataFrame, labels: DataFrame, host: Column | None = None, path: Column | None = None, threshold: float = 0.5) -> DataFrame:
    """(doc_id, held_out, host, path, doc_score, host_post, path_post, score, kept); host is `source` and path is `lang` within it unless given."""
    host, path = F.col("source") if host is None else host, F.col("lang") if path is None else path
    found = shrink(evidence(docs, train(docs, labels), host, path))
    return found.withColumn("kept", F.col("score") >= threshold)


def url_parts(url: Column) -> tuple[Column, Column]:
    """Host (without `www.` or `m.`) and first path segment of a URL, for pages."""
    host = F.regexp_replace(F.lower(F.regexp_extract(url, r"^[a-zA-Z]+://([^/:?#]+)", 1)), r"^(www|m)\.", "")
    return F.when(host != "", host), F.regexp_extract(url, r"^[a-zA-Z]+://[^/?#]+/([^/?#]*)", 1)
