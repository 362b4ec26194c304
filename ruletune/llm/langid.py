"""Language identification as a mixture: expectation-maximisation over hashed character trigrams.

Training sums trigram counts of each language over a bounded hash sample of labelled documents (`per_lang` documents of each
language in expectation).  A document is then a mixture of the learned languages; EM estimates the proportions, and the set of
languages is chosen by penalised likelihood (nested sets in the order of the proportions).  Overlapping trigrams repeat
evidence, so log likelihoods are divided by three before the penalty.

Null text, or a text without a letter: `und`, score 0.  No learned language: `und`, score 0.  Null ids and repeated rows stay rows.
More than `MAX_LANGS` languages: an error, as the broadcast table's size is bounded by languages times buckets.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import held_out, map_columns, unit_hash

BUCKET_BITS, MAX_LANGS, ORDER, SMOOTH = 15, 512, 3, 0.5
_BUCKETS = 1 << BUCKET_BITS
_ASCII = np.array([c | 32 if 65 <= c <= 90 else c if 97 <= c <= 122 else 32 for c in range(128)], dtype=np.uint32)


def grams(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of a text's trigrams and how often each occurs; what is no letter counts as a blank."""
    points = np.frombuffer(f" {text.lower()} ".encode("utf-32-le"), dtype=np.uint32)
    low = points < 128
    points = np.where(low, _ASCII[np.where(low, points, 0)], points)
    points = points[np.concatenate(([True], (points[1:] != 32) | (points[:-1] != 32)))]  # runs of blanks as one
    if len(points) < ORDER:
        return np.empty(0, dtype=np.int64), np.empty(0)
    mixed = points[:-2] * np.uint32(0x9E3779B1) ^ (points[1:-1] * np.uint32(0x85EBCA77)) << np.uint32(1) ^ points[2:] * np.uint32(0xC2B2AE3D)
    buckets = (mixed * np.uint32(0x27D4EB2F)) >> np.uint32(32 - BUCKET_BITS)
    if len(buckets) < 2000:
        found, counts = np.unique(buckets, return_counts=True)
        return found.astype(np.int64), counts.astype(float)
    counts = np.bincount(buckets, minlength=_BUCKETS)
    found = np.flatnonzero(counts)
    return found, counts[found].astype(float)


@dataclass(frozen=True)
class LanguageModel:
    langs: tuple[str, ...]
    logp: np.ndarray  # buckets x languages

    def mixture(self, text: str, penalty: float = 2.0, rounds: int = 40) -> tuple[dict[str, float], float]:
        """Proportions of the chosen languages, and the score of the first."""
        found, counts = grams(text)
        total = counts.sum()
        if not self.langs or not total:
            return {}, 0.0
        table = self.logp[found]
        peak = table.max(axis=1, keepdims=True)
        likely = np.exp(table - peak)
        alone = counts @ (table - peak)
        best = int(alone.argmax())
        price = penalty * np.log(total + 1)

        def climb(among: np.ndarray) -> tuple[np.ndarray, float]:
            part = np.ascontiguousarray(likely[:, among])
            weights, value = np.full(len(among), 1 / len(among)), -np.inf
            for _ in range(rounds):
                mass = part @ weights
                now = float(counts @ np.log(mass))
                if now - value < 1e-3 * ORDER:
                    break
                value = now
                weights = weights * ((counts / mass) @ part) / total
            return weights, value

        chosen, shares, value = np.array([best]), np.ones(1), alone[best] / ORDER
        if len(self.langs) > 1:
            everything = np.arange(len(self.langs))
            weights, top = climb(everything)
            if (top - alone[best]) / ORDER > price:  # no set of two or more can otherwise pay its price
                order = np.argsort(-weights, kind="stable")
                for k in range(2, len(order) + 1):
                    if weights[order[k - 1]] < 0.01:
                        break
                    inner, reached = climb(order[:k])
                    if reached / ORDER - (k - 1) * price > value:
                        chosen, shares, value = order[:k], inner, reached / ORDER - (k - 1) * price
        if len(chosen) == 1:
            score = float(1 / np.exp(np.minimum((alone - alone[best]) / ORDER, 0)).sum())
        else:
            score = float(shares.max())
        return {self.langs[c]: float(s) for c, s in sorted(zip(chosen, shares, strict=True), key=lambda x: -x[1])}, min(1.0, score)

    def predict(self, text: str | None) -> tuple[str, float, str]:
        """Language, score, and the proportions as text."""
        if text is None or not any(map(str.isalpha, text)):
            return "und", 0.0, ""
        shares, score = self.mixture(text)
        if not shares:
            return "und", 0.0, ""
        return next(iter(shares)), score, ",".join(f"{k}:{v:.3f}" for k, v in shares.items())


def train(docs: DataFrame, per_lang: int = 4000, seed: int = 17) -> LanguageModel:
    """A model from `docs` (doc_id, text, lang): those not held out, with a language."""
    known = docs.where(~held_out() & F.col("lang").isNotNull())
    sizes = {r["lang"]: r["n"] for r in known.groupBy("lang").agg(F.count("*").alias("n")).orderBy("lang").limit(MAX_LANGS + 1).collect()}
    if len(sizes) > MAX_LANGS:
        raise ValueError(f"more than {MAX_LANGS} languages")
    langs = tuple(sorted(sizes))
    if not langs:
        return LanguageModel((), np.zeros((_BUCKETS, 0)))
    rate = F.lit(0.0)
    for lang, n in sizes.items():
        rate = F.when(F.col("lang") == lang, F.lit(min(1.0, per_lang / n))).otherwise(rate)
    sample = known.where(unit_hash(seed, "doc_id") < rate).where("text IS NOT NULL")
    at = {x: i for i, x in enumerate(langs)}

    # The scan keeps its own tasks; the bounded sample is dealt over a few, so that few partial tables are summed.
    def make() -> Callable[..., list]:
        def work(names, texts):
            sums: dict[int, np.ndarray] = {}
            for name, text in zip(names.to_pylist(), texts.to_pylist(), strict=True):
                found, counts = grams(text)
                sums.setdefault(at[name], np.zeros(_BUCKETS))[found] += counts
            keys = [(k, int(b)) for k, v in sums.items() for b in np.flatnonzero(v)]
            return [[k for k, _ in keys], [b for _, b in keys], [int(sums[k][b]) for k, b in keys]]

        return work

    parts = map_columns(sample.select("lang", "text").repartition(16), ["lang", "text"], "lang int, bucket int, n long", make).groupBy("lang", "bucket").agg(F.sum("n").alias("n"))
    table = parts.toPandas()  # at most languages x buckets rows
    counts = np.zeros((_BUCKETS, len(langs)))
    counts[table["bucket"].to_numpy(dtype=np.int64), table["lang"].to_numpy(dtype=np.int64)] = table["n"].to_numpy(dtype=float)
    counts += SMOOTH
    return LanguageModel(langs, np.log(counts / counts.sum(axis=0)))


def identify(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """(doc_id, held_out, lang_pred, score, mixture) for every row of `docs`."""
    shared = docs.sparkSession.sparkContext.broadcast((model.langs, model.logp))

    def make() -> Callable[..., list]:
        learned = LanguageModel(*shared.value)

        def work(ids, held, texts):
            made = [learned.predict(t) for t in texts.to_pylist()]
            return [ids, held, [m[0] for m in made], [m[1] for m in made], [m[2] for m in made]]

        return work

    return map_columns(docs.select("doc_id", held_out().alias("held_out"), "text"), ["doc_id", "held_out", "text"], "doc_id long, held_out boolean, lang_pred string, score double, mixture string", make)
