"""Table functions for SQL users: the grams of a text, and the candidate thresholds of some scores, as rows."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="gram string")
class QgramRows:
    """`qgram_rows(text, q)`: distinct grams of q characters in order of their first place; a shorter text that is not empty is its own gram."""

    def eval(self, text: str, q: int) -> Iterator[tuple[str]]:
        if text:
            for gram in dict.fromkeys([text[i : i + q] for i in range(len(text) - q + 1)] or [text]):
                yield (gram,)


@udtf(returnType="theta double, rk int")
class CandidateRows:
    """`candidate_rows(scores, lo, hi)`: from the scores of positives, the distinct ones in the range and its upper end, the largest first."""

    def eval(self, scores: list[float], lo: float, hi: float) -> Iterator[tuple[float, int]]:
        kept = {float(s) for s in scores or [] if s is not None and lo <= s <= hi} | {float(hi)}
        for rank, theta in enumerate(sorted(kept, reverse=True), 1):
            yield theta, rank


def register_table_functions(spark: SparkSession) -> None:
    spark.udtf.register("qgram_rows", QgramRows)
    spark.udtf.register("candidate_rows", CandidateRows)
