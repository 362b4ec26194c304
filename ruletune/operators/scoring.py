"""Scores of record pairs: one row for each pair, one double column for each attribute and function."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.similarity import FORMS, once, similarity
from ..plans.rules import OpenTest, RuleSet, score_name


def forms_of(df: DataFrame, scores: list[tuple[str, str]], side: str, key: str = "rid") -> DataFrame:
    """Record id and every form that the scores need, made once for each record; columns carry the side's prefix."""
    needed = list(dict.fromkeys((a, similarity(fn).form) for a, fn in scores))
    made = df.select(F.col(key).alias(f"{side}id"), *{a: F.col(a).alias(f"{side}_{a}") for a, _ in needed}.values())
    for a, form in needed:
        name = f"{side}__{a}__{form}"
        made = made.withColumn(name, F.col(f"{side}_{a}")) if form == "raw" else once(made, name, FORMS[form](F.col(f"{side}_{a}")))
    return made.drop(*(f"{side}_{a}" for a, _ in needed))


def score_column(attr: str, fn: str, left: str = "l", right: str = "r") -> Column:
    f = similarity(fn)
    return f.score(F.col(f"{left}__{attr}__{f.form}"), F.col(f"{right}__{attr}__{f.form}"))


def score_pairs(pairs: DataFrame, df: DataFrame, scores: RuleSet | list[tuple[str, str]], right: DataFrame | None = None) -> DataFrame:
    """`pairs` (lid, rid, and any more) with the scores of their records in `df` (and `right`, for two relations)."""
    if isinstance(scores, RuleSet):
        scores.check(df)
        scores = scores.scores
    # Forms are many times larger than the files that Spark estimates them from; broadcast, they would fill the driver.
    both = pairs.join(forms_of(df, scores, "l").hint("merge"), "lid").join(forms_of(df if right is None else right, scores, "r").hint("merge"), "rid")
    return both.select(*[F.col(c) for c in pairs.columns], *(score_column(a, fn).alias(score_name(a, fn)) for a, fn in scores))


def scores_long(scores: DataFrame, tests: list[OpenTest], keep: tuple[str, ...] = ("label",)) -> DataFrame:
    """(keep..., tid, fn, score) from the wide frame, in one pass."""
    parts = F.array(*(F.struct(F.lit(t.tid).alias("tid"), F.lit(fn).alias("fn"), F.col(score_name(t.attr, fn)).alias("score")) for t in tests for fn in t.fns))
    return scores.select(*keep, F.explode(parts).alias("x")).select(*keep, "x.tid", "x.fn", "x.score")


def scores_wide(long: DataFrame, tests: list[OpenTest]) -> DataFrame:
    """The wide frame again, by pivoting on the known test and function names."""
    names = [score_name(t.attr, fn) for t in tests for fn in t.fns]
    named = {f"{t.tid}|{fn}": score_name(t.attr, fn) for t in tests for fn in t.fns}
    key = F.concat_ws("|", "tid", "fn")
    wide = long.withColumn("k", key).groupBy("lid", "rid", "label").pivot("k", list(named)).agg(F.first("score"))
    return wide.select("lid", "rid", "label", *(F.col(f"`{k}`").alias(v) for k, v in named.items())) if names else wide


def fill_missing(scores: DataFrame, mode: str = "fail", constant: float = 0.0) -> DataFrame:
    """Null scores by policy: `fail` keeps them (they reach nothing), `pass` and `drop_test` reach everything, `constant` takes a value."""
    names = [c for c in scores.columns if c.startswith("s__")]
    if mode == "fail":
        return scores
    value = F.lit(float("inf")) if mode in ("pass", "drop_test") else F.lit(constant)
    return scores.withColumns({c: F.coalesce(F.col(c), value) for c in names})
