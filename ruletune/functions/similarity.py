"""Similarity functions as Columns: scores in [0, 1], null if either side is null.

A function works on a *form* of the attribute (the text itself, its token set, its gram set), so that forms are made once per
record before records are paired.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

Pair = Callable[[Column, Column], Column]


def tok(text: Column, pattern: str = r"\s+", lower: bool = False) -> Column:
    """Distinct blank-separated tokens, case kept unless `lower`."""
    parts = F.split(F.lower(text) if lower else text, pattern)
    return F.array_distinct(F.filter(parts, lambda x: x != ""))


def qgrams(text: Column, q: int = 2) -> Column:
    """Distinct grams of q characters; a shorter text that is not empty is its own gram."""
    many = F.transform(F.sequence(F.lit(1), F.length(text) - (q - 1)), lambda i: F.substring(text, i, F.lit(q)))
    return F.when(F.length(text) >= q, F.array_distinct(many)).when(text.isNotNull(), F.filter(F.array(text), lambda x: x != ""))


def all_qgrams(text: Column, q: int) -> Column:
    """All grams of q characters in order, repeats included; none if the text is shorter."""
    grams = F.transform(F.sequence(F.lit(1), F.length(text) - (q - 1)), lambda i: F.substring(text, i, F.lit(q)))
    return F.when(F.length(text) >= q, grams).otherwise(F.array().cast("array<string>"))


def numbered(grams: Column) -> Column:
    """Each gram of an array column with how often it has occurred so far, so that equal grams stay apart."""
    return F.transform(grams, lambda g, i: F.concat(g, F.lit("\x1f"), F.size(F.filter(F.slice(grams, 1, i), lambda x: x == g)).cast("string")))


def once(df: DataFrame, name: str, value: Column) -> DataFrame:
    """`df` with a column that is computed once for each row, whatever reads it: a generator keeps the optimiser from copying it into its readers."""
    return df.select("*", F.explode(F.array(value)).alias(name))


def sim_eq(a: Column, b: Column) -> Column:
    return (a == b).cast("double")


def sim_edit(a: Column, b: Column) -> Column:
    longest = F.greatest(F.length(a), F.length(b))  # skips nulls, so they are asked for first
    return _known(a, b, F.when(longest == 0, F.lit(1.0)).otherwise(F.lit(1.0) - F.levenshtein(a, b).cast("double") / longest.cast("double")))


def within_edit(a: Column, b: Column, theta: float) -> Column:
    """Whether edit similarity reaches theta; the distance is given up beyond the bound, then checked exactly."""
    longest = F.greatest(F.length(a), F.length(b))
    bound = (F.ceil(longest * F.lit(1.0 - theta)) + 1).cast("int")
    distance = F.call_function("levenshtein", a, b, bound)
    exact = F.lit(1.0) - distance.cast("double") / longest.cast("double")
    return _known(a, b, F.when(longest == 0, F.lit(theta <= 1.0)).otherwise((distance >= 0) & (exact >= F.lit(theta))))


def _sizes(a: Column, b: Column) -> tuple[Column, Column, Column]:
    return F.size(F.array_intersect(a, b)).cast("double"), F.size(a).cast("double"), F.size(b).cast("double")


def _known(a: Column, b: Column, score: Column) -> Column:
    return F.when(a.isNotNull() & b.isNotNull(), score)


def sim_jaccard(a: Column, b: Column) -> Column:
    """Of token or gram sets; 1 if both are empty."""
    both, n, m = _sizes(a, b)
    return _known(a, b, F.when((n == 0) & (m == 0), F.lit(1.0)).otherwise(both / (n + m - both)))


def sim_cosine(a: Column, b: Column) -> Column:
    both, n, m = _sizes(a, b)
    return _known(a, b, F.when((n == 0) & (m == 0), F.lit(1.0)).when((n == 0) | (m == 0), F.lit(0.0)).otherwise(F.least(F.lit(1.0), both / F.sqrt(n * m))))


def sim_dice(a: Column, b: Column) -> Column:
    both, n, m = _sizes(a, b)
    return _known(a, b, F.when((n == 0) & (m == 0), F.lit(1.0)).otherwise(F.lit(2.0) * both / (n + m)))


def sim_overlap(a: Column, b: Column) -> Column:
    both, n, m = _sizes(a, b)
    return _known(a, b, F.when((n == 0) & (m == 0), F.lit(1.0)).when((n == 0) | (m == 0), F.lit(0.0)).otherwise(both / F.least(n, m)))


def sim_containment(a: Column, b: Column) -> Column:
    """The share of a's tokens that b has; 1 if a has none."""
    both, n, _ = _sizes(a, b)
    return _known(a, b, F.when(n == 0, F.lit(1.0)).otherwise(both / n))


def sim_num(a: Column, b: Column) -> Column:
    x, y = a.cast("double"), b.cast("double")
    widest = F.greatest(F.abs(x), F.abs(y))
    return F.when(x.isNull() | y.isNull(), None).when(widest == 0, F.lit(1.0)).otherwise(F.greatest(F.lit(0.0), F.lit(1.0) - F.abs(x - y) / widest))


def sim_date(a: Column, b: Column, span: int = 365) -> Column:
    return F.greatest(F.lit(0.0), F.lit(1.0) - F.abs(F.datediff(a, b)).cast("double") / F.lit(float(span)))


def sim_vec(a: Column, b: Column) -> Column:
    """(1 + cosine) / 2 of two arrays of numbers."""
    dot = F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)
    norm = lambda v: F.sqrt(F.aggregate(v, F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")))
    size = norm(a) * norm(b)
    return F.when(size == 0, F.lit(0.5)).otherwise(F.greatest(F.lit(0.0), F.least(F.lit(1.0), (F.lit(1.0) + dot / size) / F.lit(2.0))))


def jaro_winkler(a: str, b: str) -> float:
    """Character transposition similarity of two texts, with a bonus for a common start."""
    if a == b:
        return 1.0
    if not a or not b:
        return 0.0
    reach = max(len(a), len(b)) // 2 - 1
    taken, first = [False] * len(b), []
    for i, x in enumerate(a):
        for j in range(max(0, i - reach), min(len(b), i + reach + 1)):
            if not taken[j] and b[j] == x:
                taken[j] = True
                first.append(x)
                break
    if not first:
        return 0.0
    second = [y for j, y in enumerate(b) if taken[j]]
    m, moved = len(first), sum(x != y for x, y in zip(first, second, strict=True)) / 2
    score = (m / len(a) + m / len(b) + (m - moved) / m) / 3
    start = 0
    while start < min(4, len(a), len(b)) and a[start] == b[start]:
        start += 1
    return score + 0.1 * start * (1 - score)


def sim_jaro(a: Column, b: Column) -> Column:
    """The one function without a built-in form: an Arrow-batched UDF."""
    @F.pandas_udf("double")
    def run(x: pd.Series, y: pd.Series) -> pd.Series:
        return pd.Series([None if p is None or q is None else jaro_winkler(p, q) for p, q in zip(x, y, strict=True)], dtype="float64")

    return run(a, b)


def sim_combine(scores: list[tuple[Column, float]], how: str = "mean") -> Column:
    """Several scores as one: weighted mean, max or min; null if any is null."""
    columns = [c for c, _ in scores]
    known = columns[0].isNotNull()
    for c in columns[1:]:
        known = known & c.isNotNull()
    if how == "mean":
        total = sum(w for _, w in scores)
        value = columns[0] * F.lit(scores[0][1])
        for c, w in scores[1:]:
            value = value + c * F.lit(w)
        value = value / F.lit(float(total))
    elif how in ("max", "min"):
        value = columns[0] if len(columns) == 1 else (F.greatest if how == "max" else F.least)(*columns)
    else:
        raise ValueError(how)
    return F.when(known, value)


@dataclass(frozen=True)
class Similarity:
    """A registered function: its form of an attribute, its score, and the join that can drive it."""

    key: str
    score: Pair
    form: str = "raw"  # raw, or a key of FORMS
    kind: str = "opaque"  # exact, set, edit, numeric, vector, opaque


FORMS: dict[str, Callable[[Column], Column]] = {"raw": lambda c: c, "text": lambda c: c.cast("string"), "tok": tok, "tok_low": lambda c: tok(c, lower=True), "gram2": lambda c: qgrams(c, 2), "gram3": lambda c: qgrams(c, 3)}
REGISTRY: dict[str, Similarity] = {}


def register_similarity(key: str, score: Pair, form: str = "raw", kind: str = "opaque") -> None:
    REGISTRY[key] = Similarity(key, score, form, kind)


for _key, _score, _form, _kind in (
    ("eq", sim_eq, "raw", "exact"), ("edit", sim_edit, "text", "edit"), ("jac_tok", sim_jaccard, "tok", "set"), ("gram2", sim_jaccard, "gram2", "set"), ("gram3", sim_jaccard, "gram3", "set"),
    ("cos_tok", sim_cosine, "tok", "set"), ("cos_gram", sim_cosine, "gram2", "set"), ("dice_tok", sim_dice, "tok", "set"), ("dice_gram", sim_dice, "gram2", "set"), ("ovl_tok", sim_overlap, "tok", "opaque"),
    ("contain_tok", sim_containment, "tok", "opaque"), ("num_rel", sim_num, "raw", "numeric"), ("date_days", sim_date, "raw", "opaque"), ("vec_cos", sim_vec, "raw", "vector"), ("jac_set", sim_jaccard, "raw", "set"), ("jaro_winkler", sim_jaro, "text", "opaque"),
):
    register_similarity(_key, _score, _form, _kind)
register_similarity("edit_gram", lambda a, b: sim_combine([(sim_edit(a, b), 1.0), (sim_jaccard(qgrams(a), qgrams(b)), 1.0)]), "text")


def similarity(key: str) -> Similarity:
    if key not in REGISTRY:
        raise KeyError(f"no similarity function {key!r}")
    return REGISTRY[key]


def register_sql(spark: SparkSession) -> None:
    """The functions for SQL users, as temporary SQL functions that Catalyst inlines."""
    sets = "size(array_intersect(a, b))"
    for name, kind, body in (
        ("sim_edit", "STRING", "CASE WHEN a IS NULL OR b IS NULL THEN NULL WHEN greatest(length(a), length(b)) = 0 THEN 1D ELSE 1D - levenshtein(a, b) / CAST(greatest(length(a), length(b)) AS DOUBLE) END"),
        ("sim_jaccard", "ARRAY<STRING>", f"CASE WHEN size(a) + size(b) = 0 THEN 1D ELSE {sets} / CAST(size(a) + size(b) - {sets} AS DOUBLE) END"),
        ("sim_dice", "ARRAY<STRING>", f"CASE WHEN size(a) + size(b) = 0 THEN 1D ELSE 2D * {sets} / (size(a) + size(b)) END"),
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(a {kind}, b {kind}) RETURNS DOUBLE RETURN {body}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION qgrams(a STRING, q INT) RETURNS ARRAY<STRING> RETURN CASE WHEN length(a) >= q THEN array_distinct(transform(sequence(1, length(a) - q + 1), i -> substring(a, i, q))) ELSE filter(array(a), x -> x <> '') END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION tok(a STRING) RETURNS ARRAY<STRING> RETURN array_distinct(filter(split(a, '\\\\s+'), x -> x <> ''))")
