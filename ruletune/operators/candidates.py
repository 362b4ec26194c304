"""From endless thresholds to finite candidates, and their buckets.

Only thresholds that a positive example attains, and the upper end of the range, can win; what lies between adds negatives alone.
A pair belongs to the bucket of the tightest candidate that it satisfies.  Counting goes over distinct scores, never over lists of pairs.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.rules import OpenTest
from .relational import as_of
from .scoring import scores_long

KEYS = ["tid", "fn"]


def ranges(spark: SparkSession, tests: list[OpenTest]) -> DataFrame:
    """(tid, fn, place, lo, hi): the tests as rows; place is the function's place in its test."""
    rows = [(t.tid, fn, i, float(t.lo), float(t.hi)) for t in tests for i, fn in enumerate(t.fns)]
    return spark.createDataFrame(rows, "tid string, fn string, place int, lo double, hi double")


def score_counts(scores: DataFrame, tests: list[OpenTest]) -> DataFrame:
    """(tid, fn, score, n_pos, n_neg) for every distinct score that is not null."""
    return scores_long(scores, tests).where("score IS NOT NULL").groupBy(*KEYS, "score").agg(F.count_if("label").alias("n_pos"), F.count_if(~F.col("label")).alias("n_neg"))


def candidate_thetas(counts: DataFrame, tests: list[OpenTest]) -> DataFrame:
    """(tid, fn, theta): distinct positive scores within the range, and its upper end."""
    given = ranges(counts.sparkSession, tests)
    attained = counts.where("n_pos > 0").join(F.broadcast(given), KEYS).where("score >= lo AND score <= hi").select(*KEYS, F.col("score").alias("theta"))
    return attained.union(given.select(*KEYS, F.col("hi").alias("theta"))).distinct()


def grid_thetas(spark: SparkSession, tests: list[OpenTest], steps: int) -> DataFrame:
    """(tid, fn, theta) on an even grid of `steps` + 1 thresholds, for comparison."""
    given = ranges(spark, tests)
    return given.select(*KEYS, F.explode(F.sequence(F.lit(0), F.lit(steps))).alias("i"), "lo", "hi").select(*KEYS, (F.col("lo") + (F.col("hi") - F.col("lo")) * F.col("i") / F.lit(float(steps))).alias("theta")).distinct()


def bucketize(counts: DataFrame, thetas: DataFrame) -> DataFrame:
    """The candidate frame: (tid, fn, theta, rk, n_pos, n_neg, cov_pos, cov_neg).

    rk 1 is the largest theta of its function; n_* are the bucket's own pairs, cov_* all that satisfy the candidate.
    """
    placed = as_of(counts, "score", thetas, "theta", KEYS, "theta").where("theta IS NOT NULL")
    rows = placed.select(*KEYS, "theta", "n_pos", "n_neg").union(thetas.select(*KEYS, "theta", F.lit(0).cast("long"), F.lit(0).cast("long")))
    sums = rows.groupBy(*KEYS, "theta").agg(F.sum("n_pos").alias("n_pos"), F.sum("n_neg").alias("n_neg"))
    down = Window.partitionBy(*KEYS).orderBy(F.desc("theta"))
    upto = down.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return sums.select(*KEYS, "theta", F.row_number().over(down).alias("rk"), "n_pos", "n_neg", F.sum("n_pos").over(upto).alias("cov_pos"), F.sum("n_neg").over(upto).alias("cov_neg"))


def candidate_tests(scores: DataFrame, tests: list[OpenTest]) -> DataFrame:
    counts = score_counts(scores, tests)
    return bucketize(counts, candidate_thetas(counts, tests))


def bucket_lists(scores: DataFrame, tests: list[OpenTest], thetas: DataFrame) -> DataFrame:
    """(tid, fn, theta, pos, neg): the buckets as lists of `lid-rid`, for explanations of small examples."""
    long = scores_long(scores, tests, ("lid", "rid", "label")).where("score IS NOT NULL")
    placed = as_of(long, "score", thetas, "theta", KEYS, "theta").where("theta IS NOT NULL")
    name = F.concat_ws("-", "lid", "rid")
    lists = placed.groupBy(*KEYS, "theta").agg(F.array_sort(F.collect_list(F.when(F.col("label"), name))).alias("pos"), F.array_sort(F.collect_list(F.when(~F.col("label"), name))).alias("neg"))
    empty = F.array().cast("array<string>")
    return thetas.join(lists, [*KEYS, "theta"], "left").select(*KEYS, "theta", F.coalesce("pos", empty).alias("pos"), F.coalesce("neg", empty).alias("neg"))
