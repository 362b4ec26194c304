"""The running example: 21 pairs of seven records with two scores of their names."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..plans.rules import MatchRule, OpenTest, RuleSet

# Pair, edit score, gram score; positives after them.
SCORES = """
1-2 .4 .23   1-3 .8 .55   1-4 .1 0     1-5 .73 .58  1-6 .8 .5    1-7 .9 .7    2-3 .4 .25
2-4 .13 0    2-5 .73 .55  2-6 .4 .23   2-7 .44 .25  3-4 .1 .09   3-5 .64 .5   3-6 .6 .21
3-7 .8 .78   4-5 .09 0    4-6 .1 0     4-7 0 0      5-6 .55 .27  5-7 .64 .5   6-7 .7 .31
"""
POSITIVE = {"1-6", "1-7", "2-5", "3-4", "6-7"}
NAMES = {1: "Jeffrey Yi", 2: "Jeff Lee", 4: "Yu Xu", 5: "Jeffrey Lee", 6: "Jeffery Yi", 7: "JeffreyYi"}

NAME_TEST = OpenTest("name", "name", ("edit", "gram2"))
RULES = RuleSet((MatchRule((NAME_TEST,)),))


def rows() -> list[tuple[int, int, bool, float, float]]:
    parts = SCORES.split()
    return [(int(p[0]), int(p[2]), p in POSITIVE, float(e), float(g)) for p, e, g in zip(parts[::3], parts[1::3], parts[2::3], strict=True)]


def scores(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(rows(), "lid long, rid long, label boolean, s__name__edit double, s__name__gram2 double")
