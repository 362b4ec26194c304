"""Elimination of candidates that cannot win, plain and fast.

Threshold redundancy: a candidate is redundant if a smaller threshold of its function adds positives only; it is enough to look at the
next smaller bucket's negatives.  Function redundancy: a candidate is redundant if one of another function covers all its
positives and no negative beyond its own.  Of two candidates with one coverage the earlier function stays.

The plain ways compare every two candidates over all pairs; the fast ways need counts and running minima over distinct scores:
A(t1), the least second score of positives that reach t1, gives the tightest candidate tM of the other function that keeps
them all; B(tM), the least first score of negatives that reach tM, tells whether t1 covers these negatives too (t1 <= B).
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.rules import OpenTest, score_name
from ..sources.tables import settled
from .candidates import KEYS, candidate_tests, ranges, score_counts
from .relational import as_of

_INF = float("inf")


def threshold_fast(cands: DataFrame) -> DataFrame:
    """Candidates whose next smaller bucket has a negative, or that have no smaller one; one window over counts."""
    down = Window.partitionBy(*KEYS).orderBy(F.desc("theta"))
    return cands.withColumn("_next", F.lead("n_neg").over(down)).where("_next IS NULL OR _next > 0").drop("_next")


def _reached(points: DataFrame, by: list[str], over: str, counts: list[str]) -> DataFrame:
    """`points` with each count summed over the rows of its group whose `over` is as large or larger."""
    down = Window.partitionBy(*by).orderBy(F.desc(over))
    return points.withColumns({c: F.sum(c).over(down.rangeBetween(Window.unboundedPreceding, Window.currentRow)) for c in counts})


def threshold_naive(scores: DataFrame, tests: list[OpenTest], cands: DataFrame) -> DataFrame:
    """For every two thresholds of a function, count the negatives between them, among all pairs.

    Negatives of one score are told alike by all thresholds, so they are counted by score once; what is between two thresholds is the difference
    of the negatives that the two reach.
    """
    thetas = cands.select(*KEYS, "theta")
    negatives = score_counts(scores, tests).where("n_neg > 0").select(*KEYS, "score", "n_neg")
    dealt = as_of(negatives, "score", thetas, "theta", KEYS, "theta").where("theta IS NOT NULL").select(*KEYS, "theta", "n_neg")
    own = dealt.unionByName(thetas.withColumn("n_neg", F.lit(0).cast("long"))).groupBy(*KEYS, "theta").agg(F.sum("n_neg").alias("n"))
    reached = _reached(own, KEYS, "theta", ["n"])
    one = reached.select(*KEYS, F.col("theta").alias("t1"), F.col("n").alias("n1"))
    two = reached.select(*KEYS, F.col("theta").alias("t2"), F.col("n").alias("n2"))
    checked = one.join(two, KEYS).where("t1 > t2").select(*KEYS, "t1", "t2", (F.col("n2") - F.col("n1")).alias("between"))
    gone = checked.where("between = 0").select(*KEYS, F.col("t1").alias("theta")).distinct()
    return cands.join(gone, [*KEYS, "theta"], "left_anti")


def _by_functions(scores: DataFrame, tests: list[OpenTest], same: bool = False) -> DataFrame:
    """(tid, f1, f2, label, s1, s2) for every two functions of a test, and with `same` for each beside itself, in one pass over the pairs."""
    parts = [F.struct(F.lit(t.tid).alias("tid"), F.lit(f).alias("f1"), F.lit(g).alias("f2"), F.col(score_name(t.attr, f)).alias("s1"), F.col(score_name(t.attr, g)).alias("s2")) for t in tests for f in t.fns for g in t.fns if same or f != g]
    return scores.select("label", F.explode(F.array(*parts)).alias("x")).select("label", "x.*")


def _counter_examples(scores: DataFrame, tests: list[OpenTest], cands: DataFrame, same: bool = False) -> DataFrame:
    """(tid, f1, t1, cov_pos, cov_neg, place, f2, t2, cov_pos2, cov_neg2, place2, against) for every two candidates of different functions of a test, with `same` of one too.

    `against` counts, among all pairs, the positives that the first reaches and the second does not, and the negatives that the second alone reaches:
    those that each reaches, less those that both reach.  Pairs that reach the same candidates of both functions are told alike by all of
    them, so they are counted by these once, and the counts are summed downwards along both thresholds.
    """
    kept = _placed(cands, tests)
    one = kept.select("tid", F.col("fn").alias("f1"), F.col("theta").alias("t1"), "cov_pos", "cov_neg", "place")
    two = kept.select("tid", F.col("fn").alias("f2"), F.col("theta").alias("t2"), F.col("cov_pos").alias("cov_pos2"), F.col("cov_neg").alias("cov_neg2"), F.col("place").alias("place2"))
    both = one.join(two, "tid").where(F.lit(True) if same else F.col("f1") != F.col("f2"))
    points = settled(_by_functions(scores, tests, same).groupBy("tid", "f1", "f2", "s1", "s2").agg(F.count_if("label").alias("p"), F.count_if(~F.col("label")).alias("n")))
    # The tightest candidate that a score reaches, asked once for each score.
    marks, levels = kept.select(*KEYS, "theta"), points.select("tid", F.col("f1").alias("fn"), F.col("s1").alias("score")).where("score IS NOT NULL").distinct()
    levels = settled(as_of(levels, "score", marks, "theta", KEYS, "theta").where("theta IS NOT NULL"))
    level = lambda i: levels.select("tid", F.col("fn").alias(f"f{i}"), F.col("score").alias(f"s{i}"), F.col("theta").alias(f"t{i}"))
    dealt = points.join(level(1), ["tid", "f1", "s1"], "left").join(level(2), ["tid", "f2", "s2"], "left").groupBy("tid", "f1", "f2", "t1", "t2").agg(F.sum("p").alias("p"), F.sum("n").alias("n"))
    dealt = settled(dealt)
    zero = F.lit(0).cast("long")
    cells = dealt.where("t1 IS NOT NULL AND t2 IS NOT NULL").unionByName(both.select("tid", "f1", "f2", "t1", "t2", zero.alias("p"), zero.alias("n"))).groupBy("tid", "f1", "f2", "t1", "t2").agg(F.sum("p").alias("p"), F.sum("n").alias("n"))
    shared = _reached(_reached(cells, ["tid", "f1", "f2", "t2"], "t1", ["p", "n"]), ["tid", "f1", "f2", "t1"], "t2", ["p", "n"])
    sides = ["tid", "f1", "f2"]
    positives = dealt.where("t1 IS NOT NULL").select(*sides, "t1", "p").unionByName(both.select(*sides, "t1", zero.alias("p")).distinct()).groupBy(*sides, "t1").agg(F.sum("p").alias("p1"))
    negatives = dealt.where("t2 IS NOT NULL").select(*sides, "t2", "n").unionByName(both.select(*sides, "t2", zero.alias("n")).distinct()).groupBy(*sides, "t2").agg(F.sum("n").alias("n2"))
    told = both.join(shared, [*sides, "t1", "t2"]).join(_reached(positives, sides, "t1", ["p1"]), [*sides, "t1"]).join(_reached(negatives, sides, "t2", ["n2"]), [*sides, "t2"])
    return told.withColumn("against", F.col("p1") - F.col("p") + F.col("n2") - F.col("n")).drop("p", "n", "p1", "n2")


def _tie() -> Column:
    """Both cover the same pairs and the first candidate's function comes first: it stays."""
    return (F.col("cov_pos") == F.col("cov_pos2")) & (F.col("cov_neg") == F.col("cov_neg2")) & (F.col("place") < F.col("place2"))


def _placed(cands: DataFrame, tests: list[OpenTest]) -> DataFrame:
    return cands.join(F.broadcast(ranges(cands.sparkSession, tests).select(*KEYS, "place")), KEYS)


def function_fast(scores: DataFrame, tests: list[OpenTest], cands: DataFrame) -> DataFrame:
    """Candidates that no candidate of another function makes redundant, by running minima."""
    wide = [t for t in tests if len(t.fns) > 1]
    if not wide:
        return cands
    low = F.lit(-_INF)
    # One partial aggregation over the pairs; what follows works on distinct scores.
    least = _by_functions(scores, wide).where("s1 IS NOT NULL").groupBy("tid", "f1", "f2", "label", "s1").agg(F.min(F.coalesce("s2", low)).alias("s2"))
    least = least.persist()
    kept = _placed(cands, tests).select("tid", "fn", "theta", "cov_pos", "cov_neg", "place")

    def running(rows: DataFrame, name: str) -> DataFrame:
        """(tid, f1, f2, theta, name): the least s2 of rows with s1 >= theta, +inf if there is none."""
        pairs = rows.select("tid", "f1", "f2").distinct().join(kept.select("tid", F.col("fn").alias("f1"), "theta"), ["tid", "f1"])
        marks = pairs.select("tid", "f1", "f2", F.col("theta").alias("s1"), F.lit(None).cast("double").alias("s2"), F.lit(1).alias("side"))
        down = Window.partitionBy("tid", "f1", "f2").orderBy(F.desc("s1"), "side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
        points = rows.select("tid", "f1", "f2", "s1", "s2", F.lit(0).alias("side")).unionByName(marks)
        return points.withColumn(name, F.coalesce(F.min("s2").over(down), F.lit(_INF))).where("side = 1").select("tid", "f1", "f2", F.col("s1").alias("theta"), name)

    order = kept.sparkSession.createDataFrame([(t.tid, f, g) for t in wide for f in t.fns for g in t.fns if f != g], "tid string, f1 string, f2 string")
    every = F.broadcast(order).join(kept.select("tid", F.col("fn").alias("f1"), "theta"), ["tid", "f1"])
    a = every.join(running(least.where("label"), "a"), ["tid", "f1", "f2", "theta"], "left").withColumn("a", F.coalesce("a", F.lit(_INF)))
    b = every.join(running(least.where("NOT label"), "b"), ["tid", "f1", "f2", "theta"], "left").withColumn("b", F.coalesce("b", F.lit(_INF)))
    marks = kept.select("tid", F.col("fn").alias("f2"), F.col("theta").alias("m"))
    first = as_of(a, "a", marks, "m", ["tid", "f2"], "tm").where("tm IS NOT NULL")
    # B is asked for the other function's candidate tm with the roles changed.
    second = first.join(b.select("tid", F.col("f1").alias("f2"), F.col("f2").alias("f1"), F.col("theta").alias("tm"), "b"), ["tid", "f1", "f2", "tm"])
    other = kept.select("tid", F.col("fn").alias("f2"), F.col("theta").alias("tm"), F.col("cov_pos").alias("cov_pos2"), F.col("cov_neg").alias("cov_neg2"), F.col("place").alias("place2"))
    told = second.where("theta <= b").join(kept.withColumnRenamed("fn", "f1"), ["tid", "f1", "theta"]).join(other, ["tid", "f2", "tm"])
    gone = told.where(~_tie()).select("tid", F.col("f1").alias("fn"), "theta").distinct()
    out = cands.join(gone, [*KEYS, "theta"], "left_anti")
    return out


def function_naive(scores: DataFrame, tests: list[OpenTest], cands: DataFrame) -> DataFrame:
    """For every two candidates of different functions, look among all pairs for a counter-example to dominance."""
    wide = [t for t in tests if len(t.fns) > 1]
    if not wide:
        return cands
    checked = _counter_examples(scores, wide, cands.where(F.col("tid").isin([t.tid for t in wide])))
    gone = checked.where((F.col("against") == 0) & ~_tie()).select("tid", F.col("f1").alias("fn"), F.col("t1").alias("theta")).distinct()
    return cands.join(gone, [*KEYS, "theta"], "left_anti")


def dominance_skyline(scores: DataFrame, tests: list[OpenTest], cands: DataFrame) -> DataFrame:
    """The maximal candidates of one preorder that holds both redundancies: a is below b if its positives lie within b's and its negatives contain b's."""
    checked = _counter_examples(scores, tests, cands, same=True).where("NOT (f1 = f2 AND t1 = t2)")
    same = (F.col("cov_pos") == F.col("cov_pos2")) & (F.col("cov_neg") == F.col("cov_neg2"))
    first = (F.col("place") < F.col("place2")) | ((F.col("place") == F.col("place2")) & (F.col("t1") > F.col("t2")))
    gone = checked.where((F.col("against") == 0) & ~(same & first)).select("tid", F.col("f1").alias("fn"), F.col("t1").alias("theta")).distinct()
    return cands.join(gone, [*KEYS, "theta"], "left_anti")


def prune(scores: DataFrame, tests: list[OpenTest], cands: DataFrame | None = None, method: str = "fast", order: str = "tf") -> DataFrame:
    """Kept candidates.  `tf` takes one pass of each elimination; `ft` repeats both until nothing goes, as a tied partner may itself be redundant."""
    cands = candidate_tests(scores, tests) if cands is None else cands
    steps = {"t": threshold_fast if method == "fast" else lambda c: threshold_naive(scores, tests, c), "f": (lambda c: function_fast(scores, tests, c)) if method == "fast" else (lambda c: function_naive(scores, tests, c))}
    if order == "tf":
        return steps["f"](steps["t"](cands))
    before = cands.count()
    while True:
        cands = steps["f"](cands)
        cands = steps["t"](_with_own_buckets(cands)) if method == "fast" else steps["t"](cands)
        cands = settled(cands)
        after = cands.count()
        if after == before:
            return cands
        before = after


def _with_own_buckets(cands: DataFrame) -> DataFrame:
    """Bucket counts anew from cumulative ones, after candidates between have gone."""
    down = Window.partitionBy(*KEYS).orderBy(F.desc("theta"))
    return cands.withColumns({n: F.col(c) - F.coalesce(F.lag(c).over(down), F.lit(0)) for n, c in (("n_pos", "cov_pos"), ("n_neg", "cov_neg"))})


def prune_report(scores: DataFrame, tests: list[OpenTest], method: str = "fast") -> DataFrame:
    """(tid, fn, n_candidates, n_after_threshold, n_kept)."""
    cands = candidate_tests(scores, tests).persist()
    after = (threshold_fast(cands) if method == "fast" else threshold_naive(scores, tests, cands)).persist()
    kept = function_fast(scores, tests, after) if method == "fast" else function_naive(scores, tests, after)
    count = lambda df, name: df.groupBy(*KEYS).agg(F.count("*").alias(name))
    joined = count(cands, "n_candidates").join(count(after, "n_after_threshold"), KEYS, "left").join(count(kept, "n_kept"), KEYS, "left")
    return joined.fillna(0, ["n_after_threshold", "n_kept"])


def _local_kept(counts, least, tests: list[OpenTest]) -> dict[str, dict[str, list[float]]]:
    """Fast elimination on the driver, from counts by distinct score and least second scores: the same lookups on sorted arrays."""
    kept: dict[str, dict[str, list[float]]] = {}
    by_score = {k: g.sort_values("score") for k, g in counts.groupby(KEYS)}
    minima = {k: g.sort_values("s1") for k, g in least.groupby(["tid", "f1", "f2", "label"])}
    for t in tests:
        cover: dict[str, dict[float, tuple[int, int]]] = {}
        for fn in t.fns:
            g = by_score.get((t.tid, fn))
            s, p, n = (g[c].to_numpy() for c in ("score", "n_pos", "n_neg")) if g is not None else (np.empty(0), np.empty(0, int), np.empty(0, int))
            thetas = sorted({float(t.hi), *s[(p > 0) & (s >= t.lo) & (s <= t.hi)].tolist()})
            above = lambda x, s=s, p=p, n=n: (int(p[(i := np.searchsorted(s, x)) :].sum()), int(n[i:].sum()))
            reached = {x: above(x) for x in thetas}
            # A candidate goes if the next smaller one covers no further negative.
            cover[fn] = {x: reached[x] for i, x in enumerate(thetas) if i == 0 or reached[thetas[i - 1]][1] > reached[x][1]}

        def least_from(f1: str, f2: str, label: bool, theta: float, tid: str = t.tid) -> float:
            g = minima.get((tid, f1, f2, label))
            return float(g["s2"].to_numpy()[g["s1"].to_numpy() >= theta].min(initial=_INF)) if g is not None else _INF

        place = {fn: i for i, fn in enumerate(t.fns)}
        kept[t.tid] = {}
        for f1 in t.fns:
            stays = []
            for theta, own in sorted(cover[f1].items()):
                gone = False
                for f2 in t.fns:
                    if f2 != f1 and (tm := max((x for x in cover[f2] if x <= least_from(f1, f2, True, theta)), default=None)) is not None:
                        gone |= theta <= least_from(f2, f1, False, tm) and not (own == cover[f2][tm] and place[f1] < place[f2])
                if not gone:
                    stays.append(theta)
            kept[t.tid][f1] = stays
    return kept


def eliminate(scores: DataFrame, tests: list[OpenTest], local_rows: int = 200_000) -> dict[str, dict[str, list[float]]]:
    """Kept thresholds by test and function.

    Two aggregations over the pairs leave distinct scores; if these are at most `local_rows` the lookups run on the driver, else all
    of it stays in Spark.  Both give the same candidates.
    """
    from .signature import collect_kept

    wide = [t for t in tests if len(t.fns) > 1]
    counts = score_counts(scores, tests).persist()
    least = _by_functions(scores, wide).where("s1 IS NOT NULL").groupBy("tid", "f1", "f2", "label", "s1").agg(F.min(F.coalesce("s2", F.lit(-_INF))).alias("s2")).persist() if wide else None
    try:
        if counts.count() + (least.count() if wide else 0) > local_rows:
            return collect_kept(prune(scores, tests), tests)
        empty = pd.DataFrame(columns=["tid", "f1", "f2", "label", "s1", "s2"])
        return _local_kept(counts.toPandas(), least.toPandas() if wide else empty, tests)
    finally:
        counts.unpersist()
        if wide:
            least.unpersist()
