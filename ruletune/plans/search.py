"""Searches for the assignment that maximises an objective: exhaustive, greedy, neighbour ascent, single-swap climb.

Ties are settled alike everywhere: higher value, then the order of tests, then the order of functions, then the larger threshold.
"""

from __future__ import annotations

import itertools
import math
import time
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.signature import Kept, LocalSignatures, SparkSignatures, Swap, _level, level_name
from .objective import Objective
from .rules import Assignment, BoundTest, RuleSet, score_name

Signatures = LocalSignatures | SparkSignatures


@dataclass
class SearchResult:
    """An assignment, its value, every step taken, and what it cost."""

    assignment: Assignment
    value: float
    trace: list[tuple[int, str, str, float, float]] = field(default_factory=list)  # step, test, function, theta, value
    stats: dict[str, float] = field(default_factory=dict)

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = [(tid, fn, float(theta), float(self.value)) for tid, (fn, theta) in sorted(self.assignment.items())]
        return spark.createDataFrame(rows, "tid string, fn string, theta double, value double")

    def trace_frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.trace, "iter int, tid string, fn string, theta double, value double")


def n_combinations(kept: Kept) -> int:
    """The number of assignments: the product of the kept candidates of the tests."""
    return math.prod(sum(map(len, by_fn.values())) for by_fn in kept.values())


def _best(sig: Signatures, swaps: list[Swap], objective: Objective, totals: tuple[int, int]) -> tuple[float, Swap] | None:
    """The best of some swaps under the common order of ties."""
    if not swaps:
        return None
    values = np.asarray(objective(np.array([s.tp for s in swaps]), np.array([s.fp for s in swaps]), *totals), dtype=float)
    order = {(tid, *c): i for i, (tid, c) in enumerate((tid, c) for tid in sig.tests for c in sig.candidates(tid))}
    i = min(range(len(swaps)), key=lambda k: (-values[k], order[(swaps[k].tid, swaps[k].fn, swaps[k].theta)]))
    return float(values[i]), swaps[i]


def start(sig: Signatures, objective: Objective) -> Assignment:
    """Each test at the candidate that is best as a rule of its own."""
    swaps, totals = sig.alone()
    out: Assignment = {}
    for tid in sig.tests:
        _, s = _best(sig, [s for s in swaps if s.tid == tid], objective, totals)
        out[tid] = (s.fn, s.theta)
    return out


def exhaustive(sig: Signatures, objective: Objective, max_combos: int = 200_000) -> SearchResult:
    """The best of all assignments; refused beyond `max_combos`."""
    n = n_combinations(sig.kept)
    if n > max_combos:
        raise ValueError(f"{n} combinations; the limit is {max_combos}")
    best: tuple[float, Assignment] | None = None
    for chosen in itertools.product(*(sig.candidates(tid) for tid in sig.tests)):
        assignment = dict(zip(sig.tests, chosen, strict=True))
        value = float(objective(*sig.evaluate(assignment), *sig.totals))
        if best is None or value > best[0]:
            best = (value, assignment)
    return SearchResult(best[1], best[0], [], {"combinations": n})


def exhaustive_frame(sig: SparkSignatures, objective: Objective, max_combos: int = 1_000_000) -> DataFrame:
    """Every assignment with its counts and value, as one Spark job: guarded product of candidates, then signatures, one aggregation."""
    if (n := n_combinations(sig.kept)) > max_combos:
        raise ValueError(f"{n} combinations; the limit is {max_combos}")
    spark, combos = sig.table.sparkSession, None
    for tid in sig.tests:
        one = spark.createDataFrame([(fn, theta, sig.level_of(tid, fn, theta)) for fn, theta in sig.candidates(tid)], f"fn_{tid} string, theta_{tid} double, lv_{tid} int")
        combos = one if combos is None else combos.crossJoin(F.broadcast(one))

    def holds(t):
        if isinstance(t, BoundTest):
            return F.col(sig.exact[t])
        level = F.lit(0)
        for fn in t.fns:
            level = F.when(F.col(f"fn_{t.tid}") == fn, F.col(level_name(t.tid, fn))).otherwise(level)
        return level >= F.col(f"lv_{t.tid}")

    votes = F.lit(0)
    for rule in sig.rules.rules:
        held = F.lit(True)
        for t in rule.tests:
            held = held & holds(t)
        votes = votes + held.cast("int")
    keys = [c for tid in sig.tests for c in (f"fn_{tid}", f"theta_{tid}")]
    won = votes >= sig.rules.min_votes
    counted = combos.crossJoin(F.broadcast(sig.table)).groupBy(*keys).agg(*(F.coalesce(F.sum(F.when(won, F.col(c))), F.lit(0)).alias(n) for c, n in (("n_pos", "tp"), ("n_neg", "fp"))))
    return counted.withColumn("value", objective.column(F.col("tp"), F.col("fp"), F.lit(sig.totals[0]), F.lit(sig.totals[1])))


def one_test(scores: DataFrame, rules: RuleSet, objective: Objective, cuts: int = 255) -> SearchResult:
    """The best of all candidates of rules that are one open test, in Spark: what the climb finds, for any number of distinct scores.

    Scores are dealt over ranges; within a range counts run from the largest score, and what lies above the range is added from one row for each range.
    """
    (test,), label, best = rules.open_tests, F.col("label"), None
    taken = [F.count_if(label).alias("p"), F.count_if(~label).alias("n")]
    for fn in test.fns:
        one = scores.select("label", F.col(score_name(test.attr, fn)).alias("s"))
        top, at = F.col("s") >= F.lit(float(test.hi)), F.percentile_approx("s", [i / (cuts + 1) for i in range(1, cuts + 1)])
        told = one.agg(*taken, F.count_if(label & top).alias("tp"), F.count_if(~label & top).alias("fp"), at.alias("cuts")).first()
        totals = told["p"], told["n"]
        found = [(float(objective(told["tp"], told["fp"], *totals)), float(test.hi))]
        one = one.where("s IS NOT NULL").withColumn("range", _level(F.col("s"), sorted(set(told["cuts"] or []))))
        above, base = (0, 0), []
        for r in sorted(one.groupBy("range").agg(*taken).collect(), key=lambda r: -r["range"]):
            base.append((r["range"], *above))
            above = above[0] + r["p"], above[1] + r["n"]
        down = Window.partitionBy("range").orderBy(F.desc("s")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
        counts = one.groupBy("range", "s").agg(*taken).select("range", "s", F.col("p").alias("own"), F.sum("p").over(down).alias("p"), F.sum("n").over(down).alias("n"))
        counts = counts.where((F.col("own") > 0) & F.col("s").between(float(test.lo), float(test.hi)))
        valued = counts.join(F.broadcast(scores.sparkSession.createDataFrame(base, "range int, tp long, fp long")), "range")
        value = objective.column(F.col("p") + F.col("tp"), F.col("n") + F.col("fp"), F.lit(totals[0]), F.lit(totals[1]))
        row = valued.select(value.alias("value"), "s").agg(F.max(F.struct("value", "s")).alias("m")).first()["m"]
        value, theta = max(found + ([(row["value"], row["s"])] if row else []))
        best = (value, fn, theta) if best is None or value > best[0] else best
    return SearchResult({test.tid: best[1:]}, best[0], [(0, test.tid, *best[1:], best[0])])


def one_pass_greedy(sig: Signatures, objective: Objective) -> SearchResult:
    """Fix the best open test to its best candidate, leave out the pairs that complete rules cover, and go on with the rest."""
    bound: Assignment = {}
    trace = []
    while len(bound) < len(sig.tests):
        swaps, totals = sig.alone([t for t in sig.tests if t not in bound], bound)
        value, s = _best(sig, swaps, objective, totals)
        bound[s.tid] = (s.fn, s.theta)
        trace.append((len(bound), s.tid, s.fn, s.theta, value))
    return SearchResult(bound, float(objective(*sig.evaluate(bound), *sig.totals)), trace)


def neighbours(sig: Signatures, tid: str, now: tuple[str, float]) -> list[tuple[str, float]]:
    """Candidates with no kept threshold of their function strictly between theirs and the present one; for each function at most one above, one below, one equal."""
    out = []
    for fn in sig.tests[tid].fns:
        thetas = sig.kept[tid][fn]
        below = max((x for x in thetas if x < now[1]), default=None)
        above = min((x for x in thetas if x > now[1]), default=None)
        equal = now[1] if now[1] in thetas and fn != now[0] else None
        out += [(fn, x) for x in (above, equal, below) if x is not None]
    return out


def neighbour_ascent(sig: Signatures, objective: Objective, mode: str = "simultaneous", allow_stay: bool = False, max_iters: int = 1000, seed: Assignment | None = None) -> SearchResult:
    """Move every test to its best neighbour while the objective rises.

    `simultaneous` chooses all moves against the present assignment; `sequential` chooses each after the moves before it.
    """
    now = dict(seed or start(sig, objective))
    value = float(objective(*sig.evaluate(now), *sig.totals))
    trace = [(0, tid, fn, theta, value) for tid, (fn, theta) in now.items()]
    for i in range(1, max_iters + 1):
        new, swaps = dict(now), None
        for tid in sig.tests:
            base = now if mode == "simultaneous" else new
            if mode != "simultaneous" or swaps is None:
                swaps = sig.swaps(base, None if mode == "simultaneous" else [tid])
            near = set(neighbours(sig, tid, base[tid])) | ({base[tid]} if allow_stay else set())
            found = _best(sig, [s for s in swaps if s.tid == tid and (s.fn, s.theta) in near], objective, sig.totals)
            if found:
                new[tid] = (found[1].fn, found[1].theta)
        reached = float(objective(*sig.evaluate(new), *sig.totals))
        if reached <= value:
            break
        now, value = new, reached
        trace += [(i, tid, fn, theta, value) for tid, (fn, theta) in now.items()]
    return SearchResult(now, value, trace)


def single_swap_climb(sig: Signatures, objective: Objective, max_iters: int = 1000, min_gain: float = 0.0, seed: Assignment | None = None, restarts: int = 0) -> SearchResult:
    """Apply the best single replacement while the objective rises; one histogram values all replacements.

    `restarts` further climbs begin at candidates drawn by a fixed rule, and the best result stays.
    """

    def climb(now: Assignment) -> SearchResult:
        value = float(objective(*sig.evaluate(now), *sig.totals))
        trace = [(0, tid, fn, theta, value) for tid, (fn, theta) in now.items()]
        for i in range(1, max_iters + 1):
            found = _best(sig, sig.swaps(now), objective, sig.totals)
            if found is None or found[0] <= value + min_gain:
                break
            value, s = found
            now = now | {s.tid: (s.fn, s.theta)}
            trace.append((i, s.tid, s.fn, s.theta, value))
        return SearchResult(now, value, trace)

    best = climb(dict(seed or start(sig, objective)))
    rng = np.random.default_rng(5)
    for _ in range(restarts):
        again = climb({tid: (c := sig.candidates(tid))[int(rng.integers(len(c)))] for tid in sig.tests})
        best = again if again.value > best.value else best
    return best


SEARCHES: dict[str, Callable[..., SearchResult]] = {"exhaustive": exhaustive, "greedy": one_pass_greedy, "ascent": neighbour_ascent, "ascent_seq": lambda sig, objective, **o: neighbour_ascent(sig, objective, mode="sequential", **o), "climb": single_swap_climb}


def search(name: str, sig: Signatures, objective: Objective, **options) -> SearchResult:
    """A search by name, with its seconds and costs in `stats`."""
    began, jobs, evaluations = time.perf_counter(), sig.jobs, sig.evaluations
    found = SEARCHES[name](sig, objective, **options)
    found.stats |= {"search_s": time.perf_counter() - began, "jobs": sig.jobs - jobs, "evaluations": sig.evaluations - evaluations, "signatures": sig.rows, "combinations": n_combinations(sig.kept)}
    return found
