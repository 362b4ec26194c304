"""Signatures: pairs reduced to the levels they reach, equal ones merged; and the histogram that values every single swap at once.

A pair's level for a test and function is the number of kept thresholds that its score reaches.  Pairs with the same levels and the
same exact tests are one row with counts, so a search costs what the distinct rows cost, however many pairs there are.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.rules import Assignment, BoundTest, OpenTest, RuleSet, score_name
from ..sources.tables import settled

Kept = dict[str, dict[str, list[float]]]  # test -> function -> thresholds, ascending


def collect_kept(cands: DataFrame, tests: list[OpenTest]) -> Kept:
    """Kept candidates on the driver; few by construction, as elimination has run."""
    kept: Kept = {t.tid: {fn: [] for fn in t.fns} for t in tests}
    for r in cands.select("tid", "fn", "theta").collect():
        kept[r["tid"]][r["fn"]].append(r["theta"])
    for by_fn in kept.values():
        for thetas in by_fn.values():
            thetas.sort()
    return kept


def _level(score: Column, thetas: list[float]) -> Column:
    """How many of the ascending thetas the score reaches, by a tree of comparisons."""

    def tree(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(score >= F.lit(thetas[mid]), tree(mid + 1, hi)).otherwise(tree(lo, mid))

    return F.coalesce(F.when(score.isNotNull(), tree(0, len(thetas))), F.lit(0))


def level_name(tid: str, fn: str) -> str:
    return f"l__{tid}__{fn}"


def build_signatures(scores: DataFrame, kept: Kept, rules: RuleSet) -> DataFrame:
    """(l__tid__fn..., x__j..., n_pos, n_neg): one row for each distinct signature."""
    levels = [_level(F.col(score_name(t.attr, fn)), kept[t.tid][fn]).alias(level_name(t.tid, fn)) for t in rules.open_tests for fn in t.fns]
    exact = [b.predicate().alias(f"x__{j}") for j, b in enumerate(rules.bound_tests)]
    rows = scores.select(*levels, *exact, "label")
    keys = [c for c in rows.columns if c != "label"]
    return settled(rows.groupBy(*keys).agg(F.count_if("label").alias("n_pos"), F.count_if(~F.col("label")).alias("n_neg")))


@dataclass(frozen=True)
class Swap:
    """Counts if a test took this candidate, the others as they are."""

    tid: str
    fn: str
    theta: float
    tp: int
    fp: int


class _Signatures:
    """What local and distributed tables share: names, totals, the meaning of a candidate."""

    def __init__(self, kept: Kept, rules: RuleSet) -> None:
        self.kept, self.rules, self.tests = kept, rules, {t.tid: t for t in rules.open_tests}
        self.exact = {b: f"x__{j}" for j, b in enumerate(rules.bound_tests)}
        self.jobs = self.evaluations = 0

    def level_of(self, tid: str, fn: str, theta: float) -> int:
        return self.kept[tid][fn].index(theta) + 1

    def candidates(self, tid: str) -> list[tuple[str, float]]:
        """In the order of ties: function as in the test, then the larger theta."""
        return [(fn, theta) for fn in self.tests[tid].fns for theta in reversed(self.kept[tid][fn])]


class LocalSignatures(_Signatures):
    """The table on the driver, for numpy."""

    def __init__(self, table, kept: Kept, rules: RuleSet) -> None:
        super().__init__(kept, rules)
        self._columns = {c: table[c].to_numpy() for c in table.columns}
        self.pos, self.neg = (self._columns[c].astype(np.int64) for c in ("n_pos", "n_neg"))
        self.rows = len(self.pos)

    @property
    def totals(self) -> tuple[int, int]:
        return int(self.pos.sum()), int(self.neg.sum())

    def _holds(self, test: BoundTest | OpenTest, assignment: Assignment) -> np.ndarray:
        if isinstance(test, BoundTest):
            return self._columns[self.exact[test]].astype(bool)
        fn, theta = assignment[test.tid]
        return self._columns[level_name(test.tid, fn)] >= self.level_of(test.tid, fn, theta)

    def votes(self, assignment: Assignment, without: str | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Votes of rules without a test, and of rules with it if it held."""
        a, g = np.zeros(self.rows, dtype=np.int64), np.zeros(self.rows, dtype=np.int64)
        for rule in self.rules.rules:
            has = any(isinstance(t, OpenTest) and t.tid == without for t in rule.tests)
            held = np.ones(self.rows, dtype=bool)
            for t in rule.tests:
                if not (isinstance(t, OpenTest) and t.tid == without):
                    held &= self._holds(t, assignment)
            if has:
                g += held
            else:
                a += held
        return a, g

    def evaluate(self, assignment: Assignment) -> tuple[int, int]:
        self.evaluations += 1
        won = self.votes(assignment)[0] >= self.rules.min_votes
        return int(self.pos[won].sum()), int(self.neg[won].sum())

    def _suffix(self, tid: str, gate: np.ndarray, base: tuple[int, int]) -> list[Swap]:
        out = []
        for fn in self.tests[tid].fns:
            n = len(self.kept[tid][fn])
            level = self._columns[level_name(tid, fn)][gate]
            tp = np.bincount(level, self.pos[gate], n + 1)[::-1].cumsum()[::-1]
            fp = np.bincount(level, self.neg[gate], n + 1)[::-1].cumsum()[::-1]
            out += [Swap(tid, fn, theta, base[0] + int(tp[i + 1]), base[1] + int(fp[i + 1])) for i, theta in enumerate(self.kept[tid][fn])]
        return out

    def swaps(self, assignment: Assignment, tids: Iterable[str] | None = None) -> list[Swap]:
        """Every replacement of every single test."""
        out = []
        for tid in self.tests if tids is None else tids:
            a, g = self.votes(assignment, tid)
            alive = a >= self.rules.min_votes
            gate = ~alive & (a + g >= self.rules.min_votes)
            out += self._suffix(tid, gate, (int(self.pos[alive].sum()), int(self.neg[alive].sum())))
        self.evaluations += len(out)
        return out

    def alone(self, tids: Iterable[str] | None = None, bound: Assignment | None = None) -> tuple[list[Swap], tuple[int, int]]:
        """Every candidate as a rule of its own, over pairs that no rule bound by `bound` covers; and the totals of these pairs."""
        left = ~self._covered(bound or {})
        out = [s for tid in (self.tests if tids is None else tids) for s in self._suffix(tid, left, (0, 0))]
        self.evaluations += len(out)
        return out, (int(self.pos[left].sum()), int(self.neg[left].sum()))

    def _covered(self, bound: Assignment) -> np.ndarray:
        votes = np.zeros(self.rows, dtype=np.int64)
        for rule in self.rules.rules:
            if all(isinstance(t, BoundTest) or t.tid in bound for t in rule.tests):
                held = np.ones(self.rows, dtype=bool)
                for t in rule.tests:
                    held &= self._holds(t, bound)
                votes += held
        return votes >= self.rules.min_votes


class SparkSignatures(_Signatures):
    """The table in Spark, for many distinct signatures: one job for each question."""

    def __init__(self, table: DataFrame, kept: Kept, rules: RuleSet) -> None:
        super().__init__(kept, rules)
        self.table = table
        row = table.agg(F.sum("n_pos"), F.sum("n_neg"), F.count("*")).first()
        self.totals, self.rows = (row[0] or 0, row[1] or 0), row[2]

    def _holds(self, test: BoundTest | OpenTest, assignment: Assignment) -> Column:
        if isinstance(test, BoundTest):
            return F.col(self.exact[test])
        fn, theta = assignment[test.tid]
        return F.col(level_name(test.tid, fn)) >= self.level_of(test.tid, fn, theta)

    def _votes(self, assignment: Assignment, without: str | None = None) -> tuple[Column, Column]:
        a, g = F.lit(0), F.lit(0)
        for rule in self.rules.rules:
            held, has = F.lit(True), False
            for t in rule.tests:
                if isinstance(t, OpenTest) and t.tid == without:
                    has = True
                else:
                    held = held & self._holds(t, assignment)
            if has:
                g = g + held.cast("int")
            else:
                a = a + held.cast("int")
        return a, g

    def evaluate(self, assignment: Assignment) -> tuple[int, int]:
        self.jobs, self.evaluations = self.jobs + 1, self.evaluations + 1
        won = self._votes(assignment)[0] >= self.rules.min_votes
        row = self.table.agg(F.sum(F.when(won, F.col("n_pos"))), F.sum(F.when(won, F.col("n_neg")))).first()
        return row[0] or 0, row[1] or 0

    def histogram(self, gates: dict[str, tuple[Column, Column]]) -> DataFrame:
        """(tid, fn, theta, tp, fp) from (alive, gate) of each test: one explode, one aggregation, suffix sums over levels."""
        parts = []
        for tid, (alive, gate) in gates.items():
            parts.append(F.struct(F.lit(tid).alias("tid"), F.lit("").alias("fn"), F.when(alive, F.lit(1)).otherwise(F.lit(0)).alias("level")))
            parts += [F.struct(F.lit(tid).alias("tid"), F.lit(fn).alias("fn"), F.when(gate & ~alive, F.col(level_name(tid, fn))).otherwise(F.lit(0)).alias("level")) for fn in self.tests[tid].fns]
        rows = self.table.select("n_pos", "n_neg", F.explode(F.array(*parts)).alias("x")).where("x.level > 0")
        sums = rows.groupBy("x.tid", "x.fn", "x.level").agg(F.sum("n_pos").alias("n_pos"), F.sum("n_neg").alias("n_neg"))
        names = [(tid, fn, i + 1, theta) for tid in gates for fn in self.tests[tid].fns for i, theta in enumerate(self.kept[tid][fn])]
        spark = self.table.sparkSession
        named = spark.createDataFrame(names, "tid string, fn string, level int, theta double").join(sums, ["tid", "fn", "level"], "left")
        base = sums.where("fn = ''").select("tid", F.col("n_pos").alias("base_pos"), F.col("n_neg").alias("base_neg"))
        up = Window.partitionBy("tid", "fn").orderBy("level").rowsBetween(Window.currentRow, Window.unboundedFollowing)
        summed = named.select("tid", "fn", "level", "theta", *(F.coalesce(F.sum(c).over(up), F.lit(0)).alias(c) for c in ("n_pos", "n_neg")))
        zero = F.lit(0)
        return summed.join(F.broadcast(base), "tid", "left").select("tid", "fn", "level", "theta", (F.col("n_pos") + F.coalesce("base_pos", zero)).alias("tp"), (F.col("n_neg") + F.coalesce("base_neg", zero)).alias("fp"))

    def _told(self, gates: dict[str, tuple[Column, Column]]) -> list[Swap]:
        self.jobs += 1
        rows = self.histogram(gates).collect()
        self.evaluations += len(rows)
        return [Swap(r["tid"], r["fn"], r["theta"], r["tp"], r["fp"]) for r in rows]

    def swap_gates(self, assignment: Assignment, tids: Iterable[str] | None = None) -> dict[str, tuple[Column, Column]]:
        gates = {}
        for tid in self.tests if tids is None else tids:
            a, g = self._votes(assignment, tid)
            gates[tid] = (a >= self.rules.min_votes, a + g >= self.rules.min_votes)
        return gates

    def swaps(self, assignment: Assignment, tids: Iterable[str] | None = None) -> list[Swap]:
        return self._told(self.swap_gates(assignment, tids))

    def alone(self, tids: Iterable[str] | None = None, bound: Assignment | None = None) -> tuple[list[Swap], tuple[int, int]]:
        bound, votes = bound or {}, F.lit(0)
        for rule in self.rules.rules:
            if all(isinstance(t, BoundTest) or t.tid in bound for t in rule.tests):
                held = F.lit(True)
                for t in rule.tests:
                    held = held & self._holds(t, bound)
                votes = votes + held.cast("int")
        left = votes < self.rules.min_votes
        row = self.table.where(left).agg(F.sum("n_pos"), F.sum("n_neg")).first()
        return self._told({tid: (F.lit(False), left) for tid in (self.tests if tids is None else tids)}), (row[0] or 0, row[1] or 0)


def open_signatures(scores: DataFrame, kept: Kept, rules: RuleSet, local_rows: int = 200_000) -> LocalSignatures | SparkSignatures:
    """The table on the driver if it has at most `local_rows` rows, else in Spark; both answer alike."""
    table = build_signatures(scores, kept, rules)
    if table.limit(local_rows + 1).count() <= local_rows:
        return LocalSignatures(table.toPandas(), kept, rules)
    return SparkSignatures(table, kept, rules)
