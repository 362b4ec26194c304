"""Experiments: K-fold evaluation, stage times, growth with the number of pairs, train and test seconds."""

from __future__ import annotations

import math
import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.baselines import Classifier, all_exact, expert_rules, fit_dtree, fit_svm, fit_tree
from ..operators.candidates import candidate_tests
from ..operators.execute import match
from ..operators.prune import eliminate, prune
from ..operators.scoring import score_pairs
from ..operators.signature import collect_kept
from ..sources.examples import fold_of
from .model import confusion, fit_scores, measures
from .objective import Objective
from .rules import RuleSet

METRICS = "method string, dataset string, k int, fold int, tp long, fp long, n_pos long, n_neg long, precision double, recall double, f double, train_s double, test_s double"
Fitted = RuleSet | Classifier


class StageTimer:
    """Wall-clock seconds of named stages."""

    def __init__(self) -> None:
        self.seconds: dict[str, float] = {}

    def run(self, name: str, what: Callable):
        began = time.perf_counter()
        made = what()
        self.seconds[name] = self.seconds.get(name, 0.0) + time.perf_counter() - began
        return made


def methods(rules: RuleSet, objective: Objective | None = None) -> dict[str, Callable[[DataFrame], Fitted]]:
    """Every method as a function from training scores to bound rules or a classifier."""
    tuned = lambda how, pruned="fast": lambda s: fit_scores(s, rules, objective, how, pruned)[0].bound
    return {
        "climb": tuned("climb"), "ascent": tuned("ascent"), "ascent_seq": tuned("ascent_seq"), "greedy": tuned("greedy"), "all_exact": lambda s: all_exact(rules),
        "expert_1": lambda s: expert_rules(rules, 1), "expert_2": lambda s: expert_rules(rules, 2), "expert_3": lambda s: expert_rules(rules, 3),
        "tree": lambda s: fit_tree(s, rules.scores), "svm": lambda s: fit_svm(s, rules.scores), "dtree": lambda s: fit_dtree(s, rules.scores),
        "climb_no_elimination": tuned("climb", None), "climb_naive_elimination": tuned("climb", "naive"),
    }


def needed_scores(rules: RuleSet) -> list[tuple[str, str]]:
    """The rules' own scores, and equality for the exact baseline."""
    return list(dict.fromkeys([*rules.scores, *((t.attr, "eq") for t in rules.open_tests)]))


def evaluate(scores: DataFrame, fitted: Fitted) -> dict[str, float]:
    counts = fitted.confusion(scores) if isinstance(fitted, Classifier) else confusion(scores, fitted)
    return measures(counts).first().asDict()


def cross_validate(scores: DataFrame, rules: RuleSet, names: list[str], ks: list[int], dataset: str = "", objective: Objective | None = None, by: str = "pair", threads: int = 2) -> DataFrame:
    """A row for each method, K and fold.  Scores are given once for all folds; candidates, elimination and search see the training folds only."""
    known = methods(rules, objective)

    def one(job: tuple[int, int, str]) -> tuple:
        k, fold, name = job
        rows = scores.withColumn("_fold", fold_of(k, by))
        began = time.perf_counter()
        fitted = known[name](rows.where(F.col("_fold") != fold))
        trained = time.perf_counter()
        m = evaluate(rows.where(F.col("_fold") == fold), fitted)
        return (name, dataset, k, fold, m["tp"], m["fp"], m["n_pos"], m["n_neg"], m["precision"], m["recall"], m["f"], trained - began, time.perf_counter() - trained)

    jobs = [(k, fold, name) for k in ks for name in names for fold in range(k)]
    with ThreadPoolExecutor(threads) as pool:
        rows = list(pool.map(one, jobs))
    return scores.sparkSession.createDataFrame(rows, METRICS)


def fold_average(metrics: DataFrame) -> DataFrame:
    """(method, dataset, k, f_mean, f_pooled): the mean over folds, and the F-measure of pooled counts."""
    tp, fp, n_pos = (F.sum(c).cast("double") for c in ("tp", "fp", "n_pos"))
    return metrics.groupBy("method", "dataset", "k").agg(F.avg("f").alias("f_mean"), F.coalesce(F.try_divide(F.lit(2.0) * tp, tp + fp + n_pos), F.lit(0.0)).alias("f_pooled"))


def scaling_curve(scores: DataFrame, rules: RuleSet, sizes: list[int], naive_limit: int = 5000) -> DataFrame:
    """(n_pairs, method, elimination_s, total_s, value, n_candidates, n_kept): climb without, with plain and with fast elimination.

    Pairs are the first by a digest of their ids, so a smaller set lies within a larger one.
    """
    order = F.md5(F.concat_ws("|", "lid", "rid").cast("binary"))
    rows, tests = [], rules.open_tests
    for size in sizes:
        some = scores.orderBy(order, "lid", "rid").limit(size).persist()
        some.count()
        n_candidates = candidate_tests(some, tests).count()
        for method in (None, "naive", "fast"):
            if method == "naive" and size > naive_limit:
                continue
            began = time.perf_counter()
            n_kept = n_candidates
            if method:
                kept = eliminate(some, tests) if method == "fast" else collect_kept(prune(some, tests, method=method), tests)
                n_kept = sum(len(x) for by_fn in kept.values() for x in by_fn.values())
            eliminated = time.perf_counter() - began
            began = time.perf_counter()
            _, found = fit_scores(some, rules, prune=method)
            rows.append((size, f"climb+{method}" if method else "climb", eliminated if method else 0.0, time.perf_counter() - began, found.value, n_candidates, n_kept))
        some.unpersist()
    return scores.sparkSession.createDataFrame(rows, "n_pairs int, method string, elimination_s double, total_s double, value double, n_candidates int, n_kept int")


def efficiency(df: DataFrame, scores: DataFrame, rules: RuleSet, names: tuple[str, ...] = ("climb", "tree", "svm"), dataset: str = "") -> DataFrame:
    """(method, dataset, train_s, test_s, f, n_matches): the whole set trains; testing runs rules over the relation, or the classifier over the given pairs."""
    known, rows = methods(rules), []
    for name in names:
        began = time.perf_counter()
        fitted = known[name](scores)
        trained = time.perf_counter()
        n = fitted.predict(scores).where("won").count() if isinstance(fitted, Classifier) else match(df, fitted).count()
        tested = time.perf_counter()
        rows.append((name, dataset, trained - began, tested - trained, float(evaluate(scores, fitted)["f"]), n))
    return scores.sparkSession.createDataFrame(rows, "method string, dataset string, train_s double, test_s double, f double, n_matches long")


def blow_up(spark: SparkSession, scores: DataFrame, rules: RuleSet) -> DataFrame:
    """(stage, log10_combinations): assignments before and after elimination."""
    tests, rows = rules.open_tests, []
    cands = candidate_tests(scores, tests)
    for stage, frame in (("all", cands), ("kept", prune(scores, tests, cands))):
        kept = collect_kept(frame, tests)
        rows.append((stage, sum(math.log10(max(1, sum(map(len, by_fn.values())))) for by_fn in kept.values())))
    return spark.createDataFrame(rows, "stage string, log10_combinations double")


def preferences(scores: DataFrame, rules: RuleSet, objectives: dict[str, Objective]) -> DataFrame:
    """(objective, value, tp, fp, precision, recall, f) of climbs under several objectives."""
    rows = []
    for name, objective in objectives.items():
        model, found = fit_scores(scores, rules, objective)
        m = evaluate(scores, model.bound)
        rows.append((name, float(found.value), m["tp"], m["fp"], m["precision"], m["recall"], m["f"]))
    return scores.sparkSession.createDataFrame(rows, "objective string, value double, tp long, fp long, precision double, recall double, f double")


def scored(df: DataFrame, examples: DataFrame, rules: RuleSet) -> DataFrame:
    """Examples with every score that any method asks for."""
    return score_pairs(examples, df, needed_scores(rules))
