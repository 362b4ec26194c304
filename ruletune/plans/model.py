"""From examples to bound rules: score, find candidates, eliminate, search, bind; save and load."""

from __future__ import annotations

import json
import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.candidates import candidate_tests
from ..operators.prune import eliminate
from ..operators.prune import prune as prune_candidates
from ..operators.scoring import fill_missing, score_pairs
from ..operators.signature import collect_kept, open_signatures
from .objective import FMeasure, Objective
from .rules import Assignment, RuleSet, score_name
from .search import SearchResult, one_test, search

LONE_TEST = 5_000  # distinct scores of a lone test from which it is searched in Spark: levels of many thresholds make large plans


@dataclass
class Model:
    """Bound rules, and how they were found."""

    rules: RuleSet
    bound: RuleSet
    assignment: Assignment
    value: float
    missing: str = "fail"
    stats: dict[str, float] = field(default_factory=dict)

    def to_json(self) -> str:
        return json.dumps({"rules": json.loads(self.rules.to_json()), "assignment": {k: [fn, repr(theta)] for k, (fn, theta) in self.assignment.items()}, "value": repr(self.value), "missing": self.missing})

    @staticmethod
    def from_json(text: str) -> Model:
        said = json.loads(text)
        rules = RuleSet.from_json(json.dumps(said["rules"]))
        assignment = {k: (fn, float(theta)) for k, (fn, theta) in said["assignment"].items()}
        return Model(rules, rules.bind(assignment), assignment, float(said["value"]), said["missing"])


def save_model(model: Model, spark: SparkSession, path: str) -> None:
    """The model as one line of text in a folder that any Spark reader reaches."""
    spark.createDataFrame([(model.to_json(),)], "value string").coalesce(1).write.mode("overwrite").text(path)


def load_model(spark: SparkSession, path: str) -> Model:
    return Model.from_json(spark.read.text(path).first()["value"])


def fit_scores(scores: DataFrame, rules: RuleSet, objective: Objective | None = None, how: str = "climb", prune: str | None = "fast", missing: str = "fail", constant: float = 0.0, local_rows: int = 200_000, **options) -> tuple[Model, SearchResult]:
    """A model from scored and labelled pairs; `prune` is fast, naive or None."""
    objective = objective or FMeasure()
    began = time.perf_counter()
    scores = fill_missing(scores, missing, constant)
    tests = rules.open_tests
    if len(tests) == 1 and len(rules.rules) == 1 and not rules.bound_tests and rules.min_votes == 1 and how == "climb" and not options and prune == "fast":
        # If one test is all, the climb's first step is the best of all candidates; if these are many, none of them comes to the driver.
        distinct = scores.agg(*(F.approx_count_distinct(score_name(tests[0].attr, fn)) for fn in tests[0].fns)).first()
        if sum(distinct) > min(local_rows, LONE_TEST):
            found = one_test(scores, rules, objective)
            return Model(rules, rules.bind(found.assignment), found.assignment, found.value, missing, {"train_s": time.perf_counter() - began}), found
    if prune == "fast":
        kept = eliminate(scores, tests)
    else:
        cands = candidate_tests(scores, tests)
        kept = collect_kept(prune_candidates(scores, tests, cands, prune) if prune else cands, tests)
    pruned = time.perf_counter()
    sig = open_signatures(scores, kept, rules, local_rows)
    signed = time.perf_counter()
    found = search(how, sig, objective, **options)
    n_candidates = sum(len(x) for by_fn in kept.values() for x in by_fn.values())
    stats = found.stats | {"candidates_s": pruned - began, "signatures_s": signed - pruned, "train_s": time.perf_counter() - began, "kept": n_candidates}
    return Model(rules, rules.bind(found.assignment), found.assignment, found.value, missing, stats), found


def fit(df: DataFrame, examples: DataFrame, rules: RuleSet, objective: Objective | None = None, how: str = "climb", prune: str | None = "fast", missing: str = "fail", **options) -> Model:
    """A model from a relation (`rid` and attributes) and examples (lid, rid, label)."""
    scores = score_pairs(examples, df, rules).persist()
    try:
        return fit_scores(scores, rules, objective, how, prune, missing, **options)[0]
    finally:
        scores.unpersist()


def confusion(scores: DataFrame, rules: RuleSet, missing: str = "fail", constant: float = 0.0) -> DataFrame:
    """One row (tp, fp, n_pos, n_neg) of a bound rule set over scored pairs, in one aggregation."""
    won = rules.predicate(missing, constant)
    return scores.agg(F.count_if(won & F.col("label")).alias("tp"), F.count_if(won & ~F.col("label")).alias("fp"), F.count_if("label").alias("n_pos"), F.count_if(~F.col("label")).alias("n_neg"))


def measures(counts: DataFrame) -> DataFrame:
    """precision, recall and f beside tp, fp, n_pos, n_neg; 0 where nothing is covered."""
    tp, fp, n_pos = (F.col(c).cast("double") for c in ("tp", "fp", "n_pos"))
    zero = F.lit(0.0)
    return counts.withColumns({"precision": F.coalesce(F.try_divide(tp, tp + fp), zero), "recall": F.coalesce(F.try_divide(tp, n_pos), zero), "f": F.coalesce(F.try_divide(F.lit(2.0) * tp, tp + fp + n_pos), zero)})
