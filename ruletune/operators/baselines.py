"""What the searches are compared with: exact rules, expert rules, a learned operator tree, and classifiers over all scores."""

from __future__ import annotations

import itertools
from dataclasses import dataclass

import numpy as np
from pyspark.ml import Pipeline, PipelineModel
from pyspark.ml.classification import DecisionTreeClassifier, LinearSVC
from pyspark.ml.feature import VectorAssembler
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.rules import BoundTest, MatchRule, OpenTest, RuleSet, score_name
from .signature import _level, level_name


def all_exact(rules: RuleSet) -> RuleSet:
    """Every open test becomes equality, whether or not its functions have it."""
    fixed = lambda t: BoundTest(t.attr, "eq", 1.0) if isinstance(t, OpenTest) else t
    return RuleSet(tuple(MatchRule(tuple(map(fixed, r.tests))) for r in rules.rules), rules.min_votes)


#: Our three experts: the place of the function in a test's list, and the threshold.
EXPERTS = {1: (0, 0.9), 2: (1, 0.7), 3: (-1, 0.5)}


def expert_rules(rules: RuleSet, which: int) -> RuleSet:
    """Instances that a person might choose without looking at examples: strict, medium, loose."""
    place, theta = EXPERTS[which]
    chosen = {t.tid: (t.fns[min(place, len(t.fns) - 1)], min(t.hi, max(t.lo, theta))) for t in rules.open_tests}
    return rules.bind(chosen)


def _grid(scores: DataFrame, features: list[tuple[str, str]], levels: int) -> dict[tuple[str, str], list[float]]:
    """Thresholds of each score: quantiles of the positives, so that levels are few whatever the number of pairs."""
    shares = [i / (levels - 1) for i in range(levels)]
    row = scores.where("label").agg(*(F.percentile_approx(score_name(a, fn), shares, 10_000).alias(str(i)) for i, (a, fn) in enumerate(features))).first()
    return {f: sorted(set(row[str(i)] or [1.0])) for i, f in enumerate(features)}


def fit_tree(scores: DataFrame, features: list[tuple[str, str]], d: int = 2, k: int = 4, min_precision: float = 0.9, levels: int = 16) -> RuleSet:
    """A union of at most k conjunctions of at most d tests, chosen greedily: most uncovered positives at the least precision.

    No rules are given; every attribute and function may be used.  Pairs are merged by their levels, and suffix sums over d-dimensional
    histograms value every threshold combination of a set of scores at once.
    """
    grid = _grid(scores, features, levels)
    names = {f: level_name(*f) for f in features}
    rows = scores.select(*(_level(F.col(score_name(*f)), grid[f]).alias(n) for f, n in names.items()), "label").groupBy(*names.values()).agg(F.count_if("label").alias("n_pos"), F.count_if(~F.col("label")).alias("n_neg")).toPandas()
    level = {f: rows[n].to_numpy() for f, n in names.items()}
    pos, neg = rows["n_pos"].to_numpy().astype(float), rows["n_neg"].to_numpy().astype(float)
    left, chosen = pos.copy(), []
    for _ in range(k):
        best = None
        for size in range(1, d + 1):
            for combo in itertools.combinations(features, size):
                shape = tuple(len(grid[f]) + 1 for f in combo)
                flat = np.ravel_multi_index(tuple(level[f] for f in combo), shape)
                tp, fp, new = (np.bincount(flat, w, int(np.prod(shape))).reshape(shape) for w in (pos, neg, left))
                for axis in range(size):
                    tp, fp, new = (np.flip(np.flip(x, axis).cumsum(axis), axis) for x in (tp, fp, new))
                inner = tuple(slice(1, None) for _ in combo)
                tp, fp, new = tp[inner], fp[inner], new[inner]
                fine = (tp + fp > 0) & (tp >= min_precision * (tp + fp)) & (new > 0)
                if fine.any():
                    value = np.where(fine, new + tp / np.maximum(tp + fp, 1) * 0.5, -1)
                    at = np.unravel_index(int(value.argmax()), value.shape)
                    if best is None or value[at] > best[0] + 1e-9:
                        best = (float(value[at]), combo, at)
        if best is None:
            break
        _, combo, at = best
        chosen.append(MatchRule(tuple(BoundTest(a, fn, grid[(a, fn)][i]) for (a, fn), i in zip(combo, at, strict=True))))
        covered = np.ones(len(left), dtype=bool)
        for f, i in zip(combo, at, strict=True):
            covered &= level[f] >= i + 1
        left = np.where(covered, 0, left)
    if not chosen:
        a, fn = features[0]
        chosen = [MatchRule((BoundTest(a, fn, 2.0),))]  # nothing reaches the precision: nothing matches
    return RuleSet(tuple(chosen))


@dataclass
class Classifier:
    """A classifier over the vector of all scores; null scores are 0 with an indicator."""

    features: list[tuple[str, str]]
    model: PipelineModel

    def predict(self, scores: DataFrame) -> DataFrame:
        return self.model.transform(_inputs(scores, self.features)).withColumn("won", F.col("prediction") == 1.0)

    def confusion(self, scores: DataFrame) -> DataFrame:
        won = F.col("won")
        return self.predict(scores).agg(F.count_if(won & F.col("label")).alias("tp"), F.count_if(won & ~F.col("label")).alias("fp"), F.count_if("label").alias("n_pos"), F.count_if(~F.col("label")).alias("n_neg"))


def _inputs(scores: DataFrame, features: list[tuple[str, str]]) -> DataFrame:
    made = {f"f{i}": F.coalesce(F.col(score_name(*f)), F.lit(0.0)) for i, f in enumerate(features)}
    made |= {f"g{i}": F.col(score_name(*f)).isNull().cast("double") for i, f in enumerate(features)}
    return scores.withColumns(made).withColumn("y", F.col("label").cast("double"))


def _fit(scores: DataFrame, features: list[tuple[str, str]], learner) -> Classifier:
    rows = _inputs(scores, features)
    n = rows.agg(F.sum("y"), F.count("*")).first()
    pos, total = n[0] or 0.0, n[1]
    weight = F.when(F.col("y") == 1.0, F.lit(total / (2 * pos) if pos else 1.0)).otherwise(F.lit(total / (2 * (total - pos)) if total > pos else 1.0))
    vector = VectorAssembler(inputCols=[f"{x}{i}" for x in "fg" for i in range(len(features))], outputCol="features")
    return Classifier(features, Pipeline(stages=[vector, learner]).fit(rows.withColumn("weight", F.sqrt(weight))))


def fit_svm(scores: DataFrame, features: list[tuple[str, str]], reg: float = 0.001, iters: int = 60) -> Classifier:
    """A linear large-margin classifier; it has to score every pair that it judges."""
    return _fit(scores, features, LinearSVC(featuresCol="features", labelCol="y", weightCol="weight", regParam=reg, maxIter=iters, standardization=True))


def fit_dtree(scores: DataFrame, features: list[tuple[str, str]], depth: int = 5) -> Classifier:
    return _fit(scores, features, DecisionTreeClassifier(featuresCol="features", labelCol="y", weightCol="weight", maxDepth=depth, seed=3))
