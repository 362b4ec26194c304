"""Objectives: functions of covered positives and negatives that never fall with tp and never rise with fp.

Each works on plain numbers, numpy arrays, and (through `column`) Spark Columns, with the same operations in the same order.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


class Objective:
    name = "objective"

    def __call__(self, tp, fp, n_pos, n_neg):
        raise NotImplementedError

    def column(self, tp: Column, fp: Column, n_pos: Column, n_neg: Column) -> Column:
        raise NotImplementedError


def _ratio(a, b):
    a, b = np.asarray(a, dtype=float), np.asarray(b, dtype=float)
    return np.divide(a, b, out=np.zeros(np.broadcast(a, b).shape), where=b != 0)[()]


@dataclass(frozen=True)
class FMeasure(Objective):
    """Weighted harmonic mean of precision and recall as one division; beta over 1 favours recall."""

    beta: float = 1.0
    name = "f"

    def __call__(self, tp, fp, n_pos, n_neg):
        b = self.beta * self.beta
        return _ratio((1 + b) * np.asarray(tp, dtype=float), b * np.asarray(n_pos, dtype=float) + np.asarray(tp, dtype=float) + np.asarray(fp, dtype=float))

    def column(self, tp, fp, n_pos, n_neg):
        b = F.lit(self.beta * self.beta)
        tp, fp, n_pos = (x.cast("double") for x in (tp, fp, n_pos))
        return F.coalesce(F.try_divide((F.lit(1.0) + b) * tp, b * n_pos + tp + fp), F.lit(0.0))


@dataclass(frozen=True)
class WeightedHarmonic(Objective):
    """1 / (alpha / precision + (1 - alpha) / recall)."""

    alpha: float = 0.5
    name = "wharm"

    def __call__(self, tp, fp, n_pos, n_neg):
        tp, fp, n_pos = (np.asarray(x, dtype=float) for x in (tp, fp, n_pos))
        return _ratio(tp, self.alpha * (tp + fp) + (1 - self.alpha) * n_pos)

    def column(self, tp, fp, n_pos, n_neg):
        tp, fp, n_pos = (x.cast("double") for x in (tp, fp, n_pos))
        return F.coalesce(F.try_divide(tp, F.lit(self.alpha) * (tp + fp) + F.lit(1 - self.alpha) * n_pos), F.lit(0.0))


@dataclass(frozen=True)
class LinearGain(Objective):
    """Covered positives less a weight times covered negatives."""

    weight: float = 0.5
    name = "linear"

    def __call__(self, tp, fp, n_pos, n_neg):
        return np.asarray(tp, dtype=float)[()] - self.weight * np.asarray(fp, dtype=float)[()]

    def column(self, tp, fp, n_pos, n_neg):
        return tp.cast("double") - F.lit(self.weight) * fp.cast("double")


@dataclass(frozen=True)
class RecallAtPrecision(Objective):
    """Recall where precision reaches a floor, else -1."""

    floor: float = 0.9
    name = "recall_at_precision"

    def __call__(self, tp, fp, n_pos, n_neg):
        tp, fp = np.asarray(tp, dtype=float), np.asarray(fp, dtype=float)
        return np.where((tp + fp > 0) & (tp >= self.floor * (tp + fp)), _ratio(tp, n_pos), -1.0)[()]

    def column(self, tp, fp, n_pos, n_neg):
        tp, fp, n_pos = (x.cast("double") for x in (tp, fp, n_pos))
        return F.when((tp + fp > 0) & (tp >= F.lit(self.floor) * (tp + fp)), F.coalesce(F.try_divide(tp, n_pos), F.lit(0.0))).otherwise(F.lit(-1.0))


@dataclass(frozen=True)
class Custom(Objective):
    """Any monotone function of (tp, fp, n_pos, n_neg) on numbers and arrays; searched on the driver's signature table."""

    fn: Callable
    name: str = "custom"

    def __call__(self, tp, fp, n_pos, n_neg):
        return self.fn(tp, fp, n_pos, n_neg)


def assert_monotone(objective: Objective, n_pos: int = 12, n_neg: int = 12) -> None:
    """Raise if the objective falls with tp or rises with fp on a grid."""
    grid = np.array([[float(objective(tp, fp, n_pos, n_neg)) for fp in range(n_neg + 1)] for tp in range(n_pos + 1)])
    if (np.diff(grid, axis=0) < -1e-12).any() or (np.diff(grid, axis=1) > 1e-12).any():
        raise ValueError("the objective must not fall with covered positives nor rise with covered negatives")


def precision(tp, fp):
    return _ratio(tp, np.asarray(tp) + np.asarray(fp))


def recall(tp, n_pos):
    return _ratio(tp, n_pos)
