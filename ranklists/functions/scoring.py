"""Monotone scoring functions over an array of local scores, as Column expressions with an
equal form for a few numbers on the driver (thresholds are functions of m scores)."""
from __future__ import annotations

import math
from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Score:
    name: str
    column: Callable[[Column], Column]
    local: Callable[[Sequence], float]

    @staticmethod
    def sum() -> Score:
        return Score("sum", _folded, _plain_sum)

    @staticmethod
    def min() -> Score:
        return Score("min", F.array_min, min)

    @staticmethod
    def max() -> Score:
        return Score("max", F.array_max, max)

    @staticmethod
    def avg() -> Score:
        return Score("avg", lambda s: _folded(s) / F.size(s), lambda s: _plain_sum(s) / len(s))

    @staticmethod
    def weighted(weights: Sequence[float]) -> Score:
        if any(w < 0 for w in weights):
            raise ValueError("weights below zero aren't monotone")
        w = list(weights)
        return Score("weighted", lambda s: _folded(F.zip_with(s, F.array(*[F.lit(x) for x in w]), lambda a, b: a * b)), lambda s: _plain_sum([a * b for a, b in zip(s, w, strict=True)]))

    @staticmethod
    def product() -> Score:
        """For scores of zero and more."""
        return Score("product", lambda s: F.aggregate(s, F.lit(1.0), lambda acc, x: acc * x.cast("double")), lambda s: math.prod(float(x) for x in s))

    @staticmethod
    def custom(column: Callable[[Column], Column], local: Callable[[Sequence], float], name: str = "custom", spark: SparkSession | None = None, m: int = 3) -> Score:
        """Any Column builder; with a session, a sampled check refuses functions that aren't monotone."""
        score = Score(name, column, local)
        if spark is not None and score.violations(spark, m):
            raise ValueError(f"{name} is not monotone")
        return score

    def violations(self, spark: SparkSession, m: int, samples: int = 1000, seed: int = 7) -> int:
        """Number of sampled pairs x <= x' with f(x) > f(x')."""
        low = [F.round(F.rand(seed + i) * 100, 3) for i in range(m)]
        step = [F.round(F.rand(seed + 100 + i) * 10, 3) for i in range(m)]
        pairs = spark.range(samples).select(F.array(*low).alias("x"), F.array(*step).alias("d"))
        pairs = pairs.select("x", F.zip_with("x", "d", lambda a, b: a + b).alias("y"))
        return pairs.where(self.column(F.col("x")) > self.column(F.col("y"))).count()


def _folded(s: Column) -> Column:
    """Left-to-right sum; whole numbers stay whole."""
    return F.aggregate(F.slice(s, F.lit(2), F.size(s)), F.element_at(s, 1), lambda acc, x: acc + x)


def _plain_sum(s: Sequence) -> float:
    total = s[0]
    for x in s[1:]:
        total = total + x
    return total
