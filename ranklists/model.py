"""Queries, costs, list catalogues and results."""
from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from ranklists.functions.scoring import Score


@dataclass(frozen=True)
class TopKQuery:
    """The k best items under a monotone function. ties="any" stops when k scores reach the
    threshold; "strict" when k lie above it, so that the answer is the one of a full sort by
    (overall descending, item)."""

    k: int
    score: Score = field(default_factory=Score.sum)
    ties: str = "any"

    def __post_init__(self) -> None:
        if self.k < 1 or self.ties not in ("any", "strict"):
            raise ValueError("k >= 1 and ties of any, strict are asked for")


@dataclass(frozen=True)
class CostModel:
    """Costs of a sorted, a random and a direct access; by default 1, log n, log n."""

    c_s: float = 1.0
    c_r: float | None = None
    c_d: float | None = None
    base: float = 2.0

    def cost(self, n: int, a_s: int, a_r: int, a_d: int) -> float:
        c_r = self.c_r if self.c_r is not None else math.log(max(n, 2), self.base)
        c_d = self.c_d if self.c_d is not None else c_r
        return a_s * self.c_s + a_r * c_r + a_d * c_d


@dataclass
class ListCatalog:
    """A database of m lists over n items in its item-ordered form.

    vectors: item, scores and positions (arrays by list), first and last (least and greatest
    position). Kept by ``first``, a prefix of all lists and every lookup its items need is one
    range of rows, so sorted access with random access becomes a pruned scan."""

    vectors: DataFrame
    m: int
    n: int
    name: str = ""

    def lists(self) -> DataFrame:
        """The rank-ordered long form: list_id (from 1), pos, item, score."""
        from pyspark.sql import functions as F

        at = self.vectors.select("item", F.posexplode(F.arrays_zip("scores", "positions")).alias("i", "c"))
        return at.select((F.col("i") + 1).alias("list_id"), F.col("c.positions").alias("pos"), "item", F.col("c.scores").alias("score"))


@dataclass
class TopKResult:
    answer: DataFrame
    report: DataFrame
    trace: DataFrame | None = None
