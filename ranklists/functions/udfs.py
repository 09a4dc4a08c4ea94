"""The Python function surface: a scoring function over arrays, a prefix end as an aggregate, a
trace as a table function. Built-in forms exist for all of them; these are for users' own code."""
from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, Row

from ranklists.operators.seen import SeenTree
from ranklists.operators.stepwise import Memory, probe, scan


@F.pandas_udf(LongType())
def summed(scores: pd.Series) -> pd.Series:
    """Arrow-batched scoring of score arrays."""
    return scores.map(lambda s: int(sum(s)))


@F.pandas_udf(LongType())
def prefix_end(pos: pd.Series) -> int:
    """Prefix end of a group's positions."""
    tree, end = SeenTree(), 0
    for p in pos:
        end = tree.add(int(p))
    return end


@F.udtf(returnType="method string, round int, ends array<int>, threshold double, answer array<bigint>, accesses int")
class TopkTrace:
    """Rounds of a method over a small database given as a table (list_id, pos, item, score)."""

    def __init__(self) -> None:
        self.rows: list = []

    def eval(self, method: str, k: int, row: Row) -> None:
        self.call = (method, k)
        self.rows.append((row["list_id"], row["pos"], row["item"], row["score"]))

    def terminate(self) -> Iterator[tuple]:
        if not self.rows:
            return
        m = max(r[0] for r in self.rows)
        vectors: dict = {}
        for i, p, item, s in self.rows:
            v = vectors.setdefault(item, ([None] * m, [0] * m))
            v[0][i - 1], v[1][i - 1] = s, p
        db = Memory(len(vectors), m, vectors)
        method, k = self.call
        run = probe(db, k, sum, trace=True) if method == "prefix_probe" else scan(db, k, sum, method)
        for rnd, ends, delta, lam, answer, accesses in run.trace:
            yield method, rnd, ends, float(lam if lam is not None else delta), [d for _, d in answer], accesses


def register(spark: SparkSession) -> None:
    spark.udf.register("summed_scores", summed)
    spark.udf.register("prefix_end_of", prefix_end)
    spark.udtf.register("topk_trace", TopkTrace)


def trace_sql(spark: SparkSession, lists: DataFrame, method: str, k: int) -> DataFrame:
    """SELECT * FROM topk_trace(...) over a view of ranked lists in one partition of a table argument."""
    register(spark)
    lists.select("list_id", F.col("pos").cast("int").alias("pos"), "item", "score").createOrReplaceTempView("ranklists_trace_input")
    return spark.sql(f"SELECT * FROM topk_trace('{method}', {k}, TABLE(ranklists_trace_input) WITH SINGLE PARTITION)")
