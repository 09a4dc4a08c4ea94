"""Databases: uniform, Gaussian, correlated with Zipf scores, adversaries, worked examples.

Random numbers are hashes of (item, list, seed): the same on any partitioning and after a lost
executor. All generators return the long form list_id, item, score unless said otherwise."""
from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ranklists.model import ListCatalog
from ranklists.operators.build import build_catalog, build_vectors, rank_lists

# The two printed examples (ten rows a list), with rows 11 to 14 of our own.
EXAMPLES = {
    1: ["1:30 4:28 9:27 3:26 7:25 8:23 5:17 6:14 2:11 11:10 10:9 12:8 13:7 14:6",
        "2:28 6:27 7:25 5:24 9:23 1:21 8:20 3:14 4:13 14:12 10:11 11:10 12:9 13:8",
        "3:30 5:29 8:28 4:25 2:24 6:19 13:15 1:14 9:12 7:11 10:10 11:9 12:8 14:7"],
    2: ["1:30 4:28 9:27 3:26 7:25 8:24 11:17 6:14 2:11 5:10 10:9 12:8 13:7 14:6",
        "2:28 6:27 7:25 5:24 9:23 1:22 14:20 3:14 4:13 8:12 10:11 11:10 12:9 13:8",
        "3:30 5:29 8:28 4:27 2:26 6:25 13:15 1:13 9:12 7:11 10:10 11:9 12:8 14:7"],
}


def uniform(item: Column, stream: int, seed: int) -> Column:
    """In (0, 1), from 53 bits of a hash."""
    h = F.shiftrightunsigned(F.xxhash64(item, F.lit(seed), F.lit(stream)), 11)
    return (h.cast("double") + 0.5) / float(2**53)


def _long(spark: SparkSession, n: int, m: int, score) -> DataFrame:  # noqa: ANN001
    pairs = F.array(*[F.struct(F.lit(i + 1).alias("list_id"), score(i).alias("score")) for i in range(m)])
    return spark.range(1, n + 1).withColumnRenamed("id", "item").select("item", F.explode(pairs).alias("c")).select("c.list_id", "item", "c.score")


def gen_uniform(spark: SparkSession, n: int, m: int, seed: int) -> DataFrame:
    return _long(spark, n, m, lambda i: uniform(F.col("item"), i, seed))


def gen_gaussian(spark: SparkSession, n: int, m: int, seed: int) -> DataFrame:
    def normal(i: int) -> Column:
        a, b = uniform(F.col("item"), 2 * i, seed), uniform(F.col("item"), 2 * i + 1, seed)
        return F.sqrt(-2.0 * F.log(a)) * F.cos(2.0 * np.pi * b)

    return _long(spark, n, m, normal)


def gen_ties(spark: SparkSession, n: int, m: int, levels: int, seed: int) -> DataFrame:
    return _long(spark, n, m, lambda i: F.floor(uniform(F.col("item"), i, seed) * levels).cast("double"))


def gen_reverse(spark: SparkSession, n: int) -> DataFrame:
    """Two lists, one the other's reverse; all totals are equal and all positions get seen."""
    return _long(spark, n, 2, lambda i: (F.col("item") if i else n + 1 - F.col("item")).cast("double"))


def zipf_score(pos: Column, theta: float = 0.7) -> Column:
    return 1.0 / F.pow(pos.cast("double"), F.lit(theta))


def _nearest_free(targets: np.ndarray) -> np.ndarray:
    """Slots 1..n for targets in order: each takes its slot or the free one closest to it."""
    n = len(targets)
    up, down = list(range(n + 2)), list(range(n + 2))

    def find(to: list[int], p: int) -> int:
        root = p
        while to[root] != root:
            root = to[root]
        while to[p] != root:
            to[p], p = root, to[p]
        return root

    out = np.empty(n, np.int64)
    for i, t in enumerate(targets.tolist()):
        hi, lo = find(up, t), find(down, t)
        p = lo if lo >= 1 and (hi > n or t - lo <= hi - t) else hi
        out[i] = p
        up[p], down[p] = p + 1, p - 1
    return out


EXACT_ITEMS = 1_000_000


def gen_correlated(spark: SparkSession, n: int, m: int, alpha: float, seed: int, theta: float = 0.7, mode: str = "exact") -> DataFrame:
    """Ranked long form (with pos). List 1 is a random order; elsewhere an item goes to a place
    r = 1..max(1, n alpha) away from its place p1 in list 1, on a random side, or on the only
    side that has such a place. mode="exact": items come in an order unrelated to p1, and a
    taken place gives way to the closest free one (one task a list, up to EXACT_ITEMS items);
    "rank": items are ordered by their target (distributed; an approximation)."""
    if mode == "exact" and n > EXACT_ITEMS:
        raise ValueError(f"exact placement takes at most {EXACT_ITEMS} items, mode='rank' any number")
    reach = max(1, int(n * alpha))
    base = spark.range(1, n + 1).withColumnRenamed("id", "item")
    first = rank_lists(base.select(F.lit(1).alias("list_id"), "item", uniform(F.col("item"), 0, seed).alias("score")), n).select("item", F.col("pos").alias("p1"))

    def target(i: int) -> Column:
        r = F.floor(uniform(F.col("item"), 3 * i + 1, seed) * reach).cast("bigint") + 1
        side = F.when(uniform(F.col("item"), 3 * i + 2, seed) < 0.5, F.lit(-1)).otherwise(F.lit(1))
        side = F.when(F.col("p1") - r < 1, F.lit(1)).when(F.col("p1") + r > n, F.lit(-1)).otherwise(side)
        return F.least(F.greatest(F.col("p1") + side * r, F.lit(1)), F.lit(n)).cast("bigint")

    pairs = F.array(*[F.struct(F.lit(i + 1).alias("list_id"), target(i).alias("t")) for i in range(1, m)]) if m > 1 else None
    own = first.select(F.lit(1).alias("list_id"), "item", F.col("p1").alias("pos"))
    if pairs is not None:
        others = first.select("item", "p1", F.explode(pairs).alias("c")).select("c.list_id", "item", "p1", "c.t")
        if mode == "exact":
            def place(rows: pd.DataFrame) -> pd.DataFrame:
                rows = rows.sort_values("item")  # items come in an order unrelated to p1
                return pd.DataFrame({"list_id": rows.list_id, "item": rows.item, "pos": _nearest_free(rows.t.to_numpy())})

            placed = others.groupBy("list_id").applyInPandas(place, "list_id int, item bigint, pos bigint")
        else:
            ranked = rank_lists(others.select("list_id", "item", (-F.col("t") - uniform(F.col("item"), 999, seed)).alias("score")), n)
            placed = ranked.select("list_id", "item", "pos")
        own = own.unionByName(placed)
    return own.select("list_id", "item", zipf_score(F.col("pos"), theta).alias("score"), "pos")


def correlated_catalog(spark: SparkSession, n: int, m: int, alpha: float, seed: int, **how: object) -> ListCatalog:
    return ListCatalog(build_vectors(gen_correlated(spark, n, m, alpha, seed, **how)).persist(), m, n, f"correlated {alpha}")


def example_db(spark: SparkSession, which: int) -> ListCatalog:
    rows = [(i + 1, int(item), int(score)) for i, text in enumerate(EXAMPLES[which]) for item, score in (x.split(":") for x in text.split())]
    return build_catalog(spark.createDataFrame(rows, "list_id int, item bigint, score bigint"), 3, f"example {which}")


def _adversary(m: int, u: int, extra: int) -> list[list[int]]:
    """Items by position (from 0) of each list. Every item of the first (m - 1) u positions is
    near the top in m - 1 lists and deep in one; with ``extra``, position (m - 1) u + 1 of each
    list holds an item met nowhere else so early."""
    top = (m - 1) * u
    lists: list[list] = [[None] * top for _ in range(m)]
    fresh = iter(range(1, 1 << 40))
    deep: list[list[int]] = [[] for _ in range(m)]
    beyond = [u] * m
    for h in range(m):
        for a in range(u):
            item = next(fresh)
            lists[h][a] = item
            for j in range(m):
                if j == (h + 1) % m:
                    deep[j].append(item)
                elif j != h:
                    lists[j][beyond[j]] = item
                    beyond[j] += 1
    if extra:
        own = [next(fresh) for _ in range(m)]
        for h in range(m):
            lists[h].append(own[h])
            deep[h] += [x for x in own if x != own[h]]
    filler = [next(fresh) for _ in range(m * (m - 1))]
    for j in range(m):
        turned = filler[j * (m - 1):] + filler[:j * (m - 1)]  # no filler is shallow in several lists
        lists[j] += turned[: m - 1] + deep[j] + turned[m - 1:]
    return lists


def gen_adversary(spark: SparkSession, m: int, u: int, extra: bool) -> ListCatalog:
    """extra=False: TA stops at (m - 1) u, prefix-scan at u. extra=True: prefix-scan stops at
    (m - 1) u + 1 rows, prefix-probe after u + 1 rounds."""
    stop = (m - 1) * u + int(extra)

    def score(p: int) -> float:
        return 100 - p * 1e-4 if p < stop else 50.0 if p == stop else 10 - p * 1e-4

    rows = [(i + 1, item, score(p)) for i, own in enumerate(_adversary(m, u, int(extra))) for p, item in enumerate(own, 1)]
    return build_catalog(spark.createDataFrame(rows, "list_id int, item bigint, score double"), m, "adversary")


def batches(frames: Iterator[DataFrame]) -> DataFrame:
    out = next(frames)
    for f in frames:
        out = out.unionByName(f)
    return out
