"""The experiments: sweeps of m, k and n over uniform, Gaussian and correlated databases, on
generated databases or on their twins from the given tables."""
from __future__ import annotations

import random
import sys
import time
from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ranklists.model import CostModel, ListCatalog, TopKQuery
from ranklists.operators import methods
from ranklists.operators.build import build_catalog
from ranklists.operators.seen import SeenBits, SeenSet, SeenTree
from ranklists.plans.workloads import catalog, w1q
from ranklists.sources import generators as G

# Defaults and ranges of the experiments.
N, K, M = 100_000, 20, 8
M_SWEEP, K_SWEEP, N_SWEEP = (2, 4, 6, 8, 10, 12, 14, 16, 18), (1, 10, 20, 50, 100), (25_000, 50_000, 100_000, 200_000)
#: id -> (x axis, database, alpha, measure, twin workload)
EXPERIMENTS = {
    "E1": ("m", "uniform", None, "exec_cost", "w1q"), "E2": ("m", "uniform", None, "accesses", "w1q"), "E3": ("m", "uniform", None, "response_ms", "w1q"),
    "E4": ("m", "gaussian", None, "exec_cost", "w5"), "E5": ("m", "gaussian", None, "accesses", "w5"), "E6": ("m", "gaussian", None, "response_ms", "w5"),
    "E7": ("m", "correlated", 0.001, "exec_cost", "w2"), "E8": ("m", "correlated", 0.01, "exec_cost", "w2"), "E9": ("m", "correlated", 0.1, "exec_cost", "w2"),
    "E10": ("k", "uniform", None, "exec_cost", "w1"), "E11": ("k", "correlated", 0.01, "exec_cost", "w2"), "E12": ("k", "correlated", 0.001, "exec_cost", "w2"),
    "E13": ("n", "uniform", None, "exec_cost", "w1"), "E14": ("n", "correlated", 0.01, "exec_cost", "w2"), "E15": ("n", "correlated", 0.0001, "exec_cost", "w2"),
    "E15b": ("n", "correlated", 0.001, "exec_cost", "w2"),
}


def database(spark: SparkSession, kind: str, n: int, m: int, seed: int, alpha: float | None = None) -> ListCatalog:
    if kind == "correlated":
        return G.correlated_catalog(spark, n, m, alpha, seed)
    lists = {"uniform": G.gen_uniform, "gaussian": G.gen_gaussian}[kind](spark, n, m, seed)
    return build_catalog(lists, m, kind)


def narrowed(cat: ListCatalog, m: int) -> ListCatalog:
    """The database of its first m lists."""
    at = cat.vectors.select("item", F.slice("scores", 1, m).alias("scores"), F.slice("positions", 1, m).alias("positions"))
    return ListCatalog(at.withColumns({"first": F.array_min("positions"), "last": F.array_max("positions")}), m, cat.n, cat.name)


def _runs(cat: ListCatalog, k: int, cost: CostModel) -> Iterable[DataFrame]:
    q = TopKQuery(k)
    for run in (methods.fa, methods.threshold_scan, methods.prefix_scan, methods.prefix_probe):
        yield run(cat, q, cost).report
    yield methods.prefix_probe(cat, q, cost, rounds="snapshot").report


def run(spark: SparkSession, name: str, source: str = "generated", seeds: Iterable[int] = (1, 2, 3), xs: Iterable[int] | None = None,
        n: int = N, m: int = M, k: int = K, cost: CostModel = CostModel(), sf_dir: str = "") -> DataFrame:
    """Report rows with experiment, seed, x and gain (TA's execution cost over the row's)."""
    axis, kind, alpha, _, twin = EXPERIMENTS[name]
    out = []
    for seed in seeds if source == "generated" else (0,):
        for x in xs or {"m": M_SWEEP, "k": K_SWEEP, "n": N_SWEEP}[axis]:
            nn, mm, kk = (x if axis == "n" else n), (x if axis == "m" else m), (x if axis == "k" else k)
            if source == "generated":
                cat = database(spark, kind, nn, mm, seed, alpha)
            elif twin == "w1q":
                cat = catalog(spark, sf_dir, w1q(mm))
            else:
                cat = catalog(spark, sf_dir, twin)
                cat = narrowed(cat, mm) if axis == "m" and mm < cat.m else cat
            for report in _runs(cat, kk, cost):
                out.append(report.withColumns({"experiment": F.lit(name), "seed": F.lit(seed), "x": F.lit(x)}))
            if source == "generated":
                cat.vectors.unpersist()
    rows = G.batches(iter(out))
    ta = rows.where("method = 'ta'").select("experiment", "seed", "x", F.col("exec_cost").alias("_ta"))
    return rows.join(ta, ["experiment", "seed", "x"]).withColumn("gain", F.col("_ta") / F.col("exec_cost")).drop("_ta")


def _managers(n: int) -> dict[str, SeenSet | SeenBits | SeenTree]:
    return {"set": SeenSet(), "bits": SeenBits(n), "tree": SeenTree()}


def manager_ends(n: int, order: list[int]) -> list[tuple[str, int]]:
    """(manager, prefix end after these positions)."""
    out = []
    for name, manager in _managers(n).items():
        end = 0
        for p in order:
            end = manager.add(p)
        out.append((name, end))
    return out


def manager_overhead(n: int = 100_000, sizes: Iterable[int] = (200, 400), fast: int = 20_000, seed: int = 1) -> list[tuple[str, int, int, float, int]]:
    """(manager, n, accesses, microseconds an access, bytes): the managers over the same
    positions, a growing head and random places beyond, at each size; without the plain set
    (whose time grows with the square) also over ``fast`` positions."""
    rng, out = random.Random(seed), []
    for u in (*sizes, fast):
        order = [p for r in range(1, u // 4 + 1) for p in (r, *rng.sample(range(1, n + 1), 3))]
        for name, manager in _managers(n).items():
            if name == "set" and u == fast:
                continue
            began = time.perf_counter()
            for p in order:
                manager.add(p)
            spent = time.perf_counter() - began
            size = {"set": lambda x: sys.getsizeof(x.seen), "bits": lambda x: len(x.bits), "tree": lambda x: 8 * x.size + 120 * x.nodes}[name](manager)
            out.append((name, n, len(order), spent / len(order) * 1e6, size))
    return out


def optimality_ratios(spark: SparkSession, n: int = 2000, m: int = 4, k: int = 10) -> DataFrame:
    """method, ratio: the largest execution cost over the least of all methods, over a family
    of databases."""
    rows = []
    for kind, alpha in (("uniform", None), ("gaussian", None), ("correlated", 0.001), ("correlated", 0.05)):
        cat = database(spark, kind, n, m, 1, alpha)
        for report in _runs(cat, k, CostModel()):
            rows.append(report.select(F.lit(f"{kind} {alpha}").alias("db"), F.concat_ws(" ", "method", "variant").alias("method"), "exec_cost"))
    at = G.batches(iter(rows))
    best = at.groupBy("db").agg(F.min("exec_cost").alias("best"))
    return at.join(best, "db").groupBy("method").agg(F.max(F.col("exec_cost") / F.col("best")).alias("ratio"))


def claims(spark: SparkSession, n: int = 3000) -> DataFrame:
    """What the experiments show, tested on small generated databases of fixed seeds."""
    def ta(kind: str, nn: int = n, m: int = 6, k: int = K, alpha: float | None = None, method=methods.threshold_scan, **how: object):  # noqa: ANN001, ANN202
        return method(database(spark, kind, nn, m, 1, alpha), TopKQuery(k), **how).report.first()

    base = ta("uniform")
    tight, loose = ta("correlated", alpha=0.002), ta("correlated", alpha=0.1)
    probed = ta("uniform", method=methods.prefix_probe)
    c_r = CostModel().cost(n, 0, 1, 0)
    by_access, by_cost = base.accesses / probed.accesses, base.exec_cost / probed.exec_cost
    rows = [
        ("correlated lists are cheaper than independent ones", tight.exec_cost < base.exec_cost and loose.exec_cost < base.exec_cost),
        ("stronger correlation is cheaper", tight.exec_cost <= loose.exec_cost),
        ("gaussian is a little cheaper than uniform", ta("gaussian").exec_cost < base.exec_cost),
        ("cost grows with k", ta("uniform", k=1).exec_cost <= base.exec_cost <= ta("uniform", k=100).exec_cost),
        ("cost grows with n", ta("uniform", nn=n // 4).exec_cost < base.exec_cost),
        ("cost grows with m", ta("uniform", m=3).exec_cost < base.exec_cost),
        ("access gain over cost gain is m / (m - 1 + 1 / c_r)", abs(by_access / by_cost - 6 / (5 + 1 / c_r)) < 1e-9),
    ]
    return spark.createDataFrame([(c, bool(ok)) for c, ok in rows], "claim string, holds boolean")


CLAIMS = ("correlated lists are cheaper than independent ones", "stronger correlation is cheaper", "gaussian is a little cheaper than uniform", "cost grows with k",
          "cost grows with n", "cost grows with m", "access gain over cost gain is m / (m - 1 + 1 / c_r)")
