"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""
from __future__ import annotations

import json
import os
import statistics
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402

from ranklists.model import TopKQuery  # noqa: E402
from ranklists.operators import methods  # noqa: E402
from ranklists.plans import experiments, workloads  # noqa: E402

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
REPEATS = int(os.environ.get("BENCH_REPEATS", "3"))
RUNS = {"full_scan": methods.full_scan, "fa": methods.fa, "ta": methods.threshold_scan, "prefix_scan": methods.prefix_scan, "prefix_probe": methods.prefix_probe}


def main() -> None:
    spark = (SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false")
             .config("spark.driver.memory", "12g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate())
    spark.sparkContext.setLogLevel("ERROR")
    took, facts = {}, {}

    def measured(name: str, cat) -> None:  # noqa: ANN001
        cat.vectors.count()
        for method, run in RUNS.items():
            times = []
            for _ in range(REPEATS):
                began = time.monotonic()
                got = run(cat, TopKQuery(20))
                got.answer.collect()
                times.append(time.monotonic() - began)
            took[f"{method}_{name}"] = round(statistics.median(times), 4)
            r = got.report.first()
            facts[f"{method}_{name}"] = {"stop": r.stop_row, "accesses": r.accesses, "cost": round(r.exec_cost)}
        for method in ("prefix_scan", "prefix_probe"):
            facts[f"{method}_{name}"]["cost_gain"] = round(facts[f"ta_{name}"]["cost"] / facts[f"{method}_{name}"]["cost"], 3)

    for w in ("w1", "w2"):
        began = time.monotonic()
        cat = workloads.catalog(spark, SF, w)
        cat.vectors.count()
        took[f"build_{w}"] = round(time.monotonic() - began, 4)
        measured(w, cat)
    for kind, alpha in (("uniform", None), ("correlated", 0.001), ("correlated", 0.01)):
        measured(kind if alpha is None else f"alpha{alpha}", experiments.database(spark, kind, experiments.N, experiments.M, 1, alpha))
    headline = round(sum(took.values()), 3)
    # Further published points: more lists, more items, other distributions and correlations.
    for name, kind, n, m, alpha in (("uniform_m18", "uniform", experiments.N, 18, None), ("uniform_n200000", "uniform", 2 * experiments.N, experiments.M, None), ("gaussian", "gaussian", experiments.N, experiments.M, None),
                                    ("gaussian_m18", "gaussian", experiments.N, 18, None), ("alpha0.0001", "correlated", experiments.N, experiments.M, 0.0001), ("alpha0.1", "correlated", experiments.N, experiments.M, 0.1)):
        cat = experiments.database(spark, kind, n, m, 1, alpha)
        measured(name, cat)
        cat.vectors.unpersist()
    print(json.dumps({"metric": "seconds of headline top-k queries (sum of medians; W1, W2, uniform, alpha 0.001 and 0.01)", "value": headline, "unit": "sec", "queries": took, "facts": facts, "sf": SF}))
    spark.stop()


if __name__ == "__main__":
    main()
