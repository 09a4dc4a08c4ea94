"""The one-row report of a run: logical counters apart from physical ones."""
from __future__ import annotations

import uuid
from collections.abc import Callable

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession

from ranklists.model import CostModel, TopKQuery, TopKResult

PHYSICAL = "jobs bigint, stages bigint, tasks bigint, rows_read bigint, bytes_read bigint, rows_shuffled bigint, bytes_shuffled bigint"

SCHEMA = (
    "method string, variant string, n bigint, m int, k int, stop_row bigint, prefix_ends array<bigint>, threshold double, kth_score double, "
    "a_s bigint, a_r bigint, a_d bigint, accesses bigint, exec_cost double, items_seen bigint, repeats bigint, useless bigint, messages bigint, "
    "payload bigint, originator_state bigint, response_ms double, jobs int, rows_scanned bigint, rows_overshoot bigint")


def report_row(method: str, variant: str, n: int, m: int, q: TopKQuery, cost: CostModel, *, stop: int, a_s: int, a_r: int, a_d: int,
               seen: int, distinct: int, ends: list | None = None, threshold: float | None = None, kth: float | None = None, useless: int | None = None,
               ends_moved: int = 0, deployment: str = "owners", ms: float | None = None, jobs: int | None = None, scanned: int | None = None, overshoot: int | None = None) -> tuple:
    """distinct: positions read at least once. With lists at owners each access is a request and
    an answer; an answer carries a score, with prefix-scan also its position, and with
    prefix-probe a score more whenever a prefix end moves. Where one node holds all lists
    (deployment="local") nothing is sent, and what owners would keep is kept there."""
    accesses, apart = a_s + a_r + a_d, deployment != "local"
    messages = 2 * accesses if apart else 0
    payload = {"prefix_scan": 2 * accesses, "prefix_probe": accesses + ends_moved}.get(method, accesses) if apart else 0
    state = {"prefix_scan": m * seen, "prefix_probe": q.k + m + (0 if apart else m * seen)}.get(method, seen if method in ("fa", "full_scan") else q.k)
    return (method, variant, n, m, q.k, stop, ends, None if threshold is None else float(threshold), None if kth is None else float(kth), a_s, a_r, a_d, accesses,
            cost.cost(n, a_s, a_r, a_d), seen, accesses - distinct, useless, messages, payload, state, ms, jobs, scanned, overshoot)


def report_frame(spark: SparkSession, *rows: tuple) -> DataFrame:
    return spark.createDataFrame(list(rows), SCHEMA)


def _run_stages(store, job: int, stages: list[int]) -> dict:
    """Facts of the stages that ran in a job. The store of a long session forgets skipped stages
    first, which ran nowhere, then the oldest; if one that did run is gone, the counters would
    not be whole."""
    known = {}
    for s in stages:
        try:
            known[s] = store.lastStageAttempt(s)
        except Py4JJavaError as e:
            if e.java_exception.getClass().getName() != "java.util.NoSuchElementException":
                raise
    ran = sum(f.status().toString() != "SKIPPED" for f in known.values())
    if len(known) < len(stages) and ran < store.job(job).numCompletedStages():
        raise RuntimeError(f"job {job}: the status store has dropped stages that ran; raise spark.ui.retainedStages")
    return {s: f for s, f in known.items() if f.numCompleteTasks() > 0}  # others were skipped


def metered(spark: SparkSession, run: Callable[[], TopKResult]) -> tuple[TopKResult, DataFrame]:
    """A run and what Spark did for it: jobs, stages, tasks, rows and bytes read from sources and
    caches, and written to shuffles. Taken from the status store of the jobs of the run's own
    job group, apart from the logical counters of its report. A run whose jobs or stages the
    store no longer holds (spark.ui.retainedJobs, retainedStages) is an error, never counted in part."""
    sc, group = spark.sparkContext, f"metered-{uuid.uuid4().hex}"
    core = sc._jsc.sc()
    before = sc.getLocalProperty("spark.jobGroup.id"), sc.getLocalProperty("spark.job.description")
    first = core.dagScheduler().numTotalJobs()
    sc.setJobGroup(group, "metered")
    try:
        result = run()
    finally:
        sc.setLocalProperty("spark.jobGroup.id", before[0])
        sc.setLocalProperty("spark.job.description", before[1])
    core.listenerBus().waitUntilEmpty()
    tracker, store = sc.statusTracker(), core.statusStore()
    if any(tracker.getJobInfo(j) is None for j in range(first, core.dagScheduler().numTotalJobs())):
        raise RuntimeError("the status store has dropped jobs of this run; raise spark.ui.retainedJobs")
    jobs, found = list(tracker.getJobIdsForGroup(group)), {}
    for j in jobs:
        found |= _run_stages(store, j, list(tracker.getJobInfo(j).stageIds))
    done = found.values()
    row = (len(jobs), len(done), sum(f.numCompleteTasks() for f in done), sum(f.inputRecords() for f in done), sum(f.inputBytes() for f in done), sum(f.shuffleWriteRecords() for f in done), sum(f.shuffleWriteBytes() for f in done))
    return result, spark.createDataFrame([row], PHYSICAL)
