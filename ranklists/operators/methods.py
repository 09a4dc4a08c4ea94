"""The methods over a catalogue: full scan, FA, TA, prefix-scan and prefix-probe.

Row-by-row methods run in blocks: rows up to ``hi`` of all lists with every lookup they need
are the vectors whose first position is at most ``hi`` (one pruned scan). A row passes if k
seen items reach its threshold, and once a row passes all later ones do, so the stop row is
found by search inside the first block whose last row passes. Logical counters follow from
the stop row; what was read beyond it is reported apart.

A block of at most LOCAL_CELLS cells (vectors x lists) comes to the driver in one job and is
searched there; a larger one stays where it is and is searched with three aggregations for
every SPOTS rows tried at once. Both give the same rows."""
from __future__ import annotations

import time
import uuid
from collections.abc import Callable
from typing import Any

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ranklists.model import CostModel, ListCatalog, TopKQuery, TopKResult
from ranklists.operators import seen as managers
from ranklists.operators.build import shared_folder
from ranklists.operators.report import report_frame, report_row
from ranklists.operators.stepwise import Memory, Paged, Run, Streams, probe, probe_streams, scan
from ranklists.sources.tables import depth_of

FIRST_BLOCK, GROWTH = 64, 16
#: Cells of a block, or of a replay's window, that the driver may hold.
LOCAL_CELLS = 4_000_000
#: Cells of a page that a streamed replay fetches at once.
PAGE_CELLS = 1_000_000
#: Rows tried at once in a block that stays distributed.
SPOTS = 256


class ReplayTooDeep(RuntimeError):
    """A replay of single accesses needs more vectors than the driver may hold."""


def answer_of(scored: DataFrame, k: int) -> DataFrame:
    """rank, item, overall of the k best: a heap in each partition and one merge."""
    best = scored.select("item", "overall").orderBy(F.desc("overall"), "item").limit(k)
    listed = best.agg(F.sort_array(F.collect_list(F.struct((-F.col("overall")).alias("o"), "item", "overall"))).alias("y"))  # k rows
    return listed.select(F.posexplode("y").alias("i", "y")).select((F.col("i") + 1).alias("rank"), "y.item", "y.overall")


def _known_answer(cat: ListCatalog, q: TopKQuery, best: list[tuple[Any, Any]]) -> DataFrame:
    """The answer as a frame from (overall, item) in order."""
    item = cat.vectors.schema["item"].dataType.simpleString()
    kind = cat.vectors.select(q.score.column(F.col("scores"))).schema[0].dataType.simpleString()
    rows = [(i + 1, d, float(o) if kind == "double" else o) for i, (o, d) in enumerate(best)]
    return cat.vectors.sparkSession.createDataFrame(rows, f"rank int, item {item}, overall {kind}")


def full_scan(cat: ListCatalog, q: TopKQuery, cost: CostModel = CostModel(), plan: str = "vector") -> TopKResult:
    """Every list to its end. plan="vector" folds item vectors; "lists" groups the long form."""
    began = time.monotonic()
    if plan == "vector":
        scored = cat.vectors.select("item", q.score.column(F.col("scores")).alias("overall"))
    else:
        cells = F.sort_array(F.collect_list(F.struct("list_id", "score")))
        scored = cat.lists().groupBy("item").agg(cells.alias("c")).select("item", q.score.column(F.col("c.score")).alias("overall"))
    best = [(r.overall, r.item) for r in answer_of(scored, q.k).orderBy("rank").collect()]  # k rows
    row = report_row("full_scan", plan, cat.n, cat.m, q, cost, stop=cat.n, a_s=cat.m * cat.n, a_r=0, a_d=0, seen=cat.n, distinct=cat.m * cat.n,
                     kth=best[-1][0] if best else None, useless=0, ms=(time.monotonic() - began) * 1000, jobs=1, scanned=cat.n, overshoot=0)
    return TopKResult(_known_answer(cat, q, best), report_frame(cat.vectors.sparkSession, row))


def upto(cat: ListCatalog, hi: int, above: int = 0) -> DataFrame:
    """Vectors first met in rows (above, hi]. Where the catalogue is partitioned by depth block,
    the filter names the blocks, so no other partition is listed or read."""
    rows = cat.vectors.where(F.col("first") <= hi)
    if above:
        rows = rows.where(F.col("first") > above)
    if "depth_block" in cat.vectors.columns:
        rows = rows.where(F.col("depth_block").between(depth_of(above + 1), depth_of(hi)))
    return rows


def _matrix(column: pa.ChunkedArray, m: int) -> np.ndarray:
    """Rows of a list column of m cells each."""
    flat = column.combine_chunks().flatten()
    if pa.types.is_integer(flat.type) or pa.types.is_floating(flat.type):
        return flat.to_numpy(zero_copy_only=False).reshape(-1, m)
    return np.array(flat.to_pylist(), object).reshape(-1, m)


def _plain(x: Any) -> Any:
    return x.item() if isinstance(x, np.generic) else x


class _Near:
    """A block on the driver: the vectors first met up to hi."""

    jobs = 1

    def __init__(self, cat: ListCatalog, q: TopKQuery, hi: int, prefix: bool) -> None:
        self.cat, self.q, self.hi, self.prefix = cat, q, hi, prefix
        got = upto(cat, hi).select("item", "first", q.score.column(F.col("scores")).alias("overall"), "scores", "positions").toArrow()
        self.items, self.first = got.column("item"), got.column("first").to_numpy()
        whole = got.column("overall")
        self.overall = whole.to_numpy() if pa.types.is_integer(whole.type) or pa.types.is_floating(whole.type) else np.array(whole.to_pylist(), object)
        self.scores, self.positions = _matrix(got.column("scores"), cat.m), _matrix(got.column("positions"), cat.m)
        self.held = [self._unbroken(self.positions[:, i]) for i in range(cat.m)] if prefix else []

    @staticmethod
    def _unbroken(own: np.ndarray) -> int:
        """Every position up to this one is in the block."""
        mark = np.zeros(len(own) + 2, bool)
        mark[own[own <= len(own)]] = True
        mark[0] = True
        return int(mark.argmin()) - 1

    def ends(self, row: int) -> list[int]:
        if not self.prefix:
            return [row] * self.cat.m
        later = self.positions[self.first > row]
        least = later.min(axis=0) - 1 if len(later) else np.full(self.cat.m, self.cat.n)
        return [int(min(a, b)) for a, b in zip(self.held, least, strict=True)]

    def threshold(self, ends: list[int]) -> Any:
        cells = [self.scores[np.flatnonzero(self.positions[:, i] == e)[0], i] for i, e in enumerate(ends)]
        return self.q.score.local([_plain(c) for c in cells])

    def passes(self, row: int) -> bool:
        if row >= self.cat.n:
            return True
        limit = self.threshold(self.ends(row))
        over = self.overall > limit if self.q.ties == "strict" else self.overall >= limit
        return int(((self.first <= row) & over.astype(bool)).sum()) >= self.q.k

    def stop(self, lo: int) -> int | None:
        """The first passing row after lo, or None where row hi does not pass."""
        if not self.passes(self.hi):
            return None
        hi = self.hi
        while hi - lo > 1:
            mid = (lo + hi) // 2
            lo, hi = (lo, mid) if self.passes(mid) else (mid, hi)
        return hi

    def passed_at(self, stop: int) -> tuple[Any, list[int]]:
        ends = self.ends(stop)
        return self.threshold(ends), ends

    def done(self, stop: int) -> tuple[list[tuple], int, int, int, int]:
        """The answer, the row that met its last item, items seen by the stop and by that row, vectors read."""
        seen = np.flatnonzero(self.first <= stop)
        edge = np.sort(self.overall[seen])[-min(self.q.k, len(seen))]
        few = [(_plain(self.overall[r]), self.items[int(r)].as_py(), int(self.first[r])) for r in seen[(self.overall[seen] >= edge).astype(bool)]]
        best = sorted(few, key=lambda x: (-x[0], x[1]))[: self.q.k]
        final = max(f for _, _, f in best)
        return [(o, d) for o, d, _ in best], final, len(seen), int((self.first <= final).sum()), len(self.first)

    def close(self) -> None:
        pass


def _leading(values: list[Any], test: Callable[[Column], Column]) -> Column:
    """How many of the values pass, where those that pass come first: found by halving."""
    own = F.array(*[F.lit(v) for v in values])
    steps = F.array(*[F.lit(1 << b) for b in reversed(range(len(values).bit_length()))])
    return F.aggregate(steps, F.lit(0), lambda got, step: F.when(test(F.get(own, got + step - 1)), got + step).otherwise(got))


class _Far:
    """A block that stays distributed. After row r the unseen positions of a list are those of
    items first met later, so its prefix end is the least of them less one; items outside the
    block are all unseen, and the first position that no item of the block holds bounds the
    end from above. Only numbers for each tried row and list reach the driver."""

    def __init__(self, cat: ListCatalog, q: TopKQuery, hi: int, prefix: bool) -> None:
        self.cat, self.q, self.hi, self.prefix, self.jobs = cat, q, hi, prefix, 0
        rows = upto(cat, hi).select("item", "scores", "positions", "first", q.score.column(F.col("scores")).alias("overall"))
        self.rows = rows if cat.vectors.storageLevel.useMemory else rows.persist()
        self.found: Any = None  # threshold and ends at the stop
        self.scored = self.rows.select("item", "first", "overall").persist()  # overalls are worked out once a block
        self.held = self._unbroken() if prefix else []

    def _unbroken(self) -> list[int]:
        """Every position up to these is in the block."""
        m, self.jobs = self.cat.m, 1
        if "depth_block" in self.cat.vectors.columns:  # items outside the block are not read
            spots = self.rows.select(F.posexplode("positions").alias("list_id", "pos"))
            ends = {r.list_id: r.prefix_end for r in managers.ends_by_bitmap(spots).collect()}  # m rows
            return [ends[i] for i in range(m)]
        least = self.cat.vectors.where(F.col("first") > self.hi).agg(*[F.min(F.get("positions", F.lit(i))).alias(f"p{i}") for i in range(m)]).first()
        return [self.cat.n if p is None else p - 1 for p in least]

    def _few(self, rows: DataFrame) -> DataFrame:
        """In few tasks, as each sends a row to nearly every partition where SPOTS groups are formed."""
        return rows.coalesce(2 * rows.sparkSession.sparkContext.defaultParallelism)

    def ends(self, lo: int, at: list[int]) -> list[list[int]]:
        """Prefix ends after each row of ``at`` (evenly spaced from lo): one grouped minimum."""
        if not self.prefix:
            return [[r] * self.cat.m for r in at]
        step = at[0] - lo
        spot = F.least(F.ceil((F.col("first") - lo) / step), F.lit(len(at) + 1))  # met by the row at this place of ``at``, from 1
        least = self._few(self.rows.where(F.col("first") > lo)).groupBy(spot.alias("spot")).agg(*[F.min(F.get("positions", F.lit(i))).alias(f"p{i}") for i in range(self.cat.m)])
        found = {r.spot: r for r in least.collect()}  # at most SPOTS rows
        self.jobs += 1
        out, now = [], list(self.held)
        for j in range(len(at) + 1, 1, -1):  # items met by later rows than at[j - 2]
            if j in found:
                now = [min(a, found[j][f"p{i}"] - 1) for i, a in enumerate(now)]
            out.append(now)
        return out[::-1]

    def thresholds(self, ends: list[list[int]]) -> list[Any]:
        """The function of the scores at the ends: one filtered scan."""
        wanted = [", ".join(map(str, sorted({e[i] for e in ends}))) for i in range(self.cat.m)]
        holds = " OR ".join(f"get(positions, {i}) IN ({own})" for i, own in enumerate(wanted))
        tests = " OR ".join(f"(list_id = {i} AND pos IN ({own}))" for i, own in enumerate(wanted))
        cells = self.rows.where(holds).select(F.posexplode(F.arrays_zip("scores", "positions")).alias("list_id", "c")).select("list_id", F.col("c.positions").alias("pos"), F.col("c.scores").alias("score"))
        score = {(r[0], r[1]): r[2] for r in cells.where(tests).collect()}  # at most one a tried row and list
        self.jobs += 1
        return [self.q.score.local([score[i, e] for i, e in enumerate(own)]) for own in ends]

    def first_passing(self, at: list[int], limits: list[Any]) -> int | None:
        """Place of the first row in ``at`` that k seen items reach: an item counts from the first
        tried row that has met it and whose threshold (they never rise) it reaches. Items that
        reach not even the last one's are left out before places are looked for."""
        def under(x: Column) -> Column:
            return F.col("overall") <= x if self.q.ties == "strict" else F.col("overall") < x

        counted = self.scored.where((F.col("first") <= at[-1]) & ~under(F.lit(limits[-1])))
        place = F.greatest(_leading(limits, under), _leading(at, lambda r: F.col("first") > r))
        counts = {r.place: r[1] for r in self._few(counted).groupBy(place.alias("place")).count().collect()}  # at most SPOTS + 1 rows
        self.jobs += 1
        total = 0
        for j, r in enumerate(at):
            total += counts.get(j, 0)
            if total >= self.q.k or r >= self.cat.n:
                return j
        return None

    def stop(self, lo: int) -> int | None:
        hi = self.hi
        while True:
            step = -(-(hi - lo) // SPOTS)
            at = [*range(lo + step, hi, step), hi]
            ends = self.ends(lo, at)
            limits = self.thresholds(ends)
            j = self.first_passing(at, limits)
            if j is None:
                return None
            lo, hi = (at[j - 1] if j else lo), at[j]
            if hi - lo == 1:
                self.found = limits[j], ends[j]
                return hi

    def passed_at(self, stop: int) -> tuple[Any, list[int]]:
        return self.found

    def done(self, stop: int) -> tuple[list[tuple], int, int, int, int]:
        seen = self.scored.where(F.col("first") <= stop)
        best = seen.select("overall", "item", "first").orderBy(F.desc("overall"), "item").limit(self.q.k).collect()  # k rows
        final = max(r["first"] for r in best)
        facts = self.scored.agg(F.count_if(F.col("first") <= stop).alias("u"), F.count_if(F.col("first") <= final).alias("met"), F.count("*").alias("read")).first()
        self.jobs += 2
        return [(r.overall, r.item) for r in best], final, facts.u, facts.met, facts.read

    def close(self) -> None:
        self.scored.unpersist()
        if not self.cat.vectors.storageLevel.useMemory:
            self.rows.unpersist()


def _blocked(cat: ListCatalog, q: TopKQuery, cost: CostModel, method: str, variant: str, prefix: bool, first_block: int, growth: int, counted: Callable[[int, int], tuple[int, int]],
             deployment: str = "owners", trace: bool = False, local_cells: int | None = None) -> TopKResult:
    began, lo, hi, jobs = time.monotonic(), 0, min(first_block, cat.n), 0
    spark, room = cat.vectors.sparkSession, LOCAL_CELLS if local_cells is None else local_cells
    if cat.n == 0:
        return TopKResult(_known_answer(cat, q, []), report_frame(spark, report_row(method, variant, 0, cat.m, q, cost, stop=0, a_s=0, a_r=0, a_d=0, seen=0, distinct=0)))
    while True:
        # At most m items are first met in a row.
        block = (_Near if min(cat.n, hi * cat.m) * cat.m <= room else _Far)(cat, q, hi, prefix)
        if (stop := block.stop(lo)) is not None:
            break
        block.close()
        jobs += block.jobs
        lo, hi = hi, min(hi * growth, cat.n)
    threshold, ends = block.passed_at(stop)
    best, final, seen, met, read = block.done(stop)
    a_s, a_r = counted(stop, seen)
    useless = a_s + a_r - sum(counted(final, met))  # after the row that met the answer's last item
    block.close()
    row = report_row(method, variant, cat.n, cat.m, q, cost, stop=stop, a_s=a_s, a_r=a_r, a_d=0, seen=seen, distinct=cat.m * seen, ends=ends if prefix else None, threshold=threshold,
                     kth=best[-1][0] if best else None, useless=useless, deployment=deployment, ms=(time.monotonic() - began) * 1000, jobs=jobs + block.jobs, scanned=read, overshoot=read - seen)
    rounds = _trace(cat, q, method, stop, room) if trace else None
    return TopKResult(_known_answer(cat, q, best), report_frame(spark, row), rounds)


TRACE = "round bigint, ends array<bigint>, delta double, lambda double, items array<bigint>, overall array<double>, accesses bigint"


def _trace_frame(cat: ListCatalog, run: Run) -> DataFrame:
    def number(x: Any) -> float | None:
        return None if x is None else float(x)

    rows = [(r, list(ends), number(delta), number(lam), [d for _, d in own], [float(o) for o, _ in own], accesses) for r, ends, delta, lam, own, accesses in run.trace]
    return cat.vectors.sparkSession.createDataFrame(rows, TRACE)


def _window(cat: ListCatalog, hi: int, above: int = 0) -> dict:
    got = upto(cat, hi, above).select("item", "scores", "positions").toArrow()
    scores, positions = (_matrix(got.column(c), cat.m).tolist() for c in ("scores", "positions"))
    return dict(zip(got.column("item").to_pylist(), zip(scores, positions, strict=True), strict=True))


def _trace(cat: ListCatalog, q: TopKQuery, method: str, stop: int, room: int) -> DataFrame:
    """Every round of a run up to its stop, replayed on the driver: for small depths."""
    if min(cat.n, stop * cat.m) * cat.m > room:
        raise ReplayTooDeep(f"a trace of {stop} rows of {cat.m} lists does not fit {room} cells")
    return _trace_frame(cat, scan(Memory(cat.n, cat.m, _window(cat, stop)), q.k, q.score.local, method, q.ties))


def threshold_scan(cat: ListCatalog, q: TopKQuery, cost: CostModel = CostModel(), lookup: str = "always", first_block: int = FIRST_BLOCK, growth: int = GROWTH, trace: bool = False, local_cells: int | None = None) -> TopKResult:
    """TA. lookup="always" counts m - 1 lookups for every read, "once" only for new items."""
    m = cat.m
    count = (lambda p, u: (m * p, (m - 1) * m * p)) if lookup == "always" else (lambda p, u: (m * p, (m - 1) * u))
    return _blocked(cat, q, cost, "ta", lookup, False, first_block, growth, count, trace=trace, local_cells=local_cells)


def prefix_scan(cat: ListCatalog, q: TopKQuery, cost: CostModel = CostModel(), use_prefix: bool = True, deployment: str = "owners", first_block: int = FIRST_BLOCK, growth: int = GROWTH, trace: bool = False, local_cells: int | None = None) -> TopKResult:
    """Prefix-scan; use_prefix=False freezes the ends at the row, which gives TA's stop.
    deployment="local": one node holds all lists and the seen positions; "owners": every access
    is a message, and its answer carries the score and the position to the originator."""
    m = cat.m
    return _blocked(cat, q, cost, "prefix_scan", deployment if use_prefix else "frozen", use_prefix, first_block, growth, lambda p, u: (m * p, (m - 1) * m * p), deployment, trace, local_cells)


def fa(cat: ListCatalog, q: TopKQuery, cost: CostModel = CostModel()) -> TopKResult:
    """FA: rows until k items have been met in every list, then the missing lookups. Under
    strict ties also until k scores lie above the row threshold."""
    began, spark = time.monotonic(), cat.vectors.sparkSession
    stop = cat.vectors.orderBy("last").limit(q.k).agg(F.max("last")).first()[0] or 0
    if q.ties == "strict" and cat.n:
        stop = max(stop, threshold_scan(cat, q, cost).report.first().stop_row)
    seen = upto(cat, stop).select("item", q.score.column(F.col("scores")).alias("overall"))
    u = seen.count()
    best = [(r.overall, r.item) for r in answer_of(seen, q.k).orderBy("rank").collect()]  # k rows
    row = report_row("fa", "", cat.n, cat.m, q, cost, stop=stop, a_s=cat.m * stop, a_r=cat.m * u - cat.m * stop, a_d=0, seen=u, distinct=cat.m * u, kth=best[-1][0] if best else None, ms=(time.monotonic() - began) * 1000, jobs=3, scanned=u, overshoot=0)
    return TopKResult(_known_answer(cat, q, best), report_frame(spark, row))


def _array(column: pa.ChunkedArray) -> np.ndarray:
    if pa.types.is_integer(column.type) or pa.types.is_floating(column.type):
        return column.to_numpy()
    out = np.empty(len(column), object)
    out[:] = column.to_pylist()
    return out


class _Cells:
    """The lists' cells by block of positions, a page of all lists at a time. Blocks grow from
    ``window`` positions to PAGE_CELLS cells; those up to the first full one are read from the
    vectors, later ones are stored in the shared folder, as far as asked for. An item's number
    is its position in the first list; its overall and name come with the first of its cells."""

    def __init__(self, cat: ListCatalog, q: TopKQuery, window: int) -> None:
        self.cat, self.q, self.jobs = cat, q, 0
        self.width = max(1, PAGE_CELLS // cat.m)
        ends, step = [], max(1, window)
        while step < min(self.width, cat.n):
            ends, step = [*ends, step], GROWTH * step
        self.bounds = [0, *ends, *range(self.width, cat.n, self.width), cat.n]
        self.near = sum(high <= self.width for high in self.bounds[1:])  # blocks that are not stored
        self.stored = self.near
        self.kept: list[tuple[int, DataFrame, str]] = []  # first block, frame, folder

    def _cells(self, low: int, high: int) -> DataFrame:
        # positions hold an item at most once a list: the first of its cells is the one of the first list among those at ``first``
        lead = F.array_position("positions", F.col("first")) - 1
        rows = upto(self.cat, high).select("item", self.q.score.column(F.col("scores")).alias("overall"), "first", lead.alias("lead"), F.get("positions", F.lit(0)).alias("number"), F.posexplode(F.arrays_zip("scores", "positions")).alias("list_id", "c"))
        own = F.col("list_id") == F.col("lead")
        return rows.where((F.col("c.positions") > low) & (F.col("c.positions") <= high)).select("list_id", F.col("c.positions").alias("pos"), "number", F.col("c.scores").alias("score"),
            own.alias("lead"), F.when(own, F.col("overall")).alias("overall"), F.when(own, F.col("item")).alias("item"))

    def _store(self) -> None:
        to = min(max(4 * (self.stored - self.near), 16) + self.stored, len(self.bounds) - 1)
        low = self.bounds[self.stored]
        # beyond the near blocks all but the last are ``width`` wide
        rows = self._cells(low, self.bounds[to]).withColumn("block", F.expr(f"cast((pos - 1 - {low}) div {self.width} as int)") + self.stored)
        path = f"{shared_folder(self.cat.vectors)}/cells-{uuid.uuid4().hex}"
        rows.repartition("block").write.partitionBy("block").parquet(path)
        self.kept.append((self.stored, self.cat.vectors.sparkSession.read.schema(rows.schema).parquet(path), path))
        self.jobs += 1
        self.stored = to

    def page(self, block: int) -> tuple:
        low, high = self.bounds[block], self.bounds[block + 1]
        if block < self.near:
            frame = self._cells(low, high)
        else:
            while block >= self.stored:
                self._store()
            frame = next(f for first, f, _ in reversed(self.kept) if block >= first).where(F.col("block") == block).drop("block")
        got = frame.toArrow()
        self.jobs += 1
        at = got.column("list_id").to_numpy(), got.column("pos").to_numpy() - low - 1
        number, score = got.column("number").to_numpy(), _array(got.column("score"))
        numbers, scores = np.empty((self.cat.m, high - low), np.int64), np.empty((self.cat.m, high - low), score.dtype)
        numbers[at], scores[at] = number, score
        lead = got.column("lead").to_numpy(zero_copy_only=False)
        met = got.filter(got.column("lead"))
        return numbers, scores, number[lead], _array(met.column("overall")), _array(met.column("item"))

    def close(self) -> None:
        spark = self.cat.vectors.sparkSession
        for _, _, folder in self.kept:
            path = spark._jvm.org.apache.hadoop.fs.Path(folder)
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def prefix_probe(cat: ListCatalog, q: TopKQuery, cost: CostModel = CostModel(), rounds: str = "turns", width: int = 64, window: int = 64, deployment: str = "owners", trace: bool = False, local_cells: int | None = None, growth: int = 2) -> TopKResult:
    """Prefix-probe. "turns" and "snapshot" replay single accesses over the lists' first
    positions, fetched page by page as the replay reaches them. A database of more than
    LOCAL_CELLS cells is replayed over streamed lists: the same accesses, with a page of cells and a
    few bytes an item on the driver. With a room given, or a trace asked for, a replay that
    outgrows the room raises ReplayTooDeep instead; it never turns into another variant. "bulk" reads the
    ``width`` least unseen positions of every list a round, ``growth`` times as many in the
    next, fully distributed at any depth.

    deployment="owners": owners keep their seen positions, the originator k items and m scores;
    "local": one node holds all of it and nothing is sent."""
    if rounds == "bulk":
        return _bulk(cat, q, cost, width, growth, deployment)
    began, spark = time.monotonic(), cat.vectors.sparkSession
    room, jobs = LOCAL_CELLS if local_cells is None else local_cells, 0

    def page(low: int, high: int) -> dict:
        nonlocal jobs
        jobs += 1
        if min(cat.n, high * cat.m) * cat.m > room and upto(cat, high).limit(room // cat.m + 1).count() > room // cat.m:
            raise ReplayTooDeep(f"{rounds} rounds up to position {high} of {cat.m} lists do not fit {room} cells; rounds='bulk' has no such bound")
        return _window(cat, high, low)

    if cat.n * cat.m > room and local_cells is None and not trace:
        cells = _Cells(cat, q, window)
        streams = Streams(cat.n, cat.m, cells.page, cells.bounds, LOCAL_CELLS)
        try:
            run, read = probe_streams(streams, q.k, q.score.local, q.ties, rounds), streams.loaded
        finally:
            streams.close()
            cells.close()
        jobs = cells.jobs
    else:
        db = Paged(cat.n, cat.m, page, min(window, max(cat.n, 1)))
        run, read = probe(db, q.k, q.score.local, q.ties, rounds, trace), len(db.vectors)
    u = len(run.seen) if run.met is None else run.met
    row = report_row("prefix_probe", rounds, cat.n, cat.m, q, cost, stop=run.rounds, a_s=0, a_r=run.a_r, a_d=run.a_d, seen=u, distinct=cat.m * u, ends=run.ends, threshold=run.threshold,
                     kth=run.answer[-1][0] if run.answer else None, useless=run.useless(), ends_moved=run.moved, deployment=deployment, ms=(time.monotonic() - began) * 1000, jobs=jobs, scanned=read, overshoot=read - u)
    return TopKResult(_known_answer(cat, q, run.answer), report_frame(spark, row), _trace_frame(cat, run) if trace else None)


def _within_cuts(cuts: list[int]) -> Column:
    return F.greatest(*[F.get("positions", F.lit(i)) <= c for i, c in enumerate(cuts)], F.lit(False))


def _bulk(cat: ListCatalog, q: TopKQuery, cost: CostModel, width: int, growth: int, deployment: str) -> TopKResult:
    """What has been seen is known from one number a list: an unseen position at or before the
    last one read is impossible, so an item is seen if any of its positions is at or before
    its list's cut. A round finds each list's next cut (a bounded heap a task and list), then
    the ends (least unseen position less one), their scores and the count over the threshold.
    Only rows first met up to ``hi`` are read; hi grows until it holds what the round needs."""
    began, m, n, jobs = time.monotonic(), cat.m, cat.n, 0
    f = q.score.column(F.col("scores"))
    cuts, ends, limit = [0] * m, [0] * m, None
    steps: list[tuple[list[int], int]] = []  # cuts and accesses after each round
    rounds = a_d = moved = 0
    hi = min(max(4 * width, FIRST_BLOCK), max(n, 1))
    best: list[tuple] = []
    while min(ends) < n:
        rounds += 1
        seen = _within_cuts(cuts)
        while True:
            near = upto(cat, hi)
            left = near.where(~seen)
            # The next positions of each list; those beyond hi may be held by items outside the block.
            cells = left.select(F.posexplode("positions").alias("list_id", "pos")).where(F.col("pos") <= hi)
            flow = Window.partitionBy("list_id").orderBy("pos")
            picked = cells.withColumn("r", F.row_number().over(flow)).where(F.col("r") <= width).groupBy("list_id")
            got = {r.list_id: r for r in picked.agg(F.max("pos").alias("cut"), F.count("*").alias("c")).collect()}  # m rows
            jobs += 1
            if hi >= n or all(i in got and got[i].c == width for i in range(m)):
                break
            hi = min(hi * 4, n)
        a_d += sum(r.c for r in got.values())
        cuts = [got[i].cut if i in got else n for i in range(m)]
        steps.append((list(cuts), a_d))
        seen = _within_cuts(cuts)
        while True:  # ends: exact once an unseen position of the list lies within hi
            near = upto(cat, hi)
            low = near.where(~seen).agg(*[F.min(F.when(F.get("positions", F.lit(i)) <= hi, F.get("positions", F.lit(i)))).alias(f"p{i}") for i in range(m)]).first()
            jobs += 1
            if hi >= n or all(v is not None for v in low):
                break
            hi = min(hi * 4, n)
        was, ends = ends, [(v - 1 if v is not None else n) for v in low]
        moved += sum(a != b for a, b in zip(was, ends, strict=True))
        tests = " OR ".join(f"(list_id = {i} AND pos = {e})" for i, e in enumerate(ends))
        at_end = near.select(F.posexplode(F.arrays_zip("scores", "positions")).alias("list_id", "c")).select("list_id", F.col("c.positions").alias("pos"), F.col("c.scores").alias("score"))
        limit = q.score.local([r.score for r in sorted(at_end.where(tests).collect(), key=lambda r: r.list_id)])  # m rows
        met = near.where(seen).select("item", "positions", f.alias("overall"))
        best = met.orderBy(F.desc("overall"), "item").limit(q.k).collect()  # k rows
        jobs += 2
        if len(best) == q.k and (best[-1].overall > limit if q.ties == "strict" else best[-1].overall >= limit):
            break
        width *= growth
    u = near.where(seen).count() if rounds else 0
    final = max((next(t for t, (own, _) in enumerate(steps) if any(p <= c for p, c in zip(r.positions, own, strict=True))) for r in best), default=0)
    useless = cat.m * (a_d - steps[final][1]) if steps else 0
    row = report_row("prefix_probe", "bulk", n, m, q, cost, stop=rounds, a_s=0, a_r=(m - 1) * a_d, a_d=a_d, seen=u, distinct=m * u, ends=ends, threshold=limit, kth=best[-1].overall if best else None,
                     useless=useless, ends_moved=moved, deployment=deployment, ms=(time.monotonic() - began) * 1000, jobs=jobs + 1, scanned=None, overshoot=None)
    return TopKResult(_known_answer(cat, q, [(r.overall, r.item) for r in best]), report_frame(cat.vectors.sparkSession, row))
