"""All methods one access at a time, in memory: for worked examples, traces and tests, and as
the replay that prefix-probe runs over fetched vectors."""
from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from heapq import heappush, heappushpop
from tempfile import TemporaryFile
from typing import Any

import numpy as np

from ranklists.operators.seen import SeenBits


class Memory:
    """at[i][p]: item at position p of list i (from 0); vectors[item] = (scores, positions)."""

    def __init__(self, n: int, m: int, vectors: dict) -> None:
        self.n, self.m, self.vectors = n, m, {}
        self.at: list[dict] = [{} for _ in range(m)]
        self.take(vectors)

    def take(self, vectors: dict) -> None:
        self.vectors.update(vectors)
        for item, (_, positions) in vectors.items():
            for own, p in zip(self.at, positions, strict=True):
                own[p] = item

    def item(self, i: int, p: int):  # noqa: ANN201
        return self.at[i][p]

    def score(self, i: int, p: int) -> float:
        return self.vectors[self.at[i][p]][0][i]


class Paged(Memory):
    """A database of which only the items first met up to a growing position are at hand:
    page(low, high) brings those first met in (low, high]."""

    def __init__(self, n: int, m: int, page: Callable[[int, int], dict], first: int) -> None:
        super().__init__(n, m, {})
        self.page, self.reach, self.step = page, 0, first

    def item(self, i: int, p: int):  # noqa: ANN201
        while p > self.reach:
            to = min(max(self.reach * 4, self.step), self.n)
            self.take(self.page(self.reach, to))
            self.reach = to
        return self.at[i][p]


@dataclass
class Run:
    method: str
    rounds: int = 0
    a_s: int = 0
    a_r: int = 0
    a_d: int = 0
    seen: dict = field(default_factory=dict)  # item -> round that met it
    touched: set = field(default_factory=set)
    reads: int = 0
    ends: list = field(default_factory=list)
    threshold: float | None = None
    moved: int = 0
    answer: list = field(default_factory=list)  # (overall, item), best first
    trace: list = field(default_factory=list)  # (round, ends, delta, lambda, answer, accesses)
    after: list = field(default_factory=lambda: [0])  # accesses after each round
    met: int | None = None  # items seen, where ``seen`` holds only those of the answer

    def useless(self) -> int:
        """Accesses after the first round whose answer is already the final one: the round that
        met the last item of the answer."""
        return self.after[-1] - self.after[max((self.seen[d] for _, d in self.answer), default=0)]


class _Turned:
    """An item of any type in reverse order."""

    __slots__ = ("item",)

    def __init__(self, item: object) -> None:
        self.item = item

    def __lt__(self, other: _Turned) -> bool:
        return other.item < self.item

    def __eq__(self, other: object) -> bool:
        return self.item == other.item


class _Best:
    """The k best seen so far by (overall, then lower item)."""

    def __init__(self, k: int) -> None:
        self.k, self.heap = k, []

    def add(self, overall: float, item: object) -> None:
        entry = (overall, -item if isinstance(item, int) else _Turned(item))
        (heappush if len(self.heap) < self.k else heappushpop)(self.heap, entry)

    def listed(self) -> list:
        return [(o, -i if isinstance(i, int) else i.item) for o, i in sorted(self.heap, reverse=True)]

    def passes(self, threshold: float, ties: str) -> bool:
        if len(self.heap) < self.k:
            return False
        return self.heap[0][0] > threshold if ties == "strict" else self.heap[0][0] >= threshold


def _note(run: Run, best: _Best, delta: float | None, lam: float | None) -> None:
    run.trace.append((run.rounds, list(run.ends), delta, lam, best.listed(), run.a_s + run.a_r + run.a_d))


def _look(run: Run, db: Memory, best: _Best, f: Callable, item: int) -> None:
    if item not in run.seen:
        scores, positions = db.vectors[item]
        run.touched.update(enumerate(positions))
        run.seen[item] = run.rounds
        best.add(f(scores), item)


def scan(db: Memory, k: int, f: Callable, method: str = "ta", ties: str = "any") -> Run:
    """Row by row: method fa, ta or prefix_scan."""
    run, best = Run(method), _Best(k)
    managers = [SeenBits(db.n) for _ in range(db.m)]
    met: dict = {}
    run.ends = [0] * db.m
    for r in range(1, db.n + 1):
        run.rounds = r
        for i in range(db.m):
            item = db.item(i, r)
            run.a_s += 1
            if method == "fa":
                met[item] = met.get(item, 0) + 1
                run.touched.add((i, r))
                run.seen.setdefault(item, r)
                continue
            run.a_r += db.m - 1
            _look(run, db, best, f, item)
            if method == "prefix_scan":
                for j, p in enumerate(db.vectors[item][1]):
                    run.ends[j] = managers[j].add(p)
        delta = f([db.score(i, r) for i in range(db.m)])
        lam = f([db.score(i, run.ends[i]) for i in range(db.m)]) if method == "prefix_scan" else None
        run.threshold = lam if method == "prefix_scan" else delta
        if method == "fa":
            full = [d for d, c in met.items() if c == db.m]
            if len(full) >= min(k, db.n):
                if ties == "any" or sum(f(db.vectors[d][0]) > delta for d in run.seen) >= k:
                    break
            continue
        _note(run, best, delta, lam)
        run.after.append(run.a_s + run.a_r)
        if best.passes(run.threshold, ties):
            break
    if method == "fa":
        for d in run.seen:
            best.add(f(db.vectors[d][0]), d)
            run.touched.update(enumerate(db.vectors[d][1]))
        run.a_r = db.m * len(run.seen) - run.a_s
        run.after = [run.a_s + run.a_r] * (run.rounds + 1)  # the answer comes with the last lookup
        _note(run, best, run.threshold, None)
    run.answer = best.listed()
    return run


def probe(db: Memory, k: int, f: Callable, ties: str = "any", rounds: str = "turns", trace: bool = False) -> Run:
    """Only the first unseen position of each list is read. "turns": lists go one after the
    other and see each other's reads; "snapshot": a round's targets are fixed at its start."""
    run, best = Run("prefix_probe"), _Best(k)
    marks = [SeenBits(db.n).bits for _ in range(db.m)]
    ends = run.ends = [0] * db.m
    met, vectors = run.seen, db.vectors
    while min(ends) < db.n:
        run.rounds += 1
        targets = ends if rounds == "turns" else list(ends)
        for i in range(db.m):
            p = targets[i] + 1
            if p > db.n:
                continue
            item = db.item(i, p)
            run.a_d += 1
            if item in met:  # another list read it in this round
                continue
            scores, positions = vectors[item]
            met[item] = run.rounds
            best.add(f(scores), item)
            for j, q in enumerate(positions):
                own = marks[j]
                own[q] = 1
                if q == ends[j] + 1:
                    ends[j] = own.index(0, q) - 1  # the last mark is never set
                    run.moved += 1
        run.a_r = (db.m - 1) * run.a_d
        run.threshold = f([db.score(i, run.ends[i]) for i in range(db.m)])
        run.after.append(run.a_d + run.a_r)
        if trace:
            _note(run, best, None, run.threshold)
        if best.passes(run.threshold, ties):
            break
    run.touched = {(j, q) for d in met for j, q in enumerate(vectors[d][1])} if trace or len(met) <= 1000 else set()
    run.answer = best.listed()
    return run


class Streams:
    """The lists as streams of (item number, score) in order of position, read forward only.

    Block b of a list holds its positions bounds[b] + 1 to bounds[b + 1]. page(b) brings block b
    of all lists: numbers and scores (list by place), and number, overall and item of those
    first met in it. Blocks that some list has not reached yet wait in memory up to ``room``
    cells, beyond that in a temporary file. Of an item its overall, its name and a mark are
    kept; of a list the place of its first unseen position."""

    #: Marks looked at one by one before a longer run is skipped in steps.
    NEAR = 32

    def __init__(self, n: int, m: int, page: Callable[[int], tuple], bounds: list[int], room: int) -> None:
        self.n, self.m, self.page, self.bounds, self.room = n, m, page, bounds, room
        self.seen = bytearray(n + 1)
        self.marks = np.frombuffer(self.seen, np.uint8)
        self.overall: Any = None
        self.names: Any = None
        self.blocks = self.loaded = self.held = 0
        self.spill: Any = None
        self.waiting: list[dict] = [{} for _ in range(m)]  # list -> block -> (numbers, scores) or a place in the file
        self.now: list[tuple] = [(np.empty(0, np.int64), np.empty(0))] * m
        self.cells: list[tuple] = [((), ())] * m  # the same, quick to read one by one
        self.block, self.off = [-1] * m, [0] * m
        self.ends, self.front, self.score = [0] * m, [0] * m, [None] * m

    def _load(self) -> None:
        numbers, scores, met, overall, names = self.page(self.blocks)
        if self.overall is None:  # pages of memory that no item needs are never touched
            self.overall, self.names = (np.empty(self.n + 1, x.dtype) for x in (overall, names))
        self.overall[met], self.names[met] = overall, names
        self.loaded += len(met)
        for i in range(self.m):
            one = numbers[i], scores[i]
            if self.held + len(one[0]) > self.room:
                self.spill = self.spill or TemporaryFile()
                at = self.spill.seek(0, 2)
                for x in one:
                    np.save(self.spill, x)
                self.waiting[i][self.blocks] = at
            else:
                self.held += len(one[0])
                self.waiting[i][self.blocks] = tuple(x.copy() for x in one)
        self.blocks += 1

    def _next(self, i: int) -> None:
        b = self.block[i] = self.block[i] + 1
        while self.blocks <= b:
            self._load()
        one = self.waiting[i].pop(b)
        if isinstance(one, int):
            self.spill.seek(one)
            one = np.load(self.spill), np.load(self.spill, allow_pickle=True)
        else:
            self.held -= len(one[0])
        self.now[i], self.cells[i], self.off[i] = one, tuple(_quick(x) for x in one), 0

    def advance(self, i: int) -> None:
        """To the list's next unseen position: its end, the score there, the item after it."""
        (numbers, scores), off, seen = self.cells[i], self.off[i], self.seen
        while True:
            size = len(numbers)
            near = min(off + self.NEAR, size)
            while off < near and seen[numbers[off]]:
                off += 1
            if off == near < size:
                off = self._skip(self.now[i][0], off)
            if off < size:
                break
            if size:
                self.score[i] = _value(scores[-1])
            if self.bounds[self.block[i] + 1] >= self.n:
                self.off[i], self.ends[i], self.front[i] = off, self.n, 0
                return
            self._next(i)
            (numbers, scores), off = self.cells[i], 0
        if off:
            self.score[i] = _value(scores[off - 1])
        self.off[i], self.front[i] = off, numbers[off]
        self.ends[i] = self.bounds[self.block[i]] + off

    def _skip(self, numbers: np.ndarray, off: int) -> int:
        """The first unseen place from off on, or the block's size."""
        step = 4 * self.NEAR
        while off < len(numbers):
            marks = self.marks[numbers[off:off + step]]
            k = int(marks.argmin())
            if not marks[k]:
                return off + k
            off, step = off + len(marks), min(step * 4, 1 << 16)
        return off

    def close(self) -> None:
        if self.spill is not None:
            self.spill.close()


def _value(x: Any) -> Any:
    return x.item() if isinstance(x, np.generic) else x


def _quick(x: np.ndarray) -> Any:
    """Numbers as a view whose cells are Python's own."""
    return memoryview(x) if x.dtype.kind in "if" else x


def probe_streams(db: Streams, k: int, f: Callable, ties: str = "any", rounds: str = "turns") -> Run:
    """As probe, over streams: the same accesses in the same order, at any depth."""
    run, best, m = Run("prefix_probe"), _Best(k), db.m
    of: dict[int, list[int]] = {}  # item number -> lists whose first unseen position it holds

    def move(i: int) -> None:
        db.advance(i)
        if db.front[i]:
            of.setdefault(db.front[i], []).append(i)

    for i in range(m):
        move(i)
    when: dict = {}
    run.met = 0
    while min(db.ends) < db.n:
        run.rounds += 1
        targets = db.front if rounds == "turns" else list(db.front)
        for i in range(m):
            d = targets[i]
            if not d:
                continue
            run.a_d += 1
            if db.seen[d]:  # another list read it in this round
                continue
            db.seen[d] = 1
            run.met += 1
            overall = _value(db.overall[d])
            if len(best.heap) < k or overall >= best.heap[0][0]:
                name = _value(db.names[d])
                best.add(overall, name)
                when[name] = run.rounds
            for j in of.pop(d):
                run.moved += 1
                move(j)
        if len(when) > 4 * k + 1000:
            when = {d: when[d] for _, d in best.listed()}
        run.a_r = (m - 1) * run.a_d
        run.threshold = f(db.score)
        run.after.append(run.a_d + run.a_r)
        if best.passes(run.threshold, ties):
            break
    run.ends, run.answer = list(db.ends), best.listed()
    run.seen = {d: when[d] for _, d in run.answer}
    return run
