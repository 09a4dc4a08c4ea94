"""Operator 3: passages that repeat anywhere in the corpus, byte for byte, found by merging
Burrows-Wheeler transforms of shards.

A string of LENGTH bytes that starts at two places has the same least 64-byte hash at both, so
starts are grouped by it: each text falls into runs of starts with one such anchor, and all
occurrences of a string lie in runs of one anchor. Runs whose whole bytes occur twice are
repeated throughout; runs whose anchor occurs once are not repeated at all. Only for the rest
are bytes fetched, one run of each distinct content.

Per anchor group these bytes form a collection of strings. Its shards are suffix-sorted over
symbols of STEP bytes to depth LENGTH / STEP, which gives each shard's transform. The
transforms are then merged by refining an interleave: every round is one stable distribution
of the interleave by transform symbols and sorts it one symbol deeper; where blocks of equal
prefixes part in round h, the common prefix is h - 1 symbols. After LENGTH / STEP rounds the
blocks with two or more members are the repeated intervals. Suffixes of different shards are
never compared or sorted together.

A group whose distinct bytes exceed GROUP_BYTES is not gathered: its strings' 64-bit hashes
are counted by an ordinary distributed aggregation instead.

Matches never cross documents; overlaps count; the input decides, not what is left. Texts are
identified by the MD5 of their bytes, strings by 64-bit hashes within an anchor group.

Defined results: null text is empty; texts under LENGTH bytes lose nothing; copies of a long
enough text are repeated throughout; very long texts are cut into overlapping blocks; further
columns are ignored unless ``carry`` names them; an empty table gives an empty result."""
from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ranklists.llm import common

LENGTH, GRAM, STEP = 400, 64, 100
BLOCK = 1 << 20
SHARD = 1 << 17
GROUP_BYTES = 16 << 20
U = np.uint64


class Hashes:
    """Polynomial hashes of all substrings of a byte array, modulo 2^64 over random bytes."""

    TABLE = np.random.default_rng(20240229).integers(0, 2**64, 256, dtype=np.uint64)
    BASE = 0x9E3779B97F4A7C15
    _power = _inverse = np.ones(1, np.uint64)

    @classmethod
    def powers(cls, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(cls._power) < n:
            size = max(n, BLOCK + 4096)
            out = []
            for base in (cls.BASE, pow(cls.BASE, -1, 2**64)):
                steps = np.full(size, base, np.uint64)
                steps[0] = 1
                out.append(np.multiply.accumulate(steps))
            cls._power, cls._inverse = out
        return cls._power[:n], cls._inverse[:n]

    def __init__(self, data: np.ndarray) -> None:
        power, self.inverse = self.powers(len(data) + 1)
        self.sums = np.zeros(len(data) + 1, np.uint64)
        np.cumsum(self.TABLE[data] * power[:-1], out=self.sums[1:])

    def at(self, start: np.ndarray, size: np.ndarray | int) -> np.ndarray:
        x = (self.sums[start + size] - self.sums[start]) * self.inverse[start]
        return self._mixed(x)

    def every(self, size: int) -> np.ndarray:
        n = len(self.sums) - size
        return self._mixed((self.sums[size:] - self.sums[:n]) * self.inverse[:n]) if n > 0 else np.empty(0, np.uint64)

    @staticmethod
    def _mixed(x: np.ndarray) -> np.ndarray:
        x = (x ^ (x >> U(32))) * U(0xD6E8FEB86659FD93)
        return x ^ (x >> U(29))


def _sliding(x: np.ndarray, width: int, least: bool) -> np.ndarray:
    """Least or greatest of each ``width`` neighbours, from block-wise running values."""
    pick = np.minimum if least else np.maximum
    n = len(x)
    full = np.full(-(-n // width) * width, U(2**64 - 1) if least else U(0))
    full[:n] = x
    grid = full.reshape(-1, width)
    ahead = pick.accumulate(grid, axis=1).ravel()
    back = pick.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
    return pick(back[: n - width + 1], ahead[width - 1:n])


def runs_of(blocks: list[np.ndarray]) -> tuple[np.ndarray, ...]:
    """Anchor runs of several byte blocks: (block, start in block, bytes, anchor, hash of the
    bytes, whether the anchor occurs more than once in them)."""
    sizes = np.array([len(b) for b in blocks])
    data = np.concatenate(blocks)
    reach = LENGTH - GRAM + 1
    none = np.empty(0, np.int64)
    if len(data) < LENGTH:
        return none, none, none, none.astype(U), none.astype(U), none.astype(bool)
    hashes = Hashes(data)
    gram = hashes.every(GRAM)
    least = _sliding(gram, reach, True)
    n = len(least)
    first = np.cumsum(sizes) - sizes
    owner = np.repeat(np.arange(len(blocks)), sizes)[:n]
    valid = np.arange(n) <= (first + sizes - LENGTH)[owner]
    cut = np.ones(n, bool)
    cut[1:] = (least[1:] != least[:-1]) | (owner[1:] != owner[:-1]) | ~valid[:-1]
    start = np.flatnonzero(cut & valid)
    if not len(start):
        return none, none, none, none.astype(U), none.astype(U), none.astype(bool)
    stop = np.flatnonzero(valid & np.append(cut[1:] | ~valid[1:], True))
    anchor = least[start]
    # Places of anchors: those whose hash is the least of some window around them.
    seen = np.where(valid, least, U(0))
    padded = np.concatenate([np.zeros(reach - 1, U), seen, np.zeros(reach - 1, U)])
    place = np.flatnonzero(_sliding(padded, reach, False)[: len(gram)] == gram)
    names, name = np.unique(anchor, return_inverse=True)
    at = np.searchsorted(names, gram[place]).clip(max=len(names) - 1)
    true = names[at] == gram[place]
    wide = len(data) + 1
    keys = np.sort(at[true] * wide + place[true])
    count = np.searchsorted(keys, name * wide + stop + reach - 1, "right") - np.searchsorted(keys, name * wide + start, "left")
    size = stop - start + LENGTH
    return owner[start], start - first[owner[start]], size, anchor, hashes.at(start, size), count > 1


def _blocks(key: bytes, raw: bytes) -> Iterator[tuple[bytes, int, np.ndarray]]:
    """A text's blocks of at most BLOCK starts; neighbours share LENGTH - 1 bytes."""
    data = np.frombuffer(raw, np.uint8)
    for at in range(0, max(len(raw) - LENGTH + 1, 0), BLOCK):
        yield key, at, data[at:at + BLOCK + LENGTH - 1]


def anchor_runs(rows: DataFrame) -> DataFrame:
    """rows: key, raw (bytes). One row a run: v (anchor), seg (hash of its bytes), size, key,
    p0 (start in the text), multi (the anchor occurs again within the run)."""

    def flush(held: list) -> pa.RecordBatch:
        block, start, size, anchor, seg, multi = runs_of([h[2] for h in held])
        base = np.array([h[1] for h in held], np.int64)
        keys = pa.array([h[0] for h in held], pa.binary())
        return pa.RecordBatch.from_arrays([
            pa.array(anchor.view(np.int64)), pa.array(seg.view(np.int64)), pa.array(size.astype(np.int64)), keys.take(pa.array(block)),
            pa.array(base[block] + start), pa.array(multi)], ["v", "seg", "size", "key", "p0", "multi"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, total = [], 0
        for batch in batches:
            keys, raws = batch.column(0), batch.column(1)
            for r in range(batch.num_rows):
                for one in _blocks(keys[r].as_py(), raws[r].as_py()):
                    held.append(one)
                    total += len(one[2])
                    if total >= BLOCK:
                        yield flush(held)
                        held, total = [], 0
        if held:
            yield flush(held)

    return rows.mapInArrow(run, "v long, seg long, size long, key binary, p0 long, multi boolean")


# ---- transforms and their merge --------------------------------------------------------------
class Shard:
    """Suffixes of some strings over symbols of STEP bytes, sorted to a depth. Each string has
    STEP phases (sequences of every STEP-th start); each ends in the symbol 0.

    order: suffixes (starts in the collection's symbol array; ends are negative);
    transform: the symbol before each of them."""

    def __init__(self, symbol: np.ndarray, following: np.ndarray, before: np.ndarray, ends: np.ndarray, base: int, depth: int) -> None:
        """symbol: 1, 2, ... of each start; following, before: local index of the next and the
        last start of its phase, or -1; ends: local index of each phase's last start."""
        n = len(symbol)
        rank = symbol.astype(np.int64)
        done = 1
        while done < depth:  # prefix doubling inside the shard
            nxt = np.where(following >= 0, rank[following], 0)
            _, rank = np.unique(rank * (int(rank.max()) + 2) + nxt, return_inverse=True)
            rank = rank.astype(np.int64) + 1
            following = np.where(following >= 0, following[following], -1)
            done *= 2
        by = np.argsort(rank, kind="stable")
        self.order = np.concatenate([np.full(len(ends), -1), base + by])
        head = np.where(before >= 0, symbol[before], 0)
        self.transform = np.concatenate([symbol[ends], head[by]]).astype(np.int32)


def merge(shards: list[Shard], depth: int) -> tuple[np.ndarray, np.ndarray]:
    """The merged order of all suffixes and, for each place, the length in symbols (at most
    depth) of the prefix it shares with the place before."""
    sizes = [len(s.transform) for s in shards]
    n = sum(sizes)
    symbols = np.concatenate([s.transform for s in shards])
    lane = np.repeat(np.arange(len(shards), dtype=np.uint16), sizes)  # the interleave
    block = np.zeros(n, np.int32)
    shared = np.full(n, depth, np.int16)
    shared[0] = 0
    for h in range(1, depth + 1):
        place = np.argsort(lane, kind="stable")  # where each shard's transform stands now
        now = np.empty(n, np.int32)
        now[place] = symbols
        move = np.argsort(now, kind="stable")
        lane, was, letter = lane[move], block[move], now[move]
        parted = (letter[1:] != letter[:-1]) | (was[1:] != was[:-1])
        shared[1:][parted & (shared[1:] == depth)] = h - 1
        block = np.concatenate([[0], np.cumsum(parted, dtype=np.int32)]).astype(np.int32)
    order = np.empty(n, np.int64)
    order[np.argsort(lane, kind="stable")] = np.concatenate([s.order for s in shards])
    return order, shared


def repeated_starts(strings: list[bytes], length: int = LENGTH, step: int = STEP, shard: int = SHARD) -> np.ndarray:
    """For the concatenated strings, True at each start whose ``length`` bytes (within its
    string) also start elsewhere."""
    data = np.frombuffer(b"".join(strings), np.uint8)
    sizes = np.array([len(s) for s in strings])
    first = np.cumsum(sizes) - sizes
    depth = length // step
    hashes = Hashes(data).every(step)
    inside = np.concatenate([np.arange(max(z - step + 1, 0)) for z in sizes])
    count = np.maximum(sizes - step + 1, 0)
    owner = np.repeat(np.arange(len(strings)), count)
    start = first[owner] + inside
    _, symbol = np.unique(hashes[start], return_inverse=True)
    symbol = symbol.astype(np.int64) + 1
    ends = np.cumsum(count)
    shards, at = [], 0
    while at < len(strings):
        base = int(ends[at] - count[at])
        stop = int(np.searchsorted(ends, base + shard, "left")) + 1
        stop = min(max(stop, at + 1), len(strings))
        hi = int(ends[stop - 1])
        mine, left = inside[base:hi], count[owner[base:hi]]
        local = np.arange(hi - base)
        following = np.where(mine + step < left, local + step, -1)
        before = np.where(mine >= step, local - step, -1)
        if hi > base:
            shards.append(Shard(symbol[base:hi], following, before, np.flatnonzero(following < 0), base, depth))
        at = stop
    out = np.zeros(len(data), bool)
    if not shards:
        return out
    order, shared = merge(shards, depth)
    twin = shared == depth
    twin[:-1] |= twin[1:]
    hit = order[twin & (order >= 0)]
    hit = hit[inside[hit] + length <= sizes[owner[hit]]]  # whole windows only
    out[start[hit]] = True
    return out


def spans_of(starts: np.ndarray, length: int = LENGTH) -> list[tuple[int, int]]:
    """Maximal covered ranges of windows that begin at the given sorted starts."""
    if not len(starts):
        return []
    cut = np.flatnonzero(np.diff(starts) > length)
    a = np.append(starts[:1], starts[cut + 1])
    b = np.append(starts[cut], starts[-1:]) + length
    return list(zip(a.tolist(), b.tolist(), strict=True))


def merged_groups(strings: DataFrame) -> DataFrame:
    """strings: v, seg, size, bytes, all of an anchor's in one partition. Covered ranges of each."""

    def flush(held: list) -> pa.RecordBatch:
        mark = repeated_starts([h[3] for h in held])
        out, at = [], 0
        for h in held:
            out.append([{"s": a, "e": b} for a, b in spans_of(np.flatnonzero(mark[at:at + len(h[3])]))])
            at += len(h[3])
        return pa.RecordBatch.from_arrays([*(pa.array([h[i] for h in held], pa.int64()) for i in range(3)), pa.array(out, pa.list_(pa.struct([("s", pa.int64()), ("e", pa.int64())])))], ["v", "seg", "size", "ranges"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, total = [], 0
        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if total >= BLOCK and held[-1][0] != row[0]:  # whole anchors only
                    yield flush(held)
                    held, total = [], 0
                held.append(row)
                total += len(row[3])
        if held:
            yield flush(held)

    return strings.mapInArrow(run, "v long, seg long, size long, ranges array<struct<s:long,e:long>>")


def _cut_strings(joined: DataFrame) -> DataFrame:
    """joined: raw, wanted (array of v, seg, size, p0, hot). Bytes of each wanted run."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in range(batch.num_rows):
                raw, rows = batch.column(0)[r].as_py(), batch.column(1)[r].as_py()
                yield pa.RecordBatch.from_arrays([*(pa.array([w[c] for w in rows], pa.int64()) for c in ("v", "seg", "size")), pa.array([w["hot"] for w in rows], pa.bool_()), pa.array([raw[w["p0"]:w["p0"] + w["size"]] for w in rows], pa.binary())], ["v", "seg", "size", "hot", "bytes"])

    return joined.mapInArrow(run, "v long, seg long, size long, hot boolean, bytes binary")


def _counted_groups(strings: DataFrame) -> DataFrame:
    """As merged_groups, for groups too large for a task: counts each window's hash."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for v, seg, size, raw in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                h = Hashes(np.frombuffer(raw, np.uint8)).every(LENGTH).view(np.int64)
                n = len(h)
                yield pa.RecordBatch.from_arrays([pa.array([v] * n, pa.int64()), pa.array([seg] * n, pa.int64()), pa.array([size] * n, pa.int64()), pa.array(np.arange(n)), pa.array(h)], ["v", "seg", "size", "p", "h"])

    windows = common.settle(strings.mapInArrow(run, "v long, seg long, size long, p long, h long"))
    twice = windows.groupBy("v", "h").agg(F.count("*").alias("n")).where("n > 1").select("v", "h")
    hits = windows.join(twice, ["v", "h"])
    ranges = F.sort_array(F.collect_list(F.struct(F.col("p").alias("s"), (F.col("p") + LENGTH).alias("e"))))  # a run's windows only
    return hits.groupBy("v", "seg", "size").agg(ranges.alias("ranges"))


def covered(docs: DataFrame, text: str = "text", group_bytes: int = GROUP_BYTES) -> DataFrame:
    """key (MD5 of the text) and ranges (sorted, may overlap) of bytes that repeat, for the
    texts that have any."""
    raw = F.coalesce(F.col(text), F.lit("")).cast("binary")
    rows = docs.select(F.unhex(F.md5(raw)).alias("key"), raw.alias("raw")).where(F.length("raw") >= LENGTH)
    runs = common.settle(anchor_runs(rows))
    segs = runs.groupBy("v", "seg", "size").agg(F.count("*").alias("n"), F.max("multi").alias("multi"), F.min(F.struct("key", "p0")).alias("rep"))
    segs = common.settle(segs)
    once = F.col("n") == 1
    need = segs.groupBy("v").agg(F.count("*").alias("d"), F.max(once).alias("open"), F.max(once & F.col("multi")).alias("own"), F.sum("size").alias("bytes"))
    need = need.where("open and (d > 1 or own)").select("v", (F.col("bytes") > group_bytes).alias("hot"))
    asked = common.settle(segs.join(need, "v").select("v", "seg", "size", "n", "hot", "rep.key", "rep.p0"))
    by_text = asked.groupBy("key").agg(F.collect_list(F.struct("v", "seg", "size", "p0", "hot")).alias("wanted"))  # a text's runs only
    first = F.row_number().over(Window.partitionBy("key").orderBy("key"))
    one = rows.withColumn("_r", first).where("_r = 1").select("key", "raw")
    strings = common.settle(_cut_strings(one.join(by_text, "key").select("raw", "wanted")))
    groups = strings.where("not hot").select("v", "seg", "size", "bytes").repartition("v").sortWithinPartitions("v")
    parts = merged_groups(groups)
    if not need.where("hot").isEmpty():
        parts = parts.union(_counted_groups(strings.where("hot").select("v", "seg", "size", "bytes")))
    whole = segs.where("n > 1").select("v", "seg", "size", F.array(F.struct(F.lit(0).cast("long").alias("s"), F.col("size").alias("e"))).alias("ranges"))
    single = asked.where(once).select("v", "seg", "size")
    found = common.settle(whole.union(parts.where(F.size("ranges") > 0).join(single, ["v", "seg", "size"], "left_semi")))
    hits = runs.select("v", "seg", "size", "key", "p0").join(found, ["v", "seg", "size"])
    flat = hits.select("key", "p0", F.explode("ranges").alias("r")).select("key", (F.col("p0") + F.col("r.s")).alias("s"), (F.col("p0") + F.col("r.e")).alias("e")).distinct()
    return flat.groupBy("key").agg(F.sort_array(F.collect_list(F.struct("s", "e"))).alias("ranges"))  # a text's ranges only


def remove(docs: DataFrame, text: str = "text", carry: tuple[str, ...] = ("doc_id",), keep_text: bool = False, group_bytes: int = GROUP_BYTES) -> DataFrame:
    """Carried columns, n_bytes, n_removed, n_spans, kept_sha256 and, if asked for, the
    remaining bytes."""
    raw = F.coalesce(F.col(text), F.lit("")).cast("binary")
    spans = covered(docs, text, group_bytes)
    rows = docs.select(*carry, raw.alias("_raw"), F.unhex(F.md5(raw)).alias("_key"))
    joined = rows.join(spans, F.col("_key") == F.col("key"), "left").select(*carry, "_raw", "ranges")
    schema = rows.drop("_raw", "_key").schema.add("n_bytes", "long").add("n_removed", "long").add("n_spans", "long").add("kept_sha256", "string")
    schema = schema.add("kept", "binary") if keep_text else schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            k = batch.num_columns - 2
            out: list[list] = [[], [], [], [], []]
            for data, ranges in zip(batch.column(k), batch.column(k + 1), strict=True):
                data, ranges = data.as_py(), ranges.as_py() or []
                rest, at, spans, gone = [], 0, 0, 0
                for r in ranges:  # sorted by start
                    s, e = r["s"], r["e"]
                    if s > at or spans == 0:
                        rest.append(data[at:s])
                        spans += 1
                        at = s
                    if e > at:
                        gone += e - at
                        at = e
                rest.append(data[at:])
                left = b"".join(rest)
                for col, x in zip(out, (len(data), gone, spans, hashlib.sha256(left).hexdigest(), left), strict=True):
                    col.append(x)
            cols = [pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.int64()), pa.array(out[3], pa.string())]
            names = ["n_bytes", "n_removed", "n_spans", "kept_sha256"]
            if keep_text:
                cols.append(pa.array(out[4], pa.binary()))
                names.append("kept")
            yield pa.RecordBatch.from_arrays([*batch.columns[:k], *cols], [*batch.schema.names[:k], *names])

    return joined.mapInArrow(run, schema)


def op3_repeated_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove(common.documents(spark, sf_dir))
