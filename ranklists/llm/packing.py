"""Operator 10: packing into sequences by linear grouping, then best fit.

Lengths are whole numbers up to the sequence length, so their histogram is a summary of fixed
size whatever the corpus. The driver plans on it alone:

1. Lengths above SMALL are sorted into groups of equal cardinality; each group's lengths are
   rounded up to its largest. Few sizes remain.
2. Configurations (multisets of sizes that fill a sequence) are chosen fullest first by a
   knapsack over the sizes still in stock, each taken as often as the stock allows.
3. Actual documents replace the rounded sizes: the i-th of a group's documents takes the i-th
   of its places. Rounding leaves room, and a histogram of that room is again of fixed size.
4. Small documents go best-fit, longest first, into the fullest sequence that still takes
   them; the plan says how many of each length go into how many sequences of each room.

Documents find their place by their rank within a group or length, which is counted in cells
(common.with_rank), so no group gathers in one task. Ranks are by hash, or follow an order of
the rows: then documents of a size take its places from the first sequences on, and sequences
are numbered by the mean position of what they hold. Plans have at most a few thousand rows
at any size of input and are broadcast.

Defined results: a null text is the empty text and packs as its end token alone; rows with a
null or repeated doc_id are packed each on its own; a very long text is encoded whole, in one
task, and cut into pieces that are placed one by one; further columns are ignored, whatever
their names; an empty table gives an empty result."""
from __future__ import annotations

import base64
import json
import zlib
from collections import defaultdict
from collections.abc import Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ranklists.llm import common

LENGTH = 1024
END_ID = 2
SMALL = 320
GROUPS = 1024
#: Ranks of the vocabulary of byte_bpe_50k.json in the other library's file format: the same
#: ids (a test compares them), several times faster.
RANKS = "byte_bpe_50k.tiktoken"


def vocabulary_path(name: str = RANKS) -> str:
    from ranklists import _tokenizer_assets

    return _tokenizer_assets.path(name)


def encoder(path: str):  # noqa: ANN201
    """text -> ids. Added tokens are those of the JSON file of the same name beside the ranks
    file; each is one id wherever a text holds it, and texts are split there first."""
    from ranklists import _tokenizer_assets
    import tiktoken

    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    added = json.loads(Path(path).with_suffix(".json").read_text(encoding="utf-8"))["added_tokens"]
    if any(t["single_word"] or t["lstrip"] or t["rstrip"] for t in added):
        raise ValueError("added tokens that take up their surroundings")
    known = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={t["content"]: t["id"] for t in added})
    return lambda text: known.encode(text, allowed_special="all")


def pieces(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", length: int = LENGTH, vocabulary: str | None = None, row: Column | None = None) -> DataFrame:
    """_row where ``row`` (a whole number) is given, doc_id, piece, start, length, ids_crc32, uid (distinct for every piece of every row).
    ``vocabulary`` is a ranks file that every executor can read, with its JSON file beside it
    (None: the installed one)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(vocabulary or vocabulary_path())
        for batch in batches:
            at_row, piece, start, size, crc = [], [], [], [], []
            for r, t in enumerate(batch.column("text")):
                own = np.array([*encode(t.as_py() or ""), END_ID], "<u4")
                n, at = len(own), 0
                first = n % length or length if n > length else n
                k = 0
                while at < n:
                    end = at + (first if k == 0 else length)
                    at_row.append(r), piece.append(k), start.append(at), size.append(end - at)
                    crc.append(zlib.crc32(own[at:end].tobytes()))
                    at, k = end, k + 1
            taken = pa.array(at_row, pa.int64())
            yield pa.RecordBatch.from_arrays([
                *[batch.column(n).take(taken) for n in names], pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(size, pa.int64()), pa.array(crc, pa.int64())],
                [*names, "piece", "start", "length", "ids_crc32"])

    keys = ([] if row is None else [row.alias("_row")]) + [F.col(doc_id).cast("long").alias("doc_id")]
    names = ["doc_id"] if row is None else ["_row", "doc_id"]
    rows = docs.select(*keys, F.col(text).alias("text"))
    return rows.mapInArrow(run, ", ".join(f"{n} long" for n in names) + ", piece int, start long, length long, ids_crc32 long").withColumn("uid", F.monotonically_increasing_id())


def group_up(counts: dict[int, int], groups: int) -> dict[int, int]:
    """Length -> rounded length: equal-cardinality groups of the sorted lengths, each rounded
    up to its largest. Equal lengths stay together."""
    total, seen, out, own, group = sum(counts.values()), 0, {}, [], 0
    for size in sorted(counts):
        own.append(size)
        seen += counts[size]
        if seen * groups >= (group + 1) * total:
            out |= {s: size for s in own}
            own, group = [], seen * groups // total
    out |= {s: own[-1] for s in own}
    return out


def _fullest(stock: dict[int, int], room: int) -> list[int]:
    """Sizes, largest first, of a multiset within stock whose sum is as near room as can be;
    the largest size in stock is always part of it."""
    big = max(stock)
    sizes = sorted((s for s in stock if s <= room - big), reverse=True)
    best: dict[int, tuple] = {0: ()}
    done = False
    for s in sizes:
        most = min(stock[s] - (s == big), (room - big) // s)
        if most <= 0:
            continue
        grown = dict(best)
        for total, used in best.items():
            t = total
            for c in range(1, most + 1):
                t += s
                if t > room - big:
                    break
                if t not in grown:
                    grown[t] = (*used, (s, c))
                    done |= t == room - big
        best = grown
        if done:
            break
    return [big, *(s for s, c in best[max(best)] for _ in range(c))]


def configurations(stock: dict[int, int], room: int) -> list[tuple[list[int], int]]:
    """(sizes, times) until the stock is used up; each is taken as often as the stock allows."""
    left, out = dict(stock), []
    while left:
        sizes = _fullest(left, room)
        need = defaultdict(int)
        for s in sizes:
            need[s] += 1
        times = min(left[s] // n for s, n in need.items())
        out.append((sizes, times))
        for s, n in need.items():
            left[s] -= n * times
            if not left[s]:
                del left[s]
    return out


def places(chosen: list[tuple[list[int], int]]) -> tuple[list[tuple[int, int, int, int, int]], int]:
    """Rows (size, rank_from, rank_to, sequence_from, slot) and the number of sequences: the
    documents of a size with ranks [from, to) sit in that slot of consecutive sequences."""
    rank, rows, sequence = defaultdict(int), [], 0
    for sizes, times in chosen:
        for slot, s in enumerate(sizes):
            rows.append((s, rank[s], rank[s] + times, sequence, slot))
            rank[s] += times
        sequence += times
    return rows, sequence


def best_fit(rooms: dict[int, int], counts: dict[int, int], length: int) -> tuple[list[tuple[int, int, int, int, int]], int]:
    """Rows (size, rank_from, rank_to, room, at): small documents with these ranks go to the
    sequences of that room numbered at, at + 1, ... within it. Sequences that had to be opened
    come after those of room ``length``; their number is returned."""
    # left -> runs (room, first number, count) of sequences that have that much room left
    runs: dict[int, list[tuple[int, int, int]]] = defaultdict(list)
    for room, n in rooms.items():
        if room:
            runs[room].append((room, 0, n))
    opened, base, rows = 0, rooms.get(length, 0), []
    for s in sorted(counts, reverse=True):
        rank, n = 0, counts[s]
        while n:
            fit = min((r for r, own in runs.items() if r >= s and own), default=None)
            if fit is None:
                each = length // s
                more = -(-n // each)
                runs[length].append((length, base + opened, more))
                opened += more
                continue
            room, first, have = runs[fit].pop()
            use = min(have, n)
            rows.append((s, rank, rank + use, room, first))
            if use < have:
                runs[fit].append((room, first + use, have - use))
            runs[fit - s].append((room, first, use))
            rank, n = rank + use, n - use
    return rows, opened


def _histogram(df: DataFrame, column: str) -> dict[int, int]:
    """Counts by a whole number of at most the sequence length: a result of bounded size."""
    return {r[0]: r[1] for r in df.groupBy(column).count().collect()}


def _assigned(ranked: DataFrame, plan: list[tuple], names: list[str]) -> DataFrame:
    """Ranked rows (size, rank) with their plan row. The plan is broadcast: its rows follow the
    number of distinct lengths, not of documents."""
    spark = ranked.sparkSession
    side = spark.createDataFrame(plan, ", ".join(f"{n} long" for n in names))
    return ranked.join(F.broadcast(side), (F.col("size") == F.col("p_size")) & (F.col("rank") >= F.col("p_from")) & (F.col("rank") < F.col("p_to")))


def _ranked(df: DataFrame, size: str, n: int | None) -> DataFrame:
    """Rank by hash, or by uid itself where uids are the positions 0 to n - 1 of an order."""
    spread = F.xxhash64("uid") if n is None else common.along(F.col("uid") / F.lit(float(n)))
    return common.with_rank(df.withColumn("size", F.col(size)), ["size"], [F.col("uid")], spread, "rank")


def _dealt_along(rows: DataFrame) -> DataFrame:
    """Rows (uid, length, size, rank, sequence_id, slot, at) with the places of each size dealt
    anew: the row of a rank takes the place of that rank by ``at``, from 0 to below 1."""
    rows = common.settle(rows)
    free = common.with_rank(rows.select(F.col("size").alias("_size"), "sequence_id", "slot", "at"), ["_size"], [F.col("sequence_id"), F.col("slot")], common.along(F.col("at")), "_rank")
    return rows.drop("sequence_id", "slot", "at").join(free, (F.col("size") == F.col("_size")) & (F.col("rank") == F.col("_rank")))


def pack(parts: DataFrame, length: int = LENGTH, small: int = SMALL, groups: int = GROUPS, order: list[str] | None = None) -> DataFrame:
    """Adds sequence_id and offset to pieces (uid, length, ...). With ``order`` (columns), the
    pieces' places follow it."""
    parts, n = common.settle(parts), None
    if order:
        n = max(parts.count(), 1)
        parts = common.settle(common.with_order(parts, [F.col(c) for c in [*order, "uid"]], "_order").drop("uid").withColumnRenamed("_order", "uid"))
    counts = _histogram(parts, "length")
    large = {s: n for s, n in counts.items() if s > small}
    rounded = group_up(large, groups) if large else {}
    stock: dict[int, int] = defaultdict(int)
    for s, n in large.items():
        stock[rounded[s]] += n
    rows, sequences = places(configurations(dict(stock), length))
    spark = parts.sparkSession
    up = spark.createDataFrame([(s, r) for s, r in rounded.items()] or [(0, 0)], "_len long, size_up long")
    big = parts.where(F.col("length") > small).join(F.broadcast(up), F.col("length") == F.col("_len")).drop("_len")
    big = _assigned(_ranked(big, "size_up", n), rows or [(0, 0, 0, 0, 0)], ["p_size", "p_from", "p_to", "p_seq", "slot"])
    if n:
        own = (F.col("rank") - F.col("p_from")).alias("_i")
        big = big.select("uid", "length", "size", "rank", (F.col("p_seq") + own).alias("sequence_id"), "slot", ((own + 0.5) / (F.col("p_to") - F.col("p_from"))).alias("at"))
        big = _dealt_along(big).withColumns({"p_seq": F.col("sequence_id"), "p_from": F.col("rank")})
    big = common.settle(big.select("uid", "length", (F.col("p_seq") + F.col("rank") - F.col("p_from")).alias("sequence_id"), "slot"))
    # Room left once the actual lengths stand in the places.
    room = big.groupBy("sequence_id").agg((F.lit(length) - F.sum("length")).alias("room"), F.min("uid").alias("_first"))
    room = common.settle(room.withColumn("uid", F.col("_first" if n else "sequence_id")))
    rooms = _histogram(room, "room")
    little = {s: n for s, n in counts.items() if s <= small}
    fits, opened = best_fit(rooms, little, length)
    few = _assigned(_ranked(parts.where(F.col("length") <= small), "length", n), fits or [(0, 0, 0, 0, 0)], ["p_size", "p_from", "p_to", "p_room", "p_at"])
    few = few.select("uid", "length", "size", F.col("rank").alias("_rank_in"), F.col("p_room").alias("room"), (F.col("p_at") + F.col("rank") - F.col("p_from")).alias("number"))
    used = spark.createDataFrame([(r,) for r in {f[3] for f in fits}] or [(-1,)], "_room long")
    numbered = _ranked(room.join(F.broadcast(used), F.col("room") == F.col("_room"), "left_semi"), "room", n)
    numbered = numbered.select(F.col("room").alias("_room"), F.col("rank").alias("_number"), F.col("sequence_id"), F.col("_first"))
    few = few.join(numbered, (F.col("room") == F.col("_room")) & (F.col("number") == F.col("_number")), "left")
    # A number beyond the sequences of full room is one of the opened ones.
    new = F.col("number") - F.lit(rooms.get(length, 0))
    at = F.coalesce(F.col("_first") / F.lit(float(n or 1)), (new + 0.5) / F.lit(float(max(opened, 1))))
    few = few.select("uid", "length", "size", F.col("_rank_in").alias("rank"), F.coalesce("sequence_id", F.lit(sequences) + new).alias("sequence_id"), at.alias("at"))
    few = few.withColumn("slot", F.lit(length) - F.col("length"))
    if n:
        few = _dealt_along(few)
    placed = big.select("uid", "length", "sequence_id", "slot").union(few.select("uid", "length", "sequence_id", "slot"))
    # At most ``length`` rows meet in a sequence.
    held = placed.groupBy("sequence_id").agg(F.sort_array(F.collect_list(F.struct("slot", "uid", "length"))).alias("own"))
    starts = F.transform("own", lambda x, i: F.struct(x["uid"].alias("uid"), F.aggregate(F.slice("own", 1, i), F.lit(0).cast("long"), lambda acc, y: acc + y["length"]).alias("offset")))
    if n:
        mean = F.aggregate("own", F.lit(0.0), lambda acc, y: acc + y["uid"], lambda acc: acc / F.size("own"))
        held = common.settle(held.withColumn("_mean", mean))
        held = common.with_order(held, [F.col("_mean"), F.col("sequence_id")], "_order").drop("sequence_id").withColumnRenamed("_order", "sequence_id")
    where = held.select("sequence_id", F.explode(starts).alias("at")).select("sequence_id", F.col("at.uid").alias("_uid"), F.col("at.offset").alias("offset"))
    return parts.join(where, F.col("uid") == F.col("_uid")).drop("_uid")


def packed(docs: DataFrame, vocabulary: str | None = None, order: DataFrame | None = None, row: Column | None = None) -> DataFrame:
    """With ``order`` (_row, _place: a place for each value of ``row``), sequences follow it."""
    if order is None:
        out = pack(pieces(docs, vocabulary=vocabulary))
    else:
        own = common.settle(pieces(docs, vocabulary=vocabulary, row=row))
        out = pack(own.join(order, "_row"), order=["_place", "_row", "piece"])
    return out.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def op10_linear_grouping_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packed(common.documents(spark, sf_dir))
