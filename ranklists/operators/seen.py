"""Managers of prefix ends: the greatest position up to which all are seen.

Python forms keep one list's positions one by one, as a list owner would; DataFrame forms
answer for many lists at once."""
from __future__ import annotations

import math
from bisect import bisect_right

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


class SeenSet:
    """Every call looks through the whole set: the simple, slow way."""

    def __init__(self) -> None:
        self.seen: set[int] = set()

    def add(self, pos: int) -> int:
        self.seen.add(pos)
        end = 0
        for p in sorted(self.seen):
            if all(q in self.seen for q in range(1, p)):
                end = p
        return end


class SeenBits:
    """A mark for each position (a byte, so that runs are skipped at memory speed) and a pointer
    that only moves forward, over whole runs."""

    def __init__(self, n: int) -> None:
        self.bits, self.end = bytearray(n + 2), 0

    def add(self, pos: int) -> int:
        self.bits[pos] = 1
        if pos == self.end + 1:
            self.end = self.bits.index(0, pos) - 1  # the last mark is never set
        return self.end


class _Leaf:
    __slots__ = ("keys", "next")

    def __init__(self, keys: list[int], after: _Leaf | None = None) -> None:
        self.keys, self.next = keys, after


class _Inner:
    __slots__ = ("keys", "kids")

    def __init__(self, keys: list[int], kids: list) -> None:
        self.keys, self.kids = keys, kids


class SeenTree:
    """A balanced tree of seen positions with all keys in linked leaves of at most ``order``, and
    a pointer to the cell of the prefix end, which walks along the leaves. Position 0 stands
    first, so the pointer is defined before position 1 is seen. Adding takes O(log u), the
    pointer O(u) steps in all."""

    def __init__(self, order: int = 64) -> None:
        self.order = order
        self.leaf, self.place = _Leaf([0]), 0  # the cell of the prefix end
        self.root: _Leaf | _Inner = self.leaf
        self.nodes, self.size = 1, 0

    def add(self, pos: int) -> int:
        path, node = [], self.root
        while isinstance(node, _Inner):
            slot = bisect_right(node.keys, pos)
            path.append((node, slot))
            node = node.kids[slot]
        at = bisect_right(node.keys, pos)
        if node.keys[at - 1] != pos:
            node.keys.insert(at, pos)
            self.size += 1
            if node is self.leaf and at <= self.place:
                self.place += 1
            if len(node.keys) > self.order:
                self._split(node, path)
        return self._walk()

    def _split(self, node: _Leaf | _Inner, path: list[tuple[_Inner, int]]) -> None:
        half = len(node.keys) // 2
        if isinstance(node, _Leaf):
            right = _Leaf(node.keys[half:], node.next)
            node.next, up = right, right.keys[0]
            del node.keys[half:]
            if node is self.leaf and self.place >= half:
                self.leaf, self.place = right, self.place - half
        else:
            right, up = _Inner(node.keys[half + 1:], node.kids[half + 1:]), node.keys[half]
            del node.keys[half:], node.kids[half + 1:]
        self.nodes += 1
        if not path:
            self.root = _Inner([up], [node, right])
            self.nodes += 1
            return
        parent, slot = path.pop()
        parent.keys.insert(slot, up)
        parent.kids.insert(slot + 1, right)
        if len(parent.kids) > self.order:
            self._split(parent, path)

    def _walk(self) -> int:
        while True:
            leaf, place = (self.leaf, self.place + 1) if self.place + 1 < len(self.leaf.keys) else (self.leaf.next, 0)
            now = self.leaf.keys[self.place]
            if leaf is None or leaf.keys[place] != now + 1:
                return now
            self.leaf, self.place = leaf, place


class SeenRuns:
    """Runs of seen positions (start and end of each), in order; neighbours melt together, so the
    first run's end is the answer. Small to store: the form an owner keeps in a stream's state."""

    def __init__(self) -> None:
        self.starts: list[int] = []
        self.ends: list[int] = []

    def add(self, pos: int) -> int:
        i = bisect_right(self.starts, pos)
        if i and self.ends[i - 1] >= pos:
            return self.ends[0] if self.starts[0] == 1 else 0
        left = i > 0 and self.ends[i - 1] == pos - 1
        right = i < len(self.starts) and self.starts[i] == pos + 1
        if left and right:
            self.ends[i - 1] = self.ends.pop(i)
            self.starts.pop(i)
        elif left:
            self.ends[i - 1] = pos
        elif right:
            self.starts[i] = pos
        else:
            self.starts.insert(i, pos)
            self.ends.insert(i, pos)
        return self.ends[0] if self.starts[0] == 1 else 0


def choose_seen(n: int, u: int, c: float = 4.0) -> str:
    """"tree" where few of many positions will be seen, else "bits"."""
    return "tree" if n >= c * u * math.log2(max(u, 2)) else "bits"


def ends_by_rescan(seen: DataFrame) -> DataFrame:
    """list_id, prefix_end: the first position that is missing, less one."""
    own = seen.select("list_id", "pos").distinct()
    nexts = own.select("list_id", (F.col("pos") + 1).alias("pos")).union(own.select("list_id").distinct().select("list_id", F.lit(1).cast("bigint").alias("pos")))
    missing = nexts.join(own, ["list_id", "pos"], "left_anti")
    return missing.groupBy("list_id").agg((F.min("pos") - 1).alias("prefix_end"))


def ends_by_bitmap(seen: DataFrame) -> DataFrame:
    """Built-in bitmaps: full buckets up to the first one that is not, then its own run."""
    bits = 32768
    bucket, at = F.bitmap_bucket_number("pos"), F.bitmap_bit_position("pos")
    maps = seen.groupBy("list_id", bucket.alias("bucket")).agg(F.bitmap_construct_agg(at).alias("map")).withColumn("full", F.bitmap_count("map"))
    flow = Window.partitionBy("list_id").orderBy("bucket")
    maps = maps.withColumn("sound", (F.row_number().over(flow) == F.col("bucket")) & (F.coalesce(F.min("full").over(flow.rowsBetween(Window.unboundedPreceding, -1)), F.lit(bits)) == bits))
    edge = maps.where("sound").groupBy("list_id").agg(F.max_by("map", "bucket").alias("map"), F.max("bucket").alias("bucket"))
    # Bit b of byte a is position 8 a + b of the bucket: whole bytes of ones, then the low ones of the next.
    whole = (F.length(F.regexp_extract(F.hex("map"), "^((?:FF)*)", 1)) / 2).cast("int")
    byte = F.coalesce(F.conv(F.substring(F.hex("map"), whole * 2 + 1, F.lit(2)), 16, 10).try_cast("int"), F.lit(0))
    low = F.length(F.regexp_extract(F.reverse(F.lpad(F.bin(byte), 8, "0")), "^(1*)", 1))
    have = edge.select("list_id", ((F.col("bucket") - 1) * bits + whole * 8 + low).cast("bigint").alias("prefix_end"))
    return seen.select("list_id").distinct().join(have, "list_id", "left").select("list_id", F.coalesce("prefix_end", F.lit(0).cast("bigint")).alias("prefix_end"))


def ends_by_islands(seen: DataFrame) -> DataFrame:
    """Gaps and islands: positions minus their rank are equal inside a run; the run at 0 counts."""
    own = seen.select("list_id", "pos").distinct()
    rank = F.row_number().over(Window.partitionBy("list_id").orderBy("pos"))
    runs = own.withColumn("island", F.col("pos") - rank)
    have = runs.where("island = 0").groupBy("list_id").agg(F.max("pos").alias("prefix_end"))
    return own.select("list_id").distinct().join(have, "list_id", "left").select("list_id", F.coalesce("prefix_end", F.lit(0).cast("bigint")).alias("prefix_end"))


def running_max(df: DataFrame, key: str, pos: str, value: str, out: str, block: int = 65_536) -> DataFrame:
    """Running maximum of ``value`` by position within each key, in two levels: inside blocks
    of positions, and over the blocks' maxima. No task holds a whole list."""
    at = df.withColumn("_b", F.floor((F.col(pos) - 1) / block))
    tops = at.groupBy(key, "_b").agg(F.max(value).alias("_top"))
    before = F.max("_top").over(Window.partitionBy(key).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1))
    tops = tops.select(F.col(key).alias("_k"), F.col("_b").alias("_bb"), before.alias("_before"))
    inside = F.max(value).over(Window.partitionBy(key, "_b").orderBy(pos).rowsBetween(Window.unboundedPreceding, 0))
    joined = at.withColumn("_in", inside).join(tops, (F.col(key) == F.col("_k")) & (F.col("_b") == F.col("_bb")))
    return joined.withColumn(out, F.greatest("_in", "_before")).drop("_b", "_in", "_k", "_bb", "_before")


def ends_by_running_max(seen: DataFrame, block: int = 65_536) -> DataFrame:
    """A position is in the prefix if no position up to it exceeds its rank, that is if the
    running maximum of (pos - rank) is 0; ranks and maxima both come in two levels."""
    own = seen.select("list_id", "pos").distinct().withColumn("_b", F.floor((F.col("pos") - 1) / block))
    sizes = own.groupBy("list_id", "_b").agg(F.count("*").alias("c"))
    before = F.coalesce(F.sum("c").over(Window.partitionBy("list_id").orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    starts = sizes.select("list_id", "_b", before.alias("start"))
    rank = F.row_number().over(Window.partitionBy("list_id", "_b").orderBy("pos"))
    ranked = own.withColumn("_r", rank).join(starts, ["list_id", "_b"]).select("list_id", "pos", (F.col("pos") - F.col("_r") - F.col("start")).alias("lag"))
    top = running_max(ranked, "list_id", "pos", "lag", "top", block)
    return top.groupBy("list_id").agg(F.coalesce(F.max(F.when(F.col("top") == 0, F.col("pos"))), F.lit(0).cast("bigint")).alias("prefix_end"))
