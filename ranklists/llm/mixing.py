"""Operator 6: mixing sources to target weights by proportionate-fair scheduling. DataFrame
functions only; the driver plans slots, not rows.

Weights are exact: doubles are whole multiples of a power of two, so every source has a whole
number of shares of one total, and all comparisons are of integers. Block i (from 0) of a
source with weight w (of 1) is released at slot floor(i / w) and due by slot
ceil((i + 1) / w). Each slot goes to the released block that is due first, so at every slot
each source has had its weight to within one block, over the whole stretch in which all
sources last. That stretch is planned slot by slot and written in parts; it has at most as
many slots as there are blocks. Every source has its own releases and deadlines, however many
there are; the driver holds a name and a few numbers a source.

A document's place within its source is a rank by hash, counted in cells (no task per
source). Nothing is dropped: from the first slot at which a source has no block left, blocks
follow in the order of their deadlines, with slots left empty; ``in_mix`` says whether every
source still had blocks at that slot, that is where the weights hold.

Defined results: null source counts as the empty one; null or repeated doc_id rows are each
placed once (ties by text hash); a single source gets every slot; texts are only hashed, however
long; further columns are ignored unless ``carry`` names them; empty tables give empty results."""
from __future__ import annotations

import itertools
from collections.abc import Iterator
from fractions import Fraction
from heapq import heappop, heappush

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ranklists.llm import common

PERIOD = 1000
BLOCK = 16
#: Without given weights a source weighs its number of documents to this power.
POWER = 0.5
OWN = ("pool", "block_no", "slot", "place", "in_mix")
#: Slots that the driver plans before it writes them to the shared folder.
PLAN_ROWS = 500_000
#: Bits of a slot's steps in the deadlines of the blocks that come after the plan.
STEP_BITS = 16


def shares(weights: dict[str, float], period: int = PERIOD) -> dict[str, int]:
    """Whole shares of a period, at least one each, by largest remainder."""
    total = sum(weights.values())
    exact = {s: max(Fraction(w) / Fraction(total) * period, Fraction(1)) for s, w in weights.items()}
    scale = Fraction(period) / sum(exact.values())
    out = {s: max(1, int(e * scale)) for s, e in exact.items()}
    order = sorted(weights, key=lambda s: (-(exact[s] * scale - int(exact[s] * scale)), s))
    while (gap := period - sum(out.values())) > 0:
        for s in order[:gap]:
            out[s] += 1
    while sum(out.values()) > period:
        out[max(out, key=lambda s: (out[s], s))] -= 1
    return out


def whole_weights(weights: dict[str, float]) -> dict[str, int]:
    """The same proportions in whole numbers, without rounding."""
    if any(not 0 < w < float("inf") for w in weights.values()):
        raise ValueError("weights must be positive")
    exact = {s: Fraction(w) for s, w in weights.items()}
    unit = max((e.denominator for e in exact.values()), default=1)  # powers of two
    return {s: int(e * unit) for s, e in exact.items()}


def schedule(parts: dict[str, int], blocks: dict[str, int] | None = None) -> Iterator[tuple[str, int, int]]:
    """(source, k, slot), earliest deadline first among the released blocks: one period, or with
    ``blocks`` all slots up to the first that falls to a source with no block left. Ties go to
    the block whose source has the larger share, then by name."""
    period = sum(parts.values())
    waiting, ready = [(0, s, 0) for s in sorted(parts)], []
    for slot in itertools.count() if blocks and parts else range(period):
        while waiting and waiting[0][0] <= slot:
            _, s, k = heappop(waiting)
            heappush(ready, (-(-(k + 1) * period // parts[s]), -parts[s], s, k))
        _, _, s, k = heappop(ready)
        if blocks and k >= blocks[s]:
            return
        yield s, k, slot
        if blocks or k + 1 < parts[s]:
            heappush(waiting, (max((k + 1) * period // parts[s], slot + 1), s, k + 1))


def _planned(spark: SparkSession, parts: dict[int, int], blocks: dict[int, int]) -> tuple[DataFrame, int]:
    """The plan as a table (_pool_no, _block_no, _slot) and its number of slots."""
    names, slots = ("_pool_no", "_block_no", "_slot"), 0
    schema = ", ".join(f"{n} long" for n in names)
    plan = iter(schedule(parts, blocks)) if parts else iter(())
    path = None
    while True:
        part = list(itertools.islice(plan, PLAN_ROWS))
        slots += len(part)
        df = spark.createDataFrame(part, schema)
        if path is None and len(part) <= common.BROADCAST_ROWS:
            return F.broadcast(df), slots
        if part:
            path = path or common.settled_path(spark)
            df.write.mode("append").parquet(path)
        if len(part) < PLAN_ROWS:
            return spark.read.schema(schema).parquet(path), slots


def weights_of(sizes: dict[str, int], power: float = POWER) -> dict[str, float]:
    """Sources' weights from their numbers of documents."""
    return {s: float(n) ** power for s, n in sizes.items()}


def mix(docs: DataFrame, weights: dict[str, float] | None = None, source: str = "source", doc_id: str = "doc_id",
        text: str = "text", block: int = BLOCK, carry: tuple[str, ...] = ("doc_id", "source")) -> DataFrame:
    """Carried columns and pool, block_no, slot, place (the order of the mix, distinct for
    every row) and in_mix. A source without a given weight has the least given one. A carried
    column named like one of these ends in _in."""
    spark = docs.sparkSession
    rows, back = common.carried(docs, carry, OWN)
    rows = rows.select(*back, F.coalesce(F.col(source), F.lit("")).alias("pool"), F.xxhash64(F.col(doc_id), F.col(text)).alias("_h"), F.col(doc_id).alias("_id"))
    if text not in carry:  # narrow rows are written once; wide ones are read again instead
        rows = common.settle(rows)
    sizes = {r.pool: r.n for r in rows.groupBy("pool").agg(F.count("*").alias("n")).collect()}
    given = weights or weights_of(sizes)
    least = min(given.values(), default=1.0)
    names = sorted(sizes)
    parts = whole_weights({i: given.get(s, least) for i, s in enumerate(names)})
    total = sum(parts.values())
    plan, slots = _planned(spark, parts, {i: -(-sizes[s] // block) for i, s in enumerate(names)})
    pools = spark.createDataFrame([(s, i, -(-(total << STEP_BITS) // parts[i])) for i, s in enumerate(names)], "pool string, _no long, _step long")
    ranked = common.with_rank(rows, ["pool"], [F.col("_h"), F.col("_id")], F.col("_h"), "_rank")
    out = common.attach(ranked, pools, ["pool"]).withColumn("block_no", F.floor(F.col("_rank") / block).cast("long"))
    out = out.join(plan, (F.col("_no") == F.col("_pool_no")) & (F.col("block_no") == F.col("_block_no")), "left")
    # A step is a slot at least, so a source's deadlines are apart; equal ones of several sources are told apart by number.
    due = F.shiftright((F.col("block_no") + 1) * F.col("_step"), STEP_BITS)
    out = out.withColumn("slot", F.coalesce(F.col("_slot"), F.lit(slots) + due * F.lit(len(names)) + F.col("_no")))
    return out.select(*[F.col(n).alias(c) for n, c in back.items()], "pool", "block_no", "slot", (F.col("slot") * block + F.col("_rank") % block).alias("place"), F.col("_slot").isNotNull().alias("in_mix"))


def op6_fair_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(common.documents(spark, sf_dir))


def mixed(docs: DataFrame, weights: dict[str, float] | None = None) -> DataFrame:
    """All rows in the order of the mix: range-partitioned and sorted by place."""
    wide = mix(docs, weights, carry=tuple(docs.columns))
    named = [F.col(f"{c}_in" if c in OWN else c).alias(c) for c in docs.columns]
    return wide.repartitionByRange("place").sortWithinPartitions("place").select(*named)


def order_of(docs: DataFrame, weights: dict[str, float] | None = None) -> DataFrame:
    """_row (row_hash of a row) and _place, where the mix has it first: one row a hash."""
    at = mix(docs.withColumn("_row", row_hash()), weights, carry=("_row",))
    return at.groupBy("_row").agg(F.min("place").alias("_place"))


def row_hash() -> Column:
    """Names a row of documents; rows that share it have the same id and text."""
    return F.xxhash64("doc_id", "text")
