"""Access modes on the rank-ordered and the item-ordered form."""
from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranklists.model import ListCatalog

#: Looked-up items or targets up to this number are broadcast (counted first).
BROADCAST_ROWS = 100_000


def _small(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if df.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else df


def sorted_block(lists: DataFrame, lo: int, hi: int) -> DataFrame:
    """Rows lo to hi of every list; the literals reach the scan."""
    return lists.where(F.col("pos").between(lo, hi))


def random_lookup(vectors: DataFrame, items: DataFrame, with_positions: bool = False) -> DataFrame:
    """Scores (and positions) of items in every list; each item is looked up once."""
    cols = ["item", "scores", "positions"] if with_positions else ["item", "scores"]
    return vectors.select(*cols).join(_small(items.select("item").distinct()), "item")


def direct_block(lists: DataFrame, targets: DataFrame) -> DataFrame:
    """Items at given (list_id, pos)."""
    return lists.join(_small(targets.select("list_id", "pos").distinct()), ["list_id", "pos"])


def prefix_end_scores(lists: DataFrame, ends: DataFrame) -> DataFrame:
    """Score at each list's prefix end: ends has list_id, prefix_end."""
    return lists.join(F.broadcast(ends), (lists["list_id"] == ends["list_id"]) & (lists["pos"] == ends["prefix_end"])).select(lists["list_id"], "prefix_end", "score")
