"""Stops and counters in closed form, from whole lists and without a loop.

For an item, first and last are its least and greatest position. FA stops at the k-th least
``last``. A threshold that never rises with the row lets item d pass from row
max(first(d), least row whose threshold is at most its overall score) on; TA and prefix-scan
stop at the k-th least passing row. Prefix ends by row come from the running maximum of the
first rows along each list."""
from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ranklists.model import ListCatalog, TopKQuery
from ranklists.operators.seen import running_max


def delta_curve(cat: ListCatalog, q: TopKQuery) -> DataFrame:
    """row, threshold: the function of the scores at that row."""
    cells = F.sort_array(F.collect_list(F.struct("list_id", "score")))  # m cells a row
    rows = cat.lists().groupBy("pos").agg(cells.alias("c"))
    return rows.select(F.col("pos").alias("row"), q.score.column(F.col("c.score")).alias("threshold"))


def prefix_ends(cat: ListCatalog) -> DataFrame:
    """row, ends (by list), scores at the ends: after the row has been read and looked up."""
    cells = cat.vectors.select("first", F.posexplode(F.arrays_zip("scores", "positions")).alias("i", "c"))
    cells = cells.select(F.col("i").alias("list_id"), F.col("c.positions").alias("pos"), F.col("c.scores").alias("score"), "first")
    ripe = running_max(cells, "list_id", "pos", "first", "ripe")
    steps = ripe.groupBy("list_id", F.col("ripe").alias("row")).agg(F.max(F.struct("pos", "score")).alias("e"))
    grid = cat.vectors.select(F.explode("positions").alias("row")).distinct()
    lists = grid.sparkSession.range(cat.m).select(F.col("id").cast("int").alias("list_id"))
    full = grid.crossJoin(F.broadcast(lists)).join(steps, ["list_id", "row"], "left")
    held = F.last("e", ignorenulls=True).over(Window.partitionBy("list_id").orderBy("row").rowsBetween(Window.unboundedPreceding, 0))
    full = full.withColumn("e", held)
    cells = F.sort_array(F.collect_list(F.struct("list_id", F.col("e.pos").alias("pos"), F.col("e.score").alias("score"))))
    return full.groupBy("row").agg(cells.alias("c")).select("row", F.col("c.pos").alias("ends"), F.col("c.score").alias("scores"))


def lambda_curve(cat: ListCatalog, q: TopKQuery) -> DataFrame:
    return prefix_ends(cat).select("row", q.score.column(F.col("scores")).alias("threshold"))


def _stop(cat: ListCatalog, q: TopKQuery, curve: DataFrame) -> DataFrame:
    """stop_row. The least row whose threshold an item reaches is found by sorting thresholds
    and overall scores together and carrying the row along."""
    scored = cat.vectors.select("item", "first", q.score.column(F.col("scores")).alias("v"))
    rank = 1 if q.ties == "strict" else 0
    both = curve.select(F.col("threshold").alias("v"), F.lit(rank).alias("side"), "row", F.lit(None).cast("bigint").alias("item"), F.lit(None).cast("bigint").alias("first"))
    both = both.unionByName(scored.select("v", F.lit(1 - rank).alias("side"), F.lit(None).cast("bigint").alias("row"), F.col("item").cast("bigint").alias("item"), "first"))
    # Ascending values; among equal ones thresholds come before items if they count as reached.
    low = F.min("row").over(Window.orderBy("v", "side").rowsBetween(Window.unboundedPreceding, 0))
    at = both.withColumn("reach", low).where("item is not null").select(F.greatest("first", F.coalesce("reach", F.lit(cat.n))).alias("pass"))
    return at.orderBy("pass").limit(q.k).agg(F.max("pass").alias("stop_row"))


def ta_stop(cat: ListCatalog, q: TopKQuery) -> DataFrame:
    return _stop(cat, q, delta_curve(cat, q))


def prefix_scan_stop(cat: ListCatalog, q: TopKQuery) -> DataFrame:
    return _stop(cat, q, lambda_curve(cat, q))


def fa_stop(cat: ListCatalog, q: TopKQuery) -> DataFrame:
    return cat.vectors.orderBy("last").limit(q.k).agg(F.max("last").alias("stop_row"))


def counters(cat: ListCatalog, stop: DataFrame, method: str) -> DataFrame:
    """method, stop_row, a_s, a_r, items_seen, repeats of a stop row."""
    m = cat.m
    seen = cat.vectors.select("first").crossJoin(F.broadcast(stop)).where("first <= stop_row").agg(F.count("*").alias("items_seen"))
    at = stop.crossJoin(seen)
    a_s = F.lit(m) * F.col("stop_row")
    a_r = {"fa": F.lit(m) * F.col("items_seen") - a_s, "ta_memo": F.lit(m - 1) * F.col("items_seen")}.get(method, F.lit(m - 1) * a_s)
    return at.select(F.lit(method).alias("method"), "stop_row", a_s.alias("a_s"), a_r.alias("a_r"), "items_seen", (a_s + a_r - F.lit(m) * F.col("items_seen")).alias("repeats"))


def first_complete_round(trace: list[tuple]) -> int:
    """First round of a trace whose answer is the final one."""
    return next(t[0] for t in trace if t[4] == trace[-1][4])
