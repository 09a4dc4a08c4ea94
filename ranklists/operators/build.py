"""From tables to ranked lists and item vectors."""
from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ranklists.model import ListCatalog

#: Up to this many items a list is ranked by one window task; beyond, by ranges.
WINDOW_ITEMS = 2_000_000


def shared_folder(df: DataFrame) -> str:
    """spark.checkpoint.dir of the session; a temporary folder only where none is set and all runs
    on one machine (a cluster without a shared folder is refused)."""
    spark = df.sparkSession
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="ranklists-"))
        folder = spark.sparkContext.getCheckpointDir()
    return folder.rstrip("/")


def settle(df: DataFrame) -> DataFrame:
    """Writes to the shared folder and reads back: cuts lineage, survives lost executors."""
    path = f"{shared_folder(df)}/{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def build_lists(df: DataFrame, item: str, scores: dict[str, Column], fill: float | None = 0) -> DataFrame:
    """Long form list_id (from 1, in the dict's order), item, score; missing scores are filled."""
    wide = df.select(F.col(item).alias("item"), *[(F.coalesce(c, F.lit(fill)) if fill is not None else c).alias(n) for n, c in scores.items()])
    pairs = F.array(*[F.struct(F.lit(i + 1).alias("list_id"), F.col(n).alias("score")) for i, n in enumerate(scores)])
    return wide.select("item", F.explode(pairs).alias("c")).select("c.list_id", "item", "c.score")


def rank_window(lists: DataFrame) -> DataFrame:
    order = Window.partitionBy("list_id").orderBy(F.desc("score"), "item")
    return lists.withColumn("pos", F.row_number().over(order).cast("bigint"))


def rank_ranges(lists: DataFrame, partitions: int | None = None) -> DataFrame:
    """Positions without a task per list: rows are range-partitioned by (list, score, item) and
    sorted; each knows its number within its partition, and partitions' first numbers come
    from their counts. One shuffle of the rows; counts are one row a partition and list."""
    key = ["list_id", F.desc("score"), F.asc("item")]
    dealt = lists.repartitionByRange(partitions, *key) if partitions else lists.repartitionByRange(*key)
    mark = F.monotonically_increasing_id()
    at = settle(dealt.sortWithinPartitions(*key).select("list_id", "item", "score", F.shiftright(mark, 33).alias("part"), mark.alias("mark")))
    sizes = at.groupBy("list_id", "part").agg(F.count("*").alias("rows"), F.min("mark").alias("low"))
    before = F.sum("rows").over(Window.partitionBy("list_id").orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    starts = sizes.select("list_id", "part", "low", F.coalesce(before, F.lit(0)).alias("start"))
    return at.join(starts, ["list_id", "part"]).select("list_id", "item", "score", (F.col("start") + F.col("mark") - F.col("low") + 1).alias("pos"))


def rank_lists(lists: DataFrame, n: int) -> DataFrame:
    return rank_window(lists) if n <= WINDOW_ITEMS else rank_ranges(lists)


def build_vectors(ranked: DataFrame) -> DataFrame:
    """item, scores, positions (by list), first, last: one shuffle by item."""
    cells = F.sort_array(F.collect_list(F.struct("list_id", "score", "pos")))  # m cells an item
    at = ranked.groupBy("item").agg(cells.alias("c"))
    at = at.select("item", F.col("c.score").alias("scores"), F.col("c.pos").alias("positions"))
    return at.withColumns({"first": F.array_min("positions"), "last": F.array_max("positions")})


def build_catalog(lists: DataFrame, m: int, name: str = "", cached: bool = True) -> ListCatalog:
    """Ranks the lists and builds vectors; n is counted once, and the frame is kept in memory
    and on disk for the methods that read it again. The lists are kept only until then, so
    that what lies below them is read and summed up once."""
    held = cached and not lists.storageLevel.useMemory
    lists = lists.persist() if held else lists
    n = lists.where("list_id = 1").count()
    vectors = build_vectors(rank_lists(lists, n))
    if cached:
        vectors = vectors.persist()
    if held:
        vectors.count()
        lists.unpersist()
    return ListCatalog(vectors, m, n, name)


def validate(cat: ListCatalog) -> DataFrame:
    """One row of violations (all zero for a database of sorted lists): items not once in
    every list, null scores, gaps in positions, scores that rise."""
    lists = cat.lists()
    per_item = lists.groupBy("item").agg(F.count("*").alias("c"), F.count_distinct("list_id").alias("d"))
    missing = per_item.agg(F.count_if((F.col("c") != cat.m) | (F.col("d") != cat.m)).alias("items_not_once"))
    per_list = lists.groupBy("list_id").agg(F.count("*").alias("c"), F.max("pos").alias("hi"), F.min("pos").alias("lo"), F.count_distinct("pos").alias("d"), F.count_if(F.col("score").isNull()).alias("nulls"))
    gaps = per_list.agg(F.count_if((F.col("c") != cat.n) | (F.col("hi") != cat.n) | (F.col("lo") != 1) | (F.col("d") != cat.n)).alias("lists_with_gaps"), F.coalesce(F.sum("nulls"), F.lit(0)).alias("null_scores"))
    after = lists.select("list_id", (F.col("pos") + 1).alias("pos"), F.col("score").alias("before"))
    rising = lists.join(after, ["list_id", "pos"]).agg(F.count_if(F.col("score") > F.col("before")).alias("rises"))
    return missing.crossJoin(gaps).crossJoin(rising)
