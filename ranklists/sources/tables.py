"""Reading and writing: tables, list catalogues, other file formats, bucketed tables."""
from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ranklists.model import ListCatalog

LISTS = "list_id int, pos bigint, item bigint, score bigint"


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def depth_block(first: str = "first", base: int = 1024) -> F.Column:
    """Blocks of doubling size: fine at the top, where queries stop, and few below."""
    return F.when(F.col(first) <= base, F.lit(0)).otherwise(F.ceil(F.log2(F.col(first) / F.lit(float(base))) - 1e-12)).cast("int")


def depth_of(first: int, base: int = 1024) -> int:
    """The block of a row number, as depth_block has it."""
    return 0 if first <= base else ((first - 1) // base).bit_length()


def write_vectors(cat: ListCatalog, path: str) -> None:
    """Item vectors partitioned by depth block and sorted by first position inside, so that a
    filter on ``first`` prunes partitions, then row groups."""
    at = cat.vectors.withColumn("depth_block", depth_block())
    at.repartition("depth_block", F.pmod(F.xxhash64("item"), F.lit(64))).sortWithinPartitions("depth_block", "first").write.mode("overwrite").partitionBy("depth_block").parquet(path)


def read_vectors(spark: SparkSession, path: str, m: int, n: int, name: str = "") -> ListCatalog:
    return ListCatalog(spark.read.parquet(path), m, n, name)


def write_lists(cat: ListCatalog, path: str, block: int = 4096) -> None:
    """Rank-ordered lists partitioned by list and block of positions."""
    at = cat.lists().withColumn("depth_block", F.floor((F.col("pos") - 1) / block))
    at.repartitionByRange("list_id", "pos").sortWithinPartitions("list_id", "pos").write.mode("overwrite").partitionBy("list_id", "depth_block").parquet(path)


def save_bucketed(cat: ListCatalog, table: str, buckets: int = 8) -> None:
    """Vectors bucketed by item: lookups by item join without a shuffle of this side."""
    cat.vectors.write.mode("overwrite").bucketBy(buckets, "item").sortBy("item").saveAsTable(table)


def write_as(df: DataFrame, path: str, kind: str) -> None:
    df.write.mode("overwrite").format(kind).save(path)


def read_as(spark: SparkSession, path: str, kind: str, schema: str) -> DataFrame:
    """csv, json, orc, parquet, text with a declared schema; nothing is inferred."""
    return spark.read.schema(schema).format(kind).load(path)
