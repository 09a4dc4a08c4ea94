"""Shared pieces: reading, settling a frame in the shared folder, distributed ranks and
joins whose broadcast side is checked first."""
from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: White space of the word contracts: space and the bytes 9 to 13.
SPACE = r"[\x20\x09-\x0D]+"
DOCUMENT_COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
#: A side with at most this many rows may be broadcast (checked by a count first).
BROADCAST_ROWS = 100_000


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir as the session has
    it. Only where none is set and everything runs on one machine (local master, tests) a
    temporary folder is made and set; a cluster without a shared folder is refused."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        folder = tempfile.mkdtemp(prefix="shared-")
        spark.sparkContext.setCheckpointDir(folder)
        folder = spark.sparkContext.getCheckpointDir()
    return folder


def settled_path(spark: SparkSession) -> str:
    return f"{shared_folder(spark).rstrip('/')}/settled-{uuid.uuid4().hex}"


def settle(df: DataFrame, batch: int | None = None, codec: str | None = None) -> DataFrame:
    """Writes the frame as Parquet to the shared folder and reads it back: lineage is cut,
    lost executors cost nothing, and later readers prune columns. ``batch`` bounds the rows
    of an Arrow batch during the write, where rows may be long; ``codec`` names a compression
    other than the session's."""
    spark = df.sparkSession
    path = settled_path(spark)
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    try:
        if batch:
            spark.conf.set(name, str(batch))
        df.write.parquet(path, compression=codec)
    finally:
        spark.conf.set(name, before)
    out = spark.read.schema(df.schema).parquet(path)
    out.settled = path
    return out


def discard(*frames: DataFrame) -> None:
    """Deletes the folders of settled frames that nothing reads any more."""
    for df in frames:
        spark = df.sparkSession
        path = spark._jvm.org.apache.hadoop.fs.Path(df.settled)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def carried(df: DataFrame, carry: tuple[str, ...], taken: tuple[str, ...]) -> tuple[DataFrame, dict[str, str]]:
    """The frame with its carried columns under neutral names, and the names they get back in
    a result that adds the columns ``taken``: a carried column of such a name ends in _in."""
    back = {f"_carry{i}": c if c not in taken else f"{c}_in" for i, c in enumerate(carry)}
    return df.withColumns({n: F.col(f"`{c}`") for n, c in zip(back, carry, strict=True)}), back


def words(text: Column) -> Column:
    """Maximal runs without white space, in order; null text gives none."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), SPACE), lambda w: w != "")


def with_rank(df: DataFrame, key: list[str], order: list[Column], spread: Column,
              name: str = "rank_in_key", rows_per_cell: int | None = None) -> DataFrame:
    """0-based position of each row among the rows with its key, without one task per key.

    Rows are ordered by ``spread`` (a hash of the row, read as unsigned), then by ``order``. Equal
    ranges of hashes are cells; each is numbered on its own and starts where those before it
    end, so ranks don't depend on the number of cells. A key with a third
    of all rows is cut into as many cells as its rows need: at most 50,000 rows each, fewer
    where that leaves shuffle partitions without work."""
    n = df.count()
    if rows_per_cell is None:
        tasks = 4 * int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        rows_per_cell = min(50_000, max(50, n // tasks))
    cells = max(1, -(-n // rows_per_cell))
    at = df.withColumn("_u", F.shiftrightunsigned(spread, 11))
    at = at.withColumn("_cell", F.floor(F.col("_u").cast("double") / float(2**53) * cells).cast("long"))
    sizes = at.groupBy(*key, "_cell").agg(F.count("*").alias("_n"))
    before = F.sum("_n").over(Window.partitionBy(*key).orderBy("_cell").rowsBetween(Window.unboundedPreceding, -1))
    starts = sizes.select(*key, "_cell", F.coalesce(before, F.lit(0)).alias("_start"))
    own = F.row_number().over(Window.partitionBy(*key, "_cell").orderBy("_u", *order))
    numbered = at.withColumn("_own", own)
    starts = starts.select(*[F.col(k).alias(f"_k{i}") for i, k in enumerate(key)], F.col("_cell").alias("_c"), "_start")
    on = F.col("_cell") == F.col("_c")
    for i, k in enumerate(key):
        on = on & F.col(k).eqNullSafe(F.col(f"_k{i}"))
    joined = numbered.join(starts, on)
    return joined.withColumn(name, (F.col("_start") + F.col("_own") - 1).cast("long")).drop(
        "_u", "_cell", "_own", "_start", "_c", *[f"_k{i}" for i in range(len(key))])


def with_order(df: DataFrame, order: list[Column], name: str) -> DataFrame:
    """0-based position of each row in the order of all, without one task for all: ranges are
    numbered each on its own, after the rows of those before. ``df`` is read twice."""
    dealt = settle(df.repartitionByRange(*order).withColumn("_part", F.spark_partition_id()))
    starts, at = [], 0
    for r in sorted(dealt.groupBy("_part").count().collect()):  # one row a partition
        starts.append((r[0], at))
        at += r[1]
    side = F.broadcast(df.sparkSession.createDataFrame(starts, "_of int, _start long"))
    own = F.row_number().over(Window.partitionBy("_part").orderBy(*order))
    numbered = dealt.withColumn("_own", own).join(side, F.col("_part") == F.col("_of"))
    return numbered.withColumn(name, F.col("_start") + F.col("_own") - 1).drop("_part", "_of", "_start", "_own")


def along(position: Column) -> Column:
    """A spread for with_rank by which ranks follow a position from 0 to below 1."""
    return F.shiftleft(F.floor(position * float(2**53)).cast("long"), 11)


def side(df: DataFrame) -> DataFrame:
    """The second side of a join, of narrow rows: broadcast up to BROADCAST_ROWS rows (counted), for
    a merge join beyond. Left to itself, Spark goes by the size of compressed files, before
    any explode, and may gather millions of rows on the driver."""
    return F.broadcast(df) if df.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else df.hint("merge")


def attach(df: DataFrame, small: DataFrame, key: list[str], salts: int = 32) -> DataFrame:
    """Left join of per-key values to rows, null-safe on the key. ``small`` has one row per
    key. Up to BROADCAST_ROWS rows (counted) it is broadcast; beyond, both sides are salted
    so that a hot key is spread over ``salts`` tasks, and merged."""
    small = small.select(*[F.col(k).alias(f"_j_{k}") for k in key], *[c for c in small.columns if c not in key])
    if small.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:
        on, side, left = None, F.broadcast(small), df
    else:
        left = df.withColumn("_salt", F.pmod(F.monotonically_increasing_id(), F.lit(salts)).cast("int"))
        side = small.withColumn("_salt_s", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))).hint("merge")
        on = F.col("_salt") == F.col("_salt_s")
    for k in key:
        c = df[k] if on is None else F.col(k)
        one = c.eqNullSafe(F.col(f"_j_{k}"))
        on = one if on is None else on & one
    return left.join(side, on, "left").drop("_salt", "_salt_s", *[f"_j_{k}" for k in key])
