"""Streams of events: windowed user scores, late rows, sessions, joins, stateful list owners and
top-k of each micro-batch. Sources are files; queries run what is there and stop."""
from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout
from pyspark.sql.types import IntegerType, StructField, StructType

from ranklists.functions.scoring import Score
from ranklists.model import TopKQuery
from ranklists.operators.build import build_catalog, build_lists, shared_folder
from ranklists.operators.methods import prefix_scan
from ranklists.operators.seen import SeenRuns

SCHEMA = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.readStream.schema(SCHEMA).option("pathGlobFilter", "events.parquet").parquet(sf_dir)


def drained(df: DataFrame, mode: str) -> DataFrame:
    """Runs a stream over all that its source holds, with its checkpoint and its output as
    Parquet in the shared folder, and returns what it put out: in append mode every batch, in
    complete and update mode the last result of each batch, of which the last batch counts."""
    folder = f"{shared_folder(df)}/stream-{uuid.uuid4().hex}"

    def put(rows: DataFrame, batch: int) -> None:
        rows.withColumn("_batch", F.lit(batch)).write.mode("overwrite").parquet(f"{folder}/out/batch={batch}")

    query = df.writeStream.foreachBatch(put).outputMode(mode).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    rows = df.sparkSession.read.schema(StructType([*df.schema.fields, StructField("_batch", IntegerType())])).parquet(f"{folder}/out/*")
    if mode == "complete":
        rows = rows.where(F.col("_batch") == rows.agg(F.max("_batch")).first()[0])
    return rows.drop("_batch")


def _stamp(c: Column) -> Column:
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss")


def by_window(spark: SparkSession, sf_dir: str, size: str, slide: str | None = None) -> DataFrame:
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    agg = events(spark, sf_dir).withWatermark("ts", "1 day").groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("bigint")).alias("cents"))
    return drained(agg, "complete").select(_stamp(F.col("w.start")).alias("start"), "event_type", "n", "cents")


def by_session(spark: SparkSession, sf_dir: str, gap: str) -> DataFrame:
    agg = events(spark, sf_dir).withWatermark("ts", "1 day").groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return drained(agg, "complete").select(_stamp(F.col("w.start")).alias("start"), "user_id", "n")


def late_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Append mode: windows come out once the watermark has passed them."""
    agg = events(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n"))
    return drained(agg, "append").select(_stamp(F.col("w.start")).alias("start"), "n")


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows once by event, joined with the static customers."""
    static = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    once = events(spark, sf_dir).withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["event_id"])
    agg = once.join(static, "user_id").groupBy("c_mktsegment").agg(F.count("*").alias("n"))
    return drained(agg, "complete")


def paired(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stream-stream interval join: a purchase within an hour after a view by the same user."""
    views = events(spark, sf_dir).where("event_type = 'view'").select(F.col("user_id").alias("u"), F.col("ts").alias("t0"), F.col("event_id").alias("view_id")).withWatermark("t0", "1 day")
    buys = events(spark, sf_dir).where("event_type = 'purchase'").select("user_id", F.col("ts").alias("t1"), F.col("event_id").alias("buy_id")).withWatermark("t1", "1 day")
    joined = views.join(buys, F.expr("u = user_id AND t1 >= t0 AND t1 <= t0 + interval 1 hour"))
    return drained(joined.select("view_id", "buy_id"), "append")


def owners(spark: SparkSession, sf_dir: str, lists: int = 4) -> DataFrame:
    """Each list's owner keeps its seen positions as runs in its state and puts out its prefix end."""
    def step(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:  # noqa: ANN001
        runs, end = SeenRuns(), 0
        if state.exists:
            starts, ends = state.get
            runs.starts, runs.ends = list(starts), list(ends)
        for rows in frames:
            for p in rows.pos:
                end = runs.add(int(p))
        state.update((runs.starts, runs.ends))
        yield pd.DataFrame({"list_id": [int(key[0])], "prefix_end": [end]})

    rows = events(spark, sf_dir).select(F.pmod("event_id", F.lit(lists)).cast("int").alias("list_id"), (F.floor(F.col("event_id") / lists) + 1).alias("pos"))
    out = rows.groupBy("list_id").applyInPandasWithState(step, "list_id int, prefix_end bigint", "starts array<bigint>, ends array<bigint>", "update", GroupStateTimeout.NoTimeout)
    return drained(out, "update").groupBy("list_id").agg(F.max("prefix_end").alias("prefix_end"))


def topk_batches(spark: SparkSession, sf_dir: str, types: list[str], k: int) -> DataFrame:
    """The k best users of the rows so far, after every micro-batch, by prefix-scan; the last
    batch's answer is returned."""
    answers: list[DataFrame] = []
    totals = events(spark, sf_dir).groupBy("user_id").agg(*[F.sum(F.when(F.col("event_type") == t, F.round(F.col("value") * 100).cast("bigint")).otherwise(0)).cast("bigint").alias(t) for t in types])

    def each(batch: DataFrame, _: int) -> None:
        lists = build_lists(batch, "user_id", {t: F.col(t) for t in types})
        cat = build_catalog(lists, len(types))
        rows = prefix_scan(cat, TopKQuery(k, Score.sum(), "strict")).answer.collect()  # k rows
        answers[:] = [spark.createDataFrame(rows, "rank int, item bigint, overall bigint")]
        cat.vectors.unpersist()

    query = totals.writeStream.outputMode("complete").foreachBatch(each).trigger(availableNow=True).start()
    query.awaitTermination()
    return answers[0]
