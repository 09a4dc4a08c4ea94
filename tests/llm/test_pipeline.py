"""The pipeline's stages on the smallest table and on an empty one."""
from collections import Counter

from pyspark.sql import functions as F

import corpus_pipeline
from ranklists.llm import common, neardup


def test_stages(spark, sf):
    docs = common.documents(spark, sf)
    start = docs.columns
    for name, stage in corpus_pipeline.STAGES:
        out = common.settle(stage(spark, docs, sf))
        if name == "sequence_packing":
            assert out.select("doc_id").distinct().count() == docs.count()
            break
        assert out.columns == start
        if name in ("secret_scan", "source_mixing"):
            assert Counter(r.doc_id for r in out.collect()) == Counter(r.doc_id for r in docs.collect())
        if name == "near_duplicates":
            assert neardup.near_duplicates(out).where("not kept").isEmpty()
        docs = out


def test_near_duplicates_leave_broadcasts_to_counts(spark, sf, monkeypatch):
    """Beyond the counted bound no join goes by the size of a compressed file: 32 salts of a
    small file were gathered on the driver."""
    docs = common.settle(common.documents(spark, sf).union(common.documents(spark, sf).withColumn("doc_id", F.col("doc_id") + 10**6)))
    stage = dict(corpus_pipeline.STAGES)["near_duplicates"]
    want = sorted(r.doc_id for r in stage(spark, docs, sf).collect())
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    small = common.settle(docs.groupBy("source").count())
    monkeypatch.setattr(common, "BROADCAST_ROWS", -1)
    rows = common.attach(docs, small, ["source"])
    assert "Broadcast" not in plan(rows) and rows.count() == docs.count() and rows.where("count is null").isEmpty()
    settle, written = common.settle, []
    monkeypatch.setattr(common, "settle", lambda df, *a: written.append(plan(df)) or settle(df, *a))
    out = stage(spark, docs, sf)
    assert "Broadcast" not in plan(out) and sorted(r.doc_id for r in out.collect()) == want
    salted = [line for p in written for line in p.splitlines() if "Join" in line and "_salt" in line]
    assert salted and not any("BroadcastHashJoin" in line for line in salted)


def test_empty_table(spark, sf):
    docs = common.documents(spark, sf).limit(0)
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, sf)
        assert docs.count() == 0


def test_further_columns_nulls_and_repeats(spark, sf):
    """Columns that operators use themselves, null rows and repeated rows pass through."""
    names = ["p", "kept", "blob", "found", "pool", "host", "slot", "posterior", "component_id"]
    docs = common.documents(spark, sf).limit(60)
    docs = docs.union(docs.limit(3)).unionByName(spark.createDataFrame([(None, None, None, None, None)], docs.schema))
    docs = docs.withColumns({n: F.lit("x") for n in names})
    for name, stage in corpus_pipeline.STAGES:
        out = common.settle(stage(spark, docs, sf))
        if name != "sequence_packing":
            assert out.columns == docs.columns and out.where("p <> 'x' or kept <> 'x'").isEmpty()
            docs = out
        else:
            assert out.count() >= docs.count()


def test_weights_reach_the_sequences(spark, sf, monkeypatch):
    """The source with nearly all weight comes first, whichever it is, and nothing is lost."""
    docs = common.documents(spark, sf).where("source is not null and doc_id is not null").dropDuplicates(["doc_id"])
    docs = common.settle(docs.withColumn("source", F.when(F.col("doc_id") % 2 == 0, "a").otherwise("b")))
    of = {r.doc_id: r.source for r in docs.select("doc_id", "source").collect()}
    stages, seen = dict(corpus_pipeline.STAGES), []
    for first, weights in (("a", {"a": 1000.0, "b": 1.0}), ("b", {"a": 1.0, "b": 1000.0})):
        monkeypatch.setattr(corpus_pipeline, "WEIGHTS", weights)
        rows = stages["sequence_packing"](spark, common.settle(stages["source_mixing"](spark, docs, sf)).repartition(3), sf).collect()
        half = sorted(r.sequence_id for r in rows)[len(rows) // 2]
        near, far = ([of[r.doc_id] == first for r in rows if (r.sequence_id < half) == early] for early in (True, False))
        assert sum(near) / len(near) > 0.7 and sum(far) / len(far) < 0.4
        assert {r.sequence_id for r in rows} == set(range(1 + max(r.sequence_id for r in rows)))
        filled = {}
        for r in sorted(rows, key=lambda r: (r.sequence_id, r.offset)):
            assert r.offset == filled.get(r.sequence_id, 0)
            filled[r.sequence_id] = r.offset + r.length
        assert max(filled.values()) <= 1024
        seen.append(sorted((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in rows))
    assert seen[0] == seen[1]
