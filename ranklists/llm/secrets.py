"""Operator 9: secret scans with an incremental blob ledger. Every text is content-addressed;
only blobs that the ledger does not hold at this rule version are scanned, once each, and
findings are joined back to every path. DataFrame functions only.

Defined results: a null text is the empty blob; repeated rows and rows with null columns each
give one row; a very long text is one blob, scanned in one task in time near linear in its
length and matches; other columns are ignored, whatever their names; an empty table gives an
empty result."""
from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ranklists.llm import common, spans

BASE = ["assign", "access", "hex"]
ADDED = ["pem", "jwt"]
# The contract's patterns. Runs below 24 hexadecimal or 20 access characters fail
# the contract's length and can't hold a longer match, so the pattern asks for them at once.
PATTERNS = {
    "assign": (r"(?i:password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?[A-Za-z0-9+/_.=-]+", None),
    "access": (r"AKIA[A-Z0-9]{16,}", "AKIA"),
    "hex": (r"[0-9a-f]{24,}", None),
    "pem": (r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----", "PRIVATE KEY-----"),
    "jwt": (r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}", "eyJ"),
}
VALUE = r"^[A-Za-z_]+[\"']?\x20*[:=]\x20*[\"']?"
TESTS = {"assign": lambda m: F.length(F.regexp_replace(m, VALUE, "")) >= 6}
RULE_VERSION = 1
LEDGER = f"blob string, rule_version int, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, found {spans.SPAN.replace('m:string,', '')}"


def blob_of(text: Column) -> Column:
    return F.sha2(F.coalesce(text, F.lit("")), 256)


def _scan(blobs: DataFrame, rule_version: int) -> DataFrame:
    rows = spans.keep(spans.add_spans(blobs, "_text", PATTERNS), TESTS)

    def listed(kinds: list[str]) -> Column:
        return F.transform(spans.by_start(kinds), lambda x: F.struct(x["kind"].alias("kind"), x["s"].alias("s"), x["e"].alias("e")))

    return rows.select(
        "blob", F.lit(rule_version).alias("rule_version"), *[F.size(f"_spans_{k}").cast("long").alias(f"n_{k}") for k in BASE],
        F.sha2(spans.joined(listed(BASE)), 256).alias("base_sha256"), spans.joined(listed(BASE + ADDED)).alias("spans"), listed(BASE + ADDED).alias("found"))


def extend_ledger(versions: DataFrame, ledger: DataFrame | None = None, text: str = "text", rule_version: int = RULE_VERSION) -> DataFrame:
    """Ledger rows (LEDGER) of the blobs among all versions that are not in the ledger at
    this rule version; each such blob is scanned once. A blob's copies meet only after each
    task has kept one of them, so thousands of copies do not gather."""
    blobs = versions.select(blob_of(F.col(text)).alias("blob"), F.coalesce(F.col(text), F.lit("")).alias("_text"))
    if ledger is not None:
        blobs = blobs.join(ledger.where(F.col("rule_version") == rule_version).select("blob").distinct(), "blob", "left_anti")
    first = F.row_number().over(Window.partitionBy("blob").orderBy("blob"))
    return _scan(blobs.withColumn("_first", first).where("_first = 1").drop("_first"), rule_version)


def update_ledger(versions: DataFrame, path: str, text: str = "text", rule_version: int = RULE_VERSION) -> tuple[DataFrame, int]:
    """The stored ledger, extended by the versions that it lacks at this rule version, and how
    many blobs were scanned for it. New rows are written apart first, so a run that fails half
    way leaves the ledger as it was; ``path`` is in a folder that all executors share."""
    spark = versions.sparkSession
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    old = spark.read.schema(LEDGER).parquet(path) if where.getFileSystem(spark._jsc.hadoopConfiguration()).exists(where) else None
    fresh = common.settle(extend_ledger(versions, old, text, rule_version))
    scanned = fresh.count()
    if scanned or old is None:
        fresh.write.mode("append").parquet(path)
    common.discard(fresh)
    return spark.read.schema(LEDGER).parquet(path), scanned


def findings(rows: DataFrame, ledger: DataFrame, text: str = "text") -> DataFrame:
    """All columns of the rows and the findings of their blob, by content address."""
    own = ledger.withColumnRenamed("blob", "_blob")
    return rows.withColumn("blob", blob_of(F.col(text))).join(own, F.col("blob") == F.col("_blob"), "left").drop("_blob")


def op9_secret_ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Findings of every document, from a stored ledger that is new (a second run over the same
    path would scan what has come since). As a written table its join with the documents may
    be split where thousands of copies share a blob."""
    docs = common.documents(spark, sf_dir)
    ledger, _ = update_ledger(docs, common.settled_path(spark))
    ledger = ledger.where(F.col("rule_version") == RULE_VERSION).drop("found")
    named = docs.select("doc_id", blob_of(F.col("text")).alias("blob"))
    own = ledger.withColumnRenamed("blob", "_blob")
    joined = named.join(own, F.col("blob") == F.col("_blob"), "left")
    return joined.select("doc_id", *[f"n_{k}" for k in BASE], "base_sha256", "spans", "blob", "rule_version")


def redacted(docs: DataFrame) -> DataFrame:
    """The rows with every found secret replaced by its kind; n_chars follows the text."""
    ledger = common.settle(extend_ledger(docs).where(F.size("found") > 0).select("blob", "found"))
    rows = findings(docs, ledger)
    text = F.when(F.col("found").isNotNull(), spans.redact(F.col("text"), F.col("found"))).otherwise(F.col("text"))
    length = F.when(F.col("found").isNotNull(), F.length("_new").cast("long")).otherwise(F.col("n_chars"))
    return rows.withColumn("_new", text).withColumn("n_chars", length).withColumn("text", F.col("_new")).select(*docs.columns)
