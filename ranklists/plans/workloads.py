"""Workloads on the given tables: each makes a wide frame (item and one whole-number score a
list) and the SQL that makes the same rows."""
from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ranklists.model import ListCatalog
from ranklists.operators.build import build_catalog, build_lists
from ranklists.sources.tables import read_table

YEARS = list(range(1995, 2002))
TYPES = ["click", "error", "purchase", "signup", "view"]
SEGMENTS = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]
ROLES = ["assistant", "system", "user"]
DOMAINS = ["com", "net", "org"]


@dataclass(frozen=True)
class Workload:
    name: str
    m: int
    #: (spark, sf_dir) -> wide frame: item, s1 ... sm
    frame: Callable[[SparkSession, str], DataFrame]
    #: the same rows
    sql: str


def _cents(c: str) -> Column:
    return F.round(F.col(c) * 100).cast("bigint")


def _spread(rows: DataFrame, item: str, flags: list[Column], value: Column) -> DataFrame:
    """One row an item: for each flag the sum of the value where it holds."""
    return rows.groupBy(F.col(item).alias("item")).agg(*[F.sum(F.when(f, value).otherwise(0)).cast("bigint").alias(f"s{i + 1}") for i, f in enumerate(flags)])


def _spread_sql(item: str, flags: list[str], value: str, source: str) -> str:
    cols = ", ".join(f"CAST(sum(CASE WHEN {f} THEN {value} ELSE 0 END) AS BIGINT) AS s{i + 1}" for i, f in enumerate(flags))
    return f"SELECT {item} AS item, {cols} FROM {source} GROUP BY {item}"


def _filled(parts: DataFrame, rows: DataFrame, m: int) -> DataFrame:
    """Every part once; lists in which it has no row get 0."""
    return parts.select(F.col("p_partkey").alias("item")).join(rows, "item", "left").select("item", *[F.coalesce(f"s{i + 1}", F.lit(0)).cast("bigint").alias(f"s{i + 1}") for i in range(m)])


def _filled_sql(inner: str, m: int) -> str:
    cols = ", ".join(f"CAST(coalesce(s{i + 1}, 0) AS BIGINT) AS s{i + 1}" for i in range(m))
    return f"SELECT p_partkey AS item, {cols} FROM part LEFT JOIN ({inner}) x ON p_partkey = x.item"


CENTS = "CAST(round(l_extendedprice * 100) AS BIGINT)"


def _w1(spark: SparkSession, d: str) -> DataFrame:
    rows = read_table(spark, d, "lineitem").select("l_partkey", F.year("l_shipdate").alias("y"), "l_extendedprice")
    return _filled(read_table(spark, d, "part"), _spread(rows, "l_partkey", [F.col("y") == y for y in YEARS], _cents("l_extendedprice")), len(YEARS))


W1_SQL = _filled_sql(_spread_sql("l_partkey", [f"year(l_shipdate) = {y}" for y in YEARS], CENTS, "lineitem"), len(YEARS))


def w1q(m: int) -> Workload:
    """Parts by revenue in each of the first m quarters."""
    def frame(spark: SparkSession, d: str) -> DataFrame:
        q = (F.year("l_shipdate") - YEARS[0]) * 4 + F.quarter("l_shipdate") - 1
        rows = read_table(spark, d, "lineitem").select("l_partkey", q.alias("q"), "l_extendedprice").where(F.col("q") < m)
        return _filled(read_table(spark, d, "part"), _spread(rows, "l_partkey", [F.col("q") == i for i in range(m)], _cents("l_extendedprice")), m)

    flags = [f"(year(l_shipdate) - {YEARS[0]}) * 4 + quarter(l_shipdate) - 1 = {i}" for i in range(m)]
    return Workload(f"w1q{m}", m, frame, _filled_sql(_spread_sql("l_partkey", flags, CENTS, "lineitem"), m))


def _w2(spark: SparkSession, d: str) -> DataFrame:
    rows = read_table(spark, d, "lineitem").groupBy("l_partkey").agg(
        F.sum("l_quantity").alias("v1"), F.sum(_cents("l_extendedprice")).alias("v2"), F.count("*").alias("v3"), F.count_distinct("l_orderkey").alias("v4"),
        F.count_distinct("l_suppkey").alias("v5"), F.max(_cents("l_extendedprice")).alias("v6"))
    part = read_table(spark, d, "part").select("p_partkey", _cents("p_retailprice").alias("v7"), F.col("p_size").alias("v8"))
    wide = part.join(rows, part["p_partkey"] == rows["l_partkey"], "left").select(F.col("p_partkey").alias("item"), *[F.coalesce(f"v{i}", F.lit(0)).cast("double").alias(f"v{i}") for i in range(1, 9)])
    top = wide.agg(*[F.max(f"v{i}").alias(f"t{i}") for i in range(1, 9)])
    return wide.crossJoin(F.broadcast(top)).select("item", *[F.floor(1e6 * F.col(f"v{i}") / F.col(f"t{i}")).cast("bigint").alias(f"s{i}") for i in range(1, 9)])


W2_SQL = (
    "SELECT item, " + ", ".join(f"CAST(floor(1e6 * v{i} / max(v{i}) OVER ()) AS BIGINT) AS s{i}" for i in range(1, 9))
    + " FROM (SELECT p_partkey AS item, " + ", ".join(f"CAST(coalesce({v}, 0) AS DOUBLE) AS v{i + 1}" for i, v in enumerate(
        ["a1", "a2", "a3", "a4", "a5", "a6", "round(p_retailprice * 100)", "p_size"]))
    + f" FROM part LEFT JOIN (SELECT l_partkey, sum(l_quantity) AS a1, sum({CENTS}) AS a2, count(*) AS a3, count(DISTINCT l_orderkey) AS a4, count(DISTINCT l_suppkey) AS a5, "
    f"max({CENTS}) AS a6 FROM lineitem GROUP BY l_partkey) x ON p_partkey = l_partkey) y")

W3_WORDS = 6


def _w3(spark: SparkSession, d: str) -> DataFrame:
    def tokens(c: str) -> Column:
        return F.filter(F.split(F.lower(F.col(c)), "[^a-z]+"), lambda w: w != "")

    first = read_table(spark, d, "benchmark").orderBy("item_id").limit(1).select(F.explode(F.array_distinct(tokens("text"))).alias("word"))
    words = [r.word for r in first.where(F.length("word") > 2).orderBy("word").limit(W3_WORDS).collect()]  # W3_WORDS at most
    docs = read_table(spark, d, "documents").select("doc_id", tokens("text").alias("w"))
    size = F.greatest(F.size("w"), F.lit(1))
    return docs.select(F.col("doc_id").alias("item"), *[F.floor(1e6 * F.size(_equal("w", word)) / size).cast("bigint").alias(f"s{i + 1}") for i, word in enumerate(words)])


def _equal(column: str, word: str) -> Column:
    return F.filter(column, lambda x: x == F.lit(word))


_TOK = "[x for x in string_split_regex(lower({c}), '[^a-z]+') if x <> '']"
W3_SQL = (
    "WITH q AS (SELECT word, row_number() OVER (ORDER BY word) AS r FROM (SELECT DISTINCT unnest(" + _TOK.format(c="text") + ") AS word FROM (SELECT text FROM benchmark ORDER BY item_id LIMIT 1) b) u WHERE length(word) > 2), "
    "t AS (SELECT doc_id, unnest(" + _TOK.format(c="text") + ") AS word FROM documents), n AS (SELECT doc_id, greatest(len(" + _TOK.format(c="text") + "), 1) AS size FROM documents), "
    f"c AS (SELECT doc_id, r, count(*) AS tf FROM t JOIN q USING (word) WHERE r <= {W3_WORDS} GROUP BY doc_id, r) "
    "SELECT n.doc_id AS item, " + ", ".join(f"CAST(floor(1e6 * coalesce(max(CASE WHEN r = {i + 1} THEN tf END), 0) / max(size)) AS BIGINT) AS s{i + 1}" for i in range(W3_WORDS))
    + " FROM n LEFT JOIN c USING (doc_id) GROUP BY n.doc_id")


def _w3b(spark: SparkSession, d: str) -> DataFrame:
    docs = read_table(spark, d, "documents").select("doc_id", "n_chars")
    at = read_table(spark, d, "labels").join(docs, "doc_id")
    return at.select(F.col("doc_id").alias("item"), F.col("quality").cast("bigint").alias("s1"), (1 - F.col("toxic")).cast("bigint").alias("s2"), F.least(F.floor(F.col("n_chars") / 1000), F.lit(20)).cast("bigint").alias("s3"))


def _w4(spark: SparkSession, d: str) -> DataFrame:
    return _spread(read_table(spark, d, "events"), "user_id", [F.col("event_type") == t for t in TYPES], _cents("value"))


def _w4d(spark: SparkSession, d: str) -> DataFrame:
    rows = read_table(spark, d, "events").select("user_id", F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date")).alias("day"))
    return _spread(rows, "user_id", [F.col("day") == i for i in range(30)], F.lit(1))


#: Dimensions of the vectors in W5, each a list, and the weights of a weighted query.
DIMENSIONS = 64
WEIGHTS = [1 + i % 4 for i in range(DIMENSIONS)]


def _w5(spark: SparkSession, d: str) -> DataFrame:
    return read_table(spark, d, "embeddings").select(F.col("vec_id").alias("item"), *[F.floor(F.col("embedding")[i].cast("double") * 1e6).cast("bigint").alias(f"s{i + 1}") for i in range(DIMENSIONS)])


def _w6(spark: SparkSession, d: str) -> DataFrame:
    spent = read_table(spark, d, "orders").groupBy("o_custkey").agg(F.sum(_cents("o_totalprice")).alias("spent"), F.count("*").alias("orders"))
    own = read_table(spark, d, "customer").join(spent, F.col("c_custkey") == F.col("o_custkey"), "left")
    return own.select(F.col("c_custkey").alias("item"), _cents("c_acctbal").alias("s1"), F.coalesce("spent", F.lit(0)).cast("bigint").alias("s2"), (F.coalesce("orders", F.lit(0)) * 100000).cast("bigint").alias("s3"))


REGION = "ASIA"


def _w6r(spark: SparkSession, d: str) -> DataFrame:
    """As W6, for the customers of a region."""
    own = read_table(spark, d, "nation").join(read_table(spark, d, "region").where(F.col("r_name") == REGION), F.col("n_regionkey") == F.col("r_regionkey"))
    home = read_table(spark, d, "customer").join(F.broadcast(own), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey")  # at most the nations
    return _w6(spark, d).join(home, F.col("item") == F.col("c_custkey"), "left_semi")


def _w6s(spark: SparkSession, d: str) -> DataFrame:
    """Suppliers by balance, revenue and lines."""
    sold = read_table(spark, d, "lineitem").groupBy("l_suppkey").agg(F.sum(_cents("l_extendedprice")).alias("sold"), F.count("*").alias("lines"))
    own = read_table(spark, d, "supplier").join(sold, F.col("s_suppkey") == F.col("l_suppkey"), "left")
    return own.select(F.col("s_suppkey").alias("item"), _cents("s_acctbal").alias("s1"), F.coalesce("sold", F.lit(0)).cast("bigint").alias("s2"), (F.coalesce("lines", F.lit(0)) * 100000).cast("bigint").alias("s3"))


def _w6n(spark: SparkSession, d: str) -> DataFrame:
    return _spread(read_table(spark, d, "customer"), "c_nationkey", [F.col("c_mktsegment") == s for s in SEGMENTS], _cents("c_acctbal"))


_PATH, _DOMAIN = "^https?://[^/]+(/[^?#]*)", "^https?://[^/]*example[.]([a-z]+)"


def _w7(spark: SparkSession, d: str) -> DataFrame:
    rows = read_table(spark, d, "pages").select(F.regexp_extract("url", _PATH, 1).alias("path"), F.regexp_extract("url", _DOMAIN, 1).alias("domain"), F.length("html").cast("bigint").alias("chars"))
    return _spread(rows, "path", [F.col("domain") == x for x in DOMAINS], F.col("chars"))


def _w9(spark: SparkSession, d: str) -> DataFrame:
    rows = read_table(spark, d, "conversations").select("conv_id", "role", F.coalesce(F.length("text"), F.lit(0)).cast("bigint").alias("chars"))
    return _spread(rows, "conv_id", [F.col("role") == r for r in ROLES], F.col("chars"))


def _w10(spark: SparkSession, d: str) -> DataFrame:
    orders = read_table(spark, d, "orders")
    low = orders.agg(F.min("o_orderdate").alias("low"))
    at = orders.crossJoin(F.broadcast(low))
    return at.select(F.col("o_orderkey").alias("item"), _cents("o_totalprice").alias("s1"), (F.datediff("o_orderdate", "low") * 10000).cast("bigint").alias("s2"), ((6 - F.substring("o_orderpriority", 1, 1).cast("int")) * 1000000).cast("bigint").alias("s3"))


WORKLOADS = {w.name: w for w in [
    Workload("w1", 7, _w1, W1_SQL),
    Workload("w2", 8, _w2, W2_SQL),
    Workload("w3", W3_WORDS, _w3, W3_SQL),
    Workload("w3b", 3, _w3b, "SELECT doc_id AS item, CAST(quality AS BIGINT) AS s1, CAST(1 - toxic AS BIGINT) AS s2, CAST(least(n_chars // 1000, 20) AS BIGINT) AS s3 FROM labels JOIN documents USING (doc_id)"),
    Workload("w4", 5, _w4, _spread_sql("user_id", [f"event_type = '{t}'" for t in TYPES], "CAST(round(value * 100) AS BIGINT)", "events")),
    Workload("w4d", 30, _w4d, _spread_sql("user_id", [f"date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) = {i}" for i in range(30)], "1", "events")),
    Workload("w5", DIMENSIONS, _w5, "SELECT vec_id AS item, " + ", ".join(f"CAST(floor(CAST(embedding[{i + 1}] AS DOUBLE) * 1e6) AS BIGINT) AS s{i + 1}" for i in range(DIMENSIONS)) + " FROM embeddings"),
    Workload("w6", 3, _w6, "SELECT c_custkey AS item, CAST(round(c_acctbal * 100) AS BIGINT) AS s1, CAST(coalesce(spent, 0) AS BIGINT) AS s2, CAST(coalesce(orders, 0) * 100000 AS BIGINT) AS s3 FROM customer LEFT JOIN "
             "(SELECT o_custkey, sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS spent, count(*) AS orders FROM orders GROUP BY o_custkey) o ON c_custkey = o_custkey"),
    Workload("w6s", 3, _w6s, f"SELECT s_suppkey AS item, CAST(round(s_acctbal * 100) AS BIGINT) AS s1, CAST(coalesce(sold, 0) AS BIGINT) AS s2, CAST(coalesce(lines, 0) * 100000 AS BIGINT) AS s3 FROM supplier LEFT JOIN "
             f"(SELECT l_suppkey, sum({CENTS}) AS sold, count(*) AS lines FROM lineitem GROUP BY l_suppkey) l ON s_suppkey = l_suppkey"),
    Workload("w6n", 5, _w6n, _spread_sql("c_nationkey", [f"c_mktsegment = '{s}'" for s in SEGMENTS], "CAST(round(c_acctbal * 100) AS BIGINT)", "customer")),
    Workload("w7", 3, _w7, _spread_sql("path", [f"domain = '{x}'" for x in DOMAINS], "chars", f"(SELECT regexp_extract(url, '{_PATH}', 1) AS path, regexp_extract(url, '{_DOMAIN}', 1) AS domain, length(html) AS chars FROM pages)")),
    Workload("w9", 3, _w9, _spread_sql("conv_id", [f"role = '{r}'" for r in ROLES], "coalesce(length(text), 0)", "conversations")),
    Workload("w10", 3, _w10, "SELECT o_orderkey AS item, CAST(round(o_totalprice * 100) AS BIGINT) AS s1, CAST(date_diff('day', min(CAST(o_orderdate AS DATE)) OVER (), CAST(o_orderdate AS DATE)) * 10000 AS BIGINT) AS s2, "
             "CAST((6 - CAST(o_orderpriority[1] AS INTEGER)) * 1000000 AS BIGINT) AS s3 FROM orders"),
]}

WORKLOADS["w6r"] = Workload("w6r", 3, _w6r, f"SELECT * FROM ({WORKLOADS['w6'].sql}) WHERE item IN (SELECT c_custkey FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE r_name = '{REGION}')")


# ---- workloads whose lists are found in the data -----------------------------------------------
def passage_words(spark: SparkSession, d: str) -> list[str]:
    """The distinct words of the first benchmark passage: one list each."""
    first = read_table(spark, d, "benchmark").orderBy("item_id").limit(1).select(F.explode(F.array_distinct(F.filter(F.split(F.lower("text"), "[^a-z]+"), lambda w: F.length(w) > 2))).alias("word"))
    return [r.word for r in first.orderBy("word").collect()]  # the words of one passage


def _w3p(spark: SparkSession, d: str) -> tuple[DataFrame, int]:
    own = passage_words(spark, d)
    docs = read_table(spark, d, "documents").select("doc_id", F.filter(F.split(F.lower("text"), "[^a-z]+"), lambda w: w != "").alias("w"))
    size = F.greatest(F.size("w"), F.lit(1))
    return docs.select(F.col("doc_id").alias("item"), *[F.floor(1e6 * F.size(_equal("w", word)) / size).cast("bigint").alias(f"s{i + 1}") for i, word in enumerate(own)]), len(own)


W3P_SQL = (
    "WITH q AS (SELECT DISTINCT word FROM (SELECT unnest(" + _TOK.format(c="text") + ") AS word FROM (SELECT text FROM benchmark ORDER BY item_id LIMIT 1) b) u WHERE length(word) > 2), "
    "t AS (SELECT doc_id, unnest(" + _TOK.format(c="text") + ") AS word FROM documents), n AS (SELECT doc_id, greatest(len(" + _TOK.format(c="text") + "), 1) AS size FROM documents), "
    "c AS (SELECT doc_id, word, count(*) AS tf FROM t JOIN q USING (word) GROUP BY doc_id, word) "
    "SELECT n.doc_id AS item, CAST(coalesce(sum(floor(1e6 * tf / size)), 0) AS BIGINT) AS overall FROM n LEFT JOIN c USING (doc_id) GROUP BY n.doc_id")

_HOST = "^https?://([^/?#]+)"


def _w7h(spark: SparkSession, d: str) -> tuple[DataFrame, int]:
    """Paths by their pages on each host: a million for a page and one for each of its characters."""
    rows = read_table(spark, d, "pages").select(F.regexp_extract("url", _PATH, 1).alias("path"), F.regexp_extract("url", _HOST, 1).alias("host"), (F.lit(1_000_000) + F.length("html")).cast("bigint").alias("worth"))
    hosts = [r.host for r in rows.select("host").distinct().orderBy("host").limit(MAX_LISTS + 1).collect()]  # one list each
    if len(hosts) > MAX_LISTS:
        raise ValueError(f"more than {MAX_LISTS} hosts: too many lists for one database")
    return _spread(rows, "path", [F.col("host") == h for h in hosts], F.col("worth")), len(hosts)


MAX_LISTS = 4096
W7H_SQL = f"SELECT regexp_extract(url, '{_PATH}', 1) AS item, CAST(sum(1000000 + length(html)) AS BIGINT) AS overall FROM pages GROUP BY 1"
FOUND = {"w3p": (_w3p, W3P_SQL), "w7h": (_w7h, W7H_SQL)}

_catalogs: dict[tuple, ListCatalog] = {}
#: Databases kept in memory; the one not asked for longest goes first.
KEPT = 6


def catalog(spark: SparkSession, sf_dir: str, w: Workload | str) -> ListCatalog:
    """The workload's database; the last KEPT ones stay cached, as all methods ask for the same one."""
    name = w if isinstance(w, str) else w.name
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key in _catalogs:
        _catalogs[key] = _catalogs.pop(key)
        return _catalogs[key]
    if name in FOUND:
        wide, m = FOUND[name][0](spark, sf_dir)
    else:
        w = WORKLOADS[w] if isinstance(w, str) else w
        wide, m = w.frame(spark, sf_dir), w.m
    _catalogs[key] = build_catalog(build_lists(wide, "item", {f"s{i + 1}": F.col(f"s{i + 1}") for i in range(m)}), m, name)
    while len(_catalogs) > KEPT:
        old = next(iter(_catalogs))
        gone = _catalogs.pop(old)
        if old[0] == spark.sparkContext.applicationId:
            gone.vectors.unpersist()
    return _catalogs[key]


def lists_sql(w: Workload) -> str:
    """Ranked long form of a workload, for the closed forms in SQL."""
    each = " UNION ALL ".join(f"SELECT {i + 1} AS list_id, item, s{i + 1} AS score FROM w" for i in range(w.m))
    return f"w AS ({w.sql}), l AS ({each}), lists AS (SELECT list_id, item, score, row_number() OVER (PARTITION BY list_id ORDER BY score DESC, item) AS pos FROM l)"


def first_lists(w: Workload, m: int) -> Workload:
    """The workload's first m lists."""
    cols = [f"s{i + 1}" for i in range(m)]
    return Workload(f"{w.name}_m{m}", m, lambda spark, d: w.frame(spark, d).select("item", *cols), f"SELECT item, {', '.join(cols)} FROM ({w.sql})")


def first_quarters(w: Workload, quarters: int) -> Workload:
    """A workload over parts with the given quarters of all parts: the axis of sweeps over n,
    which ends at the whole table."""
    def frame(spark: SparkSession, d: str) -> DataFrame:
        top = read_table(spark, d, "part").agg(F.max("p_partkey").alias("_top"))
        rows = w.frame(spark, d)
        return rows if quarters == 4 else rows.crossJoin(F.broadcast(top)).where(F.col("item") * 4 <= F.col("_top") * quarters).drop("_top")  # one row

    return Workload(f"{w.name}_q{quarters}", w.m, frame, f"SELECT * FROM ({w.sql}) WHERE item * 4 <= (SELECT max(p_partkey) FROM part) * {quarters}")
