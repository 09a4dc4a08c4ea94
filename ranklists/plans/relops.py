"""Relational, streaming and function-surface queries, with SQL twins."""
from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ranklists.functions import udfs
from ranklists.operators import access, build, methods, seen
from ranklists.operators.stepwise import Memory, probe, scan
from ranklists.plans.workloads import TYPES, WORKLOADS, catalog, lists_sql
from ranklists.sources import generators as G
from ranklists.sources import ranked, tables
from ranklists.sources.tables import read_table
from ranklists.streaming import windows

Query = Callable[[SparkSession, str], DataFrame]
ENTRIES: dict[str, tuple[Query, str | None]] = {}


def _entry(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def keep(fn: Query) -> Query:
        ENTRIES[name] = (fn, sql)
        return fn

    return keep


def _frames(name: str, sql: str, make: Callable[[Callable[[str], DataFrame]], DataFrame]) -> None:
    """A query written with the DataFrame API over t(name), and its SQL."""
    ENTRIES[name] = (lambda spark, d: make(lambda n: read_table(spark, d, n)), sql)


W1L = f"WITH {lists_sql(WORKLOADS['w1'])} "


# ---- building lists ---------------------------------------------------------------------------
@_entry("lists_w1", W1L + "SELECT CAST(list_id AS INTEGER) AS list_id, item, score, CAST(pos AS BIGINT) AS pos FROM lists")
def _lists(spark: SparkSession, d: str) -> DataFrame:
    return catalog(spark, d, "w1").lists()


@_entry("ranks_distributed_w1", W1L + "SELECT CAST(list_id AS INTEGER) AS list_id, item, score, CAST(pos AS BIGINT) AS pos FROM lists")
def _ranks(spark: SparkSession, d: str) -> DataFrame:
    return build.rank_ranges(catalog(spark, d, "w1").lists().drop("pos"), 16)


@_entry("vectors_w1", W1L + "SELECT item, CAST(min(pos) AS BIGINT) AS first, CAST(max(pos) AS BIGINT) AS last, CAST(sum(score) AS BIGINT) AS total FROM lists GROUP BY item")
def _vectors(spark: SparkSession, d: str) -> DataFrame:
    return catalog(spark, d, "w1").vectors.select("item", "first", "last", F.aggregate("scores", F.lit(0).cast("bigint"), lambda a, x: a + x).alias("total"))


for _w in ("w1", "w5"):
    ENTRIES[f"validate_{_w}"] = (lambda spark, d, w=_w: build.validate(catalog(spark, d, w)), "SELECT 0 AS items_not_once, 0 AS lists_with_gaps, 0 AS null_scores, 0 AS rises")


# ---- access modes -----------------------------------------------------------------------------
@_entry("access_sorted", W1L + "SELECT CAST(list_id AS INTEGER) AS list_id, CAST(pos AS BIGINT) AS pos, item, score FROM lists WHERE pos BETWEEN 5 AND 12")
def _sorted(spark: SparkSession, d: str) -> DataFrame:
    return access.sorted_block(catalog(spark, d, "w1").lists(), 5, 12)


@_entry("access_random", W1L + "SELECT item, CAST(list_id AS INTEGER) AS list_id, score, CAST(pos AS BIGINT) AS pos FROM lists WHERE item IN (SELECT item FROM lists WHERE pos <= 3)")
def _random(spark: SparkSession, d: str) -> DataFrame:
    cat = catalog(spark, d, "w1")
    got = access.random_lookup(cat.vectors, access.sorted_block(cat.lists(), 1, 3), with_positions=True)
    return got.select("item", F.posexplode(F.arrays_zip("scores", "positions")).alias("i", "c")).select("item", (F.col("i") + 1).alias("list_id"), F.col("c.scores").alias("score"), F.col("c.positions").alias("pos"))


@_entry("access_direct", W1L + "SELECT CAST(list_id AS INTEGER) AS list_id, CAST(pos AS BIGINT) AS pos, item, score FROM lists WHERE (list_id = 1 AND pos = 7) OR (list_id = 3 AND pos = 19)")
def _direct(spark: SparkSession, d: str) -> DataFrame:
    return access.direct_block(catalog(spark, d, "w1").lists(), spark.createDataFrame([(1, 7), (3, 19)], "list_id int, pos bigint"))


@_entry("access_prefix_end_scores", W1L + "SELECT CAST(list_id AS INTEGER) AS list_id, CAST(pos AS BIGINT) AS prefix_end, score FROM lists WHERE pos = list_id * 2")
def _piggy(spark: SparkSession, d: str) -> DataFrame:
    ends = spark.range(1, 8).select(F.col("id").cast("int").alias("list_id"), (F.col("id") * 2).alias("prefix_end"))
    return access.prefix_end_scores(catalog(spark, d, "w1").lists(), ends)


@_entry("access_source", W1L + "SELECT CAST(pos AS BIGINT) AS pos, item FROM lists WHERE list_id = 1 AND pos BETWEEN 101 AND 110")
def _source(spark: SparkSession, d: str) -> DataFrame:
    """Positions from the data source, whose filters pick its ranges; the first list's items at them."""
    cat = catalog(spark, d, "w1")
    ranked.register(spark)
    near = spark.read.format("ranked_list").option("n", cat.n).load().where("pos >= 101 AND pos <= 110").select("pos")
    own = cat.vectors.select(F.get("positions", F.lit(0)).alias("pos"), "item")
    return own.join(F.broadcast(near), "pos").select("pos", "item")  # ten rows


# ---- prefix-end managers: seen = positions of items met in the first 50 rows ----------------------
_SEEN = W1L + ", v AS (SELECT item, min(pos) AS first FROM lists GROUP BY item), s AS (SELECT list_id, pos FROM lists JOIN v USING (item) WHERE first <= 50), " \
    "g AS (SELECT list_id, pos - row_number() OVER (PARTITION BY list_id ORDER BY pos) AS gap, pos FROM s) " \
    "SELECT CAST(list_id AS INTEGER) AS list_id, CAST(coalesce(max(CASE WHEN gap = 0 THEN pos END), 0) AS BIGINT) AS prefix_end FROM g GROUP BY list_id"


def _seen(spark: SparkSession, d: str) -> DataFrame:
    near = catalog(spark, d, "w1").vectors.where("first <= 50")
    return near.select(F.posexplode("positions").alias("i", "pos")).select((F.col("i") + 1).alias("list_id"), "pos")


for _n, _f in (("naive", seen.ends_by_rescan), ("bitmap", seen.ends_by_bitmap), ("islands", seen.ends_by_islands), ("running_max", lambda s: seen.ends_by_running_max(s, 16))):
    ENTRIES[f"ends_{_n}"] = (lambda spark, d, f=_f: f(_seen(spark, d)), _SEEN)


@_entry("ends_python", _SEEN)
def _python_ends(spark: SparkSession, d: str) -> DataFrame:
    return _seen(spark, d).groupBy("list_id").agg(udfs.prefix_end("pos").alias("prefix_end"))


_DEPTHS = (1, 10, 50)


@_entry("ends_choice", W1L + ", v AS (SELECT item, min(pos) AS first FROM lists GROUP BY item), c AS (SELECT hi, (SELECT count(*) FROM v) AS n, count(*) AS u FROM v JOIN (VALUES "
        + ", ".join(f"({x})" for x in _DEPTHS) + ") t(hi) ON first <= hi GROUP BY hi) SELECT n, u, CASE WHEN n >= 4 * u * log2(greatest(u, 2)) THEN 'tree' ELSE 'bits' END AS manager FROM c")
def _choice(spark: SparkSession, d: str) -> DataFrame:
    """The manager chosen for the items that are met in the first rows."""
    cat = catalog(spark, d, "w1")
    met = cat.vectors.agg(*[F.count_if(F.col("first") <= x).alias(f"u{x}") for x in _DEPTHS]).first()
    return spark.createDataFrame([(cat.n, u, seen.choose_seen(cat.n, u)) for u in met], "n bigint, u bigint, manager string")


# ---- worked examples and adversaries ---------------------------------------------------------------
def _memory(cat) -> Memory:  # noqa: ANN001
    rows = cat.vectors.select("item", "scores", "positions").collect()  # an example's few items
    return Memory(cat.n, cat.m, {r.item: (list(r.scores), list(r.positions)) for r in rows})


@_entry("example_trace", "SELECT * FROM (VALUES (1, 1, 88.0::DOUBLE), (2, 2, 84.0::DOUBLE), (3, 9, 43.0::DOUBLE)) t(round, first_end, threshold)")
def _trace(spark: SparkSession, d: str) -> DataFrame:
    at = udfs.trace_sql(spark, G.example_db(spark, 1).lists(), "prefix_scan", 3)
    return at.select("round", F.col("ends")[0].alias("first_end"), "threshold")


def _adversary(extra: bool) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        rows = []
        for m, u in ((3, 3), (3, 10), (4, 5), (5, 8), (8, 20)):
            db = _memory(G.gen_adversary(spark, m, u, extra))
            ta, ps, pp = scan(db, 3, sum, "ta"), scan(db, 3, sum, "prefix_scan"), probe(db, 3, sum)
            rows.append((m, u, ta.rounds, ps.rounds, pp.rounds, pp.a_d))
        return spark.createDataFrame(rows, "m int, u int, ta int, prefix_scan int, probe_rounds int, probe_direct int").select("m", "u", *(["prefix_scan", "probe_rounds", "probe_direct"] if extra else ["ta", "prefix_scan"]))

    return run


_MU = "(VALUES (3, 3), (3, 10), (4, 5), (5, 8), (8, 20)) t(m, u)"
ENTRIES["lemma3_ratio"] = (_adversary(False), f"SELECT m, u, (m - 1) * u AS ta, u AS prefix_scan FROM {_MU}")
ENTRIES["thm8_ratio"] = (_adversary(True), f"SELECT m, u, (m - 1) * u + 1 AS prefix_scan, u + 1 AS probe_rounds, (u + 1) * m AS probe_direct FROM {_MU}")


# ---- generators ------------------------------------------------------------------------------------
def _shape(make: Callable[[SparkSession], DataFrame]) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        at = make(spark)
        return at.groupBy("list_id").agg(F.count("*").alias("items"), F.count_distinct("item").alias("distinct_items"))

    return run


_SHAPE = "SELECT CAST(i AS INTEGER) AS list_id, CAST({n} AS BIGINT) AS items, CAST({n} AS BIGINT) AS distinct_items FROM range(1, {m}) t(i)"
ENTRIES["gen_uniform"] = (_shape(lambda s: G.gen_uniform(s, 1000, 4, 1)), _SHAPE.format(n=1000, m=5))
ENTRIES["gen_gaussian"] = (_shape(lambda s: G.gen_gaussian(s, 1000, 4, 1)), _SHAPE.format(n=1000, m=5))
ENTRIES["gen_ties"] = (_shape(lambda s: G.gen_ties(s, 1000, 4, 5, 1)), _SHAPE.format(n=1000, m=5))
ENTRIES["gen_reverse"] = (_shape(lambda s: G.gen_reverse(s, 50)), _SHAPE.format(n=50, m=3))
ENTRIES["gen_correlated"] = (_shape(lambda s: G.gen_correlated(s, 1000, 4, 0.05, 1)), _SHAPE.format(n=1000, m=5))
ENTRIES["gen_correlated_rank"] = (_shape(lambda s: G.gen_correlated(s, 1000, 4, 0.05, 1, mode="rank")), _SHAPE.format(n=1000, m=5))


@_entry("zipf_scores", "SELECT CAST(p AS BIGINT) AS pos, CAST(round(1e9 / pow(p, 0.7)) AS BIGINT) AS score FROM range(1, 101) t(p)")
def _zipf(spark: SparkSession, d: str) -> DataFrame:
    return spark.range(1, 101).select(F.col("id").alias("pos"), F.round(1e9 * G.zipf_score(F.col("id"))).cast("bigint").alias("score"))


# ---- sources and sinks -------------------------------------------------------------------------------
_PARTS = "SELECT p_partkey AS item, p_size AS score FROM part"
for _k in ("csv", "json", "orc", "parquet"):
    def _format(spark: SparkSession, d: str, kind: str = _k) -> DataFrame:
        path = f"{build.shared_folder(read_table(spark, d, 'part'))}/{kind}-{uuid.uuid4().hex}"
        tables.write_as(read_table(spark, d, "part").select(F.col("p_partkey").alias("item"), F.col("p_size").alias("score")), path, kind)
        return tables.read_as(spark, path, kind, "item bigint, score int")

    ENTRIES[f"format_{_k}"] = (_format, _PARTS)


@_entry("format_text", "SELECT p_name AS value FROM part")
def _text(spark: SparkSession, d: str) -> DataFrame:
    path = f"{build.shared_folder(read_table(spark, d, 'part'))}/text-{uuid.uuid4().hex}"
    tables.write_as(read_table(spark, d, "part").select("p_name"), path, "text")
    return tables.read_as(spark, path, "text", "value string")


@_entry("stored_lists_w1", W1L + "SELECT CAST(list_id AS INTEGER) AS list_id, CAST(pos AS BIGINT) AS pos, item, score FROM lists WHERE pos <= 10")
def _stored(spark: SparkSession, d: str) -> DataFrame:
    cat = catalog(spark, d, "w1")
    path = f"{build.shared_folder(cat.vectors)}/lists-{uuid.uuid4().hex}"
    tables.write_lists(cat, path, 512)
    return spark.read.parquet(path).where("depth_block = 0 AND pos <= 10").select("list_id", "pos", "item", "score")


@_entry("stored_vectors_w1", W1L + "SELECT item FROM lists GROUP BY item HAVING min(pos) <= 64")
def _stored_vectors(spark: SparkSession, d: str) -> DataFrame:
    cat = catalog(spark, d, "w1")
    path = f"{build.shared_folder(cat.vectors)}/vectors-{uuid.uuid4().hex}"
    tables.write_vectors(cat, path)
    return methods.upto(tables.read_vectors(spark, path, cat.m, cat.n), 64).select("item")


# ---- relational operators ------------------------------------------------------------------------------
def _ranked_parts(part: DataFrame) -> DataFrame:
    by_size, whole = Window.partitionBy("p_brand").orderBy("p_size"), Window.partitionBy("p_brand").orderBy("p_size", "p_partkey")
    return part.select("p_partkey", F.row_number().over(whole).alias("rn"), F.rank().over(by_size).alias("rk"), F.dense_rank().over(by_size).alias("dr"), F.ntile(4).over(whole).alias("q"))


def _neighbours(orders: DataFrame) -> DataFrame:
    flow = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return orders.select("o_orderkey", F.lag("o_orderkey").over(flow).alias("before"), F.lead("o_orderkey").over(flow).alias("after"), F.first("o_orderkey").over(flow).alias("first"))


def _running(events: DataFrame) -> DataFrame:
    flow = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return events.select("event_id", F.max("event_id").over(flow.rowsBetween(Window.unboundedPreceding, 0)).alias("top"), F.count("*").over(flow.rowsBetween(-3, 0)).alias("near"))


def _frequent(customer: DataFrame, orders: DataFrame) -> DataFrame:
    big = orders.groupBy("o_custkey").agg(F.count("*").alias("n"))
    often = customer.join(big.where("n >= 10"), F.col("c_custkey") == F.col("o_custkey"), "left_semi")
    return often.select("c_custkey", big.agg(F.max("n")).scalar().alias("most"))


_frames("op_project", "SELECT p_partkey AS item, p_size * 2 AS doubled, CAST(p_size AS BIGINT) AS size, upper(p_brand) AS brand FROM part",
        lambda t: t("part").select(F.col("p_partkey").alias("item"), (F.col("p_size") * 2).alias("doubled"), F.col("p_size").cast("bigint").alias("size"), F.upper("p_brand").alias("brand")))
_frames("op_filter", "SELECT o_orderkey FROM orders WHERE o_totalprice BETWEEN 1000 AND 200000 AND o_orderpriority IN ('1-URGENT', '2-HIGH') AND o_orderstatus LIKE 'O%' AND o_custkey IS NOT NULL AND NOT (o_orderkey < 100)",
        lambda t: t("orders").where(F.col("o_totalprice").between(1000, 200000) & F.col("o_orderpriority").isin("1-URGENT", "2-HIGH") & F.col("o_orderstatus").like("O%") & F.col("o_custkey").isNotNull() & ~(F.col("o_orderkey") < 100)).select("o_orderkey"))
_frames("op_unpivot", "SELECT c_custkey AS item, 1 AS list_id, CAST(round(c_acctbal * 100) AS BIGINT) AS score FROM customer UNION ALL SELECT c_custkey, 2, CAST(c_nationkey AS BIGINT) FROM customer",
        lambda t: build.build_lists(t("customer"), "c_custkey", {"a": F.round(F.col("c_acctbal") * 100).cast("bigint"), "b": F.col("c_nationkey").cast("bigint")}, fill=None).select("item", "list_id", "score"))
_frames("op_join_inner", "SELECT l_partkey, p_brand, CAST(sum(l_quantity) AS BIGINT) AS qty FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_partkey, p_brand",
        lambda t: t("lineitem").join(t("part"), F.col("l_partkey") == F.col("p_partkey")).groupBy("l_partkey", "p_brand").agg(F.sum("l_quantity").cast("bigint").alias("qty")))
_frames("op_join_outer", "SELECT p_partkey, n FROM part LEFT JOIN (SELECT l_partkey, count(*) AS n FROM lineitem WHERE l_quantity > 49 GROUP BY l_partkey) x ON p_partkey = l_partkey",
        lambda t: t("part").join(t("lineitem").where("l_quantity > 49").groupBy("l_partkey").agg(F.count("*").alias("n")), F.col("p_partkey") == F.col("l_partkey"), "left").select("p_partkey", "n"))
_frames("op_join_full", "SELECT a.k AS ak, b.k AS bk FROM (SELECT DISTINCT c_nationkey AS k FROM customer WHERE c_acctbal > 9000) a FULL OUTER JOIN (SELECT DISTINCT s_nationkey AS k FROM supplier) b ON a.k = b.k",
        lambda t: t("customer").where("c_acctbal > 9000").select(F.col("c_nationkey").alias("ak")).distinct().join(t("supplier").select(F.col("s_nationkey").alias("bk")).distinct(), F.col("ak") == F.col("bk"), "full"))
_frames("op_join_cross", "SELECT r_name, n_name FROM region CROSS JOIN nation",
        lambda t: t("region").select("r_name").crossJoin(F.broadcast(t("nation").select("n_name"))))
_frames("op_join_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000)",
        lambda t: t("customer").join(t("orders").where("o_totalprice > 300000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"))
_frames("op_join_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)",
        lambda t: t("customer").join(t("orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey"))
_frames("op_join_theta", "SELECT a.n_nationkey AS a, b.r_regionkey AS b FROM nation a JOIN region b ON a.n_regionkey > b.r_regionkey AND a.n_nationkey < 20",
        lambda t: t("nation").where("n_nationkey < 20").join(F.broadcast(t("region")), F.col("n_regionkey") > F.col("r_regionkey")).select(F.col("n_nationkey").alias("a"), F.col("r_regionkey").alias("b")))
_frames("op_aggregates", "SELECT l_returnflag, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS qty, min(l_quantity) AS lo, max(l_quantity) AS hi, count(DISTINCT l_suppkey) AS suppliers, max_by(l_orderkey, l_orderkey) AS top, count_if(l_quantity > 25) AS many FROM lineitem GROUP BY l_returnflag",
        lambda t: t("lineitem").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("bigint").alias("qty"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), F.count_distinct("l_suppkey").alias("suppliers"), F.max_by("l_orderkey", "l_orderkey").alias("top"), F.count_if(F.col("l_quantity") > 25).alias("many")))
_frames("op_grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())",
        lambda t: t("lineitem").groupingSets([["l_returnflag", "l_linestatus"], ["l_returnflag"], []], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n")))
_frames("op_cube", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)",
        lambda t: t("lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")))
_frames("op_rollup", "SELECT n_regionkey, n_nationkey, count(*) AS n FROM nation GROUP BY ROLLUP (n_regionkey, n_nationkey)",
        lambda t: t("nation").rollup("n_regionkey", "n_nationkey").agg(F.count("*").alias("n")))
_frames("op_window_ranks", "SELECT p_partkey, CAST(row_number() OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey) AS INTEGER) AS rn, CAST(rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS INTEGER) AS rk, CAST(dense_rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS INTEGER) AS dr, CAST(ntile(4) OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey) AS INTEGER) AS q FROM part",
        lambda t: _ranked_parts(t("part")))
_frames("op_window_offsets", "SELECT o_orderkey, lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS before, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS after, first_value(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS first FROM orders",
        lambda t: _neighbours(t("orders")))
_frames("op_window_running", "SELECT event_id, max(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS top, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW) AS near FROM events",
        lambda t: _running(t("events")))
_frames("op_topk_per_group", "SELECT p_brand, p_partkey FROM (SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS rn FROM part) x WHERE rn <= 3",
        lambda t: t("part").withColumn("rn", F.row_number().over(Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey"))).where("rn <= 3").select("p_brand", "p_partkey"))
_frames("op_limit_offset", "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 5",
        lambda t: t("orders").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(10).select("o_orderkey"))
_frames("op_set_union", "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier",
        lambda t: t("customer").select(F.col("c_nationkey").alias("k")).union(t("supplier").select("s_nationkey")).distinct())
_frames("op_set_intersect", "SELECT c_nationkey AS k FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier",
        lambda t: t("customer").select(F.col("c_nationkey").alias("k")).intersectAll(t("supplier").select("s_nationkey")))
_frames("op_set_except", "SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier",
        lambda t: t("customer").select(F.col("c_nationkey").alias("k")).exceptAll(t("supplier").select("s_nationkey")))
_frames("op_strings", "SELECT page_id, lower(url) AS u, length(html) AS n, substring(url, 1, 8) AS head, replace(url, 'http', 'x') AS r, concat_ws('-', CAST(page_id AS STRING), 'p') AS c, levenshtein(substring(url, 1, 6), 'https:') AS d FROM pages",
        lambda t: t("pages").select("page_id", F.lower("url").alias("u"), F.length("html").alias("n"), F.substring("url", 1, 8).alias("head"), F.replace("url", F.lit("http"), F.lit("x")).alias("r"), F.concat_ws("-", F.col("page_id").cast("string"), F.lit("p")).alias("c"), F.levenshtein(F.substring("url", 1, 6), F.lit("https:")).alias("d")))
_frames("op_math", "SELECT p_partkey, round(sqrt(p_size), 6) AS root, CAST(floor(p_retailprice / 7) AS BIGINT) AS f, greatest(p_size, 10) AS g, least(p_size, 10) AS l, p_size % 7 AS r, round(ln(p_size), 6) AS n FROM part",
        lambda t: t("part").select("p_partkey", F.round(F.sqrt("p_size"), 6).alias("root"), F.floor(F.col("p_retailprice") / 7).cast("bigint").alias("f"), F.greatest("p_size", F.lit(10)).alias("g"), F.least("p_size", F.lit(10)).alias("l"), (F.col("p_size") % 7).alias("r"), F.round(F.ln("p_size"), 6).alias("n")))
_frames("op_null_rules", "SELECT p_partkey, CASE WHEN p_size > 25 THEN 'large' WHEN p_size > 10 THEN 'mid' ELSE 'small' END AS size, coalesce(nullif(p_size, 7), -1) AS s FROM part",
        lambda t: t("part").select("p_partkey", F.when(F.col("p_size") > 25, "large").when(F.col("p_size") > 10, "mid").otherwise("small").alias("size"), F.coalesce(F.nullif("p_size", F.lit(7)), F.lit(-1)).alias("s")))
_frames("op_subqueries", "WITH big AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey) SELECT c_custkey, (SELECT max(n) FROM big) AS most FROM customer WHERE c_custkey IN (SELECT o_custkey FROM big WHERE n >= 10)",
        lambda t: _frequent(t("customer"), t("orders")))
_frames("op_lateral", "SELECT n_nationkey, c_custkey FROM nation, LATERAL (SELECT c_custkey FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2) t",
        lambda t: t("nation").lateralJoin(t("customer").where(F.col("c_nationkey") == F.col("n_nationkey").outer()).orderBy(F.desc("c_acctbal"), "c_custkey").limit(2)).select("n_nationkey", "c_custkey"))


@_entry("op_recursive", "WITH RECURSIVE blocks(b, hi) AS (SELECT 1, 64 UNION ALL SELECT b + 1, hi * 2 FROM blocks WHERE b < 12) SELECT b, hi FROM blocks")
def _recursive(spark: SparkSession, d: str) -> DataFrame:
    """Blocks of doubling depth by a recursive query: the DataFrame API has none."""
    return spark.sql("WITH RECURSIVE blocks(b, hi) AS (SELECT 1, 64 UNION ALL SELECT b + 1, hi * 2 FROM blocks WHERE b < 12) SELECT b, hi FROM blocks")


@_entry("op_join_strategies", "SELECT CAST(count(*) AS BIGINT) AS n FROM lineitem JOIN part ON l_partkey = p_partkey")
def _strategies(spark: SparkSession, d: str) -> DataFrame:
    li, part = read_table(spark, d, "lineitem").select("l_partkey"), read_table(spark, d, "part").select("p_partkey")
    counts = [li.join(part.hint(h), F.col("l_partkey") == F.col("p_partkey")).agg(F.count("*").alias("n")) for h in ("broadcast", "merge", "shuffle_hash")]
    return counts[0].intersect(counts[1]).intersect(counts[2])


@_entry("op_join_asof", "SELECT o.o_orderkey, e.ts_id FROM (SELECT o_orderkey, o_custkey % 150 AS u, epoch(CAST(o_orderdate AS TIMESTAMP))::BIGINT AS t FROM orders) o ASOF LEFT JOIN (SELECT user_id, event_id AS ts_id, epoch(ts)::BIGINT * 100000 + event_id AS k FROM events) e ON o.u = e.user_id AND o.t * 100000 >= e.k")
def _asof(spark: SparkSession, d: str) -> DataFrame:
    """Union of both sides by key and time, then the last event carried forward."""
    left = read_table(spark, d, "orders").select("o_orderkey", (F.col("o_custkey") % 150).alias("u"), (F.unix_timestamp("o_orderdate") * 100000).alias("k"), F.lit(None).cast("bigint").alias("ts_id"))
    right = read_table(spark, d, "events").select(F.lit(None).cast("bigint").alias("o_orderkey"), F.col("user_id").alias("u"), (F.unix_timestamp("ts") * 100000 + F.col("event_id")).alias("k"), F.col("event_id").alias("ts_id"))
    w = Window.partitionBy("u").orderBy("k", F.col("o_orderkey").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, 0)
    both = left.unionByName(right).withColumn("ts_id", F.last("ts_id", ignorenulls=True).over(w))
    return both.where("o_orderkey IS NOT NULL").select("o_orderkey", "ts_id")


@_entry("op_join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def _interval(spark: SparkSession, d: str) -> DataFrame:
    """Range join by hour buckets: a row meets its own and the next bucket only."""
    ev = read_table(spark, d, "events").select("event_id", "user_id", "event_type", "ts", F.floor(F.unix_timestamp("ts") / 3600).alias("h"))
    a = ev.where("event_type = 'view'").select(F.col("event_id").alias("a"), F.col("user_id").alias("u"), F.col("ts").alias("t0"), F.explode(F.array("h", F.col("h") + 1)).alias("hh"))
    b = ev.where("event_type = 'purchase'")
    return a.join(b, (a["u"] == b["user_id"]) & (a["hh"] == b["h"]) & (b["ts"] >= a["t0"]) & (b["ts"] <= a["t0"] + F.expr("interval 1 hour"))).select("a", F.col("event_id").alias("b"))


@_entry("op_pivot", "SELECT user_id, " + ", ".join(f"CAST(count_if(event_type = '{t}') AS BIGINT) AS {t}" for t in TYPES) + " FROM events GROUP BY user_id")
def _pivot(spark: SparkSession, d: str) -> DataFrame:
    return read_table(spark, d, "events").groupBy("user_id").pivot("event_type", TYPES).count().na.fill(0)


@_entry("op_sketches", "SELECT CAST(count(DISTINCT l_partkey) AS BIGINT) AS distinct_parts, CAST(median(l_quantity) AS DOUBLE) AS middle, true AS distinct_close, true AS median_close FROM lineitem")
def _sketches(spark: SparkSession, d: str) -> DataFrame:
    at = read_table(spark, d, "lineitem").agg(F.count_distinct("l_partkey").alias("n"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("e"), F.approx_count_distinct("l_partkey").alias("a"),
                                              F.percentile_approx("l_quantity", 0.5, 1000).alias("q"), F.percentile("l_quantity", 0.5).alias("p"))
    return at.select(F.col("n").alias("distinct_parts"), F.col("p").alias("middle"), ((F.abs(F.col("e") - F.col("n")) <= 0.1 * F.col("n")) & (F.abs(F.col("a") - F.col("n")) <= 0.2 * F.col("n"))).alias("distinct_close"), (F.abs(F.col("q") - F.col("p")) <= 1).alias("median_close"))


@_entry("op_bitmap_counts", "SELECT p_brand, CAST(count(DISTINCT p_partkey) AS BIGINT) AS n FROM part GROUP BY p_brand")
def _bitmaps(spark: SparkSession, d: str) -> DataFrame:
    maps = read_table(spark, d, "part").groupBy("p_brand", F.bitmap_bucket_number("p_partkey").alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("p_partkey")).alias("m"))
    return maps.groupBy("p_brand").agg(F.sum(F.bitmap_count("m")).alias("n"))


@_entry("op_sort_range", "SELECT o_orderkey, CAST(row_number() OVER (ORDER BY o_totalprice DESC, o_orderkey) AS BIGINT) AS pos FROM orders")
def _sort(spark: SparkSession, d: str) -> DataFrame:
    lists = read_table(spark, d, "orders").select(F.lit(1).alias("list_id"), F.col("o_orderkey").alias("item"), F.col("o_totalprice").alias("score"))
    return build.rank_ranges(lists, 8).select(F.col("item").alias("o_orderkey"), "pos")


@_entry("op_dates", "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(quarter(o_orderdate) AS INTEGER) AS q, CAST(date_diff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS days, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month FROM orders")
def _dates(spark: SparkSession, d: str) -> DataFrame:
    return read_table(spark, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q"), F.datediff("o_orderdate", F.lit("1990-01-01").cast("date")).alias("days"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("month"))


@_entry("op_arrays", "SELECT vec_id, CAST(floor(list_min(embedding)::DOUBLE * 1e6) AS BIGINT) AS lo, CAST(floor(list_max(embedding)::DOUBLE * 1e6) AS BIGINT) AS hi, CAST(len([x for x in embedding if x > 0]) AS INTEGER) AS up FROM embeddings")
def _arrays(spark: SparkSession, d: str) -> DataFrame:
    e = F.col("embedding")
    return read_table(spark, d, "embeddings").select("vec_id", F.floor(F.array_min(e).cast("double") * 1e6).cast("bigint").alias("lo"), F.floor(F.array_max(e).cast("double") * 1e6).cast("bigint").alias("hi"), F.size(F.filter(e, lambda x: x > 0)).alias("up"))


@_entry("op_maps", "SELECT conv_id, CAST(max(CASE WHEN role = 'user' THEN n END) AS BIGINT) AS user_turns, CAST(count(*) AS INTEGER) AS roles FROM (SELECT conv_id, role, count(*) AS n FROM conversations GROUP BY conv_id, role) x GROUP BY conv_id")
def _maps(spark: SparkSession, d: str) -> DataFrame:
    at = read_table(spark, d, "conversations").groupBy("conv_id", "role").count()
    at = at.groupBy("conv_id").agg(F.map_from_entries(F.collect_list(F.struct("role", "count"))).alias("m"))  # an entry a role
    return at.select("conv_id", F.col("m")["user"].alias("user_turns"), F.size(F.map_keys("m")).alias("roles"))


@_entry("op_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS VARCHAR) AS k FROM events")
def _json(spark: SparkSession, d: str) -> DataFrame:
    return read_table(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"))


@_entry("op_hashes", "SELECT p_partkey, md5(p_name) AS h, CAST(p_size & 6 AS INTEGER) AS bits, CAST(p_size << 2 AS INTEGER) AS up FROM part")
def _hashes(spark: SparkSession, d: str) -> DataFrame:
    return read_table(spark, d, "part").select("p_partkey", F.md5("p_name").alias("h"), F.col("p_size").bitwiseAND(6).alias("bits"), F.shiftleft("p_size", 2).alias("up"))


@_entry("op_sampling", "SELECT true AS repeats, true AS within")
def _sampling(spark: SparkSession, d: str) -> DataFrame:
    rows = read_table(spark, d, "orders").select("o_orderkey")
    kept = F.pmod(F.xxhash64("o_orderkey", F.lit(3)), F.lit(100)) < 20  # by hash: the same rows on any partitioning
    a, b, c = rows.where(kept).count(), rows.repartition(7).where(kept).count(), rows.sample(0.2, seed=3).count()
    n = rows.count()
    return spark.createDataFrame([(a == b, 0.1 * n < a < 0.3 * n and 0.1 * n < c < 0.3 * n)], "repeats boolean, within boolean")


@_entry("op_bucketed", "SELECT item, CAST(sum(score) AS BIGINT) AS total FROM (" + W1L + "SELECT * FROM lists) GROUP BY item")
def _bucketed(spark: SparkSession, d: str) -> DataFrame:
    name = f"vectors_{uuid.uuid4().hex}"
    tables.save_bucketed(catalog(spark, d, "w1"), name)
    return spark.table(name).select("item", F.aggregate("scores", F.lit(0).cast("bigint"), lambda a, x: a + x).alias("total"))


# ---- function surface ------------------------------------------------------------------------------
_TOTAL = W1L + "SELECT item, CAST(sum(score) AS BIGINT) AS total FROM lists GROUP BY item"


@_entry("udf_score", _TOTAL)
def _udf(spark: SparkSession, d: str) -> DataFrame:
    return catalog(spark, d, "w1").vectors.select("item", udfs.summed("scores").alias("total"))


@_entry("udf_sql", _TOTAL)
def _udf_sql(spark: SparkSession, d: str) -> DataFrame:
    udfs.register(spark)
    catalog(spark, d, "w1").vectors.createOrReplaceTempView("ranklists_vectors")
    return spark.sql("SELECT item, summed_scores(scores) AS total FROM ranklists_vectors")


@_entry("grouped_replay", "SELECT CAST(i AS INTEGER) AS db, CAST(true AS BOOLEAN) AS exact FROM range(0, 4) t(i)")
def _grouped(spark: SparkSession, d: str) -> DataFrame:
    """A replay of a whole small database in each group: prefix-probe against a full scan."""
    def replay(rows: pd.DataFrame) -> pd.DataFrame:
        vectors = {int(i): (list(s), list(p)) for i, s, p in zip(rows.item, rows.scores, rows.positions, strict=True)}
        run = probe(Memory(len(vectors), 3, vectors), 5, sum)
        best = sorted((sum(s) for s, _ in vectors.values()), reverse=True)[:5]
        return pd.DataFrame({"db": [int(rows.db.iloc[0])], "exact": [[o for o, _ in run.answer] == best]})

    out = None
    for i in range(4):
        one = build.build_vectors(build.rank_window(G.gen_ties(spark, 200, 3, 50, i))).withColumn("db", F.lit(i))
        out = one if out is None else out.unionByName(one)
    return out.groupBy("db").applyInPandas(replay, "db int, exact boolean")


# ---- streams -------------------------------------------------------------------------------------
_C = "CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents"
ENTRIES["stream_tumbling"] = (lambda s, d: windows.by_window(s, d, "1 day"), f"SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n, {_C} FROM events GROUP BY 1, 2")
ENTRIES["stream_sliding"] = (lambda s, d: windows.by_window(s, d, "2 hours", "1 hour"), "SELECT strftime(h, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n, " + _C + " FROM (SELECT *, unnest([date_trunc('hour', ts), date_trunc('hour', ts) - INTERVAL 1 HOUR]) AS h FROM events) x GROUP BY 1, 2")
ENTRIES["stream_session"] = (lambda s, d: windows.by_session(s, d, "30 minutes"), "SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, user_id, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events) a) b GROUP BY user_id, s")
ENTRIES["stream_late"] = (lambda s, d: windows.late_rows(s, d), "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM events GROUP BY 1 HAVING date_trunc('day', min(ts)) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)")
ENTRIES["stream_dedup_join"] = (lambda s, d: windows.deduplicated(s, d), "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")
ENTRIES["stream_interval_join"] = (lambda s, d: windows.paired(s, d), "SELECT a.event_id AS view_id, b.event_id AS buy_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
ENTRIES["stream_owners"] = (lambda s, d: windows.owners(s, d), "SELECT CAST(l AS INTEGER) AS list_id, CAST(coalesce(max(CASE WHEN pos = rn THEN pos END), 0) AS BIGINT) AS prefix_end FROM (SELECT l, pos, row_number() OVER (PARTITION BY l ORDER BY pos) AS rn FROM (SELECT event_id % 4 AS l, event_id // 4 + 1 AS pos FROM events) a) b GROUP BY l")
ENTRIES["stream_topk"] = (lambda s, d: windows.topk_batches(s, d, TYPES, 10), f"SELECT CAST(row_number() OVER (ORDER BY overall DESC, item) AS INTEGER) AS rank, item, overall FROM (SELECT user_id AS item, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS overall FROM events WHERE event_type IN ({', '.join(repr(t) for t in TYPES)}) GROUP BY user_id ORDER BY overall DESC, item LIMIT 10) x")

