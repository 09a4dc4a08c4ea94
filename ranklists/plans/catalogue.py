"""All queries of the engine with their SQL twins, by name."""
from __future__ import annotations

from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql import functions as F

from ranklists.functions.scoring import Score
from ranklists.model import CostModel, ListCatalog, TopKQuery, TopKResult
from ranklists.operators import audit, methods
from ranklists.operators.report import metered
from ranklists.plans import chooser, experiments, relops, workloads
from ranklists.plans.workloads import WORKLOADS, Workload, catalog, lists_sql, w1q

K = 20
Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

METHODS: dict[str, Callable[..., TopKResult]] = {
    "full_scan": methods.full_scan,
    "full_scan_lists": lambda c, q: methods.full_scan(c, q, plan="lists"),
    "fa": methods.fa,
    "ta": methods.threshold_scan,
    "ta_memo": lambda c, q: methods.threshold_scan(c, q, lookup="once"),
    "prefix_scan": methods.prefix_scan,
    "prefix_scan_frozen": lambda c, q: methods.prefix_scan(c, q, use_prefix=False),
    "prefix_probe_turns": lambda c, q: methods.prefix_probe(c, q, rounds="turns"),
    "prefix_probe_snapshot": lambda c, q: methods.prefix_probe(c, q, rounds="snapshot"),
    "prefix_probe_bulk": lambda c, q: methods.prefix_probe(c, q, rounds="bulk", width=256),
}


def _sum(m: int) -> str:
    return " + ".join(f"s{i + 1}" for i in range(m))


def answer_sql(w: Workload, k: int = K, f: str | None = None) -> str:
    f = f or _sum(w.m)
    return f"WITH w AS ({w.sql}) SELECT CAST(row_number() OVER (ORDER BY overall DESC, item) AS INTEGER) AS rank, item, overall FROM (SELECT item, {f} AS overall FROM w ORDER BY overall DESC, item LIMIT {k}) y"


def _add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        ORACLES[name] = sql


def _answer(method: str, w: Workload, k: int = K, score: Score | None = None) -> Query:
    return lambda spark, d: METHODS[method](catalog(spark, d, w), TopKQuery(k, score or Score.sum(), "strict")).answer


# ---- answers of every method on every workload --------------------------------------------------
for _w in ("w1", "w2", "w3", "w4", "w4d", "w5", "w6", "w10"):
    for _m in METHODS:
        if _m in ("full_scan_lists", "ta_memo", "prefix_scan_frozen") and _w != "w1":
            continue
        _add(f"{_m}_{_w}", _answer(_m, WORKLOADS[_w]), answer_sql(WORKLOADS[_w]))
for _w in ("w3b", "w6n", "w6r", "w6s", "w7", "w9"):
    for _m in ("full_scan", "ta", "prefix_scan", "prefix_probe_turns"):
        _add(f"{_m}_{_w}", _answer(_m, WORKLOADS[_w], 5 if _w == "w6n" else K), answer_sql(WORKLOADS[_w], 5 if _w == "w6n" else K))


def _found(method: str, name: str) -> Query:
    return lambda spark, d: METHODS[method](catalog(spark, d, name), TopKQuery(K, ties="strict")).answer


for _w, (_, _sql) in workloads.FOUND.items():  # lists that the data name: words of a passage, hosts
    for _m in ("full_scan", "ta", "prefix_scan", "prefix_probe_turns"):
        _add(f"{_m}_{_w}", _found(_m, _w), f"SELECT CAST(row_number() OVER (ORDER BY overall DESC, item) AS INTEGER) AS rank, item, overall FROM ({_sql}) x ORDER BY overall DESC, item LIMIT {K}")

# ---- scoring functions ---------------------------------------------------------------------------
_W2 = [f"s{i}" for i in range(1, 9)]
_WEIGHTS = [4, 3, 2, 1, 1, 2, 3, 4]
for _name, _score, _f in (
    ("sum", Score.sum(), _sum(8)), ("min", Score.min(), f"least({', '.join(_W2)})"), ("max", Score.max(), f"greatest({', '.join(_W2)})"),
    ("avg", Score.avg(), f"CAST({_sum(8)} AS DOUBLE) / 8"), ("weighted", Score.weighted(_WEIGHTS), " + ".join(f"{a} * {b}" for a, b in zip(_WEIGHTS, _W2, strict=True))),
    ("product", Score.product(), " * ".join(f"CAST({c} AS DOUBLE)" for c in _W2)),
):
    _add(f"score_{_name}_w2", _answer("prefix_scan", WORKLOADS["w2"], K, _score), answer_sql(WORKLOADS["w2"], K, _f if _name != "weighted" else f"CAST({_f} AS BIGINT)"))


_WEIGHTED5 = "CAST(" + " + ".join(f"{a} * s{i + 1}" for i, a in enumerate(workloads.WEIGHTS)) + " AS BIGINT)"
for _m in ("full_scan", "ta", "prefix_scan", "prefix_probe_turns"):
    _add(f"{_m}_w5_weighted", _answer(_m, WORKLOADS["w5"], K, Score.weighted(workloads.WEIGHTS)), answer_sql(WORKLOADS["w5"], K, _WEIGHTED5))
_TWICE_BEST = Score.custom(lambda c: F.aggregate(c, F.lit(0).cast("bigint"), lambda acc, x: acc + x) + F.array_max(c), lambda s: sum(s) + max(s))
for _m in ("full_scan", "prefix_scan", "prefix_probe_turns"):
    _add(f"score_custom_{_m}_w2", _answer(_m, WORKLOADS["w2"], K, _TWICE_BEST), answer_sql(WORKLOADS["w2"], K, f"{_sum(8)} + greatest({', '.join(_W2)})"))


def _monotone(spark: SparkSession, d: str) -> DataFrame:
    rows = [(s.name, s.violations(spark, 4)) for s in (Score.sum(), Score.min(), Score.max(), Score.avg(), Score.weighted([1, 0, 2, 3]), Score.product())]
    return spark.createDataFrame(rows, "name string, violations bigint")


_add("score_check", _monotone, "SELECT name, CAST(0 AS BIGINT) AS violations FROM (VALUES ('sum'), ('min'), ('max'), ('avg'), ('weighted'), ('product')) t(name)")


# ---- sweeps ----------------------------------------------------------------------------------------
def _k_sweep(spark: SparkSession, d: str) -> DataFrame:
    out = None
    for k in (1, 10, 20, 50, 100):
        one = _answer("prefix_scan", WORKLOADS["w1"], k)(spark, d).withColumn("k", F.lit(k))
        out = one if out is None else out.unionByName(one)
    return out


def _union(parts: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({p})" for p in parts)


_add("k_sweep_w1", _k_sweep, _union([f"SELECT *, {k} AS k FROM ({answer_sql(WORKLOADS['w1'], k)})" for k in (1, 10, 20, 50, 100)]))


def _m_sweep(spark: SparkSession, d: str) -> DataFrame:
    out = None
    for m in (2, 4, 8, 12, 18):
        one = _answer("prefix_scan", w1q(m))(spark, d).withColumn("m", F.lit(m))
        out = one if out is None else out.unionByName(one)
    return out


_add("m_sweep_w1q", _m_sweep, _union([f"SELECT *, {m} AS m FROM ({answer_sql(w1q(m))})" for m in (2, 4, 8, 12, 18)]))


# ---- stops and counters in closed form --------------------------------------------------------------
def closed_sql(w: Workload) -> str:
    """CTEs: vectors (item, first, last, overall), delta(row, thr), ends and lambda(row, thr)."""
    m = w.m
    return (
        f"WITH {lists_sql(w)}, vectors AS (SELECT item, min(pos) AS first, max(pos) AS last, CAST(sum(score) AS BIGINT) AS overall FROM lists GROUP BY item), "
        "delta AS (SELECT pos AS row, CAST(sum(score) AS BIGINT) AS thr FROM lists GROUP BY pos), "
        "ripe AS (SELECT list_id, pos, score, max(first) OVER (PARTITION BY list_id ORDER BY pos ROWS UNBOUNDED PRECEDING) AS ripe FROM lists JOIN vectors USING (item)), "
        "steps AS (SELECT list_id, ripe AS row, max(pos) AS prefix_end, min(score) AS score FROM ripe GROUP BY list_id, ripe), "
        f"ends AS (SELECT g.list_id, g.pos AS row, s.prefix_end, s.score FROM lists g ASOF JOIN steps s ON g.list_id = s.list_id AND g.pos >= s.row), "
        f"lam AS (SELECT row, CAST(sum(score) AS BIGINT) AS thr FROM ends GROUP BY row HAVING count(*) = {m}) ")


def stop_sql(w: Workload, k: int, curve: str) -> str:
    """The k-th least passing row: thresholds never rise, so rows above a score are counted."""
    return (f"SELECT max(pass) AS stop_row FROM (SELECT greatest(v.first, coalesce(c.row, (SELECT max(row) FROM {curve}))) AS pass FROM vectors v "
            f"ASOF LEFT JOIN (SELECT thr, min(row) AS row FROM {curve} GROUP BY thr) c ON v.overall >= c.thr ORDER BY pass LIMIT {k}) p")


def counters_sql(w: Workload, k: int, method: str) -> str:
    m = w.m
    stop = f"SELECT max(last) AS stop_row FROM (SELECT last FROM vectors ORDER BY last LIMIT {k}) f" if method == "fa" else stop_sql(w, k, "lam" if method == "prefix_scan" else "delta")
    a_r = {"fa": f"{m} * items_seen - {m} * stop_row", "ta_memo": f"{m - 1} * items_seen"}.get(method, f"{m * (m - 1)} * stop_row")
    return (f"{closed_sql(w)}, st AS ({stop}), n AS (SELECT stop_row, (SELECT count(*) FROM vectors WHERE first <= stop_row) AS items_seen FROM st) "
            f"SELECT '{method}' AS method, CAST(stop_row AS BIGINT) AS stop_row, CAST({m} * stop_row AS BIGINT) AS a_s, CAST({a_r} AS BIGINT) AS a_r, CAST(items_seen AS BIGINT) AS items_seen, "
            f"CAST({m} * stop_row + {a_r} - {m} * items_seen AS BIGINT) AS repeats FROM n")


def _report(method: str, w: str) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        one = METHODS[method](catalog(spark, d, w), TopKQuery(K)).report
        return one.select(F.lit(method).alias("method"), "stop_row", "a_s", "a_r", "items_seen", "repeats")

    return run


def _audit(method: str, w: str) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        cat, q = catalog(spark, d, w), TopKQuery(K)
        stop = {"fa": audit.fa_stop, "ta": audit.ta_stop, "prefix_scan": audit.prefix_scan_stop}[method](cat, q)
        return audit.counters(cat, stop, method)

    return run


for _w in ("w1", "w2", "w4", "w5"):
    for _m in ("fa", "ta", "ta_memo", "prefix_scan"):
        _add(f"{_m}_report_{_w}", _report(_m, _w), counters_sql(WORKLOADS[_w], K, _m))
        if _m != "ta_memo":
            _add(f"{_m}_audit_{_w}", _audit(_m, _w), counters_sql(WORKLOADS[_w], K, _m))


# ---- prefix-probe in SQL -----------------------------------------------------------------------------
def probe_cte(w: Workload, k: int, rounds: str, width: int = 1, growth: int = 1) -> str:
    """CTEs v (item, overall) and st: for each step the items seen so far, with the direct
    accesses until then. A step is a round, or with "turns" the turn of one list."""
    turns, m = rounds == "turns", w.m
    step = "(SELECT max(step) FROM st)"
    turn, ripe = (f"AND l.list_id = {step} % {m} + 1", f"{step} % {m} = {m - 1}") if turns else ("", "true")
    return (
        f"WITH RECURSIVE {lists_sql(w).replace('lists AS (', 'lists AS MATERIALIZED (')}, v AS MATERIALIZED (SELECT item, CAST(sum(score) AS BIGINT) AS overall FROM lists GROUP BY item), "
        "st AS (SELECT 0 AS step, CAST(NULL AS BIGINT) AS item, CAST(0 AS BIGINT) AS a_d, false AS done UNION ALL ("
        "WITH unseen AS MATERIALIZED (SELECT l.list_id, l.pos, l.item FROM lists l WHERE NOT EXISTS (SELECT 1 FROM st WHERE st.item = l.item)), "
        f"picked AS MATERIALIZED (SELECT list_id, item FROM unseen l WHERE true {turn} QUALIFY row_number() OVER (PARTITION BY list_id ORDER BY pos) <= {width} * CAST(pow({growth}, {step}) AS BIGINT)), "
        "now AS MATERIALIZED (SELECT item FROM st UNION SELECT item FROM picked), "
        "low AS (SELECT list_id, min(pos) - 1 AS prefix_end FROM unseen WHERE item NOT IN (SELECT item FROM picked) GROUP BY list_id), "
        "lam AS (SELECT CAST(sum(l.score) AS BIGINT) AS thr FROM lists l LEFT JOIN low e ON l.list_id = e.list_id WHERE l.pos = coalesce(e.prefix_end, (SELECT max(pos) FROM lists))), "
        f"ok AS (SELECT {ripe} AND ((SELECT count(*) FROM v JOIN now USING (item) WHERE overall >= (SELECT thr FROM lam)) >= {k} OR NOT EXISTS (SELECT 1 FROM low)) AS done) "
        f"SELECT {step} + 1, item, (SELECT max(a_d) FROM st) + (SELECT count(*) FROM picked), (SELECT done FROM ok) FROM now WHERE NOT (SELECT bool_or(done) FROM st)))")


def probe_sql(w: Workload, k: int, rounds: str, width: int = 1, growth: int = 1) -> str:
    """stop_row, a_d, a_r, items_seen, repeats and useless of a run."""
    per = w.m if rounds == "turns" else 1
    return (
        f"{probe_cte(w, k, rounds, width, growth)}, met AS (SELECT item, min(step) AS step FROM st WHERE item IS NOT NULL GROUP BY item), "
        f"best AS (SELECT step FROM met JOIN v USING (item) ORDER BY overall DESC, item LIMIT {k}), final AS (SELECT ceil(max(step) / {per}) * {per} AS step FROM best), "
        "f AS (SELECT max(step) AS steps, max(a_d) AS a_d, (SELECT count(*) FROM met) AS seen, (SELECT max(a_d) FROM st WHERE st.step = (SELECT step FROM final)) AS before FROM st) "
        f"SELECT CAST(steps // {per} AS BIGINT) AS stop_row, a_d, CAST({w.m - 1} * a_d AS BIGINT) AS a_r, CAST(seen AS BIGINT) AS items_seen, CAST({w.m} * (a_d - seen) AS BIGINT) AS repeats, CAST({w.m} * (a_d - before) AS BIGINT) AS useless FROM f")


def useless_sql(w: Workload, k: int, method: str) -> str:
    """Accesses of a scan after the row that met the last item of its answer."""
    stop = stop_sql(w, k, "lam" if method == "prefix_scan" else "delta")
    each = {"ta_memo": f"{w.m} * (stop_row - done) + {w.m - 1} * (SELECT count(*) FROM vectors WHERE first > done AND first <= stop_row)"}.get(method, f"{w.m * w.m} * (stop_row - done)")
    return (f"{closed_sql(w)}, st AS ({stop}), b AS (SELECT first FROM vectors, st WHERE first <= stop_row ORDER BY overall DESC, item LIMIT {k}), x AS (SELECT stop_row, (SELECT max(first) FROM b) AS done FROM st) "
            f"SELECT '{method}' AS method, CAST({each} AS BIGINT) AS useless FROM x")


def facts_sql(w: Workload, k: int, method: str) -> str:
    """method, stop_row, a_s, a_r, a_d, items_seen, repeats of any method."""
    cols = "CAST(stop_row AS BIGINT) AS stop_row, CAST(a_s AS BIGINT) AS a_s, CAST(a_r AS BIGINT) AS a_r, CAST(a_d AS BIGINT) AS a_d, CAST(items_seen AS BIGINT) AS items_seen, CAST(repeats AS BIGINT) AS repeats"
    if method == "full_scan":
        inner = f"SELECT count(*) AS stop_row, {w.m} * count(*) AS a_s, 0 AS a_r, 0 AS a_d, count(*) AS items_seen, 0 AS repeats FROM ({w.sql})"
    elif method.startswith("prefix_probe"):
        rounds = method.rsplit("_", 1)[1]
        inner = f"SELECT *, 0 AS a_s FROM ({probe_sql(w, k, rounds, *((256, 2) if rounds == 'bulk' else (1, 1)))})"
    else:
        inner = f"SELECT *, 0 AS a_d FROM ({counters_sql(w, k, method)})"
    return f"SELECT '{method}' AS method, {cols} FROM ({inner})"


#: Measures of a run beside its counters: execution cost with three bases of the logarithm.
BASES = (("cost_2", 2.0, "log2"), ("cost_e", 2.718281828459045, "ln"), ("cost_10", 10.0, "log10"))


def _facts(spark: SparkSession, cat: ListCatalog, k: int, names: Iterable[str], **more: object) -> list[tuple]:
    """A row a method: x, method, counters, accesses, rounded costs, and gains over TA (of
    execution cost with base 2, and of accesses) in hundredths of a per cent."""
    reports = {n: METHODS[n](cat, TopKQuery(k)).report.first() for n in names}

    def cost(r: Row, base: float) -> float:
        return CostModel(base=base).cost(cat.n, r.a_s, r.a_r, r.a_d)

    ta = reports["ta"]
    return [(*more.values(), n, r.stop_row, r.a_s, r.a_r, r.a_d, r.items_seen, r.repeats, r.accesses, *[round(cost(r, b)) for _, b, _ in BASES],
             round(1e4 * cost(ta, 2.0) / cost(r, 2.0)), round(1e4 * ta.accesses / r.accesses)) for n, r in reports.items()]


_FACTS = "method string, stop_row bigint, a_s bigint, a_r bigint, a_d bigint, items_seen bigint, repeats bigint, accesses bigint, " + ", ".join(f"{c} bigint" for c, _, _ in BASES) + ", cost_gain bigint, access_gain bigint"


def _facts_sql(w: Workload, k: int, names: Iterable[str], x: int | None = None) -> str:
    costs = {c: f"(a_s + (a_r + a_d) * {log}(CAST(n AS DOUBLE)))" for c, _, log in BASES}
    own = ", ".join(f"CAST(round({e}) AS BIGINT) AS {c}" for c, e in costs.items())
    lead = "" if x is None else f"{x} AS x, "
    rows = _union([facts_sql(w, k, n) for n in names])
    return (f"WITH r AS MATERIALIZED ({rows}), z AS (SELECT *, a_s + a_r + a_d AS accesses, (SELECT count(*) FROM ({w.sql})) AS n FROM r), t AS (SELECT {costs['cost_2']} AS tc, accesses AS ta FROM z WHERE method = 'ta') "
            f"SELECT {lead}method, stop_row, a_s, a_r, a_d, items_seen, repeats, CAST(accesses AS BIGINT) AS accesses, {own}, CAST(round(1e4 * tc / {costs['cost_2']}) AS BIGINT) AS cost_gain, CAST(round(1e4 * ta / accesses) AS BIGINT) AS access_gain FROM z, t")


_ALL = tuple(m for m in METHODS if m not in ("full_scan_lists", "prefix_scan_frozen"))
for _w in ("w1", "w2"):
    _add(f"measures_{_w}", lambda spark, d, w=_w: spark.createDataFrame(_facts(spark, catalog(spark, d, w), K, _ALL), _FACTS), _facts_sql(WORKLOADS[_w], K, _ALL))


def _useless(w: str, names: Iterable[str]) -> Query:
    return lambda spark, d: spark.createDataFrame([(n, METHODS[n](catalog(spark, d, w), TopKQuery(K)).report.first().useless) for n in names], "method string, useless bigint")


def _loads(spark: SparkSession, d: str) -> DataFrame:
    """Messages, payload and state at the originator, with lists at owners and on one node."""
    cat, q = catalog(spark, d, "w2"), TopKQuery(K)
    rows = [("ta", methods.threshold_scan(cat, q).report.first())]
    rows += [(f"prefix_scan {at}", methods.prefix_scan(cat, q, deployment=at).report.first()) for at in ("owners", "local")]
    rows += [(f"prefix_probe {at}", methods.prefix_probe(cat, q, rounds="snapshot", deployment=at).report.first()) for at in ("owners", "local")]
    return spark.createDataFrame([(n, r.messages, r.payload if not n.startswith("prefix_probe o") else None, r.originator_state) for n, r in rows], "method string, messages bigint, payload bigint, originator_state bigint")


def _loads_sql(w: Workload, k: int) -> str:
    m = w.m
    scans = {x: f"({facts_sql(w, k, x)})" for x in ("ta", "prefix_scan", "prefix_probe_snapshot")}
    parts = [("ta", "ta", "2 * acc", "acc", f"{k}"), ("prefix_scan", "prefix_scan owners", "2 * acc", "2 * acc", f"{m} * items_seen"), ("prefix_scan", "prefix_scan local", "0", "0", f"{m} * items_seen"),
             ("prefix_probe_snapshot", "prefix_probe owners", "2 * acc", "NULL", f"{k + m}"), ("prefix_probe_snapshot", "prefix_probe local", "0", "0", f"{k + m} + {m} * items_seen")]
    return _union([f"SELECT '{n}' AS method, CAST({a} AS BIGINT) AS messages, CAST({b} AS BIGINT) AS payload, CAST({c} AS BIGINT) AS originator_state FROM (SELECT *, a_s + a_r + a_d AS acc FROM {scans[x]})" for x, n, a, b, c in parts])


_add("loads_w2", _loads, _loads_sql(WORKLOADS["w2"], K))
for _w in ("w1", "w2"):
    _add(f"useless_{_w}", _useless(_w, ("ta", "ta_memo", "prefix_scan")), _union([useless_sql(WORKLOADS[_w], K, n) for n in ("ta", "ta_memo", "prefix_scan")]))
    for _m in ("prefix_probe_turns", "prefix_probe_snapshot", "prefix_probe_bulk"):
        _r = _m.rsplit("_", 1)[1]
        _add(f"probe_report_{_r}_{_w}", lambda spark, d, m=_m, w=_w: METHODS[m](catalog(spark, d, w), TopKQuery(K)).report.select("stop_row", "a_d", "a_r", "items_seen", "repeats", "useless"),
             probe_sql(WORKLOADS[_w], K, _r, *((256, 2) if _r == "bulk" else (1, 1))))


# ---- worked examples: all counters of a method for the three best parts ------------------------------
_EXAMPLE_METHODS = ("fa", "ta", "prefix_scan", "prefix_probe_turns", "prefix_probe_snapshot")


def _example(which: int, method: str) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        one = METHODS[method](catalog(spark, d, f"w{which}"), TopKQuery(3)).report
        useless = F.lit(0).cast("bigint") if method == "fa" else F.col("useless")  # FA's answer comes with its last lookup
        return one.select(F.lit(which).alias("which"), F.lit(method).alias("method"), F.col("stop_row").alias("rounds"), "a_s", "a_r", "a_d", "items_seen", "repeats", useless.alias("useless"))

    return run


def _example_sql(which: int, method: str) -> str:
    w = WORKLOADS[f"w{which}"]
    useless = "SELECT CAST(0 AS BIGINT) AS useless" if method == "fa" else probe_sql(w, 3, method.rsplit("_", 1)[1]) if method.startswith("prefix_probe") else useless_sql(w, 3, method)
    return f"SELECT {which} AS which, f.method, f.stop_row AS rounds, f.a_s, f.a_r, f.a_d, f.items_seen, f.repeats, u.useless FROM ({facts_sql(w, 3, method)}) f, ({useless}) u"


for _x in (1, 2):
    for _m in _EXAMPLE_METHODS:
        _add(f"example{_x}_{_m}", _example(_x, _m), _example_sql(_x, _m))


def _dominance(spark: SparkSession, d: str) -> DataFrame:
    """Accesses saved from each method to the next better one: never less than 0."""
    at = {r[0]: r for r in _facts(spark, catalog(spark, d, "w1"), K, ("ta", "prefix_scan", "prefix_probe_snapshot", "prefix_probe_turns"))}
    acc = {n: r[7] for n, r in at.items()}
    rows = [("prefix_scan over ta", acc["ta"] - acc["prefix_scan"]), ("snapshot over prefix_scan", acc["prefix_scan"] - acc["prefix_probe_snapshot"]), ("turns over prefix_scan", acc["prefix_scan"] - acc["prefix_probe_turns"]), ("repeats of turns", at["prefix_probe_turns"][6])]
    return spark.createDataFrame(rows, "claim string, saved bigint")


def _dominance_sql(w: Workload) -> str:
    acc = {n: f"(SELECT a_s + a_r + a_d FROM ({facts_sql(w, K, n)}))" for n in ("ta", "prefix_scan", "prefix_probe_snapshot", "prefix_probe_turns")}
    rows = [("prefix_scan over ta", "ta", "prefix_scan"), ("snapshot over prefix_scan", "prefix_scan", "prefix_probe_snapshot"), ("turns over prefix_scan", "prefix_scan", "prefix_probe_turns")]
    return _union([f"SELECT '{c}' AS claim, CAST({acc[a]} - {acc[b]} AS BIGINT) AS saved" for c, a, b in rows] + [f"SELECT 'repeats of turns' AS claim, repeats AS saved FROM ({facts_sql(w, K, 'prefix_probe_turns')})"])


_add("dominance_w1", _dominance, _dominance_sql(WORKLOADS["w1"]))


def _curve(fn: Callable, w: str) -> Query:
    return lambda spark, d: fn(catalog(spark, d, w), TopKQuery(K))


for _w in ("w1", "w2"):
    _add(f"delta_curve_{_w}", _curve(audit.delta_curve, _w), f"{closed_sql(WORKLOADS[_w])} SELECT CAST(row AS BIGINT) AS row, thr AS threshold FROM delta")
    _add(f"lambda_curve_{_w}", _curve(audit.lambda_curve, _w), f"{closed_sql(WORKLOADS[_w])} SELECT CAST(row AS BIGINT) AS row, thr AS threshold FROM lam")


def _ends(spark: SparkSession, d: str) -> DataFrame:
    at = audit.prefix_ends(catalog(spark, d, "w1"))
    return at.select("row", F.posexplode("ends").alias("i", "prefix_end")).select("row", (F.col("i") + 1).alias("list_id"), "prefix_end")


_add("prefix_ends_w1", _ends, f"{closed_sql(WORKLOADS['w1'])} SELECT CAST(row AS BIGINT) AS row, CAST(list_id AS INTEGER) AS list_id, CAST(prefix_end AS BIGINT) AS prefix_end FROM ends")


# ---- experiments on the given tables: all measures at each point of a sweep ------------------------
_SWEPT = ("fa", "ta", "prefix_scan", "prefix_probe_snapshot")
_SWEEPS = {
    "e1_e2_e3": [(m, w1q(m), K) for m in (2, 4, 8, 12, 18)], "e4_e5_e6": [(m, workloads.first_lists(WORKLOADS["w5"], m), K) for m in (2, 4, 8, 12, 18)],
    "e7_e8_e9": [(m, workloads.first_lists(WORKLOADS["w2"], m), K) for m in (2, 4, 6, 8)],
    "e10": [(k, WORKLOADS["w1"], k) for k in (1, 10, 20, 50, 100)], "e11_e12": [(k, WORKLOADS["w2"], k) for k in (1, 10, 20, 50, 100)],
    "e13": [(x, workloads.first_quarters(WORKLOADS["w1"], x), K) for x in (1, 2, 4)], "e14_e15": [(x, workloads.first_quarters(WORKLOADS["w2"], x), K) for x in (1, 2, 4)],
}


def _sweep(points: list[tuple[int, Workload, int]]) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        rows = [r for x, w, k in points for r in _facts(spark, catalog(spark, d, w), k, _SWEPT, x=x)]
        return spark.createDataFrame(rows, f"x int, {_FACTS}")

    return run


for _name, _points in _SWEEPS.items():
    _add(f"experiment_{_name}_twin", _sweep(_points), _union([_facts_sql(w, k, _SWEPT, x) for x, w, k in _points]))


def _managers(spark: SparkSession, d: str) -> DataFrame:
    """The prefix end that each manager keeps after the same positions: those of the first list
    that prefix-scan sees down to its stop."""
    cat = catalog(spark, d, "w2")
    stop = methods.prefix_scan(cat, TopKQuery(K)).report.first().stop_row
    seen = [r.p for r in methods.upto(cat, stop).select("item", F.get("positions", F.lit(0)).alias("p"), "first").orderBy("first", "item").collect()]  # the items of a stop
    return spark.createDataFrame([(name, len(seen), end) for name, end in experiments.manager_ends(cat.n, seen)], "manager string, seen bigint, prefix_end bigint")


_add("experiment_e16", _managers, f"{closed_sql(WORKLOADS['w2'])}, st AS ({stop_sql(WORKLOADS['w2'], K, 'lam')}), e AS (SELECT prefix_end FROM ends, st WHERE list_id = 1 AND row = stop_row), "
     "u AS (SELECT count(*) AS seen FROM vectors, st WHERE first <= stop_row) SELECT manager, CAST(seen AS BIGINT) AS seen, CAST(prefix_end AS BIGINT) AS prefix_end FROM (VALUES ('set'), ('bits'), ('tree')) t(manager), e, u")
_add("experiment_e16_times", lambda spark, d: spark.createDataFrame(experiments.manager_overhead(), "manager string, n int, accesses int, microseconds double, bytes bigint"))
_add("experiment_claims", lambda spark, d: experiments.claims(spark), "SELECT claim, true AS holds FROM (VALUES " + ", ".join(f"('{c}')" for c in experiments.CLAIMS) + ") t(claim)")
# One published point of each kind of generated database and axis (all points: experiments.run, bench.py).
for _name, _x in (("E1", 18), ("E4", 8), ("E7", 18), ("E8", 8), ("E9", 8), ("E10", 100), ("E13", 200_000), ("E15", 200_000)):
    _add(f"experiment_{_name.lower()}_generated", lambda spark, d, name=_name, x=_x: experiments.run(spark, name, seeds=(1,), xs=(x,)).drop("response_ms"))


def _physical(spark: SparkSession, d: str) -> DataFrame:
    """Spark's own counters of each method on one workload, beside its logical accesses."""
    cat, q, out = catalog(spark, d, "w2"), TopKQuery(K), None
    cat.vectors.count()
    for name, method in METHODS.items():
        result, facts = metered(spark, lambda method=method: method(cat, q))
        one = facts.crossJoin(result.report.select("accesses")).withColumn("method", F.lit(name))  # one row each
        out = one if out is None else out.unionByName(one)
    return out


_add("physical_w2", _physical)
_add("optimality_ratio", lambda spark, d: experiments.optimality_ratios(spark))
_add("auto_w1", lambda spark, d: chooser.topk(catalog(spark, d, "w1"), TopKQuery(K, ties="strict")).answer, answer_sql(WORKLOADS["w1"]))
_add("auto_cost_w2", lambda spark, d: chooser.topk(catalog(spark, d, "w2"), TopKQuery(K, ties="strict"), objective="cost").answer, answer_sql(WORKLOADS["w2"]))

for _name, (_query, _sql) in relops.ENTRIES.items():
    _add(_name, _query, _sql)
