"""Worked examples, dominance, correctness against a full scan, closed forms, managers."""
import os
import random
import subprocess
import sys
from concurrent.futures import ThreadPoolExecutor

import pytest
from pyspark.sql import functions as F

from ranklists.functions.scoring import Score
from ranklists.model import CostModel, TopKQuery
from ranklists.operators import audit, build, methods, seen
from ranklists.operators.stepwise import Memory, probe, scan
from ranklists.plans import chooser
from ranklists.sources import generators as G


def memory(n, m, seed, levels=None, alpha=None):
    rng = random.Random(seed)
    base = {i: rng.random() for i in range(1, n + 1)}
    score = {i: [(base[i] + (alpha or 1) * rng.random()) if alpha else (rng.randrange(levels) if levels else rng.gauss(0, 1)) for _ in range(m)] for i in base}
    pos = {i: [0] * m for i in base}
    for j in range(m):
        for p, i in enumerate(sorted(base, key=lambda i: (-score[i][j], i)), 1):
            pos[i][j] = p
    return Memory(n, m, {i: (score[i], pos[i]) for i in base})


@pytest.mark.parametrize("seed", range(40))
def test_theorems_on_random_databases(seed):
    rng = random.Random(seed)
    n, m, k = rng.randint(5, 120), rng.randint(1, 6), rng.randint(1, 5)
    db = memory(n, m, seed, levels=rng.choice([None, None, 3]), alpha=rng.choice([None, 0.1]))
    best = sorted((sum(s) for s, _ in db.vectors.values()), reverse=True)[:k]
    runs = {x: scan(db, k, sum, x) for x in ("fa", "ta", "prefix_scan")}
    runs |= {r: probe(db, k, sum, rounds=r) for r in ("turns", "snapshot")}
    for r in runs.values():
        assert [o for o, _ in r.answer] == pytest.approx(best)
    total = {x: r.a_s + r.a_r + r.a_d for x, r in runs.items()}
    assert runs["prefix_scan"].rounds <= runs["ta"].rounds <= runs["fa"].rounds
    assert total["turns"] <= total["prefix_scan"] <= total["ta"] and total["snapshot"] <= total["prefix_scan"]
    assert total["ta"] == m * m * runs["ta"].rounds
    assert total["turns"] == len(runs["turns"].touched)  # no position twice
    strict = sorted(((sum(s), -i) for i, (s, _) in db.vectors.items()), reverse=True)[:k]
    for x in ("fa", "ta", "prefix_scan"):
        assert {i for _, i in scan(db, k, sum, x, "strict").answer} == {-i for _, i in strict}
    for t in runs["prefix_scan"].trace:
        assert t[3] <= t[2] + 1e-9


@pytest.mark.parametrize("seed", range(25))
def test_managers_agree(seed):
    rng = random.Random(seed)
    n = rng.randint(2, 60)
    order = rng.sample(range(1, n + 1), n)
    if seed == 0:
        order = [2, *[p for p in order if p != 2]]
    a, b, c, d = seen.SeenSet(), seen.SeenBits(n), seen.SeenTree(4), seen.SeenRuns()
    for p in order + order[:3]:
        assert a.add(p) == b.add(p) == c.add(p) == d.add(p)
    assert b.end == n == c.size


def test_tree_keeps_its_leaves_linked_and_level():
    rng = random.Random(3)
    for order, keys in ((3, 2_000), (64, 20_000)):
        tree = seen.SeenTree(order)
        for p in rng.sample(range(1, keys + 1), keys):
            end = tree.add(p)
        assert end == keys and tree.size == keys

        def leaves(node, depth=0):
            return [(node, depth)] if isinstance(node, seen._Leaf) else [x for kid in node.kids for x in leaves(kid, depth + 1)]

        own = leaves(tree.root)
        assert len({depth for _, depth in own}) == 1 and [k for leaf, _ in own for k in leaf.keys] == list(range(keys + 1))
        assert all(a.next is b for (a, _), (b, _) in zip(own, own[1:], strict=False)) and max(len(leaf.keys) for leaf, _ in own) <= order


def test_worked_examples_through_the_engine(spark):
    one, two = G.example_db(spark, 1), G.example_db(spark, 2)
    q = TopKQuery(3)
    assert [(r.item, r.overall) for r in methods.prefix_scan(one, q).answer.orderBy("rank").collect()] == [(8, 71), (3, 70), (5, 70)]
    report = {m: f(one, q, first_block=2, growth=2).report.first() for m, f in (("ta", methods.threshold_scan), ("ps", methods.prefix_scan))}
    assert (report["ta"].stop_row, report["ta"].a_s, report["ta"].a_r, report["ta"].repeats) == (6, 18, 36, 27)
    assert (report["ps"].stop_row, report["ps"].a_s, report["ps"].a_r, report["ps"].prefix_ends, report["ps"].threshold) == (3, 9, 18, [9, 9, 6], 43)
    fa = methods.fa(one, q).report.first()
    assert (fa.stop_row, fa.a_s, fa.items_seen, fa.a_r) == (8, 24, 10, 6)
    assert methods.prefix_scan(two, q).report.first().accesses == 63
    for rounds in ("turns", "snapshot"):
        r = methods.prefix_probe(two, q, rounds=rounds, window=2).report.first()
        assert (r.accesses, r.a_d, r.stop_row) == (36, 12, 4)
    assert methods.full_scan(one, q).report.first().accesses == 42
    assert [r.threshold for r in audit.delta_curve(one, q).orderBy("row").limit(10).collect()] == [88, 84, 80, 75, 72, 63, 52, 42, 36, 33]


@pytest.mark.parametrize("make", ["uniform", "gaussian", "ties", "correlated", "reverse"])
def test_engine_equals_stepwise(spark, make):
    n, m, k = 150, 3, 7
    if make == "correlated":
        cat = G.correlated_catalog(spark, n, m, 0.05, 3)
    else:
        lists = {"uniform": lambda: G.gen_uniform(spark, n, m, 1), "gaussian": lambda: G.gen_gaussian(spark, n, m, 2), "ties": lambda: G.gen_ties(spark, n, m, 4, 3), "reverse": lambda: G.gen_reverse(spark, n)}[make]()
        m = 2 if make == "reverse" else m
        cat = build.build_catalog(lists, m)
    assert all(v == 0 for v in build.validate(cat).first())
    db = Memory(n, m, {r.item: (list(r.scores), list(r.positions)) for r in cat.vectors.collect()})
    for ties in ("any", "strict"):
        q = TopKQuery(k, ties=ties)
        for name, run, got in (("ta", scan(db, k, Score.sum().local, "ta", ties), methods.threshold_scan(cat, q, first_block=7, growth=2)),
                               ("prefix_scan", scan(db, k, Score.sum().local, "prefix_scan", ties), methods.prefix_scan(cat, q, first_block=7, growth=3)),
                               ("fa", scan(db, k, Score.sum().local, "fa", ties), methods.fa(cat, q))):
            r = got.report.first()
            assert (r.stop_row, r.items_seen, r.accesses) == (run.rounds, len(run.seen), run.a_s + run.a_r), (name, ties)
            assert sorted(x.overall for x in got.answer.collect()) == pytest.approx(sorted(o for o, _ in run.answer))
    q = TopKQuery(k)
    assert audit.ta_stop(cat, q).first()[0] == scan(db, k, Score.sum().local, "ta").rounds
    assert audit.prefix_scan_stop(cat, q).first()[0] == scan(db, k, Score.sum().local, "prefix_scan").rounds
    for rounds in ("turns", "snapshot"):
        r = methods.prefix_probe(cat, q, rounds=rounds, window=4).report.first()
        x = probe(db, k, Score.sum().local, rounds=rounds)
        assert (r.accesses, r.useless, r.prefix_ends) == (x.a_d + x.a_r, x.useless(), x.ends)
    for method in (methods.threshold_scan, methods.prefix_scan):  # blocks on the driver and distributed blocks are one method
        for ties in ("any", "strict"):
            near, far = (method(cat, TopKQuery(k, ties=ties), first_block=9, growth=4, local_cells=c) for c in (None, 0))
            same = [c for c in near.report.columns if c not in ("response_ms", "jobs")]
            assert near.report.select(same).collect() == far.report.select(same).collect() and near.answer.collect() == far.answer.collect()
            x = scan(db, k, Score.sum().local, "ta" if method is methods.threshold_scan else "prefix_scan", ties)
            assert near.report.first().useless == x.useless()
    bulk = methods.prefix_probe(cat, q, rounds="bulk", width=16)
    assert sorted(x.overall for x in bulk.answer.collect()) == pytest.approx(sorted(o for o, _ in probe(db, k, Score.sum().local).answer))


def brute_bulk(db, k, f, width, growth):
    """Rounds, direct accesses, items seen, ends and the accesses after the answer was there."""
    seen_items, rounds, a_d, ends, after, met = set(), 0, 0, [0] * db.m, [0], {}
    while min(ends) < db.n:
        rounds += 1
        new = set()
        for i in range(db.m):
            left = [p for p in sorted(db.at[i]) if db.at[i][p] not in seen_items][:width]
            a_d += len(left)
            new |= {db.at[i][p] for p in left}
        met |= {d: rounds for d in new}
        seen_items |= new
        after.append(a_d * db.m)
        ends = [next((p - 1 for p in sorted(db.at[i]) if db.at[i][p] not in seen_items), db.n) for i in range(db.m)]
        best = sorted(((f(db.vectors[d][0]), -d) for d in seen_items), reverse=True)[:k]
        if len(best) == k and best[-1][0] >= f([db.score(i, ends[i]) for i in range(db.m)]):
            break
        width *= growth
    return rounds, a_d, len(seen_items), ends, after[-1] - after[max(met[-d] for _, d in best)]


@pytest.mark.parametrize(("n", "m", "k", "width", "growth", "levels"), [(60, 2, 3, 1, 1, None), (200, 4, 5, 3, 2, None), (150, 3, 4, 10, 1, 5), (90, 5, 90, 7, 3, None)])
def test_bulk_rounds_one_by_one(spark, n, m, k, width, growth, levels):
    cat = build.build_catalog(G.gen_ties(spark, n, m, levels, 3) if levels else G.gen_uniform(spark, n, m, 3), m)
    db = Memory(n, m, {r.item: (list(r.scores), list(r.positions)) for r in cat.vectors.collect()})
    r = methods.prefix_probe(cat, TopKQuery(k), rounds="bulk", width=width, growth=growth).report.first()
    assert (r.stop_row, r.a_d, r.items_seen, r.prefix_ends, r.useless) == brute_bulk(db, k, Score.sum().local, width, growth)


def test_traces_and_rooms(spark):
    """Traces have a row a round; a replay beyond its room is refused, not turned into another variant."""
    one, q = G.example_db(spark, 1), TopKQuery(3)
    rows = methods.prefix_scan(one, q, trace=True).trace.orderBy("round").collect()
    assert [(r.round, r["lambda"], r.items) for r in rows][-1] == (3, 43.0, [8, 3, 5]) and [r.delta for r in rows] == [88, 84, 80]
    assert methods.threshold_scan(one, q, trace=True).trace.count() == 6
    probed = methods.prefix_probe(one, q, trace=True)
    assert probed.trace.count() == probed.report.first().stop_row and methods.prefix_probe(one, q).trace is None
    assert (methods.threshold_scan(one, q).report.first().useless, methods.prefix_scan(one, q).report.first().useless) == (27, 0)
    cat = build.build_catalog(G.gen_uniform(spark, 2000, 3, 1), 3)
    for rounds in ("turns", "snapshot"):
        whole = methods.prefix_probe(cat, q, rounds=rounds, window=1)
        assert whole.report.first().a_d == methods.prefix_probe(cat, q, rounds=rounds, window=2000).report.first().a_d
        with pytest.raises(methods.ReplayTooDeep):
            methods.prefix_probe(cat, q, rounds=rounds, local_cells=30)


@pytest.mark.parametrize("make", ["uniform", "ties", "correlated", "text"])
def test_streamed_replay_equals_the_replay(spark, monkeypatch, make):
    """A replay that outgrows the driver's room goes on over streams: the same report and answer."""
    n, m = 700, 4
    lists = {"ties": lambda: G.gen_ties(spark, n, m, 9, 3)}.get(make, lambda: G.gen_uniform(spark, n, m, 2))()
    if make == "text":
        lists = lists.withColumn("item", F.format_string("i%05d", "item"))
    cat = G.correlated_catalog(spark, n, m, 0.05, 3) if make == "correlated" else build.build_catalog(lists, m)
    for rounds, ties in (("turns", "strict"), ("snapshot", "any"), ("turns", "any")):
        q = TopKQuery(9, ties=ties)
        runs = []
        for room in (methods.LOCAL_CELLS, 300):
            monkeypatch.setattr(methods, "LOCAL_CELLS", room)
            monkeypatch.setattr(methods, "PAGE_CELLS", 200)
            r = methods.prefix_probe(cat, q, rounds=rounds)
            runs.append((r.report.drop("response_ms", "jobs", "rows_scanned", "rows_overshoot").collect(), r.answer.orderBy("rank").collect()))
        monkeypatch.setattr(methods, "LOCAL_CELLS", 4_000_000)
        assert runs[0] == runs[1]


def test_large_database_is_replayed_without_starting_anew(spark, monkeypatch):
    """Only streamed lists are read where a database doesn't fit the driver's room, each block once."""
    cat = build.build_catalog(G.gen_uniform(spark, 700, 4, 2), 4)
    small = methods.prefix_probe(cat, TopKQuery(9), rounds="snapshot").report.first()
    monkeypatch.setattr(methods, "LOCAL_CELLS", 300)
    monkeypatch.setattr(methods, "_window", lambda *a: pytest.fail("a replay was begun that can't be ended"))
    for cells in (200, 1600, 400_000):  # many stored blocks, one, none
        monkeypatch.setattr(methods, "PAGE_CELLS", cells)
        large = methods.prefix_probe(cat, TopKQuery(9), rounds="snapshot", window=8).report.first()
        assert (large.a_d, large.prefix_ends, large.items_seen, large.useless) == (small.a_d, small.prefix_ends, small.items_seen, small.useless)


def test_leading_values_are_counted_by_halving(spark):
    values = [9, 7, 7, 4, 4, 4, 1]
    rows = spark.range(12).select("id", methods._leading(values, lambda x: F.col("id") < x).alias("got"), methods._leading(values[:1], lambda x: F.col("id") <= x).alias("one")).collect()
    assert [(r.got, r.one) for r in rows] == [(sum(i < v for v in values), int(i <= 9)) for i in range(12)]


@pytest.mark.parametrize("ties", ["any", "strict"])
def test_distributed_block_takes_few_jobs(spark, ties):
    """Three jobs a narrowing (two without prefix ends), one for the ends of the block, two for its facts."""
    cat, q = build.build_catalog(G.gen_ties(spark, 600, 3, 40, 3), 3), TopKQuery(5, ties=ties)
    cat.vectors.count()
    for run, jobs in ((methods.threshold_scan, 6), (methods.prefix_scan, 9)):
        near, far = run(cat, q, first_block=600), run(cat, q, first_block=600, local_cells=0)
        assert near.report.drop("response_ms", "jobs").collect() == far.report.drop("response_ms", "jobs").collect()
        assert near.answer.collect() == far.answer.collect() and far.report.first().jobs == jobs


def test_table_below_a_database_is_read_once(spark):
    """The lists are not made a second time for their vectors, and are not kept after."""
    made = spark.sparkContext.accumulator(0)

    def counted(i):
        made.add(1)
        return i

    wide = spark.range(50, numPartitions=2).select("id", F.udf(counted, "bigint")("id").alias("worth"))
    lists = build.build_lists(wide, "id", {"s1": F.col("worth")})
    cat = build.build_catalog(lists, 1)
    assert cat.vectors.count() == cat.n == 50 and not lists.storageLevel.useMemory
    assert made.value == 50


def test_physical_counters(spark):
    from ranklists.operators.report import metered

    cat, q = build.build_catalog(G.gen_uniform(spark, 3000, 3, 1), 3), TopKQuery(5)
    cat.vectors.count()
    full, one = metered(spark, lambda: methods.full_scan(cat, q))
    near, two = metered(spark, lambda: methods.prefix_scan(cat, q))
    far, three = metered(spark, lambda: methods.prefix_scan(cat, q, local_cells=0))
    assert one.first().jobs >= 1 and one.first().rows_read >= 1 and two.first().jobs < three.first().jobs
    assert near.report.first().accesses == far.report.first().accesses and full.answer.count() == 5


METER = """
import sys
from pyspark.sql import SparkSession
b = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "2").config("spark.appStateStore.asyncTracking.enable", "false")
spark = b.config("spark.ui.retainedStages", sys.argv[1]).config("spark.ui.retainedJobs", sys.argv[2]).getOrCreate()
from ranklists.model import TopKQuery
from ranklists.operators import build, methods
from ranklists.operators.report import metered
from ranklists.sources import generators as G
cat = build.build_catalog(G.gen_uniform(spark, 300, 3, 1), 3)
for _ in range(20):
    spark.range(10).groupBy("id").count().collect()
try:
    print("counted", *metered(spark, lambda: methods.prefix_scan(cat, TopKQuery(5), local_cells=0))[1].first())
except RuntimeError as e:
    print("refused", str(e).split()[-1])
"""


def test_physical_counters_of_a_long_session():
    """A status store that forgets skipped stages changes no figure; one that has lost what ran is refused."""
    def told(*retained):
        run = subprocess.run([sys.executable, "-c", METER, *retained], capture_output=True, text=True, timeout=300, cwd=os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
        return next((line for line in run.stdout.splitlines() if line.startswith(("counted", "refused"))), run.stderr[-2000:])

    with ThreadPoolExecutor() as side_by_side:
        whole, *rest = side_by_side.map(told, ("1000", "40", "4", "1000"), ("1000", "1000", "1000", "4"))
    assert whole.startswith("counted") and rest == [whole, "refused spark.ui.retainedStages", "refused spark.ui.retainedJobs"]


@pytest.mark.parametrize("shape", [(3, 3), (4, 5), (5, 8)])
def test_adversaries_reach_the_ratios(spark, shape):
    m, u = shape
    a, b = G.gen_adversary(spark, m, u, False), G.gen_adversary(spark, m, u, True)
    q = TopKQuery(3)
    assert methods.threshold_scan(a, q).report.first().stop_row == (m - 1) * u and methods.prefix_scan(a, q).report.first().stop_row == u
    assert methods.prefix_scan(b, q).report.first().accesses == ((m - 1) * u + 1) * m * m
    assert methods.prefix_probe(b, q).report.first().accesses == (u + 1) * m * m


def test_items_of_any_type(spark):
    lists = G.gen_ties(spark, 80, 3, 4, 2).withColumn("item", F.concat(F.lit("d"), F.col("item").cast("string")))
    cat, q = build.build_catalog(lists, 3), TopKQuery(9, ties="strict")
    want = methods.full_scan(cat, q).answer.collect()
    for run in (methods.fa, methods.threshold_scan, methods.prefix_scan, methods.prefix_probe, lambda c, q: methods.prefix_probe(c, q, rounds="bulk", width=3), lambda c, q: methods.prefix_scan(c, q, local_cells=0)):
        assert run(cat, q).answer.collect() == want


def test_prefix_frozen_is_ta_and_memo_counts_fewer(spark):
    cat = build.build_catalog(G.gen_uniform(spark, 300, 4, 9), 4)
    q = TopKQuery(5)
    ta, frozen, memo = methods.threshold_scan(cat, q).report.first(), methods.prefix_scan(cat, q, use_prefix=False).report.first(), methods.threshold_scan(cat, q, lookup="once").report.first()
    assert ta.stop_row == frozen.stop_row == memo.stop_row and memo.a_r <= ta.a_r
    assert methods.threshold_scan(cat, q, CostModel(c_r=1)).report.first().exec_cost == ta.accesses


def test_edges(spark):
    cat = build.build_catalog(G.gen_ties(spark, 10, 1, 3, 1), 1)
    for k in (1, 10, 25):
        for run in (methods.full_scan, methods.fa, methods.threshold_scan, methods.prefix_scan, methods.prefix_probe):
            assert run(cat, TopKQuery(k)).answer.count() == min(k, 10)
    empty = build.build_catalog(spark.createDataFrame([], "list_id int, item bigint, score double"), 2)
    for run in (methods.full_scan, methods.threshold_scan, methods.prefix_scan, methods.prefix_probe, methods.fa):
        assert run(empty, TopKQuery(3)).answer.count() == 0
    with pytest.raises(ValueError):
        Score.weighted([1, -1])
    with pytest.raises(ValueError):
        Score.custom(lambda s: -F.element_at(s, 1), lambda s: -s[0], spark=spark)


def test_distributed_ranks_and_managers(spark):
    lists = G.gen_ties(spark, 500, 3, 7, 5)
    a, b = build.rank_window(lists), build.rank_ranges(lists, 9)
    assert a.select("list_id", "item", "pos").exceptAll(b.select("list_id", "item", "pos")).isEmpty() and b.count() == 1500
    rng = random.Random(1)
    rows = [(i, p) for i in (1, 2, 3) for p in set(rng.choices(range(1, 80), k=200 if i < 3 else 20)) - ({1} if i == 3 else set())] + [(4, p) for p in range(1, 40_001)]
    at = spark.createDataFrame(rows, "list_id int, pos bigint")
    want = {r.list_id: r.prefix_end for r in seen.ends_by_rescan(at).collect()}
    for f in (seen.ends_by_bitmap, seen.ends_by_islands, lambda s: seen.ends_by_running_max(s, 8), lambda s: seen.ends_by_running_max(s)):
        assert {r.list_id: r.prefix_end for r in f(at).collect()} == want
    assert want[3] == 0 and want[4] == 40_000


def test_correlated_placement(spark):
    rows = G.gen_correlated(spark, 400, 3, 0.05, 7).collect()
    for i in (1, 2, 3):
        assert sorted(r.pos for r in rows if r.list_id == i) == list(range(1, 401))
        assert all(r.score == pytest.approx(r.pos ** -0.7) for r in rows if r.list_id == i)
    first = {r.item: r.pos for r in rows if r.list_id == 1}
    off = sorted(abs(r.pos - first[r.item]) for r in rows if r.list_id == 2)
    assert off[200] <= 40


def test_chooser_and_vectors_layout(spark, tmp_path):
    from ranklists.sources import tables

    cat = build.build_catalog(G.gen_uniform(spark, 3000, 3, 1), 3)
    q = TopKQuery(5)
    assert chooser.choose(cat, q).method == "full_scan" and "chosen" in chooser.explain(cat, q)
    assert {e.method for e in chooser.estimates(cat, q)} == {"full_scan", "fa", "ta", "prefix_scan", "prefix_probe"}
    close = G.correlated_catalog(spark, 3000, 8, 0.002, 1)
    by = {e.method: e for e in chooser.estimates(close, q)}
    for objective in ("cost", "accesses"):
        chosen = chooser.choose(close, q, objective)
        assert chosen.method != "full_scan" and getattr(chosen, objective) == min(getattr(e, objective) for e in by.values())
        assert chooser.topk(close, q, "auto", objective).report.first().method == chosen.method
    assert by["prefix_scan"].accesses <= by["ta"].accesses
    tables.write_vectors(cat, str(tmp_path / "v"))
    stored = tables.read_vectors(spark, str(tmp_path / "v"), 3, 3000)
    assert stored.vectors.where(F.col("depth_block") != tables.depth_block("first")).isEmpty()
    assert all(tables.depth_of(r[0]) == r[1] for r in stored.vectors.select("first", "depth_block").collect())
    near = methods.upto(stored, 64)
    plan = near._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(depth_block" in plan and "LessThanOrEqual(first,64)" in plan
    assert "PartitionFilters" in methods.upto(stored, 3000, 1500)._jdf.queryExecution().executedPlan().toString() and methods.upto(stored, 3000, 1500).count() == cat.vectors.where("first > 1500").count()
    assert methods.prefix_scan(stored, TopKQuery(5)).answer.count() == 5
