"""Operator 2: near-duplicate documents by circulant MinHash.

One bijection scatters shingles over the 32-bit circle; a second one, read after a circular
shift by k, gives the k-th coordinate of the signature, so two permutations serve all of them.
Bands of coordinates propose candidates; full shingle sets confirm every link.

Texts with the same shingle set are one class and never expand into pairs. Classes that share
a band are first compared with one hub each, and hubs' bands with one member of each component
found so far. What is left are candidates in different components. Those with a common hub are
compared block by block inside tasks (BLOCK members against BLOCK members, only across
components), which return the links of a spanning forest; a group of near copies thus moves
members x blocks rows, never its pairs. Candidates whose hubs differ are compared in the same
way, the smaller hub's against the larger hub's cluster, unless set sizes rule them out. No
candidate link between components is left out.

A pair with similarity 0.8 shares no band with chance (1 - 0.8^6)^48, below 5e-7.

Nodes are classes, numbered when they are written; documents come back at the end: a
component's name is the least doc_id in it.

Defined results: null, empty and wordless texts have no shingles, link with nothing and stay;
rows sharing a doc_id are one document: each row's text is compared on its own, and what any
of them links to is in the document's component; a null doc_id takes its class's component,
and a text seen only under null ids has a null component; very long texts are read whole, in
batches of few rows; further columns are ignored, whatever their names; an empty table gives
an empty result."""
from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ranklists.llm import common

BANDS, ROWS = 48, 6
WORD_CACHE = 100_000
BLOCK = 128
#: Rows of an Arrow batch: whole texts and shingle sets are long.
BATCH = 1000
#: Similarity as a fraction, compared in whole numbers.
NEEDED, OF = 80, 100


def _mix64(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


def _scatter(x: np.ndarray) -> np.ndarray:
    """The first permutation of the 32-bit circle."""
    x = (x ^ (x >> np.uint32(16))) * np.uint32(0x45D9F3B)
    x = (x ^ (x >> np.uint32(16))) * np.uint32(0x45D9F3B)
    return x ^ (x >> np.uint32(16))


def _order(x: np.ndarray) -> np.ndarray:
    """The second permutation; works in place."""
    x ^= x >> np.uint32(16)
    x *= np.uint32(0x7FEB352D)
    x ^= x >> np.uint32(15)
    x *= np.uint32(0x846CA68B)
    x ^= x >> np.uint32(16)
    return x


def signature(shingles: np.ndarray, coordinates: int = BANDS * ROWS) -> np.ndarray:
    """Circulant MinHash of a non-empty array of 64-bit shingle hashes."""
    at = _scatter((shingles >> np.uint64(32)).astype(np.uint32))
    shift = np.arange(coordinates, dtype=np.uint32)[:, None]
    low = np.full(coordinates, 0xFFFFFFFF, np.uint32)
    for i in range(0, len(at), 2048):
        np.minimum(low, _order(at[None, i:i + 2048] + shift).min(axis=1), out=low)
    return low


class Shingler:
    """Distinct shingles of a text as sorted 64-bit hashes; words are hashed once."""

    def __init__(self, width: int) -> None:
        self.width, self.known = width, {}

    def __call__(self, text: bytes | None) -> np.ndarray:
        tokens = (text or b"").lower().split()  # bytes: only A-Z change, only the contract's white space splits
        if not tokens:
            return np.empty(0, np.uint64)
        known = self.known
        if len(known) > WORD_CACHE:
            known.clear()
        for w in set(tokens).difference(known):
            known[w] = xxhash.xxh3_64_intdigest(w)
        ids = np.fromiter(map(known.__getitem__, tokens), np.uint64, len(tokens))
        width = min(self.width, len(ids))
        h = ids[: len(ids) - width + 1].copy()
        for k in range(1, width):
            h = _mix64(h) + ids[k : len(ids) - width + 1 + k] * np.uint64(0x9E3779B97F4A7C15)
        h = _mix64(h ^ np.uint64(width))  # a short text's one shingle is no shingle of a longer one
        return np.unique(h)


def _signed(a: np.ndarray) -> np.ndarray:
    return a.view(np.int64)


def sketches(df: DataFrame, doc_id: str, text: str, width: int) -> DataFrame:
    """doc_id, n_shingles, the set's 128-bit key (k1, k2) and its band keys."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cut = Shingler(width)
        for batch in batches:
            n, k1, k2, bands, ends = [], [], [], [], [0]
            for raw in batch.column(1):
                s = cut(raw.as_py())
                n.append(len(s))
                both = xxhash.xxh3_128_intdigest(s.tobytes())
                k1.append(both >> 64), k2.append(both & (2**64 - 1))
                if len(s):
                    rows = signature(s).reshape(BANDS, ROWS)
                    bands.append(np.array([xxhash.xxh3_64_intdigest(r.tobytes(), seed=i) for i, r in enumerate(rows)], np.uint64))
                ends.append(ends[-1] + (BANDS if len(s) else 0))
            flat = np.concatenate(bands) if bands else np.empty(0, np.uint64)
            yield pa.RecordBatch.from_arrays([
                batch.column(0), pa.array(n, pa.int64()), pa.array(_signed(np.array(k1, np.uint64))), pa.array(_signed(np.array(k2, np.uint64))),
                pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(_signed(flat)))], ["doc_id", "n_shingles", "k1", "k2", "bands"])

    return df.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("binary").alias("t")).mapInArrow(run, "doc_id long, n_shingles long, k1 long, k2 long, bands array<long>")


def full_sets(rows: DataFrame, width: int) -> DataFrame:
    """node and its whole shingle set as sorted 64-bit hashes, from rows (node, k1, k2, text).
    A document with several texts comes with each of its nodes; a text's key tells which is its own."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cut = Shingler(width)
        for batch in batches:
            names, sets = [], []
            for node, k1, k2, raw in zip(*(batch.column(c).to_pylist() for c in range(3)), batch.column(3), strict=True):
                s = cut(raw.as_py())
                both = xxhash.xxh3_128_intdigest(s.tobytes())
                if (both >> 64, both & (2**64 - 1)) == (k1 % 2**64, k2 % 2**64):
                    names.append(node), sets.append(s)
            ends = np.concatenate([[0], np.cumsum([len(s) for s in sets], dtype=np.int64)]).astype(np.int32)
            flat = np.concatenate(sets) if sets else np.empty(0, np.uint64)
            yield pa.RecordBatch.from_arrays([pa.array(names, pa.int64()), pa.ListArray.from_arrays(pa.array(ends), pa.array(_signed(flat)))], ["node", "items"])

    return rows.select("node", "k1", "k2", F.col("text").cast("binary").alias("t")).mapInArrow(run, "node long, items array<long>")


def components(edges: DataFrame) -> DataFrame:
    """node, label: the smallest node that each end of an edge (a, b) reaches. Labels move
    along edges and then jump to their label's label until none moves."""
    both = common.settle(edges.select("a", "b").union(edges.select(F.col("b"), F.col("a"))).distinct())
    labels = common.settle(both.groupBy(F.col("a").alias("node")).agg(F.min(F.least("a", "b")).alias("label")))
    few = labels.count() <= common.BROADCAST_ROWS

    def side(df: DataFrame) -> DataFrame:
        return F.broadcast(df) if few else df.hint("merge")

    while True:
        near = both.join(side(labels.select(F.col("node").alias("b"), "label")), "b").groupBy(F.col("a").alias("node")).agg(F.min("label").alias("low"))
        moved = common.settle(labels.join(side(near), "node").select("node", F.col("label").alias("was"), F.least("label", "low").alias("at")))
        roots = moved.select(F.col("node").alias("root"), F.col("at").alias("jump"))
        last, labels = labels, common.settle(moved.join(side(roots), moved["at"] == roots["root"], "left").select("node", F.least("at", "jump").alias("label"), "was"))
        common.discard(last, moved)
        if labels.where("label <> was").isEmpty():
            common.discard(both)
            return labels


def _linked(common_n: Column, n_a: Column, n_b: Column) -> Column:
    return OF * common_n >= NEEDED * (n_a + n_b - common_n)


def _measured(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Pairs (a, b) with the size of their sets' intersection and union."""
    left = sets.select(F.col("node").alias("a"), F.col("items").alias("ia"))
    right = sets.select(F.col("node").alias("b"), F.col("items").alias("ib"))
    both = F.size(F.array_intersect("ia", "ib")).cast("long")
    out = pairs.join(left.hint("merge"), "a").join(right.hint("merge"), "b").select("a", "b", both.alias("shared"), F.size("ia").cast("long").alias("na"), F.size("ib").cast("long").alias("nb"))
    return common.settle(out)


def _crossing(batch: list[tuple]) -> list[tuple[int, int]]:
    """batch: (label, side, items). Links across labels, none between two nodes of one side
    but 0, as few as join the same labels: a spanning forest. A link names its ends' labels, so
    that those of several blocks which join the same components are one."""
    label = np.array([b[0] for b in batch])
    side = np.array([b[1] for b in batch])
    items = [np.asarray(b[2], np.int64) for b in batch]
    size = np.array([len(i) for i in items])
    _, name, count = np.unique(np.concatenate(items), return_inverse=True, return_counts=True)
    owner = np.repeat(np.arange(len(batch)), size)
    both = count[name] > 1  # an item of one node alone is shared with nobody
    name, owner = np.unique(name[both], return_inverse=True)[1], owner[both]
    shared = np.zeros((len(batch), len(batch)), np.float32)
    width = min(8192, len(name) + 1)
    by = np.argsort(name, kind="stable")
    name, owner = name[by], owner[by]
    for lo in range(0, int(name[-1]) + 1 if len(name) else 0, width):
        a, b = np.searchsorted(name, [lo, lo + width])
        grid = np.zeros((len(batch), width), np.float32)
        grid[owner[a:b], name[a:b] - lo] = 1
        shared += grid @ grid.T
    union = size[:, None] + size[None, :] - shared
    hit = (OF * shared >= NEEDED * union) & (label[:, None] != label[None, :]) & ((side[:, None] != side[None, :]) | (side == 0))
    i, j = np.nonzero(hit)
    names, at = np.unique(label, return_inverse=True)
    some = np.zeros((len(names), len(names)), bool)
    some[at[i], at[j]] = True
    out, seen = [], np.zeros(len(names), bool)
    for root in range(len(names)):
        todo = [] if seen[root] else [root]
        seen[root] = True
        while todo:
            x = todo.pop()
            new = np.flatnonzero(some[x] & ~seen)
            seen[new] = True
            out += [(int(names[x]), int(names[y])) for y in new]
            todo += new.tolist()
    return out


def _compared(spread: DataFrame, sets: DataFrame) -> DataFrame:
    """spread: node, label, side, cluster, cell (any struct), place (of the cell in its cluster).
    Links among the nodes of each cell. A cluster's cells are dealt one after the other from a
    partition of its own on."""
    tasks = int(spread.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    spread = spread.withColumn("at", F.pmod(F.xxhash64("cluster") + F.col("place"), F.lit(tasks)).cast("int"))
    rows = spread.join(sets.hint("merge"), "node").select(F.struct("cluster", "cell").alias("task"), "label", "side", "items", "at")
    rows = rows.repartitionById(tasks, "at").drop("at").sortWithinPartitions("task")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def out(held: list) -> pa.RecordBatch:
            got = _crossing(held)
            return pa.RecordBatch.from_arrays([pa.array([min(g) for g in got], pa.int64()), pa.array([max(g) for g in got], pa.int64())], ["a", "b"])

        held, task = [], None
        for batch in batches:
            tasks, label, side = (batch.column(c).to_pylist() for c in range(3))
            for r, now in enumerate(tasks):
                if now != task and held:
                    yield out(held)
                    held = []
                task = now
                held.append((label[r], side[r], batch.column(3)[r].values.to_numpy()))
        if held:
            yield out(held)

    return common.settle(rows.mapInArrow(run, "a long, b long").distinct(), BATCH)


def _within(at: DataFrame, sets: DataFrame) -> DataFrame:
    """Links between different components among candidates with a common hub. A cluster's
    members outside the hub's component meet each other and those inside it, in blocks."""
    nodes = given = common.settle(at.select("node", "origin", "label").distinct())
    heads = nodes.where("node = origin").select("origin", F.col("label").alias("hub_label"))
    nodes = common.attach(nodes, heads, ["origin"])  # a hub's cluster may be large: never dealt by hub
    nodes = nodes.withColumn("main", F.col("label") == F.coalesce("hub_label", "origin")).drop("hub_label")
    sizes = nodes.groupBy("origin").agg(F.count_if("main").alias("m"), F.count_if(~F.col("main")).alias("r")).where("r > 0 and m + r > 1")
    blocks = sizes.select("origin", F.ceil(F.col("m") / BLOCK).cast("int").alias("bm"), F.ceil(F.col("r") / BLOCK).cast("int").alias("br"))
    blocks = common.settle(blocks)
    nodes = common.attach(nodes, blocks, ["origin"]).where("br > 0")
    own = F.pmod(F.xxhash64("node"), F.when(F.col("main"), F.col("bm")).otherwise(F.col("br"))).cast("int")
    nodes = nodes.withColumn("own", own)

    def cell(i: Column, j: Column, kind: str) -> Column:
        return F.struct(F.lit(kind).alias("kind"), i.cast("int").alias("i"), j.cast("int").alias("j"))

    rest = F.sequence(F.lit(0), F.col("br") - 1)
    mains = F.when(F.col("bm") > 0, F.sequence(F.lit(0), F.col("bm") - 1)).otherwise(F.array().cast("array<int>"))
    cells = F.when(F.col("main"), F.transform(rest, lambda j: cell(F.col("own"), j, "m"))).otherwise(
        F.concat(F.transform(mains, lambda i: cell(i, F.col("own"), "m")), F.transform(rest, lambda j: cell(F.least(j, F.col("own")), F.greatest(j, F.col("own")), "r"))))
    i, j = F.col("cell.i").cast("long"), F.col("cell.j").cast("long")
    place = F.when(F.col("cell.kind") == "r", F.expr("cell.j * (cell.j + 1L) div 2") + i).otherwise(F.expr("br * (br + 1L) div 2") + i * F.col("br") + j)
    spread = nodes.select("node", F.col("origin").alias("cluster"), "label", F.col("main").cast("int").alias("side"), "br", F.explode(cells).alias("cell"))
    out = _compared(spread.withColumn("place", place).drop("br"), sets)
    common.discard(given, blocks)
    return out


def _between(at: DataFrame, sets: DataFrame) -> DataFrame:
    """Links between different components among candidates with different hubs. Where hubs'
    clusters share a band, the members of the smaller one that are in it meet the larger one, all such members
    of a larger cluster together, in blocks: rows moved grow with members x blocks, never with
    their pairs."""
    nodes = common.settle(at.select("node", "origin", "label").distinct())
    sizes = common.settle(nodes.groupBy("origin").agg(F.count("*").alias("size")))
    at = common.attach(at, sizes, ["origin"])
    wide = at.groupBy("band", "origin").agg(F.max("size").alias("os"), F.min("label").alias("lo_"), F.max("label").alias("hi_"), F.min("n").alias("least"), F.max("n").alias("most"))
    wide = wide.withColumnRenamed("origin", "cluster")
    larger = (F.col("os") > F.col("size")) | ((F.col("os") == F.col("size")) & (F.col("cluster") > F.col("origin")))
    apart = (F.col("lo_") != F.col("label")) | (F.col("hi_") != F.col("label"))
    fits = (F.col("n") * OF >= F.col("least") * NEEDED) & (F.col("most") * OF >= F.col("n") * NEEDED)
    small = common.settle(at.join(wide, "band").where(larger & apart & fits).select("cluster", "node", "label").distinct())
    count = small.groupBy("cluster").agg(F.count("*").alias("s")).join(common.side(sizes.withColumnRenamed("origin", "cluster")), "cluster")
    blocks = common.settle(count.select("cluster", F.ceil(F.col("size") / BLOCK).cast("int").alias("bl"), F.ceil(F.col("s") / BLOCK).cast("int").alias("bs")))
    large = nodes.select(F.col("origin").alias("cluster"), "node", "label", F.lit(1).alias("side"))
    both = common.attach(large.unionByName(small.withColumn("side", F.lit(2))), blocks, ["cluster"]).where("bs > 0")
    is_large = F.col("side") == 1
    both = both.withColumn("own", F.pmod(F.xxhash64("node"), F.when(is_large, F.col("bl")).otherwise(F.col("bs"))).cast("int"))
    cell = F.when(is_large, F.transform(F.sequence(F.lit(0), F.col("bs") - 1), lambda j: F.struct(F.col("own").alias("i"), j.alias("j")))).otherwise(
        F.transform(F.sequence(F.lit(0), F.col("bl") - 1), lambda i: F.struct(i.alias("i"), F.col("own").alias("j"))))
    spread = both.select("node", "cluster", "label", "side", "bs", F.explode(cell).alias("cell"))
    out = _compared(spread.withColumn("place", F.col("cell.i").cast("long") * F.col("bs") + F.col("cell.j")).drop("bs"), sets)
    common.discard(nodes, sizes, small, blocks)
    return out


def links(docs: DataFrame, sketch: DataFrame, doc_id: str, text: str, width: int) -> tuple[DataFrame, DataFrame]:
    """Classes (k1, k2, node, doc_id: the least) and components (node, label) of linked classes."""
    sized = sketch.where("n_shingles > 0 and doc_id is not null")
    first = F.row_number().over(Window.partitionBy("k1", "k2").orderBy("doc_id"))
    heads = sized.withColumn("_r", first).where("_r = 1").select("k1", "k2", "doc_id", "n_shingles", "bands")
    heads = common.settle(heads.withColumn("node", F.monotonically_increasing_id()))
    # Texts of one document belong together.
    several = sized.groupBy("doc_id").agg(F.min(F.struct("k1", "k2")).alias("lo"), F.max(F.struct("k1", "k2")).alias("hi")).where("lo <> hi").select("doc_id", "lo")
    several = common.settle(sized.select("doc_id", "k1", "k2").distinct().join(several, "doc_id").select("lo", F.struct("k1", "k2").alias("k")).where("lo <> k"))
    name = heads.select(F.struct("k1", "k2").alias("k"), "node")
    same = common.side(several).join(name.withColumnRenamed("node", "a").withColumnRenamed("k", "lo"), "lo").join(name.withColumnRenamed("node", "b"), "k").select("a", "b").distinct()
    flat = heads.select("node", F.col("n_shingles").alias("n"), F.explode("bands").alias("band"))
    crowded = common.settle(flat.groupBy("band").agg(F.count("*").alias("members"), F.min("node").alias("hub")).where("members > 1"))
    member = common.settle(flat.join(common.side(crowded), "band").select("band", "node", "n", "hub"))
    wanted = common.settle(member.select("node").distinct())
    few = wanted.limit(common.BROADCAST_ROWS + 1).count() <= common.BROADCAST_ROWS

    def fit(df: DataFrame) -> DataFrame:
        return F.broadcast(df) if few else df.hint("merge")

    side = heads.select("node", "k1", "k2", F.col("doc_id").alias("_n")).join(fit(wanted), "node", "left_semi")
    rows = docs.select(F.col(doc_id).cast("long").alias("_id"), F.col(text).alias("text"))
    rows = rows.join(fit(side), F.col("_id") == F.col("_n"))
    sets = common.settle(full_sets(rows, width).dropDuplicates(["node"]), BATCH)

    # Each class against the lowest hub of its bands: one comparison a class.
    star = member.groupBy("node").agg(F.min("hub").alias("a")).where("a <> node").select("a", F.col("node").alias("b"))
    star = _measured(star, sets)
    edges = star.where(_linked(F.col("shared"), F.col("na"), F.col("nb"))).select("a", "b").union(same)
    away = star.select(F.col("b").alias("node"), F.col("a").alias("origin"))
    away = common.settle(wanted.join(fit(away), "node", "left").select("node", F.coalesce("origin", "node").alias("origin")))
    seen = star.select("a", "b")
    spent = [star, away]
    for last in (False, True):
        label = components(edges) if not edges.isEmpty() else None
        at = member.join(fit(away), "node")
        at = at.join(common.side(label), "node", "left") if label is not None else at.withColumn("label", F.lit(None).cast("long"))
        at = at.withColumn("label", F.coalesce("label", "node"))
        mixed = at.groupBy("band").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo < hi").select("band", "lo")
        mixed = common.settle(mixed)
        at = common.settle(at.join(common.side(mixed), "band").select("band", "node", "n", "hub", "lo", "label", "origin"))
        common.discard(mixed, *([label] if label is not None else []))
        spent.append(at)
        if at.isEmpty():
            break
        if last:  # common hub or different hubs: in blocks
            for found in (_within(at, sets), _between(at, sets)):
                spent.append(found)
                edges = edges.union(found)
            break
        # one member of each component against its band's hub
        ask = at.groupBy("band", "hub", "label").agg(F.min("node").alias("b")).where("b <> hub").select(F.least("hub", "b").alias("a"), F.greatest("hub", "b").alias("b"))
        ask = common.settle(ask.distinct().join(common.side(seen), ["a", "b"], "left_anti"))
        got = _measured(ask, sets)
        spent += [ask, got]
        edges = edges.union(got.where(_linked(F.col("shared"), F.col("na"), F.col("nb"))).select("a", "b"))
    done = components(edges)
    common.discard(several, crowded, member, wanted, sets, *spent)
    return heads, done


def near_duplicates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", width: int = 5) -> DataFrame:
    """doc_id, n_shingles, component_id and kept for every row; ``width`` words a shingle."""
    sketch = common.settle(sketches(docs, doc_id, text, width), BATCH)
    heads, linked = links(docs, sketch, doc_id, text, width)
    # A class alone in its component needs an entry only if it has copies: theirs is the least doc_id.
    copies = sketch.where("n_shingles > 0").groupBy("k1", "k2").agg(F.count("*").alias("copies"))
    found = heads.join(copies, ["k1", "k2"]).join(common.side(linked), "node", "left").where("copies > 1 or label is not null")
    classes = common.settle(found.select("k1", "k2", "doc_id", "label"))
    least = common.settle(classes.where("label is not null").groupBy("label").agg(F.min("doc_id").alias("least")))
    found = common.attach(classes, least, ["label"])
    found = common.settle(found.select("k1", "k2", F.coalesce("least", "doc_id").alias("component")))
    common.discard(heads, linked, classes, least)
    out = common.attach(sketch.drop("bands"), found, ["k1", "k2"])
    component = F.when(F.col("n_shingles") > 0, F.coalesce("component", "doc_id")).otherwise(F.col("doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(False)).alias("kept"), "k1", "k2")


def op2_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(common.documents(spark, sf_dir), width=2).select("doc_id", "n_shingles", "component_id", "kept")
