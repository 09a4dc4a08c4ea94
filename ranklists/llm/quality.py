"""Operator 1: quality by hierarchical empirical Bayes. A document classifier gives each text
a probability; hosts and paths within hosts get posterior rates that shrink towards the level
above, the more the fewer documents they have; a document's final odds are the classifier's
times the ratio of its path's posterior to the global rate.

``documents`` has no addresses: there the source is the host and the language the section of
its path, which is the first part of a path in the addresses of ``pages``. Tables with
addresses give host and path by ``address``; pages_quality does so for ``pages``.

A level's strength (how many documents its prior is worth) is estimated by moments from the
spread of its groups' rates beyond sampling noise. All counts and sums are grouped over all
documents with partial aggregation; a document's own evidence is taken out of its groups'
sums, so it is not counted twice.

The classifier is a logistic regression on surface statistics, fitted to at most SAMPLE
labelled documents (chosen by hash, so they stay the same); everything else covers all rows.

Defined results: null text counts as empty; null host or path is a group of its own; rows
without labels don't train; without any usable label every document gets the prior 0.5 and is
kept; repeated rows each count; a very long text is one row's work; further columns are ignored
unless ``carry`` names them, and a carried column named like one of the result's own ends in
_in; an empty table gives an empty result."""
from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ranklists.llm import common, linear

SAMPLE = 20_000
#: Kept from this posterior probability of good quality on.
KEEP_FROM = 0.5
#: Bounds of a prior's strength in documents.
STRENGTH = (5.0, 5000.0)
FEATURES = 10


def with_features(df: DataFrame, text: str) -> DataFrame:
    """Adds _x, the surface statistics of a text as an array of doubles. Small letters go first;
    the other counts are taken from what is left, a fraction of the text."""
    t = F.coalesce(F.col(text), F.lit(""))
    df = df.withColumns({"_t": t, "_rest": F.regexp_replace(t, r"[\p{Ll}\p{Lo}]+", ""), "_w": common.words(t), "_lines": F.filter(F.split(t, "\n", -1), lambda x: x != "")})
    rest = F.col("_rest")
    n = F.greatest(F.length("_t"), F.lit(1)).cast("double")

    def dropped(what: str) -> Column:
        return F.length(rest) - F.length(F.regexp_replace(rest, what, ""))

    small = F.length("_t") - F.length(rest)
    n_words = F.greatest(F.size("_w"), F.lit(1)).cast("double")
    distinct = F.size(F.array_distinct("_w")).cast("double")
    n_lines = F.greatest(F.size("_lines"), F.lit(1)).cast("double")
    twice = n_lines - F.size(F.array_distinct("_lines"))
    values = [
        F.log1p(100 * dropped(r"[#*$%&|<>~^=_]+") / n), F.log1p(100 * dropped("[!?]+") / n), F.log1p(100 * dropped("[0-9]+") / n), F.log1p(100 * dropped(r"\p{Lu}+") / n),
        (small + dropped(r"[\p{Lu}\p{Lt}\p{Lm}]+")) / n,
        # Distinct words against what ordinary text of that length has: about n^0.85.
        F.log(F.greatest(distinct, F.lit(1.0))) - 0.85 * F.log(n_words), F.log1p(100 * twice / n_lines), F.log(n_words),
        F.log(n / n_words), (n_words < 10).cast("double"),
    ]
    return df.withColumn("_x", F.array(*[v.cast("double") for v in values])).drop("_t", "_rest", "_w", "_lines")


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> np.ndarray:
    """Weights over standardised features, unfolded to raw ones, intercept last."""
    few = labels.where("quality is not null and doc_id is not null").select(F.col("doc_id").alias("_l"), "quality")
    few = few.orderBy(F.xxhash64("_l"), "_l", "quality").limit(sample)  # at most ``sample`` rows are broadcast
    rows = docs.select("doc_id", "text").join(F.broadcast(few), F.col("doc_id") == F.col("_l"))
    rows = rows.select("doc_id", "text", "quality", F.xxhash64("text").alias("_h")).orderBy(F.xxhash64("doc_id"), "doc_id", "_h", "quality").limit(2 * sample)
    got = with_features(rows, "text").select("doc_id", "quality", "_h", F.col("_x").alias("x")).toArrow().sort_by([("doc_id", "ascending"), ("_h", "ascending"), ("quality", "ascending")])
    if not got.num_rows:
        return np.zeros(FEATURES + 1)
    x = np.array(got.column("x").to_pylist())
    y = (np.array(got.column("quality").to_pylist()) > 0).astype(float)
    mean, sd = x.mean(0), x.std(0) + 1e-3
    w = linear.fit_dense((x - mean) / sd, y)
    raw = w[:-1] / sd
    return np.append(raw, w[-1] - (raw * mean).sum())


def probability(df: DataFrame, text: str, weights: np.ndarray) -> DataFrame:
    """Adds p, the classifier's probability of good quality."""
    z = F.lit(float(weights[-1]))
    for i, w in enumerate(weights[:-1]):
        z = z + F.col("_x")[i] * float(w)
    p = F.lit(1.0) / (1.0 + F.exp(-F.least(F.greatest(z, F.lit(-30.0)), F.lit(30.0))))
    return with_features(df, text).withColumn("p", p).drop("_x")


def _strength(groups: DataFrame, prior: Column) -> float:
    """Moments: with rates r of n documents around the prior m, the variance beyond sampling
    noise is v, and the prior is worth m (1 - m) / v - 1 documents."""
    r = F.col("s") / F.col("n")
    one = groups.agg(F.sum("n").alias("n"), F.sum(F.col("n") * (r - prior) ** 2).alias("q"), F.sum(prior * (1 - prior) * F.col("n")).alias("b"),
                     F.count("*").alias("g"), F.sum((F.col("n") * F.col("n")).cast("double")).alias("nn")).first()
    if not one.n or one.g < 2:
        return STRENGTH[1]
    noise = one.b / one.n
    v = (one.q - one.g * noise) / max(one.n - one.nn / one.n, 1e-9)
    return float(min(max(noise / v - 1, STRENGTH[0]), STRENGTH[1])) if v > 0 else STRENGTH[1]


def posteriors(scored: DataFrame) -> tuple[DataFrame, float]:
    """One row a (host, path): n and s of the path, the host's posterior, the path's prior
    strength; and the global rate. scored: host, path, p."""
    paths = common.settle(scored.groupBy("host", "path").agg(F.count("*").alias("n"), F.sum("p").alias("s")))
    hosts = common.settle(paths.groupBy("host").agg(F.sum("n").alias("n"), F.sum("s").alias("s")))
    total = hosts.agg(F.sum("n").alias("n"), F.sum("s").alias("s")).first()
    rate = min(max((total.s or 0.5) / (total.n or 1), 1e-4), 1 - 1e-4)
    at_host = _strength(hosts, F.lit(rate))
    host = hosts.select("host", F.col("n").alias("hn"), F.col("s").alias("hs"), F.lit(at_host).alias("hk"))
    joined = common.attach(paths, host, ["host"])
    post = (F.col("hs") + F.col("hk") * rate) / (F.col("hn") + F.col("hk"))
    at_path = _strength(joined.withColumn("h", post), F.col("h"))
    return common.settle(joined.withColumn("pk", F.lit(at_path))), rate


def combined(rate: float) -> Column:
    """A document's posterior from its p and the sums of its path and host without it."""
    host = (F.col("hs") - F.col("p") + F.col("hk") * rate) / (F.col("hn") - 1 + F.col("hk"))
    path = (F.col("s") - F.col("p") + F.col("pk") * host) / (F.col("n") - 1 + F.col("pk"))

    def logit(x: Column) -> Column:
        x = F.least(F.greatest(x, F.lit(1e-6)), F.lit(1 - 1e-6))
        return F.log(x / (1 - x))

    return 1.0 / (1.0 + F.exp(-(logit(F.col("p")) + logit(path) - logit(F.lit(rate)))))


OWN = ("p", "posterior", "kept")


def classify(docs: DataFrame, labels: DataFrame, host: Column | None = None, path: Column | None = None, carry: tuple[str, ...] = ("doc_id",), sample: int = SAMPLE, weights: np.ndarray | None = None, text: str = "text") -> DataFrame:
    """Carried columns, p (classifier), posterior and kept for every row. ``weights`` are those of
    a classifier fitted before (None: it is fitted to the labelled rows)."""
    if weights is None:
        weights = train(docs, labels, sample)
    host = F.col("source") if host is None else host
    path = F.col("lang") if path is None else path
    rows, back = common.carried(docs, carry, OWN)
    rows = rows.select(*back, host.alias("host"), path.alias("path"), F.col(text).alias("_text"))
    keyed = probability(rows, "_text", weights).select(*back, "host", "path", "p")
    if text not in carry:  # narrow rows are written once; wide ones are scored again instead
        keyed = common.settle(keyed)
    groups, rate = posteriors(keyed.select("host", "path", "p"))
    out = common.attach(keyed, groups, ["host", "path"]).withColumn("posterior", combined(rate))
    return out.select(*[F.col(n).alias(c) for n, c in back.items()], "p", "posterior", (F.col("posterior") >= KEEP_FROM).alias("kept"))


def address(url: Column) -> tuple[Column, Column]:
    """Host and first part of the path of an address, null where there is none."""
    host = F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]+)", 1)
    part = F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]+/([^/?#]*)/", 1)
    return F.when(host != "", F.lower(host)), F.when(part != "", part)


def op1_empirical_bayes_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classify(common.documents(spark, sf_dir), common.table(spark, sf_dir, "labels"))


def pages_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same for web pages: the classifier is that of the documents, hosts and paths are those
    of the addresses, the text is what stands outside of tags, scripts and styles."""
    weights = train(common.documents(spark, sf_dir), common.table(spark, sf_dir, "labels"))
    bare = F.regexp_replace("html", r"(?is)<(script|style)\b.*?</\1\s*>|<[^>]*>", " ")
    pages = common.table(spark, sf_dir, "pages").withColumn("_bare", bare)
    host, path = address(F.col("url"))
    return classify(pages, common.table(spark, sf_dir, "labels"), host, path, ("page_id",), weights=weights, text="_bare")
