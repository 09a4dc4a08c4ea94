"""Operator 5: quality rules. Fixed rules first, then robust multivariate outliers: a minimum
covariance determinant estimate for each language and source, and a Mahalanobis distance for
each document's transformed statistics. DataFrame functions only.

The estimate looks for the SHARE of a group's rows whose covariance has the least determinant.
It starts from several guesses at once (medians and median deviations; mean and covariance of
all rows; of quarters drawn by hash). A concentration step keeps the rows nearest to a guess
and takes their mean and covariance, which never raises the determinant. After FIRST_STEPS
steps of all guesses each group goes on with the one of least determinant, until no group's
determinant falls any more. The covariance is multiplied by the factor that makes it
consistent at the normal distribution, and FLOOR squared is added to its diagonal: a
regularised determinant, defined also where a statistic hardly varies in a group.

Each step is one grouped quantile and one grouped sum over a few numbers a row. Quantiles come
from mergeable sketches (exact up to about ACCURACY rows a group), so a group with a third of
all rows is pre-aggregated in every task like any other. Groups under MIN_GROUP rows use their
language's estimate, over all its rows, then that of all rows of the table; a row enters the
sums of each level that some group needs.

Defined results: null text has no words and fails; null language or source is a group of its
own; repeated rows each count; a very long text is one row's work; further columns are
ignored, whatever their names; an empty table gives an empty result."""
from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ranklists.llm import common

STATS = ["_x0", "_x1", "_x2", "_x3"]
#: Least standard deviations of the transformed statistics: log mean word length, log symbol
#: rate, log rate of repeated lines, log rate of capitals. Each statistic alone can exceed the
#: cut: rates reach log(101), which is 9 floors or more.
FLOOR = [0.12, 0.4, 0.5, 0.45]
#: Ten rows a dimension.
MIN_GROUP = 40
SHARE = 0.75
#: Guesses drawn by hash beside the two fixed ones; steps of all guesses; most steps of the best.
DRAWN, FIRST_STEPS, LAST_STEPS = 2, 2, 12
#: A group has converged once the logarithm of its determinant falls by less.
SETTLED = 1e-6
#: Quantiles of the chi-square distribution with four degrees of freedom at SHARE and at one
#: in a million above; SHARE over the share of the one with six degrees below the first.
CHI_SHARE, CHI_CUT, CONSISTENT = 5.3853, 33.377, 1.4864
ACCURACY = 5000


def base_columns(df: DataFrame, text: str = "text") -> DataFrame:
    """Adds n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words and n_lines, n_upper."""
    t = F.coalesce(F.col(text), F.lit(""))
    df = df.withColumn("_t", t).withColumn("_w", common.words(F.col("_t")))
    n = F.size("_w")

    def window_hash(i: Column) -> Column:
        return F.xxhash64(*[F.get(F.col("_w"), i + k) for k in range(5)])

    hashes = F.when(n >= 5, F.transform(F.sequence(F.lit(0), n - 5), window_hash)).otherwise(F.array().cast("array<bigint>"))
    lines = F.filter(F.split(F.col("_t"), "\n", -1), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    df = df.withColumns({"_h": hashes, "_l": lines, "n_words": n.cast("long"), "_flat": F.length(F.regexp_replace("_t", common.SPACE, "")).cast("long")})
    df = df.withColumn("_again", F.size("_h") > F.size(F.array_distinct("_h")))
    placed = F.array_sort(F.zip_with("_h", F.sequence(F.lit(0), F.size("_h") - 1), lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    df = df.withColumn("_p", F.when(F.col("_again"), placed))

    def twin(x: Column, k: Column) -> Column:
        h = x["h"]
        return (F.get(F.col("_p"), k - 1)["h"] == h) | (F.get(F.col("_p"), k + 1)["h"] == h)

    df = df.withColumn("_d", F.when(F.col("_again"), F.array_sort(F.transform(F.filter("_p", lambda x, k: F.coalesce(twin(x, k), F.lit(False))), lambda x: x["i"]))))
    covered = F.aggregate("_d", F.struct(F.lit(-5).alias("last"), F.lit(0).alias("n")),
                          lambda acc, i: F.struct(i.alias("last"), (acc["n"] + F.least(F.lit(5), i - acc["last"])).alias("n")), lambda acc: acc["n"])
    return df.withColumns({
        "word_chars": F.col("_flat"), "n_symbols": (F.length("_t") - F.length(F.translate("_t", "#*$%&|<>", ""))).cast("long"),
        "n_dup_lines": (F.size("_l") - F.size(F.array_distinct("_l"))).cast("long"),
        "n_repeat_words": F.when(F.col("_again"), covered).otherwise(F.lit(0)).cast("long"),
        "n_lines": F.size("_l").cast("long"), "n_upper": F.length(F.regexp_replace("_t", r"[^\p{Lu}]+", "")).cast("long"),
    }).drop("_t", "_w", "_h", "_l", "_flat", "_again", "_p", "_d")


def _group(df: DataFrame, lang: str, source: str) -> DataFrame:
    """Adds _g, the finest of (language, source), language, all that has MIN_GROUP rows, and
    _levels, the groups whose estimate the row takes part in: its own and each coarser one
    that is the finest of some row."""
    df = df.withColumns({"_lang": F.coalesce(F.concat(F.lit("="), F.col(lang)), F.lit("-")), "_src": F.coalesce(F.concat(F.lit("="), F.col(source)), F.lit("-"))})
    fine = common.settle(df.groupBy("_lang", "_src").agg(F.count_if(~F.col("base_failed")).alias("_n")))
    small = F.col("_n") < MIN_GROUP
    coarse = common.settle(fine.groupBy("_lang").agg(F.sum("_n").alias("_nl"), F.bool_or(small).alias("_some")))
    top = coarse.where(F.col("_some") & (F.col("_nl") < MIN_GROUP)).limit(1).count() > 0
    sizes = common.attach(fine, coarse, ["_lang"])
    own = F.concat_ws("|", F.lit("2"), F.length("_lang"), "_lang", "_src")
    of_lang = F.concat_ws("|", F.lit("1"), "_lang")
    large = F.col("_nl") >= MIN_GROUP
    levels = F.array(F.when(~small, own), F.when(F.col("_some") & large, of_lang), F.lit("0") if top else F.lit(None).cast("string"))
    name = F.when(~small, own).when(large, of_lang).otherwise(F.lit("0"))
    groups = sizes.select("_lang", "_src", name.alias("_g"), F.array_compact(levels).alias("_levels"))
    return common.attach(df, common.settle(groups), ["_lang", "_src"]).drop("_lang", "_src")


D = len(STATS)
PAIRS = [(i, j) for i in range(D) for j in range(i + 1)]


def _sums(where: list[Column]) -> list[Column]:
    """Count, means and mean products of the rows that each condition takes."""
    out = []
    for s, take in enumerate(where):
        out.append(F.count_if(take).alias(f"_k{s}"))
        out += [F.avg(F.when(take, F.col(x))).alias(f"_m{s}_{i}") for i, x in enumerate(STATS)]
        out += [F.avg(F.when(take, F.col(STATS[i]) * F.col(STATS[j]))).alias(f"_s{s}_{i}{j}") for i, j in PAIRS]
    return out


def _shapes(moments: DataFrame, guesses: int) -> DataFrame:
    """For each guess the means, the lower triangle of the Cholesky factor of the regularised
    covariance and the logarithm of its determinant."""
    out = moments
    for s in range(guesses):
        for i, j in PAIRS:
            cov = F.col(f"_s{s}_{i}{j}") - F.col(f"_m{s}_{i}") * F.col(f"_m{s}_{j}")
            rest = CONSISTENT * F.greatest(cov, F.lit(0.0)) + FLOOR[i] ** 2 if i == j else CONSISTENT * cov
            for k in range(j):
                rest = rest - F.col(f"_c{s}_{i}{k}") * F.col(f"_c{s}_{j}{k}")
            out = out.withColumn(f"_c{s}_{i}{j}", F.sqrt(F.greatest(rest, F.lit(1e-6))) if i == j else rest / F.col(f"_c{s}_{j}{j}"))
        out = out.withColumn(f"_d{s}", 2.0 * sum((F.log(f"_c{s}_{i}{i}") for i in range(D)), F.lit(0.0)))
    return out.select("_g", *[c for s in range(guesses) for c in _columns(s)])


def _columns(s: int) -> list[str]:
    return [*[f"_m{s}_{i}" for i in range(D)], *[f"_c{s}_{i}{j}" for i, j in PAIRS], f"_d{s}"]


def _distance(s: int = 0) -> Column:
    """Squared Mahalanobis distance to a guess."""
    ys: list[Column] = []
    for i, x in enumerate(STATS):
        y = F.col(x) - F.col(f"_m{s}_{i}")
        for k, before in enumerate(ys):
            y = y - F.col(f"_c{s}_{i}{k}") * before
        ys.append(y / F.col(f"_c{s}_{i}{i}"))
    return sum((y * y for y in ys[1:]), ys[0] * ys[0])


def _guesses(rows: DataFrame) -> DataFrame:
    """The starting shapes of each group: 0 from medians, 1 from all rows, the others from rows
    drawn by hash (those of 0 where a group has none drawn)."""
    drawn = [F.pmod(F.xxhash64(*STATS, F.lit(s)), F.lit(4)) == 0 for s in range(DRAWN)]
    middle = [F.percentile_approx(x, 0.5, ACCURACY).alias(f"_mid{i}") for i, x in enumerate(STATS)]
    moments = common.settle(rows.groupBy("_g").agg(*middle, *_sums([F.lit(True), *drawn])))
    off = common.attach(rows, moments.select("_g", *[f"_mid{i}" for i in range(D)]), ["_g"])
    mad = common.settle(off.groupBy("_g").agg(*[F.percentile_approx(F.abs(F.col(x) - F.col(f"_mid{i}")), 0.5, ACCURACY).alias(f"_a{i}") for i, x in enumerate(STATS)]))
    both = common.attach(moments, mad, ["_g"])
    cols = [F.col(f"_mid{i}").alias(f"_m0_{i}") for i in range(D)]
    for i, j in PAIRS:
        spread = F.pow(1.4826 * F.col(f"_a{i}"), F.lit(2.0)) / CONSISTENT if i == j else F.lit(0.0)
        cols.append((spread + F.col(f"_mid{i}") * F.col(f"_mid{j}")).alias(f"_s0_{i}{j}"))
    for s in range(1 + DRAWN):  # moved up by one guess
        few = F.col(f"_k{s}") < 2
        cols += [F.when(few, F.col(f"_mid{i}")).otherwise(F.col(f"_m{s}_{i}")).alias(f"_m{s + 1}_{i}") for i in range(D)]
        cols += [F.when(few, F.col(f"_mid{i}") * F.col(f"_mid{j}")).otherwise(F.col(f"_s{s}_{i}{j}")).alias(f"_s{s + 1}_{i}{j}") for i, j in PAIRS]
    out = common.settle(_shapes(both.select("_g", *cols), 2 + DRAWN))
    common.discard(moments, mad)
    return out


def _step(rows: DataFrame, shapes: DataFrame, guesses: int) -> DataFrame:
    """One concentration of every guess."""
    at = common.attach(rows, shapes, ["_g"]).select("_g", *STATS, *[_distance(s).alias(f"_q{s}") for s in range(guesses)])
    edges = common.settle(at.groupBy("_g").agg(*[F.percentile_approx(f"_q{s}", SHARE, ACCURACY).alias(f"_edge{s}") for s in range(guesses)]))
    near = common.attach(at, edges, ["_g"])
    out = common.settle(_shapes(near.groupBy("_g").agg(*_sums([F.col(f"_q{s}") <= F.col(f"_edge{s}") for s in range(guesses)])), guesses))
    common.discard(edges, shapes)
    return out


def estimate(rows: DataFrame) -> DataFrame:
    """MCD location and shape of each group _g over STATS (guess 0 of the columns), with the
    factor _f by which distances of the SHARE nearest rows exceed those of a normal group."""
    shapes, guesses = _guesses(rows), 2 + DRAWN
    for _ in range(FIRST_STEPS):
        shapes = _step(rows, shapes, guesses)
    least = F.least(*[f"_d{s}" for s in range(guesses)])
    pick = [F.coalesce(*[F.when(F.col(f"_d{s}") == least, F.col(c)) for s, c in enumerate(names)]).alias(names[0]) for names in zip(*[_columns(s) for s in range(guesses)], strict=True)]
    best = common.settle(shapes.select("_g", *pick))
    common.discard(shapes)
    for _ in range(LAST_STEPS):
        was = common.settle(best.select("_g", F.col("_d0").alias("_was")))
        best = _step(rows, best, 1)
        falls = common.attach(best, was, ["_g"]).agg(F.max(F.col("_was") - F.col("_d0"))).first()[0]
        common.discard(was)
        if falls is None or falls < SETTLED:
            break
    at = common.attach(rows, best, ["_g"]).select("_g", _distance().alias("_q"))
    scale = at.groupBy("_g").agg((F.greatest(F.percentile_approx("_q", SHARE, ACCURACY), F.lit(CHI_SHARE)) / CHI_SHARE).alias("_f"))
    return common.attach(best, common.settle(scale), ["_g"])


def apply_rules(docs: DataFrame, lang: str = "lang", source: str = "source", carry: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """One row per row: carried columns, base statistics, base_failed, the squared distance
    and the verdict kept."""
    stats = base_columns(docs.select(*carry, F.col(lang).alias("_lang_in"), F.col(source).alias("_source_in"), "text"))
    chars = F.greatest(F.col("word_chars"), F.lit(1))
    xs = [
        F.log(F.greatest(F.col("word_chars"), F.lit(1)) / F.greatest(F.col("n_words"), F.lit(1))), F.log1p(100.0 * F.col("n_symbols") / chars),
        F.log1p(100.0 * F.col("n_dup_lines") / F.greatest(F.col("n_lines"), F.lit(1))), F.log1p(100.0 * F.col("n_upper") / chars),
    ]
    failed = (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))
    stats = stats.drop("text").withColumns({"base_failed": failed, **dict(zip(STATS, xs, strict=True))})
    rows = common.settle(stats)
    rows = _group(rows, "_lang_in", "_source_in")
    shape = common.settle(estimate(rows.where("not base_failed").select(F.explode("_levels").alias("_g"), *STATS)))
    out = common.attach(rows, shape, ["_g"]).withColumn("distance", _distance() / F.col("_f"))
    kept = ~F.col("base_failed") & F.coalesce(F.col("distance") <= CHI_CUT, F.lit(True))
    return out.select(*carry, "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", kept.alias("kept"), "distance")


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return apply_rules(common.documents(spark, sf_dir))
