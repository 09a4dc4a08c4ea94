"""Operator 4: toxicity by classifier chains. Categories are predicted one after the other;
each linear model sees the words of the text and the probabilities of the categories before
it. In training these probabilities are out of fold: each comes from a model that has not
seen the document, as it will be for new ones.

Categories are label columns, in chain order. ``labels`` has two: poor quality (quality = 0,
a likely sign of hostile boilerplate) and toxic.

Models are fitted on the driver to at most SAMPLE labelled documents, chosen by hash; words
enter the vocabulary if MIN_DOCS of them have the word, the VOCABULARY that tell most about
any category (by chi-square) stay. A model that judges a fold chooses its words without that
fold. Scoring covers every whole text of every document.

Defined results: null text is empty and gets the base rates; rows whose label is null don't
train that category; a document labelled twice trains twice; without usable labels all
probabilities are 0.5 and nothing is toxic; every row gives one row, repeated or not; a very
long text is one row's work; further columns are ignored unless ``carry`` names them, and a
carried column named like a result's own ends in _in; an empty table gives an empty result."""
from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ranklists.llm import common, linear

SAMPLE = 8_000
VOCABULARY = 4_000
MIN_DOCS = 3
FOLDS = 5
CHAIN = (("poor", "quality", 0), ("toxic", "toxic", 1))
#: On held-out labels errors of both kinds balance near this probability.
TOXIC_FROM = 0.15
WORD = re.compile(r"[^\W\d_]+")


def tokens(text: str | None) -> set[str]:
    """Words, and for the inflected and compounded ones their first five letters."""
    whole = set(WORD.findall((text or "").lower()))
    return whole | {w[:5] + "*" for w in whole if len(w) >= 5}


class Chain:
    """Vocabulary and, for each category, (word weights, weights of earlier ones, intercept)."""

    def __init__(self, words: list[str], models: list[tuple[np.ndarray, np.ndarray, float]]) -> None:
        self.index = {w: i for i, w in enumerate(words)}
        self.models = models

    def __call__(self, texts: list[str | None]) -> np.ndarray:
        rows, cols = _pairs([tokens(t) for t in texts], self.index)
        n = len(texts)
        out = np.zeros((n, len(self.models)))
        for c, (w, v, b) in enumerate(self.models):
            out[:, c] = linear.sigmoid(np.bincount(rows, w[cols], n) + out[:, :c] @ v + b)
        return out


def _pairs(texts: list[set[str]], index: dict[str, int]) -> tuple[np.ndarray, np.ndarray]:
    rows, cols = [], []
    for r, t in enumerate(texts):
        own = [index[w] for w in t if w in index]
        own.sort()
        rows += [r] * len(own)
        cols += own
    return np.array(rows, np.int64), np.array(cols, np.int64)


def _vocabulary(texts: list[set[str]], labels: np.ndarray) -> list[str]:
    counts: dict[str, np.ndarray] = {}
    c = labels.shape[1]
    hot = np.nan_to_num(labels).astype(int)
    one = np.column_stack([hot, np.ones(len(hot), int)])
    for t, y in zip(texts, one, strict=True):
        for w in t:
            if w in counts:
                counts[w] += y
            else:
                counts[w] = y.copy()
    words = sorted(w for w, k in counts.items() if k[c] >= MIN_DOCS)
    if not words:
        return []
    k = np.array([counts[w] for w in words], float)
    n, total = len(texts), hot.sum(0)
    want = k[:, c:] * total / n
    score = ((k[:, :c] - want) ** 2 / (want + 1e-9) / (1 - total / n + 1e-9)).max(1)
    best = np.argsort(-score, kind="stable")[:VOCABULARY]
    return [words[i] for i in sorted(best)]


def folds(ids: list[int]) -> np.ndarray:
    return np.array([xxhash.xxh3_64_intdigest(str(i).encode()) % FOLDS for i in ids])


def fold_words(texts: list[set[str]], labels: np.ndarray, fold: np.ndarray) -> list[list[str]]:
    """For each fold the words chosen without it."""
    return [_vocabulary([t for t, f in zip(texts, fold, strict=True) if f != own], labels[fold != own]) for own in range(FOLDS)]


def fit_chain(ids: list[int], texts: list[str | None], labels: np.ndarray) -> Chain:
    """labels: one column a category, NaN where unknown."""
    bags, fold = [tokens(t) for t in texts], folds(ids)
    words = _vocabulary(bags, labels)
    rows, cols = _pairs(bags, {w: i for i, w in enumerate(words)})
    apart = [(len(own), *_pairs(bags, {w: i for i, w in enumerate(own)})) for own in fold_words(bags, labels, fold)] if labels.shape[1] > 1 else []
    n = len(texts)
    earlier, models = np.zeros((n, 0)), []
    for c in range(labels.shape[1]):
        known = ~np.isnan(labels[:, c])

        def fit(use: np.ndarray, d: int, rows: np.ndarray, cols: np.ndarray, c: int = c, earlier: np.ndarray = earlier) -> tuple[np.ndarray, np.ndarray, float]:
            at = np.cumsum(use) - 1
            mine = use[rows]
            return linear.fit_sparse(at[rows[mine]], cols[mine], int(use.sum()), max(d, 1), earlier[use], labels[use, c])

        models.append(fit(known, len(words), rows, cols))
        if c + 1 < labels.shape[1]:
            held = np.zeros(n)
            for f, (d, r, k) in enumerate(apart):
                w, v, b = fit(known & (fold != f), d, r, k)
                z = np.bincount(r, w[k], n) + earlier @ v + b
                held[fold == f] = linear.sigmoid(z)[fold == f]
            earlier = np.column_stack([earlier, held])
    return Chain(words, models)


def train(docs: DataFrame, labels: DataFrame, chain: tuple = CHAIN, sample: int = SAMPLE) -> Chain:
    cols = [F.when(F.col(col).isNotNull(), (F.col(col) == hit).cast("double")).alias(name) for name, col, hit in chain]
    few = labels.where("doc_id is not null").select(F.col("doc_id").alias("_l"), *cols).orderBy(F.xxhash64("_l"), "_l").limit(sample)
    rows = docs.select("doc_id", "text").join(F.broadcast(few), F.col("doc_id") == F.col("_l")).drop("_l")
    names = [name for name, _, _ in chain]
    rows = rows.withColumn("_h", F.xxhash64("text", *names)).orderBy(F.xxhash64("doc_id"), "doc_id", "_h").limit(2 * sample)
    got = rows.toArrow().sort_by([("doc_id", "ascending"), ("_h", "ascending")])
    if not got.num_rows:
        return Chain([], [(np.zeros(1), np.zeros(c), 0.0) for c in range(len(chain))])
    y = np.column_stack([np.array([np.nan if v is None else v for v in got.column(name).to_pylist()], float) for name, _, _ in chain])
    return fit_chain(got.column("doc_id").to_pylist(), got.column("text").to_pylist(), y)


def score(docs: DataFrame, model: Chain, chain: tuple = CHAIN, carry: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Carried columns and p_<category> for every row."""
    names = [f"p_{name}" for name, _, _ in chain]
    rows, back = common.carried(docs, carry, tuple(names))
    rows = rows.select(*back, F.col("text").alias("_text"))
    schema = rows.drop("_text").schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            k = batch.num_columns - 1
            p = model(batch.column(k).to_pylist())
            yield pa.RecordBatch.from_arrays([*batch.columns[:k], *(pa.array(p[:, c]) for c in range(p.shape[1]))], [*batch.schema.names[:k], *names])

    for n in names:
        schema = schema.add(n, "double")
    return rows.mapInArrow(run, schema).withColumnsRenamed(back)


def op4_toxicity_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.documents(spark, sf_dir)
    out = score(docs, train(docs, common.table(spark, sf_dir, "labels")))
    return out.withColumn("toxic", F.col("p_toxic") > TOXIC_FROM)
