"""Toxicity by classifier chains.

Categories are predicted one after another. Each category has a linear model (logistic regression over the set of a
text's words and their beginnings) that also gets the log-odds of the categories before it. In training these come from out-of-fold models,
so that a later model sees earlier probabilities as good as they will be on new texts.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tierfold.llm.common import LOWER_AZ

WORD = re.compile(r"[^\W\d_]+")
#: Labelled texts a chain is fitted on, at most: those with the smallest hash of their text. More bring no accuracy here.
SAMPLE_ROWS = 5000
#: Features of a model (chosen by chi-square), and texts that a word must occur in.
FEATURES, LEAST_TEXTS = 3000, 5
FOLDS, STEPS, RIDGE = 3, 80, 1e-4
#: Lengths of the beginnings that are features beside the word; one counts once for each different word.
PREFIXES = (4, 5, 6)
CACHE_WORDS = 300_000


def words_of(text: str | None) -> set[str]:
    return set(WORD.findall(text.translate(LOWER_AZ))) if text else set()


def features(word: str) -> list[int]:
    """Hashes of the word and of its beginnings, which inflected forms share."""
    return [xxhash.xxh64_intdigest(x) for x in (word, *(f"{word[:n]}*" for n in PREFIXES if len(word) > n))]


def text_features(text: str | None) -> np.ndarray:
    return np.array([h for w in sorted(words_of(text)) for h in features(w)], np.uint64)


def log_odds(p: np.ndarray) -> np.ndarray:
    p = np.clip(p, 1e-4, 1 - 1e-4)
    return np.log(p / (1 - p))


@dataclass
class Rows:
    """Word sets as one array of column numbers with row ends."""

    cols: np.ndarray
    ends: np.ndarray

    @property
    def n(self) -> int:
        return len(self.ends)

    @property
    def row_of(self) -> np.ndarray:
        return np.repeat(np.arange(self.n), np.diff(self.ends, prepend=0))

    def take(self, rows: np.ndarray) -> Rows:
        starts = np.concatenate(([0], self.ends[:-1]))
        parts = [self.cols[starts[i] : self.ends[i]] for i in rows]
        return Rows(np.concatenate(parts) if parts else self.cols[:0], np.cumsum([len(p) for p in parts], dtype=np.int64))


@dataclass
class Linear:
    """Weights by column, of the earlier categories, and a constant."""

    cols: np.ndarray
    weights: np.ndarray
    earlier: np.ndarray
    bias: float

    def score(self, rows: Rows, earlier: np.ndarray) -> np.ndarray:
        at = np.searchsorted(self.cols, rows.cols)
        at[at == len(self.cols)] = 0
        known = self.cols[at] == rows.cols if len(self.cols) else np.zeros(len(rows.cols), bool)
        sums = np.bincount(rows.row_of[known], self.weights[at[known]], minlength=rows.n)
        return sums + earlier @ self.earlier + self.bias


def fit_linear(rows: Rows, earlier: np.ndarray, y: np.ndarray) -> Linear:
    """Logistic regression by Nesterov's gradient steps over the words that tell the classes apart best."""
    if not len(y) or y.min() == y.max():
        p = float(np.clip(y.mean() if len(y) else 0.0, 1e-4, 1 - 1e-4))
        return Linear(np.zeros(0, np.int64), np.zeros(0), np.zeros(earlier.shape[1]), float(np.log(p / (1 - p))))
    row_of = rows.row_of
    size = int(rows.cols.max()) + 1 if len(rows.cols) else 1
    df = np.bincount(rows.cols, minlength=size).astype(float)
    pos = np.bincount(rows.cols, y[row_of], minlength=size)
    share = y.mean()
    chi = np.where(df >= LEAST_TEXTS, (pos - df * share) ** 2 / np.maximum(df * share * (1 - share), 1e-9), 0)
    chosen = np.sort(np.argsort(-chi, kind="stable")[:FEATURES])
    chosen = chosen[chi[chosen] > 0]
    to = np.full(size, -1)
    to[chosen] = np.arange(len(chosen))
    kept = to[rows.cols] >= 0
    r, c = row_of[kept], to[rows.cols][kept]
    n, k = len(y), earlier.shape[1]
    w = np.zeros(len(chosen) + k + 1)
    ahead, last, t = w.copy(), w, 1.0
    # A diagonal bound of the curvature gives each coordinate its own safe step.
    norm = np.bincount(r, minlength=n) + np.abs(earlier).sum(1) + 1
    curve = np.concatenate((np.bincount(c, norm[r], minlength=len(chosen)), np.abs(earlier).T @ norm, [norm.sum()])) / (4 * n)
    step = 1 / (curve + RIDGE)
    for _ in range(STEPS):
        z = np.bincount(r, ahead[c], minlength=n) + earlier @ ahead[len(chosen) : len(chosen) + k] + ahead[-1]
        err = (1 / (1 + np.exp(-np.clip(z, -30, 30))) - y) / n
        grad = np.concatenate((np.bincount(c, err[r], minlength=len(chosen)), earlier.T @ err, [err.sum()])) + RIDGE * np.append(ahead[:-1], 0)
        w = ahead - step * grad
        t2 = (1 + np.sqrt(1 + 4 * t * t)) / 2
        ahead, last, t = w + (t - 1) / t2 * (w - last), w, t2
    return Linear(chosen, w[: len(chosen)], w[len(chosen) : -1], float(w[-1]))


@dataclass
class Chain:
    """Fitted models in order. words: hash → column, for the words that any model weighs."""

    categories: tuple[str, ...]
    models: list[Linear] = field(default_factory=list)
    words: dict[int, int] = field(default_factory=dict)

    def weights(self) -> dict[int, tuple[float, ...]]:
        out: dict[int, list[float]] = {}
        column = {c: h for h, c in self.words.items()}
        for k, m in enumerate(self.models):
            for c, w in zip(m.cols.tolist(), m.weights.tolist(), strict=True):
                out.setdefault(column[c], [0.0] * len(self.models))[k] = w
        return {h: tuple(w) for h, w in out.items()}

    def probabilities(self, sums: np.ndarray) -> np.ndarray:
        """(rows, categories) from the sums of word weights."""
        p = np.zeros_like(sums)
        for k, m in enumerate(self.models):
            z = sums[:, k] + log_odds(p[:, :k]) @ m.earlier[:k] + m.bias
            p[:, k] = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
        return p


def fit_chain(hashes: list[np.ndarray], labels: np.ndarray, categories: tuple[str, ...], folds: int = FOLDS) -> Chain:
    """hashes: the word hashes of each text (the list is emptied); labels: 0 or 1 by text and category."""
    lengths = [len(h) for h in hashes]
    n, chain = len(hashes), Chain(tuple(categories))
    flat = np.concatenate(hashes) if hashes else np.zeros(0, np.uint64)
    hashes.clear()  # all that follows works on column numbers of half the size
    names = np.unique(flat)
    cols = np.empty(len(flat), np.int32)
    for at in range(0, len(flat), 1 << 20):
        cols[at : at + (1 << 20)] = np.searchsorted(names, flat[at : at + (1 << 20)])
    del flat
    rows = Rows(cols, np.cumsum(lengths, dtype=np.int64))
    fold = np.arange(n) % folds
    earlier = np.zeros((n, 0))
    for k in range(len(categories)):
        y = labels[:, k].astype(float)
        chain.models.append(fit_linear(rows, earlier, y))
        if k + 1 < len(categories):
            p = np.zeros(n)
            for f in range(folds):
                inside, out = np.nonzero(fold != f)[0], np.nonzero(fold == f)[0]
                m = fit_linear(rows.take(inside), earlier[inside], y[inside])
                p[out] = 1 / (1 + np.exp(-np.clip(m.score(rows.take(out), earlier[out]), -30, 30)))
            earlier = np.column_stack((earlier, log_odds(p)))
    used = np.unique(np.concatenate([m.cols for m in chain.models]))
    chain.words = {int(names[c]): int(c) for c in used}
    return chain


def train(docs: DataFrame, labels: DataFrame, targets: dict[str, str], id_col: str = "doc_id", text_col: str = "text", sample_rows: int = SAMPLE_ROWS) -> Chain:
    """Fit a chain on at most sample_rows labelled texts. targets: category → SQL over the label columns, in order.

    Texts are drawn by the hash of their text; of equal texts one counts, with the labels of the smallest id, whatever the others'
    are. Rows with a null text or label are left out; of several label rows of one id any one counts. An empty sample, or one
    without both classes, gives constant probabilities. A very long text is one row of features, as any other.
    """
    names = list(targets)
    marked = labels.select(F.col(id_col).alias("_id"), *(F.expr(f"cast({sql} as int)").alias(f"_y{k}") for k, sql in enumerate(targets.values()))).dropna().dropDuplicates(["_id"])
    ys = [f"_y{k}" for k in range(len(names))]
    hashed_ids = docs.where(F.col(text_col).isNotNull()).select(F.col(id_col).alias("_id"), F.xxhash64(text_col, F.lit(7)).alias("_h"))
    # Which rows: decided on hashes alone; at most sample_rows of them meet the texts, by broadcast.
    first = hashed_ids.join(marked, "_id").groupBy("_h").agg(F.min(F.struct("_id", *ys)).alias("r"))
    chosen = first.orderBy("_h").limit(sample_rows).select("_h", "r.*")
    both = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"), F.xxhash64(text_col, F.lit(7)).alias("_h"))

    def hashed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(0).to_pylist()
            found = [text_features(t).view(np.int64) for t in texts]
            yield pa.RecordBatch.from_arrays([pa.array(found, pa.list_(pa.int64())), *batch.columns[1:]], batch.schema.names)

    rows = both.join(F.broadcast(chosen), ["_id", "_h"]).dropDuplicates(["_id", "_h"]).select("_text", "_h", *ys)
    got = rows.mapInArrow(hashed, "_text array<bigint>, _h bigint, " + ", ".join(f"{y} int" for y in ys)).toArrow()
    order = np.argsort(got.column("_h").to_numpy()) if got.num_rows else np.zeros(0, np.int64)
    lists = got.column("_text").combine_chunks() if got.num_rows else []
    hashes = [np.array(lists[int(i)].values, np.int64).view(np.uint64) for i in order]
    values = np.column_stack([got.column(y).to_numpy()[order] for y in ys]) if got.num_rows else np.zeros((0, len(names)))
    del got, lists
    return fit_chain(hashes, values, tuple(names))


class _Known(dict):
    """word → weights, kept for words seen before; None where no model weighs the word."""

    def __init__(self, weights: dict[int, tuple[float, ...]]):
        super().__init__()
        self.weights = weights

    def __missing__(self, word: str) -> tuple[float, ...] | None:
        if len(self) >= CACHE_WORDS:
            self.clear()
        sums = [self.weights[h] for h in features(word) if h in self.weights]
        found = self[word] = tuple(map(sum, zip(*sums, strict=True))) if sums else None
        return found


def score(docs: DataFrame, chain: Chain, text_col: str = "text", prefix: str = "p_") -> DataFrame:
    """docs with a probability for each category (rounded to 6 digits), in columns prefix + category.

    Null and empty texts get the probabilities of a text without known words. Columns of the same names are replaced.
    """
    names = [prefix + c for c in chain.categories]
    weights = chain.weights()

    @F.pandas_udf(", ".join(f"`{n}` double" for n in names))
    def predict(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        known = _Known(weights)
        for texts in batches:
            sums = np.zeros((len(texts), len(names)))
            for i, t in enumerate(texts):
                for w in words_of(t):
                    if found := known[w]:
                        sums[i] += found
            yield pd.DataFrame(np.round(chain.probabilities(sums), 6), columns=names)

    rest = docs.drop(*names)
    return rest.withColumn("_p", predict(F.col(text_col))).select(*(F.col(c) for c in rest.columns), *(F.col("_p")[n].alias(n) for n in names))


#: The chain of the queries: categories from the table labels, in order of prediction.
TARGETS = {"low_quality": "quality = 0", "toxic": "toxic = 1"}
#: Probability from which a text is toxic. Held out, 0.15 to 0.3 part the classes best: toxic texts are a tenth.
THRESHOLD = 0.25
