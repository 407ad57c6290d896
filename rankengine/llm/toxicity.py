"""Toxicity by subword-bag embeddings averaged into a linear softmax.

A word is the bag of its own hash and of its character n-grams with word boundaries; every
feature has a vector. A document is the mean of all its features' vectors, and two softmax
weights classify it; a word that occurs more often weighs by the logarithm of its count.
Vectors and weights are trained together by gradients in numpy, so a misspelling never seen
shares most of its vectors with the word it comes from. Digits are letters here (`idi0t`).

The labelled rows that train are a bounded sample (`max_rows`, those with the smallest hash
of the id): the parameters of a model with a fixed number of vectors need no more. Scores
are computed from whole texts. As the classifier is linear in the vectors, a word's share of
the score is one number, computed once for each distinct word of a batch.

Defined cases: null or empty texts and texts without letters get the score of the bias
alone; a null id is never held out and never trains; repeated label rows count once (the
largest label); without both classes among the labels every score is the share of label 1
(0 if there are none).
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import release, releasing, text_or_empty
from .words import _Index, chunks

_WORD = re.compile(r"[^\W_]+")
_OPEN, _CLOSE = 2, 3  # stand before and after a word
_MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(29))


#: Lengths of the character n-grams of a word with its borders.
N_MIN, N_MAX = 3, 6


def word_features(words: list[str], buckets: int, n_min: int = N_MIN, n_max: int = N_MAX) -> tuple[np.ndarray, np.ndarray]:
    """(feature of each occurrence, number of the word that has it), word by word unordered."""
    sizes = np.fromiter(map(len, words), np.int64, len(words)) + 2
    ends = np.cumsum(sizes)
    total = int(ends[-1]) if len(words) else 0
    codes = np.empty(total, np.uint64)
    inner = np.ones(total, bool)
    inner[ends - sizes], inner[ends - 1] = False, False
    codes[ends - sizes], codes[ends - 1] = _OPEN, _CLOSE
    codes[inner] = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), "<u4")
    codes = _mix(codes * _MULTIPLIER)
    of = np.repeat(np.arange(len(words)), sizes)
    left = np.repeat(ends, sizes) - np.arange(total)  # characters from here to the word's end
    features, owners = [], []
    rolling = np.zeros(total, np.uint64)
    for n in range(1, n_max + 1):
        if n > total:
            break
        rolling = rolling[: total - n + 1] * _MULTIPLIER + codes[n - 1 :]
        if n >= n_min:
            ok = left[: total - n + 1] >= n
            features.append(_mix(rolling[ok] + np.uint64(n)) % np.uint64(buckets))
            owners.append(of[: total - n + 1][ok])
    # The whole word: a sum over its characters weighted by their place.
    if total:
        place = np.arange(total) - np.repeat(ends - sizes, sizes)
        whole = np.add.reduceat(codes * _mix((place.astype(np.uint64) + np.uint64(7)) * _MULTIPLIER), ends - sizes)
        features.append(_mix(whole) % np.uint64(buckets))
        owners.append(np.arange(len(words)))
    if not features:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    return np.concatenate(features).astype(np.int64), np.concatenate(owners)


def words_of(text: str) -> list[str]:
    return _WORD.findall(text.lower())


@dataclass
class SubwordSoftmax:
    """Vectors of all features, softmax weights and biases of the two classes."""

    vectors: np.ndarray
    weights: np.ndarray
    bias: np.ndarray

    @property
    def buckets(self) -> int:
        return len(self.vectors)

    def shares(self) -> np.ndarray:
        """What each feature adds to the difference of the two logits, before the mean."""
        return (self.vectors @ (self.weights[1] - self.weights[0])).astype(np.float32)

    @property
    def offset(self) -> float:
        return float(self.bias[1] - self.bias[0])


#: What the mean of a document's vectors is multiplied with, so that vectors of ordinary size can decide.
GAIN = 100.0


def _counts(text: str) -> tuple[list[str], np.ndarray]:
    """Distinct words and the damped number of times each occurs: a line repeated a hundred times weighs about five."""
    found = Counter(words_of(text))
    return list(found), np.log1p(np.fromiter(found.values(), np.float64, len(found)))


def _n_features(words: list[str], n_min: int = N_MIN, n_max: int = N_MAX) -> np.ndarray:
    """How many features each word has."""
    sizes = np.fromiter(map(len, words), np.int64, len(words)) + 2
    return 1 + sum(np.maximum(sizes - n + 1, 0) for n in range(n_min, n_max + 1))


#: Elements, and words, that training and scoring handle at a time; what they take for that long is a few MB.
BLOCK, WORDS = 1 << 18, 1 << 14


def _sum_segments(out: np.ndarray, at: np.ndarray | None, heads: np.ndarray, rows) -> None:
    """Adds to out[at[k]] (without `at`: to out[k]) the sum of rows(heads[k], heads[k + 1]), in blocks of segments."""
    a = 0
    while a + 1 < len(heads):
        b = max(a + 1, int(np.searchsorted(heads, heads[a] + BLOCK, "right")) - 1)
        out[slice(a, b) if at is None else at[a:b]] += np.add.reduceat(rows(heads[a], heads[b]), heads[a:b] - heads[a], axis=0)
        a = b


def _heads(sizes: np.ndarray) -> np.ndarray:
    """Where segments of these sizes begin, and where the last one ends."""
    return np.concatenate(([0], np.cumsum(sizes, dtype=np.int64)))


class _Training:
    """Arrays of a training set: shares of words in documents, and features of words, each in both orders.

    Features are computed twice, so that only those that stay are ever held, in 8 bytes for both orders.
    """

    def __init__(self, texts: list[str], buckets: int, min_documents: int):
        index, words, times = _Index(), [], []
        for t in texts:
            own, n = _counts(t)
            words.append(np.fromiter(map(index.__getitem__, own), np.int32, len(own)))
            times.append(n)
        names, self.n = index.pending, len(texts)
        index.clear()
        doc = np.repeat(np.arange(len(texts), dtype=np.int32), list(map(len, words)))
        word, n = np.concatenate(words), np.concatenate(times)
        sizes = _n_features(names)
        del words, times
        total = np.bincount(doc, weights=n * sizes[word], minlength=len(texts))
        # A feature of one document would only serve to learn that one by heart; a misspelling of one document still
        # has features that others have. Words are numbered by those that keep any.
        documents, seen = np.bincount(word, minlength=len(names)), np.zeros(buckets)
        for a in range(0, len(names), WORDS):
            features, owners = word_features(names[a : a + WORDS], buckets)
            seen += np.bincount(features, weights=documents[a + owners], minlength=buckets)
        self.features, left, end = np.empty(int(sizes.sum()), np.int32), np.zeros(len(names), np.int64), 0
        for a in range(0, len(names), WORDS):
            features, owners = word_features(names[a : a + WORDS], buckets)
            kept = seen[features] >= min_documents
            features, owners = features[kept], owners[kept]
            self.features[end : end + len(features)] = features[np.argsort(owners, kind="stable")]
            end += len(features)
            left[a : a + WORDS] = np.bincount(owners, minlength=len(left[a : a + WORDS]))
        self.features = self.features[:end]
        features = owners = kept = None
        del names, index, documents, seen
        release()
        known = left > 0
        number = (np.cumsum(known) - 1).astype(np.int32)
        self.word_heads = _heads(left[known])
        self._turn(buckets, end)
        kept = known[word]
        self.word, self.doc = number[word[kept]], doc[kept]
        self.share = (GAIN * n[kept] / total[self.doc]).astype(np.float32)[:, None]
        # Documents without a known word aren't in `docs`; their mean is 0.
        sizes = np.bincount(self.doc, minlength=self.n)
        self.docs = np.nonzero(sizes)[0]
        self.doc_heads = _heads(sizes[self.docs])
        self.by_word = np.argsort(self.word, kind="stable").astype(np.int32)
        self.in_word_heads = _heads(np.bincount(self.word, minlength=int(known.sum())))

    def _turn(self, buckets: int, end: int) -> None:
        """The words of each feature, by ranges of features that hold about four blocks."""
        self.by_feature, found, sizes, at = np.empty(end, np.int32), [], [], 0
        step = buckets // (end // (4 * BLOCK) + 1) + 1
        for low in range(0, buckets, step):
            where = np.nonzero((self.features >= low) & (self.features < low + step))[0]
            both = (self.features[where].astype(np.int64) << 32) | (np.searchsorted(self.word_heads, where, "right") - 1)
            both.sort()
            self.by_feature[at : at + len(both)] = both & 0xFFFFFFFF
            at += len(both)
            values, counts = np.unique(both >> 32, return_counts=True)
            found.append(values)
            sizes.append(counts)
        self.found, self.feature_heads = np.concatenate(found), _heads(np.concatenate(sizes))
        # From here on features are numbered by those found.
        number = np.zeros(buckets, np.int32)
        number[self.found] = np.arange(len(self.found))
        for a in range(0, end, BLOCK):
            self.features[a : a + BLOCK] = number[self.features[a : a + BLOCK]]

    def means(self, vectors: np.ndarray) -> np.ndarray:
        out, words = (np.zeros((n, vectors.shape[1]), np.float32) for n in (self.n, len(self.word_heads) - 1))
        _sum_segments(words, None, self.word_heads, lambda a, b: vectors[self.features[a:b]])
        _sum_segments(out, self.docs, self.doc_heads, lambda a, b: words[self.word[a:b]] * self.share[a:b])
        return out

    def back(self, slope: np.ndarray, vectors: np.ndarray, decay: np.float32) -> np.ndarray:
        """The slope of the loss for each vector, from that for each mean, and `decay` times the vector."""
        out, words = decay * vectors, np.zeros((len(self.word_heads) - 1, vectors.shape[1]), np.float32)
        _sum_segments(words, None, self.in_word_heads, lambda a, b: slope[self.doc[self.by_word[a:b]]] * self.share[self.by_word[a:b]])
        _sum_segments(out, None, self.feature_heads, lambda a, b: words[self.by_feature[a:b]])
        return out


class _Steps:
    """Averaged slopes over the root of averaged squares (one for each row), as steps of a falling rate."""

    def __init__(self, values: np.ndarray):
        self.mean, self.square, self.t = np.zeros_like(values), np.zeros((*values.shape[:-1], 1), values.dtype), 0

    def take(self, values: np.ndarray, slope: np.ndarray, rate: float) -> None:
        self.t += 1
        for a in range(0, len(values), BLOCK):
            mean, square, own = (x[a : a + BLOCK] for x in (self.mean, self.square, slope))
            mean += 0.1 * (own - mean)
            square += 0.01 * ((own * own).sum(axis=-1, keepdims=True) - square)
            values[a : a + BLOCK] -= (rate / (1 - 0.9**self.t)) * mean / (np.sqrt(square / (1 - 0.99**self.t)) + 1e-9)


def best_cut(z: np.ndarray, y: np.ndarray) -> float:
    """The value between two of `z` over which calling a row 1 has the best F measure."""
    order = np.argsort(-z, kind="stable")
    hits = np.cumsum(y[order])
    measure = 2 * hits / (np.arange(1, len(z) + 1) + y.sum())
    measure[:-1][z[order][:-1] == z[order][1:]] = -1  # equal values fall on one side
    best = int(measure.argmax())
    return float(z[order][best] + z[order][min(best + 1, len(z) - 1)]) / 2


def train(texts: list[str], labels: list[int], buckets: int = 1 << 20, dim: int = 4, rounds: int = 36, rate: float = 0.12, decay: float = 0.4, balance: float = 0.7, min_documents: int = 2, calibrate: int = 5, seed: int = 13) -> SubwordSoftmax:
    """Vectors and weights by slopes over all rows at once, with steps of its own for each vector.

    `decay` pulls vectors to zero, so that what a few documents have stays small; it is shared by the rows, as the
    loss is, so that as many documents decide as much in a larger sample. Every
    `calibrate`-th row of either class doesn't train but sets the bias, so that a score of 0.5 is the cut with the
    best F measure there (with under two rows of a class all rows train and the bias stays).
    """
    rng = np.random.default_rng(seed)
    y = np.asarray(labels, int)
    prior = float(y.mean()) if len(y) else 0.0
    if not 0 < prior < 1:
        return SubwordSoftmax(np.zeros((buckets, dim), np.float32), np.zeros((2, dim)), np.array([0.0, 30.0 if prior else -30.0]))
    aside = np.zeros(len(y), bool)
    for kind in (0, 1):
        aside[np.nonzero(y == kind)[0][calibrate - 1 :: calibrate]] = True
    if not 0 < y[aside].sum() < aside.sum() or min(np.bincount(y[~aside], minlength=2)) < 1:
        aside[:] = False
    rows = np.nonzero(~aside)[0]
    known, y_train = _Training([texts[k] for k in rows], buckets, min_documents if len(rows) > 50 else 1), y[rows]
    vectors = (rng.random((len(known.found), dim), np.float32) - 0.5) / dim  # the others stay zero
    weights, bias = (rng.random((2, dim), np.float32) - 0.5), np.zeros((2, 1), np.float32)
    # Class weights between none (balance 0) and equal shares of the loss (balance 1).
    prior = float(y_train.mean())
    importance = (np.array([(1 / (2 * (1 - prior))) ** balance, (1 / (2 * prior)) ** balance])[y_train] / len(rows))[:, None]
    goal = np.eye(2)[y_train]
    steps = [_Steps(vectors), _Steps(weights), _Steps(bias)]
    for k in range(rounds):
        means = known.means(vectors)
        logits = means @ weights.T + bias.T
        p = np.exp(logits - logits.max(axis=1, keepdims=True))
        slope = ((p / p.sum(axis=1, keepdims=True) - goal) * importance).astype(np.float32)
        back = known.back(slope @ weights, vectors, np.float32(decay / len(rows)))
        now = rate * (1 - k / rounds)
        for step, values, own in zip(steps, (vectors, weights, bias), (back, slope.T @ means, slope.sum(axis=0)[:, None])):
            step.take(values, own, now)
    everything = np.zeros((buckets, dim), np.float32)
    everything[known.found] = vectors
    del known, steps, back
    model = SubwordSoftmax(everything, weights.astype(np.float64), bias.ravel().astype(np.float64))
    if aside.any():
        rows = np.nonzero(aside)[0]
        z = Scorer(model.shares(), model.offset).logits([texts[k] for k in rows])
        model.bias = model.bias - np.array([0.0, best_cut(z, y[rows])])
    return model


def held_out(id_column: str):
    return F.coalesce(F.crc32(F.col(id_column).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def training_rows(docs: DataFrame, labels: DataFrame, max_rows: int, id_column: str = "doc_id", text_column: str = "text", label_column: str = "toxic") -> DataFrame:
    """(_id, _text, _label) of at most `max_rows` labelled documents outside the held-out fold."""
    chosen = labels.select(F.col(id_column).cast("long").alias("_id"), F.col(label_column).cast("int").alias("_label")).where("_id is not null and _label is not null")
    chosen = chosen.where(~held_out("_id")).groupBy("_id").agg(F.max("_label").alias("_label")).orderBy(F.xxhash64("_id"), "_id").limit(max_rows)
    rows = docs.select(F.col(id_column).cast("long").alias("_id"), text_or_empty(text_column).alias("_text")).join(F.broadcast(chosen), "_id")
    return rows.orderBy("_id", "_text").limit(max_rows)


def fit(docs: DataFrame, labels: DataFrame, max_rows: int = 8000, **columns) -> SubwordSoftmax:
    """Trains in one task on the bounded sample; only the parameters reach the driver."""
    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        texts: list[str] = []
        labels: list[int] = []
        for f in frames:
            texts += f["_text"].tolist()
            labels += f["_label"].tolist()
        model = train(texts, labels)
        yield pd.DataFrame({"vectors": [model.vectors.tobytes()], "weights": [model.weights.tobytes()], "bias": [model.bias.tobytes()]})

    row = training_rows(docs, labels, max_rows, **columns).coalesce(1).mapInPandas(releasing(run), "vectors binary, weights binary, bias binary").first()
    if row is None:  # no labelled rows at all
        return train([], [])
    weights = np.frombuffer(row["weights"], np.float64).reshape(2, -1)
    return SubwordSoftmax(np.frombuffer(row["vectors"], np.float32).reshape(-1, weights.shape[1]), weights, np.frombuffer(row["bias"], np.float64))


class Scorer:
    """Scores texts; each distinct word's share is computed once, in a bounded cache."""

    def __init__(self, shares: np.ndarray, offset: float, max_words: int = 250_000):
        self.shares, self.offset, self.max_words = shares, offset, max_words
        self._reset()

    def _reset(self) -> None:
        self.index = _Index()
        self.sum = np.empty(0)
        self.n = np.empty(0)

    def _learn(self) -> None:
        new, self.index.pending = self.index.pending, []
        sums, sizes = [self.sum], [self.n]
        for a in range(0, len(new), WORDS):
            part = new[a : a + WORDS]
            features, owners = word_features(part, len(self.shares))
            sums.append(np.bincount(owners, weights=self.shares[features], minlength=len(part)))
            sizes.append(np.bincount(owners, minlength=len(part)))
        self.sum, self.n = np.concatenate(sums), np.concatenate(sizes)

    def logits(self, texts: list[str]) -> np.ndarray:
        if len(self.index) > self.max_words:
            self._reset()
        number = self.index.__getitem__
        parts = []
        for own, n in map(_counts, texts):
            parts.append((np.fromiter(map(number, own), np.int64, len(own)), n))
        if self.index.pending:
            self._learn()
        return np.array([GAIN * (self.sum[w] @ n) / (self.n[w] @ n) if len(w) else 0.0 for w, n in parts]) + self.offset

    def score(self, texts: list[str]) -> np.ndarray:
        return 1.0 / (1.0 + np.exp(-np.clip(self.logits(texts), -500, 500)))


def score(docs: DataFrame, model: SubwordSoftmax, id_column: str = "doc_id", text_column: str = "text", keep: str | None = None) -> DataFrame:
    """doc_id, held_out, score, predicted of every document; `keep`: all own columns and one of that name with the score."""
    shares, offset = model.shares(), model.offset
    shared = docs.sparkSession.sparkContext.broadcast(shares)

    @F.pandas_udf("double")
    def scores(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        scorer = Scorer(shared.value, offset)
        for texts in batches:
            texts = texts.fillna("").tolist()
            yield pd.Series(np.concatenate([scorer.score(texts[a:b]) for a, b in chunks(texts)] or [np.empty(0)]))
        del scorer
        release()

    value = scores(text_or_empty(text_column))
    if keep:
        return docs.withColumn(keep, value)
    out = docs.select(F.col(id_column).cast("long").alias("doc_id"), held_out(id_column).alias("held_out"), value.alias("score"))
    return out.withColumn("predicted", (F.col("score") >= 0.5).cast("int"))
