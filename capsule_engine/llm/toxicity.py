"""Toxicity by subword-bag embeddings under a linear softmax (operator 9).

A word is the bag of its character n-grams (with word-end marks), hashed to rows of an embedding table. A document is
the mean embedding of its distinct words; a linear softmax over it gives the label. Table and softmax are trained
together by gradient steps in numpy. A misspelt word shares n-grams with the words of the training rows.
"""

from __future__ import annotations

import re
import uuid
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Labelled rows the model is fitted on, at most about (a bounded sample, drawn by a hash of the id).
SAMPLE = 3000
_WORD = re.compile(r"[^\W_]+")
_CACHE = 200_000
_TEXTS = 256
#: Words of more letters than this are hashed on their own, a slice at a time.
_LONG, _SLICE = 64, 1 << 16


_SIZES, _BEGINNINGS = (3, 4, 5, 6), (7, 8, 9)
_BASE = np.uint64(1099511628211)


def _bucket(h: np.ndarray, size: int, buckets: int) -> np.ndarray:
    h = (h + np.uint64(size * 0x9E3779B97F4A7C15 & 0xFFFFFFFFFFFFFFFF)) * np.uint64(0xBF58476D1CE4E5B9)
    return ((h ^ (h >> np.uint64(29))) % np.uint64(buckets)).astype(np.int32)


def _codes(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)


def long_subwords(word: str, buckets: int, step: int = _SLICE):
    """Yields the rows of one word of any length in pieces; together they are what subwords() gives, in another order."""
    text = f"<{word}>"
    n, powers = len(text), np.cumprod(np.full(step, _BASE))
    whole = np.zeros(1, np.uint64)
    for at in range(0, n, step):
        code = _codes(text[at : at + step + max(_SIZES) - 1])
        own = min(step, n - at)
        # the hash of what was read so far, carried over the slice
        whole = whole * powers[own - 1] + (code[:own] * np.concatenate([powers[: own - 1][::-1], [np.uint64(1)]])).sum(keepdims=True)
        if at == 0:
            begin = np.zeros(1, np.uint64)
            for j in range(min(max(_BEGINNINGS), n - 1)):
                begin = begin * _BASE + code[j]
                if j + 1 in _BEGINNINGS:
                    yield _bucket(begin, j + 1, buckets)
        for size in _SIZES:
            k = min(own, code.size - size + 1)
            if size < n and k > 0:
                h = code[:k]
                for j in range(1, size):
                    h = h * _BASE + code[j : j + k]
                yield _bucket(h, size, buckets)
    yield _bucket(whole, 0, buckets)


def subwords(words: list[str], buckets: int):
    """Yields (places of words, rows of the table of each): words of one length together.

    A word's rows are those of its n-grams of 3 to 6 characters, of its beginnings of 7 to 9, and of itself, all with
    marks at the word's ends, by a polynomial hash of the code points.
    """
    length = np.array([len(w) for w in words])
    for n in np.unique(length):
        at = np.flatnonzero(length == n)
        if n > _LONG:
            for i in at:
                yield np.array([i]), np.concatenate(list(long_subwords(words[i], buckets)))[None]
            continue
        code = np.frombuffer("".join(f"<{words[i]}>" for i in at).encode("utf-32-le", "surrogatepass"), np.uint32).reshape(len(at), n + 2).astype(np.uint64)
        parts, begin = [], np.zeros(len(at), np.uint64)
        for j in range(n + 2):
            begin = begin * _BASE + code[:, j]
            if j + 1 in _BEGINNINGS and j + 1 < n + 2:
                parts.append(_bucket(begin, j + 1, buckets)[:, None])
        parts.append(_bucket(begin, 0, buckets)[:, None])
        for size in _SIZES:
            if size < n + 2:
                h = code[:, : n + 3 - size]
                for j in range(1, size):
                    h = h * _BASE + code[:, j : n + 3 - size + j]
                parts.append(_bucket(h, size, buckets))
        yield at, np.concatenate(parts, axis=1)


def words_of(text: str | None) -> list[str]:
    """Words of a text in lower case, whole."""
    return _WORD.findall((text or "").lower())


@dataclass
class Model:
    buckets: int
    lean: np.ndarray  # what each row adds to the difference of the two classes' logits
    bias: float
    window: int

    def __post_init__(self):
        self.known: dict[str, float] = {}

    def leans(self, words: list[str]) -> np.ndarray:
        out = np.empty(len(words))
        short = [i for i, w in enumerate(words) if len(w) <= _LONG]
        for at, rows in subwords([words[i] for i in short], self.buckets):
            out[np.array(short)[at]] = self.lean[rows].mean(axis=1)
        if len(short) < len(words):
            for i in set(range(len(words))).difference(short):
                total = count = 0
                for rows in long_subwords(words[i], self.buckets):
                    total, count = total + self.lean[rows].sum(), count + rows.size
                out[i] = total / count
        return out

    def scores(self, texts: list[str | None]) -> np.ndarray:
        """The greatest probability of the toxic class over windows of each whole text."""
        split = [words_of(t) for t in texts]
        if len(self.known) > _CACHE:
            self.known.clear()
        new = list(set().union(*split) - self.known.keys())
        self.known.update(zip(new, self.leans(new).tolist()))
        top = np.empty(len(texts))
        for i, words in enumerate(split):
            n = len(words)
            run = np.concatenate([[0.0], np.cumsum(np.fromiter(map(self.known.__getitem__, words), float, n))])
            starts = np.arange(0, max(1, n - self.window // 2), self.window // 2)
            top[i] = (run[np.minimum(starts + self.window, n)] - run[starts]).max() / self.window
        return 1 / (1 + np.exp(-np.clip(top + self.bias, -500, 500)))

    def score(self, text: str | None) -> float:
        return float(self.scores([text])[0])


def _segments(texts: list[str], labels: np.ndarray, window: int):
    """Windows of the training texts; a text keeps its windows together."""
    bags, owner = [], []
    for k, t in enumerate(texts):
        words = words_of(t)
        for at in range(0, max(1, len(words)), window):
            bags.append(words[at : at + window])
            owner.append(k)
    return bags, np.array(owner)


def fit(texts: list[str], labels: list[int], buckets: int = 1 << 18, dim: int = 4, window: int = 64, epochs: int = 100, rate: float = 0.1, decay: float = 1e-4, least: float | None = None, seed: int = 5, start: str = "odds") -> Model:
    """Joint training of table and softmax with adaptive gradient steps over all windows.

    A window is averaged over `window` places, empty ones included, so that a few words stay a few words. A label holds
    for a whole text: a toxic text is represented by its window that the model finds most toxic at the time, a clean text
    by all of its windows. n-grams whose presence doesn't tell the classes apart stay at zero. The first column of the
    table starts at the log odds of the n-gram's presence in toxic and clean texts, the others near zero; start='random'
    has all of them near zero. Null and empty texts are one empty window, repeated rows count as often as they occur,
    words and texts of any length are read whole, ties don't arise (steps go over all windows at once), and without rows
    of both labels the model is a constant.
    """
    labels = np.asarray(labels, np.int64)
    if labels.size == 0 or labels.min() == labels.max():
        p = (labels.sum() + 0.5) / (labels.size + 1.0)
        return Model(buckets, np.zeros(buckets), float(np.log(p / (1 - p))) if labels.size else -2.0, window)
    bags, owner = _segments(texts, labels, window)
    vocabulary: dict[str, int] = {}
    flat = np.array([vocabulary.setdefault(w, len(vocabulary)) for b in bags for w in b], np.int64)
    bag_of = np.repeat(np.arange(len(bags)), [len(b) for b in bags])
    rows: list = [None] * len(vocabulary)
    for at, found in subwords(list(vocabulary), buckets):
        for i, r in zip(at.tolist(), found):
            rows[i] = r
    sizes = np.array([r.size for r in rows])
    # presence of n-grams in texts, by class, one text at a time
    toxic, clean = np.zeros(buckets), np.zeros(buckets)
    owner_of = owner[bag_of]
    bounds = np.searchsorted(owner_of, np.arange(labels.size + 1))
    for k in range(labels.size):
        if own := [rows[i] for i in np.unique(flat[bounds[k] : bounds[k + 1]])]:
            (toxic if labels[k] else clean)[np.unique(np.concatenate(own))] += 1
    n1, n0 = labels.sum(), (labels == 0).sum()
    odds = np.log((toxic + 0.5) / (n1 + 1)) - np.log((clean + 0.5) / (n0 + 1))
    if least is None:  # more texts bring more n-grams to chance upon
        least = 1.25 + 0.3 * float(np.log(n1))
    # shrunk by its own uncertainty: n-grams that tell the classes apart by less than `least` standard errors are left out
    error = np.sqrt(1 / (toxic + 0.5) + 1 / (clean + 0.5))
    odds *= np.maximum(0.0, 1 - (least * error / np.maximum(np.abs(odds), 1e-9)) ** 2)
    used = np.flatnonzero((odds != 0) & (toxic + clean > 1))
    place = np.full(buckets, -1)
    place[used] = np.arange(used.size)
    kept = [p[p >= 0] for p in (place[r] for r in rows)]
    del rows
    word_of_sub, sub_flat = np.repeat(np.arange(len(kept)), [p.size for p in kept]), np.concatenate(kept)
    n_words, share = len(kept), 1.0 / sizes
    del kept
    rng = np.random.default_rng(seed)
    table = rng.normal(0, 0.01, (used.size, dim))
    out = rng.normal(0, 0.1, (dim, 2))
    if start == "odds":
        table[:, 0] = odds[used] / 2
        out[0] = (-window / 8, window / 8)
    bias = np.log(np.array([n0, n1]) / labels.size)
    steps = [[np.zeros_like(x), np.zeros_like(x)] for x in (table, out, bias)]
    y = labels[owner]
    for epoch in range(1, epochs + 1):
        # forward: table -> words -> windows
        words = np.stack([np.bincount(word_of_sub, table[sub_flat, d], n_words) for d in range(dim)], 1) * share[:, None]
        hidden = np.stack([np.bincount(bag_of, words[flat, d], len(bags)) for d in range(dim)], 1) / window
        logits = hidden @ out + bias
        logits -= logits.max(axis=1, keepdims=True)
        prob = np.exp(logits)
        prob /= prob.sum(axis=1, keepdims=True)
        order = np.lexsort((-prob[:, 1], owner))
        lead = np.zeros(len(bags), bool)
        lead[order[np.concatenate([[True], owner[order][1:] != owner[order][:-1]])]] = True
        weight = np.where(lead, 1.0, np.where(y == 1, 0.0, 0.2))
        grad = prob.copy()
        grad[np.arange(len(bags)), y] -= 1
        grad *= (weight / weight.sum())[:, None]
        d_hidden = (grad @ out.T) / window
        d_words = np.stack([np.bincount(flat, d_hidden[bag_of, d], n_words) for d in range(dim)], 1) * share[:, None]
        d_table = np.stack([np.bincount(sub_flat, d_words[word_of_sub, d], used.size) for d in range(dim)], 1)
        for x, g, (m, v), r in zip((table, out, bias), (d_table, hidden.T @ grad, grad.sum(axis=0)), steps, (rate, rate, rate)):
            m += 0.1 * (g - m)
            v += 0.01 * (g * g - v)
            x -= r * (m / (1 - 0.9**epoch)) / (np.sqrt(v / (1 - 0.99**epoch)) + 1e-8)
        table *= 1 - rate * decay * 10
    lean = np.zeros(buckets)
    lean[used] = table @ (out[:, 1] - out[:, 0])
    return Model(buckets, lean, float(bias[1] - bias[0]), window)


def training_rows(docs: DataFrame, labels: DataFrame, train: Column, sample: int = SAMPLE, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic") -> tuple[list[str], list[int]]:
    """At most about `sample` labelled rows where train holds, as many toxic ones as clean ones if there are.

    A null id or a label besides 0 and 1 takes no part; of several labels of an id the greatest counts; a repeated document
    comes as often as it is there; the order is that of id and text, whatever the layout.
    """
    marks = labels.where(F.col(label_col).isin(0, 1) & F.col(id_col).isNotNull()).groupBy(F.col(id_col).cast("long").alias("l_id")).agg(F.max(label_col).alias("y"))
    rows = marks.where(train)
    n = {r["y"]: r["count"] for r in rows.groupBy("y").count().collect()}  # two rows
    quota = {0: sample // 2, 1: sample // 2}
    share = F.when(F.col("y") == 1, F.lit(min(1.0, quota[1] / max(1, n.get(1, 0))))).otherwise(F.lit(min(1.0, quota[0] / max(1, n.get(0, 0)))))
    picked = rows.where(F.pmod(F.xxhash64("l_id"), F.lit(1_000_000)) / 1_000_000 < share)
    got = docs.select(F.col(id_col).cast("long").alias("l_id"), F.col(text_col).alias("text")).join(F.broadcast(picked), "l_id").select("l_id", "text", "y").toPandas()  # picked: bounded by sample
    got = got.sort_values(["l_id", "text"], na_position="first")
    return [t or "" for t in got["text"]], got["y"].astype(int).tolist()


def scorer(spark: SparkSession, model: Model):
    """The score as a column function of a text column."""
    held = spark.sparkContext.broadcast((model.buckets, model.lean, model.bias, model.window))
    name = uuid.uuid4().hex

    def run(texts: pd.Series) -> pd.Series:
        if name not in _MODELS:
            _MODELS.clear()
            _MODELS[name] = Model(*held.value)
        own = _MODELS[name]
        return pd.Series(np.concatenate([own.scores(list(texts[i : i + _TEXTS])) for i in range(0, len(texts), _TEXTS)] or [np.empty(0)]), dtype=float)

    return F.pandas_udf(run, "double")


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, score, predicted for every row; null and empty texts get the prior's score.

    Rows are scored one by one, whole: repeated rows and null ids come out as they are, an empty table gives no row, and
    columns besides the two named ones are ignored.
    """
    held = docs.sparkSession.sparkContext.broadcast((model.buckets, model.lean, model.bias, model.window))  # buckets entries
    name = uuid.uuid4().hex

    def run(batches):
        if name not in _MODELS:
            _MODELS.clear()
            _MODELS[name] = Model(*held.value)  # with its known words, for all tasks of the worker
        own = _MODELS[name]
        for batch in batches:
            parts = [batch.column(1).slice(i, _TEXTS).to_pylist() for i in range(0, batch.num_rows, _TEXTS)]
            got = np.concatenate([own.scores(p) for p in parts] or [np.empty(0)])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(got), pa.array((got >= 0.5).astype(np.int32))], ["doc_id", "score", "predicted"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, "doc_id long, score double, predicted int")


_MODELS: dict = {}
