"""Toxicity by a classifier chain over labelled categories.

Categories are predicted one after the other. Each has a logistic model over counts of its own
words, chosen by their association with the label, and over the probabilities of all categories
before it. Later models are trained on out-of-fold probabilities of the earlier ones, so they see
the errors they will meet. Labelled rows are sampled up to a bound (`max_labelled`, in the order of
a hash of the identifier); word statistics are Spark aggregates, the models small numpy arrays.
All documents are scored whole where they are read, without a shuffle.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read, settle, text_buffers, words_of

#: bytes of text hashed at a time
CHUNK = 1 << 19
#: occurrences of a word that count: a byte
MOST = 255
#: ASCII letters fold to lower case; other ASCII but digits separates words; bytes of other letters stay
FOLD = np.arange(256, dtype=np.uint8)
FOLD[65:91] += 32
FOLD[[b for b in range(128) if not (48 <= b < 58 or 65 <= b < 91 or 97 <= b < 123)]] = 32


def folded(column) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, word hashes, index of each text's first word) by chunks."""
    raw, offsets = text_buffers(column)
    a, n = 0, len(offsets) - 1
    while a < n:
        b = max(a + 1, int(np.searchsorted(offsets, offsets[a] + CHUNK, "right")) - 1)
        words, _, _, bounds = words_of(FOLD[raw[offsets[a] : offsets[b]]], offsets[a : b + 1] - offsets[a])
        yield a, b, words.view(np.int64), bounds
        a = b


def counts(words: np.ndarray, bounds: np.ndarray, vocabulary: np.ndarray) -> np.ndarray:
    """Texts x vocabulary: log(1 + occurrences), MOST at most in training and scoring alike. vocabulary: sorted."""
    rows, v = len(bounds) - 1, len(vocabulary)
    if not v or not len(words):
        return np.zeros((rows, v))
    at = np.minimum(np.searchsorted(vocabulary, words), v - 1)
    hit = np.flatnonzero(vocabulary[at] == words)
    row = np.searchsorted(bounds, hit, "right") - 1
    return np.log1p(np.minimum(np.bincount(row * v + at[hit], minlength=rows * v), MOST).reshape(rows, v))


@dataclass
class Link:
    """One category of a chain: its words, weights of [words, earlier probabilities, bias], and the probability from which it holds (best F1 out of fold)."""

    name: str
    vocabulary: np.ndarray
    weights: np.ndarray
    cut: float = 0.5

    def score(self, x: np.ndarray, before: np.ndarray) -> np.ndarray:
        return probability(np.column_stack([x, before, np.ones(len(x))]), self.weights)


def probability(x: np.ndarray, w: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x @ w.astype(x.dtype), -30, 30).astype(float)))


def fit(x: np.ndarray, y: np.ndarray, ridge: float = 0.1, steps: int = 12) -> np.ndarray:
    """Ridge logistic regression by Newton's method; the last column is the bias."""
    w = np.zeros(x.shape[1])
    penalty = np.full(x.shape[1], ridge)
    penalty[-1] = 1e-3
    for _ in range(steps):
        p = probability(x, w)
        g = (x.T @ (p - y).astype(x.dtype)).astype(float) + penalty * w
        h = ((x * (p * (1 - p) + 1e-6).astype(x.dtype)[:, None]).T @ x).astype(float) + np.diag(penalty)
        step = np.linalg.solve(h, g)
        w -= step
        if np.abs(step).max() < 1e-4:
            break
    return w


def distinct_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for a, b, words, bounds in folded(batch["text"]):
            row = np.repeat(np.arange(a, b), np.diff(bounds))
            order = np.lexsort((words, row))
            w, r = words[order], row[order]
            first = np.append(True, (w[1:] != w[:-1]) | (r[1:] != r[:-1])) if len(w) else np.zeros(0, bool)
            yield pa.record_batch([pa.array(w[first]), batch["y"].take(pa.array(r[first]))], ["word", "y"])


def featured(vocabularies: list[np.ndarray]):
    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, words, bounds in folded(batch["text"]):
                x = np.concatenate([np.expm1(counts(words, bounds, v)) for v in vocabularies], 1).round().astype(np.uint8)
                yield pa.record_batch([batch["key"][a:b], batch["y"][a:b], pa.array([r.tobytes() for r in x], pa.binary())], ["key", "y", "x"])

    return f


def train_chain(docs: DataFrame, labels: DataFrame, categories: dict[str, Column], doc_id: str = "doc_id", text: str = "text", max_labelled: int = 20_000, words: int = 128, folds: int = 5, least_documents: int = 5) -> list[Link]:
    """categories: name -> condition on `labels` (null: not a label of that category, the row is left out), in chain order.

    Documents without a label, labels without a document and null texts don't train. Rows that
    repeat a doc_id train each. A category without both answers gets a constant model.
    """
    y = F.array(*(c.cast("double") for c in categories.values()))
    told = labels.select(F.col(doc_id).cast("long").alias("key"), y.alias("y")).filter("key IS NOT NULL AND NOT exists(y, v -> v IS NULL)")
    sample = told.orderBy(F.xxhash64("key"), "key").limit(max_labelled)
    rows = settle(docs.select(F.col(doc_id).cast("long").alias("key"), F.col(text).cast("string").alias("text")).filter("text IS NOT NULL").join(F.broadcast(sample), "key"))  # max_labelled rows
    n = rows.count()
    if not n:
        return [Link(c, np.zeros(0, np.int64), np.zeros(i + 1)) for i, c in enumerate(categories)]
    positive = rows.agg(*(F.sum(F.col("y")[i]) for i in range(len(categories)))).first()
    stats = settle(rows.select("text", "y").mapInArrow(distinct_words, "word long, y array<double>").groupBy("word").agg(F.count("*").alias("n"), *(F.sum(F.col("y")[i]).alias(f"p{i}") for i in range(len(categories)))).filter(F.col("n") >= least_documents))
    vocabularies = []
    for i in range(len(categories)):
        share = positive[i] / n
        z = (F.col(f"p{i}") - F.col("n") * share) / F.sqrt(F.col("n") * F.lit(share * (1 - share)) + 1e-9)
        best = stats.select("word", F.abs(z).alias("z")).filter("z > 4").orderBy(F.desc("z"), "word").limit(words).collect()
        vocabularies.append(np.sort(np.array([r.word for r in best], np.int64)))
    data = rows.select("key", "y", "text").mapInArrow(featured(vocabularies), "key long, y array<double>, x binary").toArrow().sort_by([("key", "ascending"), ("x", "ascending")])  # max_labelled rows of a byte a word
    key = data["key"].to_numpy()
    target = np.array(data["y"].to_pylist())
    x = np.frombuffer(b"".join(data["x"].to_pylist()), np.uint8).reshape(len(data), -1)
    fold = (np.abs(key) * 2654435761 >> 7) % folds
    chain, before, at = [], np.zeros((len(data), 0)), 0
    for i, name in enumerate(categories):
        own = np.column_stack([np.log1p(x[:, at : at + len(vocabularies[i])], dtype=np.float32), before, np.ones(len(data))]).astype(np.float32)
        at += len(vocabularies[i])
        weights, out = fit(own, target[:, i]), np.zeros(len(data))
        for k in range(folds):
            held = fold == k
            if held.any():
                rest = ~held if (~held).any() else held
                out[held] = probability(own[held], fit(own[rest], target[rest, i]))
        chain.append(Link(name, vocabularies[i], weights, best_cut(out, target[:, i])))
        before = np.column_stack([before, out])
    return chain


def best_cut(p: np.ndarray, y: np.ndarray) -> float:
    """The middle of the gap below the lowest probability to accept for the best F1."""
    order = np.argsort(-p, kind="stable")
    hits = np.cumsum(y[order])
    if not len(p) or not hits[-1]:
        return 0.5
    f1 = 2 * hits / (np.arange(1, len(p) + 1) + hits[-1])
    i = int(f1.argmax())
    low = p[order[i + 1]] if i + 1 < len(p) else 0.0
    return float((p[order[i]] + low) / 2)


def score_documents(df: DataFrame, chain: list[Link], doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id and p_<category> for each input row; a null or empty text has the models' base probabilities."""
    names = [f"p_{c.name}" for c in chain]

    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            parts = []
            for _, b, words, bounds in folded(batch["text"]):
                before = np.zeros((len(bounds) - 1, 0))
                for link in chain:
                    before = np.column_stack([before, link.score(counts(words, bounds, link.vocabulary), before)])
                parts.append(before)
            p = np.concatenate(parts) if parts else np.zeros((0, len(chain)))
            yield pa.record_batch([batch["doc_id"], *(pa.array(p[:, i]) for i in range(len(chain)))], ["doc_id", *names])

    docs = df.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    return docs.mapInArrow(f, "doc_id long, " + ", ".join(f"{n} double" for n in names))


def default_chain(docs: DataFrame, labels: DataFrame) -> list[Link]:
    """The labelled categories of the test tables: poor text first, then toxic."""
    return train_chain(docs, labels, {"poor": F.col("quality") == 0, "toxic": F.col("toxic") == 1})


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    chain = default_chain(docs, read(spark, sf_dir, "labels"))
    return score_documents(docs, chain).withColumn("toxic", F.col("p_toxic") >= chain[-1].cut)
