"""Quality classifier: a generalised additive model with pairwise interactions (operator 8).

Texts become a fixed vector of shape features (whole texts, linear time). Each feature is cut into quantile bins. Training
boosts shallow trees cyclically, one feature (then one chosen pair of features) at a time with a small step, and adds every
tree into that feature's lookup table. A score is the sigmoid of the sum of one table entry per feature and pair, so
scoring is bin lookups and additions over arrays.

Training reads at most ``SAMPLE`` labelled rows (a documented bound of the fit; the rows with the smallest hash of doc_id),
scoring reads all rows, whole texts of any length. Null texts count as empty; empty texts have all-zero features and get the
score that these give. Repeated rows are scored each and alike; of several labels of a doc_id the larger counts, a null one never;
without any labels of a class every score is the smoothed prior. Ties between splits go to the first. An empty table gives no
rows. Only doc_id and text are read, and ``keep_good`` passes all columns through, so names can't clash.
"""

from __future__ import annotations

from dataclasses import dataclass
from operator import eq

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphkw.llm.common import table
from graphkw.llm.token_files import text_slices

SAMPLE, BINS, PAIRS, ROUNDS, STEP, THRESHOLD = 20_000, 32, 6, 120, 0.15, 0.7
FEATURES = ("chars", "words", "word_length", "upper", "digit", "space", "line_breaks", "sentence_ends", "shouts", "symbols", "pipes", "other_marks", "distinct_words", "repeated_next", "longest_word", "wide")
#: byte classes, in the order of their counts
_CLASSES = (b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b" \t", b"\n\r", b".,;:?", b"!", b"$%&*#@^~=+<>{}[]\\_", b"|", b"\"'()-/`")


def features(texts: pa.Array) -> np.ndarray:
    """One row of FEATURES for each text."""
    texts = pc.fill_null(texts, "")
    n = len(texts)
    out = np.zeros((n, len(FEATURES)), np.float64)
    if not n:
        return out
    offsets = np.frombuffer(texts.buffers()[1], np.int32)[texts.offset : texts.offset + n + 1].astype(np.int64)
    data = np.frombuffer(texts.buffers()[2], np.uint8)[offsets[0] : offsets[-1]] if texts.buffers()[2] else np.zeros(0, np.uint8)
    size = np.diff(offsets)
    kind = np.full(256, len(_CLASSES), np.uint8)
    for k, chars in enumerate(_CLASSES):
        kind[np.frombuffer(chars, np.uint8)] = k
    kind[128:] = len(_CLASSES) + 1
    classes = kind[data]
    counts = np.zeros((n, len(_CLASSES) + 2))
    for i, (a, b) in enumerate(zip(offsets[:-1] - offsets[0], offsets[1:] - offsets[0])):
        counts[i] = np.bincount(classes[a:b], minlength=len(_CLASSES) + 2)
    per = counts / np.maximum(size, 1)[:, None]
    letters = np.maximum(size - counts[:, 1:9].sum(axis=1), 1)
    for i, text in enumerate(texts.to_pylist()):
        words = text.split()
        if words:
            out[i, 12] = len(set(words)) / len(words)
            out[i, 13] = sum(map(eq, words, words[1:])) / len(words)
            out[i, 14] = np.log1p(max(map(len, words)))
            out[i, 1] = len(words)
    out[:, 2] = size / np.maximum(out[:, 1], 1)
    out[:, 8:12] = counts[:, 5:9] / np.maximum(out[:, 1], 1)[:, None]
    out[:, 0], out[:, 1] = np.log1p(size), np.log1p(out[:, 1])
    out[:, 3], out[:, 4], out[:, 5], out[:, 6], out[:, 7], out[:, 15] = counts[:, 0] / letters, per[:, 1], per[:, 2], per[:, 3], per[:, 4], per[:, 10]
    return out


@dataclass
class Additive:
    """Lookup tables: ``edges[f]`` cuts feature f; ``single[f]`` has a value a bin; ``pairs`` a table for two features."""

    base: float
    edges: list[np.ndarray]
    single: list[np.ndarray]
    pairs: list[tuple[int, int, np.ndarray]]

    def bins(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, x[:, f], side="right") for f, e in enumerate(self.edges)], axis=1) if len(self.edges) else np.zeros((len(x), 0), int)

    def score(self, x: np.ndarray) -> np.ndarray:
        b = self.bins(x)
        z = np.full(len(x), self.base)
        for f, t in enumerate(self.single):
            z += t[b[:, f]]
        for f, g, t in self.pairs:
            z += t[b[:, f], b[:, g]]
        return 1 / (1 + np.exp(-z))


def _shallow(gradient: np.ndarray, hessian: np.ndarray) -> np.ndarray:
    """Leaf values per bin of the best tree with at most three leaves over ordered bins (two greedy splits)."""
    value = np.zeros(len(gradient))
    spans = [(0, len(gradient))]
    for _ in range(2):
        best = None
        for a, b in spans:
            if b - a < 2:
                continue
            g, h = np.cumsum(gradient[a:b]), np.cumsum(hessian[a:b])
            gain = g[:-1] ** 2 / (h[:-1] + 1) + (g[-1] - g[:-1]) ** 2 / (h[-1] - h[:-1] + 1) - g[-1] ** 2 / (h[-1] + 1)
            k = int(np.argmax(gain))
            if best is None or gain[k] > best[0]:
                best = (gain[k], a, b, a + k + 1)
        if best is None:
            break
        spans.remove((best[1], best[2]))
        spans += [(best[1], best[3]), (best[3], best[2])]
    for a, b in spans:
        value[a:b] = gradient[a:b].sum() / (hessian[a:b].sum() + 1)
    return value


def fit(x: np.ndarray, y: np.ndarray, bins: int = BINS, pairs: int = PAIRS, rounds: int = ROUNDS, step: float = STEP) -> Additive:
    """Cyclic boosting of the log loss; pairs are chosen by the gain that their joint cells have on the residuals."""
    rate = (y.sum() + 1) / (len(y) + 2)
    base = float(np.log(rate / (1 - rate)))
    edges = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, bins + 1)[1:-1])) if len(x) else np.zeros(0) for f in range(x.shape[1])]
    model = Additive(base, edges, [np.zeros(len(e) + 1) for e in edges], [])
    if len(y) == 0 or y.min() == y.max():
        return model
    b = model.bins(x)
    z = np.full(len(y), base)
    for _ in range(rounds):
        for f, t in enumerate(model.single):
            p = 1 / (1 + np.exp(-z))
            g = np.bincount(b[:, f], y - p, len(t))
            h = np.bincount(b[:, f], p * (1 - p), len(t))
            grown = step * _shallow(g, h)
            t += grown
            z += grown[b[:, f]]
    p = 1 / (1 + np.exp(-z))
    gains = []
    for f in range(x.shape[1]):
        for k in range(f + 1, x.shape[1]):
            cell = b[:, f] * (len(edges[k]) + 1) + b[:, k]
            g, h = np.bincount(cell, y - p), np.bincount(cell, p * (1 - p))
            gains.append((float((g**2 / (h + 1)).sum()), f, k))
    for _, f, k in sorted(gains, reverse=True)[:pairs]:
        model.pairs.append((f, k, np.zeros((len(edges[f]) + 1, len(edges[k]) + 1))))
    for _ in range(rounds // 4):
        for f, k, t in model.pairs:
            p = 1 / (1 + np.exp(-z))
            cell = b[:, f] * t.shape[1] + b[:, k]
            g = np.bincount(cell, y - p, t.size).reshape(t.shape)
            h = np.bincount(cell, p * (1 - p), t.size).reshape(t.shape)
            rows = _shallow(g.sum(axis=1), h.sum(axis=1))
            grown = np.zeros_like(t)
            for v in np.unique(rows):  # a tree of depth two: first along f, then along k inside every leaf
                part = rows == v
                grown[part] = _shallow(g[part].sum(axis=0), h[part].sum(axis=0))
            grown *= step
            t += grown
            z += grown[b[:, f], b[:, k]]
    return model


def sample(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE) -> DataFrame:
    """At most ``rows`` labelled documents of the training part, chosen by a hash."""
    train = labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull() & (F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 != 2))
    kept = train.groupBy("doc_id").agg(F.max("quality").alias("quality")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    return docs.select("doc_id", "text").join(F.broadcast(kept), "doc_id")  # at most ``rows`` small rows


def train(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE) -> Additive:
    def run(batches):
        for text, quality in text_slices(batches, "quality"):
            x = features(text)
            yield pa.RecordBatch.from_arrays([pa.array([r.tobytes() for r in x], pa.binary()), quality.cast(pa.int32())], ["x", "quality"])

    found = sample(docs, labels, rows).select("text", "quality").mapInArrow(run, "x binary, quality int").collect()  # bounded by ``rows``
    found.sort(key=lambda r: (bytes(r.x), r.quality))
    x = np.frombuffer(b"".join(bytes(r.x) for r in found), np.float64).reshape(-1, len(FEATURES))
    return fit(x, np.array([r.quality for r in found], np.float64))


def score(docs: DataFrame, model: Additive) -> DataFrame:
    """(doc_id, score) of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for text, doc in text_slices(batches, "doc_id"):
            yield pa.RecordBatch.from_arrays([doc.cast(pa.int64()), pa.array(shared.value.score(features(text)))], ["doc_id", "score"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, score double")


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs`` (all columns) whose text the classifier accepts; scored in place, without a join."""
    shared = docs.sparkSession.sparkContext.broadcast(train(docs, labels))

    def run(batches):
        for batch in batches:
            good = [shared.value.score(features(text)) >= threshold for (text,) in text_slices([batch])]
            yield batch.filter(pa.array(np.concatenate(good) if good else np.zeros(0, bool)))

    return docs.mapInArrow(run, docs.schema)


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = score(docs, train(docs, table(spark, sf_dir, "labels")))
    held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2
    return scored.select("doc_id", F.coalesce(held, F.lit(False)).alias("held_out"), "score", F.when(F.col("score") >= THRESHOLD, 1).otherwise(0).cast("int").alias("predicted"))
