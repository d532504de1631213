"""Quality scores from gradient-boosted trees over document statistics.

The trees are grown on histograms: each statistic is cut into at most 64 bins by quantiles
of the training rows, and a split is the best border of bins.  The grown trees are flattened
into arrays (statistic, border, children, value), and a batch of documents walks all trees
with whole-array steps.

The model is fitted on at most `max_rows` labelled documents (20,000 by default), those whose
hashed id comes first; everything else covers all documents.  No more rows than that reach the
driver, however often an id is repeated.

Defined cases: null and empty texts have statistics of zero and get a score like any other, very
long ones are read whole; labels that are null, or whose document is missing, are not learnt from;
of several labels of an id the greatest counts, of several documents of an id the least text;
repeated rows are all scored; with no label at all the score is 0.5, with labels of one class that
class's share; an empty table gives no rows; columns that are not asked for are not read.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import map_texts, table
from .host_rules import repeated_words

MAX_ROWS = 20_000
THRESHOLD = 0.7
FEATURES = (
    "log_bytes", "log_words", "word_length", "upper", "digits", "marks", "symbols", "other_ascii", "non_ascii", "lines", "distinct_words",
    "commonest_word", "distinct_lines", "repeated_windows", "shouts", "short_words", "long_words", "sentence_ends",
)


def _classes() -> np.ndarray:
    """For each byte the row of the counts it belongs to."""
    kind = np.zeros(256, dtype=np.int64)
    for k, letters in enumerate(["ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789", ".,;:'\"()-?", "#*$%&|<>", "@[]{}\\^_`~+=/", "!"], start=1):
        kind[np.frombuffer(letters.encode(), dtype=np.uint8)] = k
    kind[128:] = 7
    return kind


CLASSES = _classes()


def statistics(raw: bytes) -> list[float]:
    n = len(raw)
    if not n:
        return [0.0] * len(FEATURES)
    by_byte = np.bincount(np.frombuffer(raw, dtype=np.uint8), minlength=256)
    by_class = np.bincount(CLASSES, weights=by_byte, minlength=8)
    words = raw.split()
    k = len(words)
    lines = [x for x in raw.split(b"\n") if x.strip()]
    counts: dict[bytes, int] = {}
    for w in words:
        counts[w] = counts.get(w, 0) + 1
    lengths = np.fromiter(map(len, words), dtype=np.int64, count=k)
    return [
        math.log1p(n), math.log1p(k), float(lengths.mean()) if k else 0.0, by_class[1] / n, by_class[2] / n, by_class[3] / n, by_class[4] / n, by_class[5] / n, by_class[7] / n,
        len(lines) / (k + 1), len(counts) / max(k, 1), max(counts.values(), default=0) / max(k, 1), len(set(lines)) / max(len(lines), 1), repeated_words(words) / max(k, 1), by_class[6] / n,
        float((lengths <= 2).mean()) if k else 0.0, float((lengths >= 12).mean()) if k else 0.0, float(by_byte[46]) / max(k, 1),
    ]


@dataclass(frozen=True)
class Trees:
    """Flattened trees; a leaf is its own child and carries a value."""

    roots: np.ndarray
    feature: np.ndarray
    border: np.ndarray
    left: np.ndarray
    right: np.ndarray
    value: np.ndarray
    depth: int
    base: float

    def scores(self, x: np.ndarray) -> np.ndarray:
        total = np.full(len(x), self.base)
        rows = np.arange(len(x))
        for root in self.roots:
            node = np.full(len(x), root)
            for _ in range(self.depth):
                node = np.where(x[rows, self.feature[node]] <= self.border[node], self.left[node], self.right[node])
            total += self.value[node]
        return 1.0 / (1.0 + np.exp(-np.clip(total, -30, 30)))


def constant(share: float) -> Trees:
    p = min(max(share, 1e-6), 1 - 1e-6)
    z = np.zeros(0, dtype=np.int64)
    return Trees(z, z, np.zeros(0), z, z, np.zeros(0), 0, math.log(p / (1 - p)))


def fit(x: np.ndarray, y: np.ndarray, trees: int = 80, depth: int = 4, rate: float = 0.15, bins: int = 64, least: int = 20, l2: float = 1.0) -> Trees:
    """Boosting by the logistic loss; a split needs `least` rows on each side."""
    if not len(y):
        return constant(0.5)
    if y.min() == y.max():
        return constant(float(y[0]))
    borders = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(x.shape[1])]
    binned = np.stack([np.searchsorted(b, x[:, j], side="left") for j, b in enumerate(borders)], axis=1)
    share = float(y.mean())
    base = math.log(share / (1 - share))
    total = np.full(len(y), base)
    roots, feature, border, left, right, value = [], [], [], [], [], []

    def leaf(v: float) -> int:
        k = len(value)
        for a, z in ((feature, 0), (border, 0.0), (left, k), (right, k), (value, v)):
            a.append(z)
        return k

    for _ in range(trees):
        p = 1.0 / (1.0 + np.exp(-total))
        g, h = y - p, p * (1 - p)
        step = np.zeros(len(y))

        def grow(rows: np.ndarray, level: int) -> int:
            gs, hs = g[rows].sum(), h[rows].sum()
            best = (1e-9, -1, 0)
            if level < depth and len(rows) >= 2 * least:
                for j, edges in enumerate(borders):
                    if not len(edges):
                        continue
                    b = binned[rows, j]
                    n = np.cumsum(np.bincount(b, minlength=len(edges) + 1))[:-1]
                    gl = np.cumsum(np.bincount(b, weights=g[rows], minlength=len(edges) + 1))[:-1]
                    hl = np.cumsum(np.bincount(b, weights=h[rows], minlength=len(edges) + 1))[:-1]
                    gain = gl**2 / (hl + l2) + (gs - gl) ** 2 / (hs - hl + l2) - gs**2 / (hs + l2)
                    gain[(n < least) | (len(rows) - n < least)] = -1
                    k = int(gain.argmax())
                    if gain[k] > best[0]:
                        best = (float(gain[k]), j, k)
            if best[1] < 0:
                v = rate * gs / (hs + l2)
                step[rows] = v
                return leaf(v)
            node = leaf(0.0)
            _, j, k = best
            goes = binned[rows, j] <= k
            feature[node], border[node] = j, float(borders[j][k])
            left[node] = grow(rows[goes], level + 1)
            right[node] = grow(rows[~goes], level + 1)
            return node

        roots.append(grow(np.arange(len(y)), 0))
        total += step
    return Trees(np.array(roots), np.array(feature), np.array(border), np.array(left), np.array(right), np.array(value), depth, base)


def held_out(id_col: str) -> Column:
    """Rows that nothing is learnt from."""
    return F.crc32(F.col(id_col).cast("string")) % 4 == 2


def training_rows(docs: DataFrame, labels: DataFrame, label: str, id_col: str, text_col: str, max_rows: int) -> tuple[np.ndarray, np.ndarray]:
    """Statistics and labels of the sample; its size is bounded, so the driver may hold it."""
    usable = labels.where(F.col(id_col).isNotNull() & F.col(label).isNotNull() & ~held_out(id_col)).select(F.col(id_col).alias("label_id"), F.col(label).cast("double").alias("y"))
    usable = usable.groupBy("label_id").agg(F.max("y").alias("y"))
    sample = usable.orderBy(F.xxhash64("label_id"), "label_id").limit(max_rows)
    joined = docs.select(F.col(id_col).alias("doc"), F.col(text_col).alias("text")).join(F.broadcast(sample), F.col("doc") == F.col("label_id"))
    joined = joined.groupBy("label_id", "y").agg(F.min(F.coalesce(F.col("text").cast("binary"), F.lit(b""))).alias("text"))
    rows = scored(joined, "text", ["y"], None).toPandas()
    if not len(rows):
        return np.zeros((0, len(FEATURES))), np.zeros(0)
    x = np.array(rows["stats"].tolist(), dtype=np.float64)
    order = np.lexsort((*x.T, rows["y"].to_numpy()))  # whatever order the tasks ended in
    return x[order], rows["y"].to_numpy()[order]


def scored(df: DataFrame, text_col: str, keep: list[str], model: Trees | None) -> DataFrame:
    """`keep` and the score of each text, or without a model its statistics."""
    if model is None:
        return map_texts(df, text_col, keep, [T.StructField("stats", T.ArrayType(T.DoubleType()))], lambda raw: {"stats": pa.array([statistics(r) for r in raw], type=pa.list_(pa.float64()))})

    def work(raw: list[bytes]) -> dict:
        x = np.array([statistics(r) for r in raw], dtype=np.float64).reshape(len(raw), len(FEATURES))
        return {"score": pa.array(model.scores(x))}

    return map_texts(df, text_col, keep, [T.StructField("score", T.DoubleType())], work)


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", id_col: str = "doc_id", text_col: str = "text", max_rows: int = MAX_ROWS) -> Trees:
    return fit(*training_rows(docs, labels, label, id_col, text_col, max_rows))


def op7_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = train(docs, table(spark, sf_dir, "labels"))
    out = scored(docs, "text", ["doc_id"], model)
    return out.select("doc_id", F.coalesce(held_out("doc_id"), F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
