"""Quality scores: a Gaussian kernel over document statistics, by random Fourier features.

1. Per document some twenty statistics: shares of character classes, lengths, repetition of words and lines.
2. Standardised statistics pass through ``n_features`` random cosines, whose inner products approximate a Gaussian
   kernel.
3. Each partition sums its normal equations; the sums meet in a tree of tasks, so the driver receives a fixed number
   of matrices, and solves for the ridge weights.  All labelled rows of four of five folds take part, none is sampled.
4. Isotonic regression (pool adjacent violators) over a histogram of scores of one of these folds, which the ridge weights
   have not seen, turns the score into a probability.

Cases: null or empty texts have zero statistics and get a score like any other; labels that are null are ignored and
repeated ones averaged; ids that are null have no label but do get a score; with no labels of both kinds every score
is the share of label 1 (0.5 without labels).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandspark.llm.common import blob, doc_text, held_out, saved, small_batches, summed, table

CLASSES = ("lower", "upper", "digit", "space", "newline", "stop", "comma", "mark", "bar", "symbol", "quote", "other")
STATISTICS = (*CLASSES, "log_bytes", "log_words", "word_length", "distinct_words", "distinct_lines", "line_length", "marked_words", "capital_words", "repeated_word")
BINS = 400


def _class_table() -> np.ndarray:
    of = np.full(256, CLASSES.index("symbol"), np.uint8)
    for name, chars in (("lower", b"abcdefghijklmnopqrstuvwxyz"), ("upper", b"ABCDEFGHIJKLMNOPQRSTUVWXYZ"), ("digit", b"0123456789"), ("space", b" \t\r"), ("newline", b"\n"), ("stop", b"."), ("comma", b",;:"), ("mark", b"!?"), ("bar", b"|"), ("quote", b"\"'()-")):
        of[list(chars)] = CLASSES.index(name)
    of[128:] = CLASSES.index("other")
    return of


_OF = _class_table()
_EDGES = b".,;:!?\"'()"


def statistics(texts: pa.ChunkedArray | pa.Array) -> np.ndarray:
    data, starts = blob(texts)
    n = len(starts) - 1
    out = np.zeros((n, len(STATISTICS)), np.float64)
    if not n:
        return out
    kind = _OF[data]
    size = np.diff(starts)
    per = np.maximum(size, 1)
    doc = np.repeat(np.arange(n, dtype=np.int64), size)
    counts = np.bincount(doc * len(CLASSES) + kind, minlength=n * len(CLASSES)).reshape(n, -1)
    out[:, : len(CLASSES)] = counts / per[:, None]
    raw = data.tobytes()
    for k in range(n):
        text = raw[starts[k] : starts[k + 1]]
        words = text.split()
        lines = [x for x in text.split(b"\n") if x]
        m = len(words)
        if m:
            seen = set(words)
            marked = sum(w.strip(_EDGES)[-1:] in b"#$%&*|~^=<>" for w in seen) / len(seen)
            capital = sum(w.isupper() and len(w) > 1 for w in seen) / len(seen)
            again = sum(map(bytes.__eq__, words[1:], words)) / m
            out[k, len(CLASSES) :] = (np.log1p(len(text)), np.log1p(m), len(text) / m, len(seen) / m, len(set(lines)) / max(1, len(lines)), np.log1p(len(text) / max(1, len(lines))), marked, capital, again)
    return out


def _isotonic(score: np.ndarray, good: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """Pool adjacent violators; one smoothed mean per bin."""
    blocks: list[list[float]] = []
    for s, g, w in zip(score, good, weight, strict=True):
        blocks.append([g, w, 1])
        while len(blocks) > 1 and blocks[-2][0] * blocks[-1][1] >= blocks[-1][0] * blocks[-2][1]:
            g2, w2, n2 = blocks.pop()
            blocks[-1] = [blocks[-1][0] + g2, blocks[-1][1] + w2, blocks[-1][2] + n2]
    return np.concatenate([np.full(int(n), (g + 0.05) / (w + 0.1)) for g, w, n in blocks]) if blocks else np.zeros(0)


class Model:
    """Random features, ridge weights and the calibration of one fit; a few hundred kilobytes, whatever the input."""

    def __init__(self, mean, scale, n_features: int, gamma: float, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.mean, self.scale = mean, scale
        self.w = rng.normal(0, np.sqrt(2 * gamma), (len(mean), n_features))
        self.b = rng.uniform(0, 2 * np.pi, n_features)
        self.weights, self.at, self.to = np.zeros(n_features + 1), np.array([0.0, 1.0]), np.array([0.5, 0.5])

    def features(self, x: np.ndarray) -> np.ndarray:
        z = np.cos(np.clip((x - self.mean) / self.scale, -8, 8) @ self.w + self.b) * np.sqrt(2 / self.w.shape[1])
        return np.hstack([z, np.ones((len(x), 1))])

    def raw(self, x: np.ndarray) -> np.ndarray:
        return self.features(x) @ self.weights

    def score(self, x: np.ndarray) -> np.ndarray:
        raw = self.raw(x)
        tilt = 1e-4 * (1 / (1 + np.exp(-np.clip(raw, -30, 30))) - 0.5)  # keeps the order inside a flat piece
        return np.clip(np.interp(raw, self.at, self.to) + tilt, 0, 1)


def _matrix(column: pa.Array) -> np.ndarray:
    return np.array([np.frombuffer(x.as_buffer(), np.float64) for x in column]).reshape(-1, len(STATISTICS))


def fit(labelled: DataFrame, n_features: int = 256, ridge: float = 1e-3) -> Model:
    """labelled: (x binary, y double, fold int); fold 1 calibrates, the others fit."""
    d = len(STATISTICS)

    def moments(b: pa.RecordBatch) -> np.ndarray:
        x = _matrix(b["x"])
        return np.concatenate([[len(x), b["y"].to_numpy().sum()], x.sum(0), (x * x).sum(0)])

    m = summed(labelled, moments, 2 + 2 * d)
    n, good = m[0], m[1]
    mean = m[2 : 2 + d] / max(n, 1)
    scale = np.sqrt(np.maximum(m[2 + d :] / max(n, 1) - mean**2, 1e-6))
    model = Model(mean, scale, n_features, gamma=0.5 / d)
    share = good / n if n else 0.5
    model.to = np.array([share, share])
    if not 0 < good < n:
        return model
    f = n_features + 1
    shared = labelled.sparkSession.sparkContext.broadcast(model)

    def normal(b: pa.RecordBatch) -> np.ndarray:
        keep = b["fold"].to_numpy() != 1
        z, y = shared.value.features(_matrix(b["x"])[keep]), b["y"].to_numpy()[keep]
        side = np.where(y >= 0.5, 0.5 / share, 0.5 / (1 - share))  # both labels weigh the same
        return np.concatenate([((z * side[:, None]).T @ z).ravel(), z.T @ (side * y)])

    sums = summed(labelled, normal, f * f + f)
    gram, right = sums[: f * f].reshape(f, f), sums[f * f :]
    model.weights = np.linalg.solve(gram + ridge * np.trace(gram) / f * np.eye(f), right)
    shared = labelled.sparkSession.sparkContext.broadcast(model)

    def histogram(b: pa.RecordBatch) -> np.ndarray:
        keep = b["fold"].to_numpy() == 1
        if not keep.any():
            return np.zeros(2 * BINS)
        k = np.clip((shared.value.raw(_matrix(b["x"])[keep]) + 0.5) / 2 * BINS, 0, BINS - 1).astype(int)
        return np.concatenate([np.bincount(k, minlength=BINS), np.bincount(k, b["y"].to_numpy()[keep], BINS)])

    h = summed(labelled, histogram, 2 * BINS)
    used = np.flatnonzero(h[:BINS])
    centre = (used + 0.5) / BINS * 2 - 0.5
    if len(used) > 1:
        model.at, model.to = centre, _isotonic(centre, h[BINS:][used], h[:BINS][used])
    else:
        model.at, model.to = np.array([0.0, 1.0]), np.array([0.0, 1.0])
    return model


def score_quality(docs: DataFrame, labels: DataFrame, label: str = "quality", folds: int = 5, threshold: float = 0.3, n_features: int = 256) -> DataFrame:
    """(doc_id, held_out, score, predicted) per row of docs; fold 0 is never learnt from."""

    def measured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in small_batches(batches, most=1 << 20):
            x = statistics(b["text"])
            yield pa.RecordBatch.from_arrays([b["doc_id"], pa.array([r.tobytes() for r in x], pa.binary())], ["doc_id", "x"])

    measured_docs = saved(doc_text(docs).mapInArrow(measured, "doc_id long, x binary"), "statistics")
    marks = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("double").alias("y")).where("doc_id IS NOT NULL AND y IS NOT NULL").groupBy("doc_id").agg((F.avg("y") >= 0.5).cast("double").alias("y"))
    fold = F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(folds)).cast("int")
    labelled = saved(measured_docs.join(marks.withColumn("fold", fold).where("fold <> 0"), "doc_id").select("x", "y", "fold"), "labelled")
    model = docs.sparkSession.sparkContext.broadcast(fit(labelled, n_features))

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            s = model.value.score(_matrix(b["x"]))
            yield pa.RecordBatch.from_arrays([b["doc_id"], b["held_out"], pa.array(s), pa.array((s >= threshold).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    return measured_docs.withColumn("held_out", held_out(folds)).select("doc_id", "held_out", "x").mapInArrow(scored, "doc_id long, held_out boolean, score double, predicted int")


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


QUERIES = {"op3_quality": op3_quality}
ORACLE: dict[str, str] = {}
