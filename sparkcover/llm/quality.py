"""Quality classifier: random Fourier features of document statistics, ridge from summed normal equations.

Each document gives ``len(STATISTICS)`` numbers of its whole text. Standardised by the training rows, they pass
through ``FEATURES`` random Fourier features, which approximate a Gaussian kernel. Each partition of labelled rows
sums its own normal equations; the sums are added in a tree and solved once. The ridge scores are
then calibrated by isotonic regression over a histogram of training scores, which pools adjacent violators
among at most ``BINS`` bins. All labelled rows outside the held-out third teach; there is no sample.

Edge cases: null and empty texts have the statistics of an empty text and are scored; labels that are null, or of
ids that have none, don't teach; an id with several labels teaches with each; without labels of both kinds every score is the
share of label 1 (0.5 without any); repeated rows and null ids keep their rows; an empty table gives an empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkcover.llm.folds import remainder
from sparkcover.runtime import materialize

FEATURES = 192
BINS = 512
RIDGE = 1e-3
SEED = 7
STATISTICS = (
    "log_bytes", "log_words", "mean_word", "deviation_word", "upper", "digits", "blank", "stops", "exclaims", "bars", "symbols",
    "beyond_ascii", "distinct_words", "repeats_1", "top_word", "distinct_pairs", "distinct_lines", "compression", "marked_words", "lower_start",
)


def _classes() -> np.ndarray:
    kinds = np.full(256, 7)
    kinds[[*range(9, 14), 32]] = 2
    for i, chars in ((0, "ABCDEFGHIJKLMNOPQRSTUVWXYZ"), (1, "0123456789"), (3, ".,;:"), (4, "!?"), (5, "|"), (6, "#$%&*+/<=>@[\\]^_`{}~")):
        kinds[list(chars.encode())] = i
    kinds[128:] = 8
    return kinds


KINDS = _classes()


def statistics(text: str) -> list[float]:
    """The numbers of one text, in the order of STATISTICS."""
    raw = text.encode("utf-8", "surrogatepass")
    words = text.split()
    n, k = len(raw), len(words)
    if not k:
        return [np.log1p(n)] + [0.0] * (len(STATISTICS) - 1)
    kinds = np.bincount(KINDS, np.bincount(np.frombuffer(raw, np.uint8), minlength=256), 9) / n
    sizes = np.fromiter(map(len, words), np.float64, k)
    counts: dict[str, int] = {}
    for w in words:
        counts[w] = counts.get(w, 0) + 1
    follow = sum(map(str.__eq__, words, words[1:]))
    pairs = len(set(zip(words, words[1:])))
    lines = text.split("\n")
    return [
        np.log1p(n), np.log1p(k), sizes.mean(), sizes.std(), kinds[0], kinds[1], kinds[2], kinds[3], kinds[4], kinds[5], kinds[6], kinds[8],
        len(counts) / k, follow / k, max(counts.values()) / k, (pairs + 1) / k, len(set(lines)) / len(lines),
        len(zlib.compress(raw, 1)) / n, sum(not w[-1].isalnum() for w in words) / k, sum(w[0].islower() for w in words) / k,
    ]


def measure(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """doc_id, held_out and the statistics as an array."""
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = [statistics(t or "") for t in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(x, pa.list_(pa.float64()))], names=["doc_id", "held_out", "x"])

    return docs.select(F.col(key).alias("doc_id"), (remainder(key) == 1).alias("held_out"), F.col(text).cast("string").alias("t")).mapInArrow(
        run, f"doc_id {kind}, held_out boolean, x array<double>")


def fourier(x: np.ndarray, mean: np.ndarray, deviation: np.ndarray) -> np.ndarray:
    """Random Fourier features and a constant; the kernel's width is the root of twice the dimension."""
    rng = np.random.default_rng(SEED)
    w = rng.normal(size=(x.shape[1], FEATURES)) / np.sqrt(2.0 * x.shape[1])
    phase = rng.uniform(0, 2 * np.pi, FEATURES)
    z = np.clip((x - mean) / deviation, -8, 8)
    return np.hstack([np.sqrt(2.0 / FEATURES) * np.cos(z @ w + phase), z, np.ones((len(x), 1))])


def _tree_sum(parts: DataFrame, size: int) -> np.ndarray:
    """Sum of binary float64 vectors of one length: in a first wave by partition, then by the driver over few rows."""

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(size)
        for b in batches:
            for v in b.column(0).to_pylist():
                total += np.frombuffer(v, np.float64)
        yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], names=["v"])

    rows = parts.repartition(16).mapInArrow(add, "v binary").collect()
    return sum((np.frombuffer(bytes(r["v"]), np.float64) for r in rows), np.zeros(size))


def _partial(rows: DataFrame, size: int, of) -> np.ndarray:
    """One summed vector for each partition, then the tree."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, any_rows = np.zeros(size), False
        for b in batches:
            for at in range(0, b.num_rows, 4096):
                part = b.slice(at, 4096)
                x = np.asarray(part.column(0).flatten()).reshape(part.num_rows, -1)
                total += of(x, np.asarray(part.column(1), dtype=np.float64))
                any_rows = True
        if any_rows:
            yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], names=["v"])

    return _tree_sum(rows.select("x", F.col("y").cast("double").alias("y")).mapInArrow(run, "v binary"), size)


def isotonic(weights: np.ndarray, means: np.ndarray) -> np.ndarray:
    """Nondecreasing least-squares fit: pool adjacent violators."""
    blocks: list[list[float]] = []  # weight, mean, length
    for w, m in zip(weights, means):
        blocks.append([w, m, 1])
        while len(blocks) > 1 and blocks[-2][1] >= blocks[-1][1]:
            w2, m2, n2 = blocks.pop()
            w1, m1, n1 = blocks[-1]
            blocks[-1] = [w1 + w2, (w1 * m1 + w2 * m2) / (w1 + w2), n1 + n2]
    return np.concatenate([np.full(n, m) for _, m, n in blocks]) if blocks else np.zeros(0)


def fit(measured: DataFrame, labels: DataFrame, key: str = "doc_id", label: str = "quality") -> dict:
    """Learn from labelled rows that aren't held out."""
    marks = labels.where(F.col(label).isNotNull()).select(F.col(key).alias("k"), F.col(label).cast("double").alias("y"))
    # the ids of labels repeat rarely, and measured rows are narrow: an equi-join that may be split on skew
    rows = measured.where(~F.col("held_out")).join(marks, F.col("doc_id") == F.col("k")).select("x", "y")
    rows = materialize(rows, "quality-train")
    d = len(STATISTICS)
    sums = _partial(rows, 2 * d + 2, lambda x, y: np.concatenate([x.sum(0), (x * x).sum(0), [len(x), y.sum()]]))
    n, ones = sums[2 * d], sums[2 * d + 1]
    if not 0 < ones < n:
        return {"constant": float(ones / n) if n else 0.5}
    mean = sums[:d] / n
    deviation = np.sqrt(np.maximum(sums[d : 2 * d] / n - mean**2, 1e-12))
    m = FEATURES + d + 1

    def equations(x: np.ndarray, y: np.ndarray) -> np.ndarray:
        z = fourier(x, mean, deviation)
        return np.concatenate([(z.T @ z).ravel(), z.T @ y])

    both = _partial(rows, m * m + m, equations)
    gram = both[: m * m].reshape(m, m) / n
    coefficients = np.linalg.solve(gram + RIDGE * np.eye(m), both[m * m :] / n)

    def histogram(x: np.ndarray, y: np.ndarray) -> np.ndarray:
        at = bins(fourier(x, mean, deviation) @ coefficients)
        return np.concatenate([np.bincount(at, minlength=BINS).astype(float), np.bincount(at, y, BINS)])

    both = _partial(rows, 2 * BINS, histogram)
    count, good = both[:BINS], both[BINS:]
    full = count > 0
    level = np.interp(np.arange(BINS), np.flatnonzero(full), isotonic(count[full], good[full] / count[full]))
    return {"mean": mean, "deviation": deviation, "coefficients": coefficients, "level": level}


def bins(raw: np.ndarray) -> np.ndarray:
    """Histogram bin of a ridge score; scores lie about 0 and 1."""
    return np.clip(((raw + 0.5) / 2 * BINS).astype(np.int64), 0, BINS - 1)


def score(docs: DataFrame, labels: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """doc_id, held_out, score, predicted of every document, by a model learned from the same tables."""
    measured = materialize(measure(docs, text, key), "quality")
    sent = docs.sparkSession.sparkContext.broadcast(fit(measured, labels))
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = sent.value
        for b in batches:
            if "constant" in model:
                s = np.full(b.num_rows, model["constant"])
            else:
                x = np.asarray(b.column(2).flatten()).reshape(b.num_rows, -1)
                raw = fourier(x, model["mean"], model["deviation"]) @ model["coefficients"]
                # a little of the ridge score keeps the order within a calibrated level, on its side of 0.5
                level = model["level"][bins(raw)]
                s = np.clip(level + 1e-4 * (np.clip(raw, 0, 1) - 0.5), 0, 1)
                s = np.where(level >= 0.5, np.maximum(s, 0.5), np.minimum(s, np.nextafter(0.5, 0)))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(s, pa.float64()), pa.array((s >= 0.5).astype(np.int32), pa.int32())], names=["doc_id", "held_out", "score", "predicted"])

    return measured.mapInArrow(run, f"doc_id {kind}, held_out boolean, score double, predicted int")
