"""Quality classifier: random Fourier features, ridge regression, isotonic calibration.

Each whole text becomes a row of document statistics.  A random Fourier map
approximates a Gaussian kernel on them; every task of the sample sums its part
of the normal equations, the parts are added and solved once, and the ridge
scores are calibrated by isotonic regression on a part of the sample that the
ridge did not see.  The sample of labelled rows is bounded (``sample``), and
with it the number of partial sums (``parts``).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .kernels import SPACE_SEPARATED, Texts, pieces, words_of
from .labelled import held_out, training_rows

U64 = np.uint64


@dataclass(frozen=True)
class QualityOptions:
    sample: int = 12000
    features: int = 256
    parts: int = 16
    ridge: float = 1e-3
    seed: int = 7


@dataclass(frozen=True)
class QualityModel:
    mean: np.ndarray
    scale: np.ndarray
    omega: np.ndarray
    phase: np.ndarray
    weights: np.ndarray
    knots: np.ndarray
    levels: np.ndarray


_CLASSES = np.zeros((6, 256), dtype=bool)
_CLASSES[0, ord("A") : ord("Z") + 1] = True
_CLASSES[1, ord("a") : ord("z") + 1] = True
_CLASSES[2, ord("0") : ord("9") + 1] = True
_CLASSES[3, [ord(c) for c in ".,;:'\"-"]] = True
_CLASSES[4, [ord(c) for c in "!?#$%&*+/<=>@[]^_{|}~\\()`"]] = True
_CLASSES[5, 0x80:] = True
STATISTICS = 16


def statistics_of(texts: Texts) -> np.ndarray:
    """Statistics of each text, all finite; an empty text has zeros.

    Log bytes and words; shares of upper case, lower case, digits, sentence
    marks, symbols and non-ASCII bytes; lines per word; mean and deviation of
    word length; distinct words and distinct word pairs as shares; the share of
    the most frequent word; words with a symbol; words whose letters are all upper case.
    """
    n, sizes = len(texts), texts.sizes.astype(np.float64)
    out = np.zeros((n, STATISTICS))
    words = words_of(texts, SPACE_SEPARATED)
    counts = np.diff(words.first).astype(np.float64)
    some, many = np.maximum(sizes, 1), np.maximum(counts, 1)
    out[:, 0], out[:, 1] = np.log1p(sizes), np.log1p(counts)
    running = np.zeros(len(texts.data) + 1)
    sums = []
    for k, inside in enumerate(_CLASSES):
        np.cumsum(inside[texts.data], out=running[1:])
        sums.append(running.copy() if k in (1, 4) else None)
        out[:, 2 + k] = (running[texts.start[1:]] - running[texts.start[:-1]]) / some
    np.cumsum(texts.data == 10, out=running[1:])
    out[:, 8] = (running[texts.start[1:]] - running[texts.start[:-1]]) / many
    if len(words.hash):
        length = (words.end - words.begin).astype(np.float64)
        total = np.bincount(words.text, length, n)
        out[:, 9] = total / many
        out[:, 10] = np.sqrt(np.maximum(np.bincount(words.text, length**2, n) / many - out[:, 9] ** 2, 0))
        pairs, at = words.tuples(2)
        for i in range(n):
            a, b = words.first[i], words.first[i + 1]
            if b > a:
                own = np.sort(words.hash[a:b])
                cut = np.flatnonzero(np.append(True, own[1:] != own[:-1]))
                out[i, 11] = len(cut) / (b - a)
                out[i, 13] = np.diff(np.append(cut, b - a)).max() / (b - a)
        border = np.searchsorted(at, words.first)
        for i in range(n):
            a, b = border[i], border[i + 1]
            if b > a:
                own = np.sort(pairs[a:b])
                out[i, 12] = (1 + np.count_nonzero(own[1:] != own[:-1])) / (b - a)
        symbols = sums[4][words.end] - sums[4][words.begin]
        lower = sums[1][words.end] - sums[1][words.begin]
        out[:, 14] = np.bincount(words.text, symbols > 0, n) / many
        out[:, 15] = np.bincount(words.text, (lower == 0) & (length > 2), n) / many
    return out


def _mapped(x: np.ndarray, model: QualityModel) -> np.ndarray:
    z = np.clip((x - model.mean) / model.scale, -8, 8) @ model.omega + model.phase
    return np.hstack([np.cos(z) * np.sqrt(2 / z.shape[1]), np.ones((len(x), 1))])


def isotonic(score: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pool adjacent violators: knots (ascending scores) and non-decreasing levels; ties are pooled first."""
    knots, where = np.unique(score, return_inverse=True)
    weight = np.bincount(where).astype(np.float64)
    level = np.bincount(where, y) / weight
    blocks: list[list[float]] = []
    for k, v, w in zip(knots, level, weight):
        blocks.append([v, w, k, k])
        while len(blocks) > 1 and blocks[-2][0] >= blocks[-1][0]:
            v2, w2, _, top = blocks.pop()
            v1, w1, low, _ = blocks.pop()
            blocks.append([(v1 * w1 + v2 * w2) / (w1 + w2), w1 + w2, low, top])
    return np.array([e for b in blocks for e in b[2:]]), np.array([b[0] for b in blocks for _ in range(2)])


def train(docs: DataFrame, labels: DataFrame, opts: QualityOptions = QualityOptions()) -> QualityModel:
    """Fit on the sample: two thirds (by id) for the ridge, one third for the calibration."""
    rows = training_rows(docs, labels, "quality", held_out(3, 1), opts.sample).withColumn("fold", F.pmod(F.xxhash64("doc_id", F.lit(1)), F.lit(3)).cast("int"))

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with np.errstate(over="ignore"):
            for piece in pieces(batches, "text"):
                x = statistics_of(Texts.of(piece.column("text")))
                flat = pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1, dtype=np.int32) * STATISTICS), pa.array(x.ravel()))
                yield pa.RecordBatch.from_arrays([piece.column("doc_id"), flat, piece.column("y"), piece.column("fold")], ["doc_id", "x", "y", "fold"])

    measured = rows.mapInArrow(measure, "doc_id long, x array<double>, y int, fold int").repartition(opts.parts, "doc_id").persist()
    parts = [F.avg(F.col("x")[i]) for i in range(STATISTICS)] + [F.stddev_pop(F.col("x")[i]) for i in range(STATISTICS)]
    found = measured.agg(*parts, F.count(F.lit(1)), F.avg("y")).first()
    rng = np.random.default_rng(opts.seed)
    empty = np.zeros(0)
    if not found[2 * STATISTICS]:
        zero = np.zeros(STATISTICS)
        return QualityModel(zero, zero + 1, np.zeros((STATISTICS, opts.features)), np.zeros(opts.features), np.zeros(opts.features + 1), empty, empty + 0.5)
    mean, scale = np.array(found[:STATISTICS]), np.array(found[STATISTICS : 2 * STATISTICS])
    scale[scale < 1e-9] = 1.0
    omega = rng.normal(size=(STATISTICS, opts.features)) / np.sqrt(STATISTICS)
    phase = rng.uniform(0, 2 * np.pi, opts.features)
    blank = QualityModel(mean, scale, omega, phase, empty, empty, empty)
    width = opts.features + 1

    def partial_sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        gram, right = np.zeros((width, width)), np.zeros(width)
        for batch in batches:
            x = np.asarray(batch.column("x").flatten()).reshape(-1, STATISTICS)
            z, y = _mapped(x, blank), batch.column("y").to_numpy().astype(np.float64)
            gram += z.T @ z
            right += z.T @ y
        yield pa.RecordBatch.from_arrays([pa.array([gram.tobytes()]), pa.array([right.tobytes()])], ["gram", "rhs"])

    sums = measured.where("fold > 0").select("x", "y").mapInArrow(partial_sums, "gram binary, rhs binary").collect()  # ``parts`` rows
    gram = sum((np.frombuffer(r.gram).reshape(width, width) for r in sums), np.zeros((width, width)))
    right = sum((np.frombuffer(r.rhs) for r in sums), np.zeros(width))
    weights = np.linalg.solve(gram + opts.ridge * max(found[2 * STATISTICS], 1) * np.eye(width), right)
    calibrate = measured.where("fold = 0").select("doc_id", "x", "y").orderBy("doc_id").collect()  # a third of the bounded sample
    measured.unpersist()
    if calibrate:
        raw = _mapped(np.array([r.x for r in calibrate]), blank) @ weights
        knots, levels = isotonic(raw, np.array([r.y for r in calibrate], dtype=np.float64))
    else:
        knots, levels = np.array([0.0]), np.array([float(found[2 * STATISTICS + 1])])
    return QualityModel(mean, scale, omega, phase, weights, knots, levels)


def scored(docs: DataFrame, labels: DataFrame, opts: QualityOptions = QualityOptions(), model: QualityModel | None = None) -> DataFrame:
    """doc_id, held_out, score in [0, 1], predicted for every row; null and empty texts have statistics of zero.

    Between two isotonic levels the score is interpolated, so it stays monotone
    in the ridge score.  Without any label every score is 0.5.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model or train(docs, labels, opts))
    base = docs.select("doc_id", held_out(3, 1).alias("held_out"), F.col("text").cast("string").alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        with np.errstate(over="ignore"):
            for piece in pieces(batches, "text"):
                raw = _mapped(statistics_of(Texts.of(piece.column("text"))), m) @ m.weights
                score = np.interp(raw, m.knots, m.levels) if len(m.knots) else np.full(len(raw), 0.5)
                yield pa.RecordBatch.from_arrays([piece.column("doc_id"), piece.column("held_out"), pa.array(score), pa.array((score >= 0.5).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    fields = [base.schema["doc_id"], base.schema["held_out"], T.StructField("score", T.DoubleType()), T.StructField("predicted", T.IntegerType())]
    return base.mapInArrow(run, T.StructType(fields))
