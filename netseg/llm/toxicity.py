"""Toxicity by multiple-instance learning.

A document is a bag of sentences.  A logistic model on hashed words and on beginnings of words scores each
sentence; the document's score is the noisy-or of its sentences,
``1 - (1 - leak) * prod(1 - p)``, and only document labels train it.  The same
sentence scores then locate the offending sentences.

The sample of labelled documents is bounded (``sample``).  Buckets are counted
in Spark, and only the telling ones of each sampled document come to the
driver, where the fit runs; scoring reads every whole text once, without a
shuffle.  The starting bias is chosen on a validation part of the training
rows; held-out rows take no part in any choice.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .kernels import ALPHANUMERIC, LOWER_VALUE, PrefixHash, Texts, mix, pieces, words_of
from .labelled import held_out, training_rows
from .storage import Scratch

U64 = np.uint64
SENTENCE_END = np.zeros(256, dtype=bool)
SENTENCE_END[[ord(c) for c in ".!?\n"]] = True


@dataclass(frozen=True)
class ToxicityOptions:
    sample: int = 6000
    bits: int = 18
    steps: int = 150
    rate: float = 0.6
    start_biases: tuple[float, ...] = (-6.0, -7.5, -9.0, -10.5)
    l2: float = 0.3
    least_documents: int = 5
    least_lift: float = 6.0
    beginnings: tuple[int, ...] = (4, 5, 6)


@dataclass(frozen=True)
class ToxicityModel:
    weights: np.ndarray
    bias: float
    leak: float


def _sentences(texts: Texts, opts: ToxicityOptions) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(sentence * 2**bits + bucket, distinct and sorted; text of each sentence; [begin, end) byte of each sentence).

    A sentence's features are its words and the beginnings of its words, each
    hashed into a bucket.  Only sentences with words count.
    """
    words = words_of(texts, ALPHANUMERIC)
    if not len(words.hash):
        none = np.zeros(0, dtype=np.int64)
        return none.astype(U64), none, none.reshape(0, 2)
    ends = np.cumsum(SENTENCE_END[texts.data])
    key = ends[words.begin]
    fresh = np.ones(len(key), dtype=bool)
    fresh[1:] = (np.diff(key) > 0) | (np.diff(words.text) > 0)
    sentence = (np.cumsum(fresh) - 1).astype(U64) << U64(opts.bits)
    mask = U64((1 << opts.bits) - 1)
    keys = [sentence | (words.hash & mask)]
    hashed = PrefixHash(texts.data, LOWER_VALUE)
    for n in opts.beginnings:
        longer = words.end - words.begin > n
        begin = words.begin[longer]
        keys.append(sentence[longer] | (mix(hashed.of(begin, begin + n) + U64(n)) & mask))
    first = np.flatnonzero(fresh)
    last = np.append(first[1:], len(key)) - 1
    return np.unique(np.concatenate(keys)), words.text[first], np.stack([words.begin[first], words.end[last]], axis=1)


@dataclass(frozen=True)
class Bags:
    """Sampled documents by their telling words: sentence ``at[i]`` has bucket ``word[i]``; sentence j lies in document ``bag[j]`` and counts ``times[j]`` times."""

    y: np.ndarray
    bag: np.ndarray
    times: np.ndarray
    at: np.ndarray
    word: np.ndarray

    @classmethod
    def of(cls, rows: list[tuple[bytes, int, int]]) -> Bags:
        """rows: for each document the telling words of its sentences (int32, sentences ended by -1), how many sentences have none, and its label."""
        bag, times, at, word, count = [], [], [], [], 0
        for i, (words, plain, _) in enumerate(rows):
            own = np.frombuffer(words, dtype=np.int32)
            ends = own < 0
            at.append(((np.cumsum(ends) - ends)[~ends] + count).astype(np.int32))
            word.append(own[~ends])
            many = int(ends.sum())
            bag.append(np.full(many + 1, i, dtype=np.int32))
            times.append(np.append(np.ones(many), plain))
            count += many + 1
        return cls(np.array([r[2] for r in rows], dtype=np.float64), *(np.concatenate(x) if x else np.zeros(0, dtype=np.int64) for x in (bag, times, at, word)))

    def clean(self, bias: float, weight: np.ndarray, leak: float) -> tuple[np.ndarray, np.ndarray]:
        """(chance of a toxic sentence for each, chance that nothing is toxic for each document); ``weight`` of each word in order."""
        z = bias + np.bincount(self.at, weights=weight, minlength=len(self.bag))
        p = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
        miss = np.log1p(-np.minimum(p, 1 - 1e-9)) * self.times
        return p, (1 - leak) * np.exp(np.bincount(self.bag, weights=miss, minlength=len(self.y)))


def fit(bags: Bags, bias: float, opts: ToxicityOptions) -> ToxicityModel:
    """Full-batch adaptive gradient descent on the log loss of documents, from a starting bias."""
    size, y = 1 << opts.bits, bags.y
    if not len(y) or y.min() == y.max():
        prior = float(np.clip(y.mean() if len(y) else 0.0, 0.0, 1.0))
        return ToxicityModel(np.zeros(size, dtype=np.float32), -30.0, prior)
    used, word = np.unique(bags.word, return_inverse=True)
    w, leak = np.zeros(len(used)), 0.02
    grow, grow_bias = np.full(len(used), 1e-8), 1e-8
    for _ in range(opts.steps):
        p, clean = bags.clean(bias, w[word], leak)
        hit = np.maximum(1 - clean, 1e-9)
        pull = np.where(y > 0, -clean / hit, 1.0)[bags.bag] * p * bags.times / len(y)
        g = np.bincount(word, weights=pull[bags.at], minlength=len(used)) + opts.l2 * w / len(y)
        grow += g * g
        w -= opts.rate * g / np.sqrt(grow)
        b = pull.sum()
        grow_bias += b * b
        bias -= 0.2 * b / np.sqrt(grow_bias)
    weights = np.zeros(size, dtype=np.float32)
    weights[used] = w
    return ToxicityModel(weights, float(bias), leak)


def loss(model: ToxicityModel, bags: Bags) -> float:
    """Mean log loss of the documents, each label weighing the same."""
    _, clean = bags.clean(model.bias, model.weights[bags.word].astype(np.float64), model.leak)
    right = np.where(bags.y > 0, 1 - clean, clean)
    each = -np.log(np.clip(right, 1e-9, 1))
    return float(np.mean([each[bags.y == v].mean() for v in (0, 1) if (bags.y == v).any()] or [0.0]))


def _buckets(rows: DataFrame, opts: ToxicityOptions) -> DataFrame:
    """(doc_id, words, y): each document's sentences as buckets, ended by -1."""
    mask = U64((1 << opts.bits) - 1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with np.errstate(over="ignore"):
            for piece in pieces(batches, "text"):
                key, text, _ = _sentences(Texts.of(piece.column("text")), opts)
                owner, word = (key >> U64(opts.bits)).astype(np.int64), (key & mask).astype(np.int32)
                out = []
                border = np.searchsorted(text[owner] if len(owner) else owner, np.arange(piece.num_rows + 1))
                for a, b in zip(border, border[1:]):
                    cut = np.flatnonzero(np.diff(owner[a:b])) + 1
                    out.append(np.append(np.insert(word[a:b], cut, -1), np.int32(-1)).astype(np.int32).tobytes() if b > a else b"\xff\xff\xff\xff")
                yield pa.RecordBatch.from_arrays([piece.column("doc_id"), pa.array(out, pa.binary()), piece.column("y")], ["doc_id", "words", "y"])

    return rows.mapInArrow(run, "doc_id long, words binary, y int")


def _telling(sampled: DataFrame, rows: int, toxic: int, opts: ToxicityOptions) -> np.ndarray:
    """The buckets that are in ``least_documents`` documents and whose share of toxic ones lies ``least_lift`` standard errors above that of all."""
    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for words, label in zip(batch.column("words"), batch.column("y").to_numpy()):
                once = np.unique(np.frombuffer(words.as_py(), dtype=np.int32))
                once = once[once >= 0]
                yield pa.RecordBatch.from_arrays([pa.array(once), pa.array(np.full(len(once), label, dtype=np.int32))], ["bucket", "y"])

    found = sampled.mapInArrow(count, "bucket int, y int").groupBy("bucket").agg(F.count(F.lit(1)).alias("seen"), F.sum("y").alias("toxic"))
    share = toxic / rows
    lift = (F.col("toxic") / F.col("seen") - share) / F.sqrt(F.lit(share * (1 - share)) / F.col("seen"))
    kept = found.where((F.col("seen") >= opts.least_documents) & (lift >= opts.least_lift)).select("bucket").collect()  # at most 2**bits numbers
    out = np.zeros(1 << opts.bits, dtype=bool)
    out[[r.bucket for r in kept]] = True
    return out


def _only_telling(sampled: DataFrame, telling: np.ndarray) -> DataFrame:
    """(words, plain, y, fold): the telling words of each document, and how many sentences have none."""
    shared = sampled.sparkSession.sparkContext.broadcast(telling)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out, plain = [], []
            for words in batch.column("words"):
                own = np.frombuffer(words.as_py(), dtype=np.int32)
                ends = own < 0
                sentence = np.cumsum(ends) - ends
                kept = ~ends & shared.value[own]
                with_some = np.unique(sentence[kept])
                plain.append(int(ends.sum()) - len(with_some))
                cut = np.flatnonzero(np.diff(sentence[kept])) + 1
                out.append(np.append(np.insert(own[kept], cut, -1), np.int32(-1)).astype(np.int32).tobytes() if kept.any() else b"")
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary()), pa.array(plain, pa.int64()), batch.column("y"), batch.column("fold")], ["words", "plain", "y", "fold"])

    fold = (F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5).cast("int").alias("fold")
    return sampled.select("words", "y", fold).mapInArrow(run, "words binary, plain long, y int, fold int")


def train(docs: DataFrame, labels: DataFrame, opts: ToxicityOptions = ToxicityOptions()) -> ToxicityModel:
    """Of the training rows every fourth (by checksum) is first kept to choose the starting bias; the model then learns from all."""
    tables = Scratch(docs.sparkSession, "toxicity")
    sampled = tables.write(_buckets(training_rows(docs, labels, "toxic", held_out(5, 0), opts.sample), opts), "sentences")
    all_rows, toxic = sampled.agg(F.count(F.lit(1)), F.coalesce(F.sum("y"), F.lit(0))).first()
    if not 0 < toxic < all_rows:
        return fit(Bags.of([(b"", 0, int(toxic > 0))] * min(all_rows, 1)), 0.0, opts)
    telling = _telling(sampled, all_rows, toxic, opts)
    rows = [(r.fold, (bytes(r.words), r.plain, r.y)) for r in _only_telling(sampled, telling).toLocalIterator()]  # at most ``sample`` rows, telling words only
    tables.drop("sentences")
    part, check = Bags.of([x for f, x in rows if f != 1]), Bags.of([x for f, x in rows if f == 1])
    bias = min(opts.start_biases, key=lambda b: loss(fit(part, b, opts), check))
    return fit(Bags.of([x for _, x in rows]), bias, opts)


def scored(docs: DataFrame, labels: DataFrame, opts: ToxicityOptions = ToxicityOptions(), model: ToxicityModel | None = None, spans: bool = False) -> DataFrame:
    """The columns of ``docs`` (without text, unless ``spans``), then held_out, score, predicted.

    With ``spans`` also offending: (begin, end, score) of each sentence that
    alone reaches 0.5, as byte offsets in UTF-8.  Null, empty and wordless
    texts get the score of a document without sentences.  Columns of ``docs``
    that are named like a result are replaced.
    """
    model = model or train(docs, labels, opts)
    shared = docs.sparkSession.sparkContext.broadcast(model)
    mask = U64((1 << opts.bits) - 1)
    added = ["held_out", "score", "predicted", *["offending"] * spans]
    base = docs.drop(*added).withColumn("held_out", held_out(5, 0)).withColumn("text", F.col("text").cast("string"))
    keep = [c for c in base.columns if spans or c != "text"]
    fields = [base.schema[c] for c in keep] + [T.StructField("score", T.DoubleType()), T.StructField("predicted", T.IntegerType())]
    span = T.StructType([T.StructField("begin", T.LongType()), T.StructField("end", T.LongType()), T.StructField("score", T.DoubleType())])
    if spans:
        fields.append(T.StructField("offending", T.ArrayType(span)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        with np.errstate(over="ignore"):
            for piece in pieces(batches, "text"):
                texts = Texts.of(piece.column("text"))
                key, text, place = _sentences(texts, opts)
                weight = m.weights[(key & mask).astype(np.int64)].astype(np.float64)
                z = m.bias + np.bincount((key >> U64(opts.bits)).astype(np.int64), weights=weight, minlength=len(text))
                p = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
                clean = (1 - m.leak) * np.exp(np.bincount(text, weights=np.log1p(-np.minimum(p, 1 - 1e-9)), minlength=len(texts)))
                score = 1 - clean
                columns = [piece.column(c) for c in keep] + [pa.array(score), pa.array((score >= 0.5).astype(np.int32))]
                if spans:
                    found: list[list[dict]] = [[] for _ in range(len(texts))]
                    for s in np.flatnonzero(p >= 0.5):
                        a = int(texts.start[text[s]])
                        found[text[s]].append({"begin": int(place[s, 0]) - a, "end": int(place[s, 1]) - a, "score": float(p[s])})
                    columns.append(pa.array(found, pa.list_(pa.struct([("begin", pa.int64()), ("end", pa.int64()), ("score", pa.float64())]))))
                yield pa.RecordBatch.from_arrays(columns, [f.name for f in fields])

    return base.mapInArrow(run, T.StructType(fields))
