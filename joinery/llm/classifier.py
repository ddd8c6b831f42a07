"""A quality classifier: random-indexing word vectors, pooled per document, and a small calibrated network.

A word has a fixed sparse random index vector by its hash. Its word vector is that plus the index vectors of its
neighbours in a bounded sample of labelled training texts, so words used alike come to look alike. A document is the
mean of its words' vectors with a few densities; a two-layer network in numpy gives a logit, and a temperature
fitted on a held-back part of the sample turns it into a calibrated probability. Everything but the sample is
computed over all rows; no column but the text enters a score.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from joinery.llm.common import U64, chunks, pieces, settled, text_column, workspace

BUCKETS, DIMENSIONS, NONZERO, WINDOW = 1 << 15, 48, 6, 2
#: Bound of the sample that word vectors and weights are fitted on, in documents.
SAMPLE_DOCUMENTS = 6_000
#: Tasks that add up the sample's contexts.
SKETCHES = 4
HIDDEN, EPOCHS, RATE, BATCH = 32, 60, 0.01, 256
#: Classes of bytes; a token is a run of one class: 0 white space, 1 lower-case letter or beyond ASCII, 2 upper-case, 3 digit, 4 other.
_CLASS = np.full(256, 4, np.uint8)
_CLASS[[9, 10, 11, 12, 13, 32]] = 0
_CLASS[97:123] = 1
_CLASS[128:] = 1
_CLASS[65:91] = 2
_CLASS[48:58] = 3


def index_vectors() -> np.ndarray:
    """BUCKETS sparse ternary vectors, the same on every machine."""
    rng = np.random.default_rng(7)
    out = np.zeros((BUCKETS, DIMENSIONS), np.float32)
    rows = np.repeat(np.arange(BUCKETS), NONZERO)
    out[rows, rng.integers(0, DIMENSIONS, len(rows))] = rng.choice([-1.0, 1.0], len(rows))
    return out


def tokens(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bucket, document and class of every token."""
    kind = _CLASS[data]
    edge = np.ones(len(data) + 1, bool)
    edge[1:-1] = kind[1:] != kind[:-1]
    edge[offsets] = True
    cut = np.flatnonzero(edge)
    starts, ends = cut[:-1], cut[1:]
    solid = kind[starts] != 0 if len(starts) else np.zeros(0, bool)
    starts, ends = starts[solid], ends[solid]
    bucket = (pieces(data, starts, ends) % U64(BUCKETS)).astype(np.int64)
    return bucket, np.searchsorted(offsets, starts, "right") - 1, kind[starts] if len(starts) else kind[:0]


def context_sums(bucket: np.ndarray, doc: np.ndarray) -> np.ndarray:
    """For each bucket, the sum of its neighbours' index vectors."""
    index, out = index_vectors(), np.zeros((BUCKETS, DIMENSIONS), np.float32)
    for d in range(1, WINDOW + 1):
        near = doc[d:] == doc[:-d]
        a, b = bucket[:-d][near], bucket[d:][near]
        for x, y in ((a, b), (b, a)):
            order = np.argsort(x, kind="stable")
            x, y = x[order], y[order]
            for low in range(0, len(x), 1 << 18):
                part = x[low : low + (1 << 18)]
                first = np.flatnonzero(np.r_[True, part[1:] != part[:-1]])
                out[part[first]] += np.add.reduceat(index[y[low : low + (1 << 18)]], first, axis=0)
    return out


def word_vectors(sums: np.ndarray) -> np.ndarray:
    """Index vectors with the direction of their contexts added; words never seen keep the index vector."""
    norm = np.linalg.norm(sums, axis=1, keepdims=True)
    return (index_vectors() + np.where(norm > 0, sums / np.maximum(norm, 1e-6), 0)).astype(np.float32)


def pooled(vectors: np.ndarray, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Per document: mean word vector, shares of token classes and of tokens equal to the last or the one before, log sizes; zeros for an empty text."""
    n = len(offsets) - 1
    out = np.zeros((n, DIMENSIONS + 8), np.float32)
    bucket, doc, kind = tokens(data, offsets)
    if len(bucket):
        for low in range(0, len(bucket), 1 << 17):
            d = doc[low : low + (1 << 17)]
            first = np.flatnonzero(np.r_[True, d[1:] != d[:-1]])
            out[d[first], :DIMENSIONS] += np.add.reduceat(vectors[bucket[low : low + (1 << 17)]], first, axis=0)
        count = np.bincount(doc, minlength=n).astype(np.float32)
        some = np.maximum(count, 1)
        out[:, :DIMENSIONS] /= some[:, None]
        for k in range(1, 5):
            out[:, DIMENSIONS + k - 1] = np.bincount(doc[kind == k], minlength=n) / some
        for gap in (1, 2):
            again = (bucket[gap:] == bucket[:-gap]) & (doc[gap:] == doc[:-gap])
            out[:, DIMENSIONS + 3 + gap] = np.bincount(doc[gap:][again], minlength=n) / some
        out[:, -2] = np.log1p(count)
    out[:, -1] = np.log1p(np.diff(offsets))
    return out


@dataclass
class Network:
    """Standardised input, one hidden layer of tanh, one logit, a temperature."""

    center: np.ndarray
    scale: np.ndarray
    weights: list[np.ndarray] = field(default_factory=list)
    temperature: float = 1.0

    def logit(self, x: np.ndarray) -> np.ndarray:
        w1, b1, w2, b2 = self.weights
        return (np.tanh((x - self.center) / self.scale @ w1 + b1) @ w2 + b2).ravel()

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logit(x) / self.temperature, -30, 30)))


def fit(x: np.ndarray, y: np.ndarray) -> Network:
    """Adam on cross-entropy over four fifths of the rows; the temperature is fitted on the last fifth."""
    rng = np.random.default_rng(11)
    order = rng.permutation(len(x))
    held, used = order[: len(x) // 5], order[len(x) // 5 :]
    net = Network(x[used].mean(0), x[used].std(0) + 1e-3)
    net.weights = [rng.normal(0, x.shape[1] ** -0.5, (x.shape[1], HIDDEN)), np.zeros(HIDDEN), rng.normal(0, HIDDEN**-0.5, (HIDDEN, 1)), np.zeros(1)]
    first, second = [np.zeros_like(w) for w in net.weights], [np.zeros_like(w) for w in net.weights]
    z, step = (x - net.center) / net.scale, 0
    for _ in range(EPOCHS):
        used = rng.permutation(used)
        for low in range(0, len(used), BATCH):
            rows = used[low : low + BATCH]
            w1, b1, w2, b2 = net.weights
            hidden = np.tanh(z[rows] @ w1 + b1)
            p = 1 / (1 + np.exp(-np.clip((hidden @ w2 + b2).ravel(), -30, 30)))
            error = (p - y[rows])[:, None] / len(rows)
            back = error @ w2.T * (1 - hidden**2)
            grads = [z[rows].T @ back + 1e-4 * w1, back.sum(0), hidden.T @ error + 1e-4 * w2, error.sum(0)]
            step += 1
            for k, g in enumerate(grads):
                first[k] = 0.9 * first[k] + 0.1 * g
                second[k] = 0.999 * second[k] + 0.001 * g * g
                net.weights[k] = net.weights[k] - RATE * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.999**step)) + 1e-8)
    if len(held):
        logits, truth = net.logit(x[held]), y[held]

        def loss(t: float) -> float:
            q = np.clip(logits / t, -30, 30)
            return float(np.mean(np.logaddexp(0, q) - truth * q))

        net.temperature = min(np.geomspace(0.25, 8, 61), key=loss)
    return net


@dataclass
class Model:
    vectors: np.ndarray
    network: Network | None
    prior: float


def train(docs: DataFrame, labels: DataFrame, target: str = "quality", limit: int = SAMPLE_DOCUMENTS, text: str = "text", key: str = "doc_id") -> Model:
    """Fits on at most `limit` labelled documents, those with the smallest hashes of their id.

    Labels must already be restricted to rows that may be learnt from. Null labels, texts and ids are left out of the
    sample. With labels of one value only, every score is their share (smoothed by one row each way).
    """
    spark = docs.sparkSession
    marks = labels.select(labels[key].cast("long").alias("doc_id"), labels[target].cast("int").alias("label")).dropna().groupBy("doc_id").agg(F.max("label").alias("label"))
    chosen = marks.orderBy(F.xxhash64(F.lit("sample"), "doc_id"), "doc_id").limit(limit)
    rows = text_column(docs, text, key).join(F.broadcast(chosen), "doc_id")  # at most `limit` ids and labels
    rows = settled(rows, f"{workspace(spark, 'classifier')}/sample")

    def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((BUCKETS, DIMENSIONS), np.float32)
        for _, data, offsets in chunks(batches):
            bucket, doc, _ = tokens(data, offsets)
            total += context_sums(bucket, doc)
        yield pa.RecordBatch.from_pydict({"sums": pa.array([total.tobytes()], pa.binary())})

    parts = rows.coalesce(SKETCHES).mapInArrow(sums, "sums binary").collect()  # at most SKETCHES rows of BUCKETS x DIMENSIONS numbers
    vectors = word_vectors(sum((np.frombuffer(r.sums, np.float32).reshape(BUCKETS, DIMENSIONS) for r in parts), np.zeros((BUCKETS, DIMENSIONS), np.float32)))

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            labels_of = dict(zip(batch.column("doc_id").to_pylist(), batch.column("label").to_pylist(), strict=True))
            for ids, data, offsets in chunks(iter([batch])):
                x = pooled(vectors, data, offsets)
                yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array([labels_of[d] for d in ids], pa.int32()), pa.array([v.tobytes() for v in x], pa.binary())], names=["doc_id", "label", "x"])

    got = sorted(rows.mapInArrow(features, "doc_id long, label int, x binary").collect(), key=lambda r: (r.doc_id, r.x))  # at most `limit` documents
    y = np.array([r.label > 0 for r in got], float)
    prior = float((y.sum() + 1) / (len(y) + 2))
    if len(set(y)) < 2:
        return Model(vectors, None, prior)
    return Model(vectors, fit(np.stack([np.frombuffer(r.x, np.float32) for r in got]).astype(float), y), prior)


def score(docs: DataFrame, model: Model, threshold: float = 0.3, text: str = "text", key: str = "doc_id") -> DataFrame:
    """doc_id, score, predicted for every row; null and empty texts have a score as well."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, data, offsets in chunks(batches):
            x = pooled(model.vectors, data, offsets)
            p = model.network.probability(x) if model.network else np.full(len(ids), model.prior)
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(p, pa.float64()), pa.array((p >= threshold).astype(np.int32))], names=["doc_id", "score", "predicted"])

    return text_column(docs, text, key).mapInArrow(run, "doc_id long, score double, predicted int")
