"""Quality classifier: random-indexing word vectors, pooled by document, under a small network.

Every word and every word shape falls into one of a fixed number of hash buckets. A bucket has a
sparse random index vector; its context vector is the sum of the index vectors of its neighbours
over the whole corpus. These sums are whole numbers, so they do not depend on the order in which
tasks end, and their size is set by parameters, not by the corpus. A document is the mean of its
words' and shapes' vectors. Two layers in numpy score it; a temperature fitted on labelled rows
that training did not see makes the scores probabilities.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankprobe.llm.memo import hold
from rankprobe.llm.shingles import fmix
from rankprobe.session import map_arrow, materialise

WORD_BUCKETS, SHAPE_BUCKETS, DIMS, NONZERO = 16_384, 1_024, 32, 2
#: Buckets in one row of partial sums.
PIECE = 1_024
#: Bound of the labelled rows that the network is fitted on.
TRAIN_ROWS = 20_000
HIDDEN, EPOCHS = 24, 25
THRESHOLD = 0.3
CACHE_WORDS = 300_000
TOTAL = WORD_BUCKETS + SHAPE_BUCKETS
#: Pooled vectors, then length, share of words that repeat the one before, share of distinct words.
FEATURES = 3 * DIMS + 3


def shape(word: bytes) -> bytes:
    """Runs of capitals, small letters, digits and bytes beyond ASCII as one symbol; the rest, doubled at most."""
    out, last = bytearray(), 0
    for c in word[:64]:
        k = 88 if 65 <= c <= 90 else 120 if 97 <= c <= 122 else 57 if 48 <= c <= 57 else 120 if c >= 128 else c
        if k != last or (k not in b"Xx9" and out[-2:] != bytes([k, k])):
            out.append(k)
        last = k
    return bytes(out)


class _Buckets(dict):
    """A word's bucket and its shape's, in one number."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > CACHE_WORDS:
            self.clear()
        found = self[word] = xxhash.xxh64_intdigest(word) % WORD_BUCKETS | xxhash.xxh64_intdigest(shape(word), 1) % SHAPE_BUCKETS << 32
        return found


_BUCKETS = _Buckets()


def buckets(text: bytes | None) -> np.ndarray:
    words = text.split() if text else ()
    return np.fromiter(map(_BUCKETS.__getitem__, words), np.int64, len(words))


def index_vectors() -> tuple[np.ndarray, np.ndarray]:
    """Places and signs (bucket, nonzero) of the index vectors; one more row, of zeros, parts documents."""
    h = fmix(np.arange(1, (TOTAL + 1) * NONZERO + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)).reshape(-1, NONZERO)
    place, sign = (h >> np.uint64(8)).astype(np.int64) % DIMS, ((h & np.uint64(1)).astype(np.int64) * 2 - 1).astype(np.float64)
    sign[TOTAL] = 0
    return place, sign


def _contexts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sums of index vectors around each bucket, over a task's texts."""
    hold("quality", _BUCKETS.clear)
    place, sign = index_vectors()
    sums = np.zeros((TOTAL + 1) * DIMS)
    apart = np.full(2, -1, np.int64)
    for batch in batches:
        for at in range(0, batch.num_rows, 500):
            both = np.concatenate([x for t in batch.column(0).slice(at, 500).to_pylist() for x in (buckets(t), apart)])
            for own in (np.where(both < 0, TOTAL, both & 0xFFFFFFFF), np.where(both < 0, TOTAL, WORD_BUCKETS + (both >> 32))):
                row = own * DIMS
                for d in (1, 2):
                    for one, other in ((row[d:], own[:-d]), (row[:-d], own[d:])):
                        for k in range(NONZERO):
                            sums += np.bincount(one + place[other, k], weights=sign[other, k], minlength=len(sums))
    whole = sums[: TOTAL * DIMS].astype(np.int64).reshape(-1, PIECE * DIMS)
    at = TaskContext.get()
    yield pa.RecordBatch.from_arrays([pa.array(range(len(whole)), pa.int32()), pa.array([at.partitionId()] * len(whole), pa.int32()), pa.array([x.tobytes() for x in whole], pa.binary())], names=["piece", "task", "sums"])


def _add_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sum of the rows of each piece; only one array for each piece is held."""
    sums: dict[int, np.ndarray] = {}
    task = 0
    for batch in batches:
        for piece, task, data in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
            x = np.frombuffer(data, np.int64)
            sums[piece] = sums[piece] + x if piece in sums else x
    if sums:
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array([task] * len(sums), pa.int32()), pa.array([x.tobytes() for x in sums.values()], pa.binary())], names=["piece", "task", "sums"])


def context_vectors(docs: DataFrame) -> np.ndarray:
    """Unit vectors of all buckets, from all texts; zero where a bucket never occurs.

    Tasks' sums are added up in two levels, so no task reads more than about the square root of
    their number; (TOTAL, DIMS) numbers come to the driver, whatever the size of the corpus.
    """
    schema = "piece int, task int, sums binary"
    parts = map_arrow(docs.select(F.col("text").cast("binary").alias("text")), _contexts, schema)
    groups = max(1, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")) // 8)
    parts = map_arrow(parts.repartition(groups * 4, F.col("piece"), F.pmod("task", F.lit(groups))), _add_up, schema)
    rows = map_arrow(parts.repartition(8, "piece"), _add_up, schema).collect()
    sums = np.zeros((TOTAL // PIECE, PIECE * DIMS))
    for piece, _, data in rows:
        sums[piece] += np.frombuffer(data, np.int64)
    sums = sums.reshape(TOTAL, DIMS)
    size = np.sqrt((sums**2).sum(axis=1, keepdims=True))
    return (sums / np.where(size > 0, size, 1)).astype(np.float32)


def _shape_vectors(vectors: np.ndarray) -> np.ndarray:
    """Context and index vectors of the shapes, side by side."""
    place, sign = index_vectors()
    own = np.zeros((SHAPE_BUCKETS, DIMS), np.float32)
    for k in range(NONZERO):
        np.add.at(own, (np.arange(SHAPE_BUCKETS), place[WORD_BUCKETS:TOTAL, k]), sign[WORD_BUCKETS:TOTAL, k])
    return np.concatenate([vectors[WORD_BUCKETS:], own], axis=1)


def _pooled(texts: list[bytes | None], vectors: np.ndarray, shapes: np.ndarray) -> np.ndarray:
    out = np.zeros((len(texts), FEATURES), np.float32)
    for n, text in enumerate(texts):
        both = buckets(text)
        if len(both):
            out[n, :DIMS] = vectors[both & 0xFFFFFFFF].mean(axis=0)
            out[n, DIMS : 3 * DIMS] = shapes[both >> 32].mean(axis=0)
            out[n, 3 * DIMS :] = np.log1p(len(both)) / 10, (both[1:] == both[:-1]).mean() if len(both) > 1 else 0, len(np.unique(both)) / len(both)
    return out


def _features(batches: Iterator[pa.RecordBatch], vectors: np.ndarray) -> Iterator[pa.RecordBatch]:
    hold("quality", _BUCKETS.clear)
    shapes = _shape_vectors(vectors)
    for batch in batches:
        for at in range(0, batch.num_rows, 1000):
            part = batch.slice(at, 1000)
            out = _pooled(part.column(1).to_pylist(), vectors, shapes)
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(list(out), pa.list_(pa.float32()))], names=["doc_id", "features"])


class Network:
    """Two layers; scores are sigmoid(logit / temperature). Before fitting, all scores are 0.5."""

    def __init__(self) -> None:
        self.mean, self.scale, self.temperature = np.zeros(FEATURES), np.ones(FEATURES), 1.0
        self.p = [np.zeros((FEATURES, HIDDEN)), np.zeros(HIDDEN), np.zeros(HIDDEN), np.zeros(1)]

    def fit(self, x: np.ndarray, y: np.ndarray, seed: int = 1) -> Network:
        r = np.random.default_rng(seed)
        self.mean, self.scale = x.mean(axis=0), x.std(axis=0) + 1e-3
        z = (x - self.mean) / self.scale
        held = r.random(len(z)) < 0.2
        if held.all() or not held.any() or len(z) < 20:
            held[:] = False
        p = [r.standard_normal((x.shape[1], HIDDEN)) / np.sqrt(x.shape[1]), np.zeros(HIDDEN), r.standard_normal(HIDDEN) / np.sqrt(HIDDEN), np.zeros(1)]
        m, v, step = [np.zeros_like(a) for a in p], [np.zeros_like(a) for a in p], 0
        fit_z, fit_y = z[~held], y[~held]
        for _ in range(EPOCHS):
            order = r.permutation(len(fit_z))
            for at in range(0, len(order), 128):
                a, b = fit_z[order[at : at + 128]], fit_y[order[at : at + 128]]
                h = np.tanh(a @ p[0] + p[1])
                d = (1 / (1 + np.exp(-np.clip(h @ p[2] + p[3], -30, 30))) - b) / len(b)
                dh = d[:, None] * p[2] * (1 - h * h)
                step += 1
                for k, g in enumerate((a.T @ dh + 1e-4 * p[0], dh.sum(axis=0), h.T @ d + 1e-4 * p[2], d.sum(keepdims=True))):
                    m[k], v[k] = 0.9 * m[k] + 0.1 * g, 0.999 * v[k] + 0.001 * g * g
                    p[k] = p[k] - 0.003 * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8)
        self.p, self.temperature = p, 1.0
        if held.any():
            logits, gold = self.logits(x[held]), y[held]
            loss = lambda t: float((np.logaddexp(0, logits / t) - gold * logits / t).mean())
            self.temperature = float(min(np.exp(np.linspace(-2, 3, 101)), key=loss))
        return self

    def logits(self, x: np.ndarray) -> np.ndarray:
        return np.tanh((x - self.mean) / self.scale @ self.p[0] + self.p[1]) @ self.p[2] + self.p[3]

    def scores(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logits(x) / self.temperature, -30, 30)))


def _score(batches: Iterator[pa.RecordBatch], network: Network) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        if batch.num_rows:
            x = batch.column(1).flatten().to_numpy().reshape(batch.num_rows, FEATURES)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(network.scores(x))], names=["doc_id", "score"])


def held_out(doc_id) -> F.Column:
    """Whether labels of this document are kept from training: crc32 of the id as text, mod 5, is 0."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def chosen_labels(labels: DataFrame) -> DataFrame:
    """``doc_id, y`` of the labelled documents that the network is fitted on, TRAIN_ROWS at most.

    They are the ones with the least hashes among those not held out, so the choice is the same in
    every run. A document with several labels counts with their mean; null labels don't count.
    """
    known = labels.where("quality is not null and doc_id is not null").where(~held_out(F.col("doc_id"))).groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.avg("quality").alias("y"))
    return known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(TRAIN_ROWS)


def train(features: DataFrame, labels: DataFrame) -> Network:
    """Network fitted on the chosen labelled rows of ``features`` (``doc_id, features``).

    Without any label it stays unfitted and scores every text 0.5.
    """
    rows = features.join(F.broadcast(chosen_labels(labels)), "doc_id").select("doc_id", "features", "y").toArrow().sort_by("doc_id")
    if not rows.num_rows:
        return Network()
    x = rows["features"].combine_chunks().flatten().to_numpy().reshape(-1, FEATURES).astype(np.float64)
    return Network().fit(x, np.minimum(1, rows["y"].to_numpy().astype(np.float64)))


def _keyed_texts(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("binary").alias("text"))


def quality_scores(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """``doc_id, held_out, score, predicted`` for every row of ``docs``.

    Null and empty texts have the zero vector and are scored as such; repeated rows are scored
    alike; a null doc_id has no label and is not held out. Other columns are not read.
    """
    features = materialise(map_arrow(_keyed_texts(docs), partial(_features, vectors=context_vectors(docs)), "doc_id long, features array<float>"), "features")
    scored = map_arrow(features, partial(_score, network=train(features, labels)), "doc_id long, score double")
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", F.when(F.col("score") >= THRESHOLD, 1).otherwise(0).alias("predicted"))


def _keep_good(batches: Iterator[pa.RecordBatch], vectors: np.ndarray, network: Network, column: int) -> Iterator[pa.RecordBatch]:
    hold("quality", _BUCKETS.clear)
    shapes = _shape_vectors(vectors)
    for batch in batches:
        for at in range(0, batch.num_rows, 1000):
            part = batch.slice(at, 1000)
            texts = [None if t is None else t.encode("utf-8", "surrogatepass") for t in part.column(column).to_pylist()]
            yield part.filter(pa.array(network.scores(_pooled(texts, vectors, shapes)) >= THRESHOLD))


def good_documents(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of ``docs``, all columns, that `quality_scores` predicts to be good, by the same model.

    Every row is judged by its own text (null: empty), so repeated rows go or stay together whatever
    their doc_id. Without usable labels every score is 0.5 and all rows stay. An empty table stays empty.
    """
    vectors, texts = context_vectors(docs), _keyed_texts(docs)
    labelled = texts.join(F.broadcast(chosen_labels(labels).select("doc_id")), "doc_id", "left_semi")
    network = train(map_arrow(labelled, partial(_features, vectors=vectors), "doc_id long, features array<float>"), labels)
    return map_arrow(docs, partial(_keep_good, vectors=vectors, network=network, column=docs.columns.index("text")), docs.schema)


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_scores(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
