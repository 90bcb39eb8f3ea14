"""Quality by votes of similar labelled documents.

Each text becomes counts of hashed byte trigrams, once as they are and once as character classes, damped,
weighted by rarity among the labelled sample and scaled to length one, beside marks of how much it repeats
itself. A truncated SVD of the sample gives the
latent space; sample vectors and labels go to the executors (at most MAX_LABELLED rows of DIMS numbers, so
the size is fixed), and every document gets exact cosines with all of them, in blocks. Its NEIGHBOURS nearest
vote for their labels, each with its similarity raised to POWER; of equally similar ones those that come first in the sample's
order of (hash, doc_id, label), so that votes do not depend on how rows lie in blocks. The space is fitted in a task of its own, a slice of text at a
time; the driver sees vectors and the map alone.

The sample is bounded: at most MAX_LABELLED rows, those with the smallest hash of
(doc_id, text), from rows whose crc32(doc_id) mod 4 is not 2. It is one draw over both labels, so that their shares, and
with them scores at a fixed threshold, do not depend on the size of the table. Labels, ids, languages and sources are no inputs of a score.

Defined cases: null and empty texts score as the empty text does (no neighbour is similar: the share
of label 1 in the sample); rows without a label, or with one other than 0 and 1, teach nothing; doc_ids with
several labels teach each; without any labelled row all scores are 0.5; equal texts score equally."""

from __future__ import annotations

import pickle

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

DIMS, BUCKETS, NEIGHBOURS, POWER = 48, 4096, 15, 4
MAX_LABELLED = 3000
#: Marks of repetition: steps of the largest trigram's share and of the share of different trigrams, and their length.
STEPS, MARK = 8, 0.4
THRESHOLD = 0.7


def _classes() -> np.ndarray:
    """Of each byte: letter cases, digits, high bytes, blanks and line ends as one class each, other signs as themselves."""
    out = np.arange(256)
    for k, chars in enumerate((range(97, 123), range(65, 91), range(48, 58), range(128, 256))):
        out[list(chars)] = k + 1
    return out.astype(np.int64)


CLASS = _classes()


def features(buf: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """A row of 2 * BUCKETS damped counts and 2 * STEPS marks of repetition for each text."""
    n = len(offs) - 1
    out = np.zeros((n, 2 * BUCKETS + 2 * STEPS), np.float32)
    for base, codes in ((0, buf.astype(np.int64)), (BUCKETS, CLASS[buf])):
        if len(codes) < 3:
            continue
        h = (codes[:-2] * 65599 + codes[1:-1]) * 65599 + codes[2:]
        h = ((h * 0x9E3779B1) >> 16) & (BUCKETS - 1)
        for k in range(n):
            a, b = int(offs[k]), int(offs[k + 1]) - 2
            if b > a:
                out[k, base : base + BUCKETS] = np.bincount(h[a:b], minlength=BUCKETS)
    counts = out[:, :BUCKETS]
    total = np.maximum(counts.sum(1), 1)
    for base, share in ((2 * BUCKETS, counts.max(1, initial=0) / total), (2 * BUCKETS + STEPS, (counts > 0).sum(1) / np.minimum(total, BUCKETS / 4))):
        step = np.clip(STEPS + np.floor(np.log2(np.maximum(share, 1e-9)) * 1.5), 0, STEPS - 1).astype(np.int64)
        out[np.arange(n), base + step] = np.where(counts.sum(1) > 0, 1, 0)
    out[:, : 2 * BUCKETS] = np.log1p(out[:, : 2 * BUCKETS])
    return out


def _scaled(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)


class Voters:
    """Latent vectors and labels of a sample, and the map of features into their space."""

    def __init__(self, x: np.ndarray, labels: np.ndarray, dims: int = DIMS, neighbours: int = NEIGHBOURS):
        """x: the sample's features, which are scaled in place."""
        seen = np.array([np.count_nonzero(x[:, k]) for k in range(2 * BUCKETS)])
        self.weight = (np.log((1 + len(x)) / (1 + seen)) + 0.1).astype(np.float32)
        for a in range(0, len(x), 256):
            x[a : a + 256] = self._weighted(x[a : a + 256])
        self.map = self._latent(x, min(dims, len(x)))
        self.vectors = _scaled(x @ self.map).astype(np.float32)
        self.labels, self.neighbours = labels.astype(np.float32), min(neighbours, len(x))
        self.share = float(labels.mean())

    def _weighted(self, x: np.ndarray) -> np.ndarray:
        return np.concatenate([_scaled(x[:, : 2 * BUCKETS] * self.weight), MARK * x[:, 2 * BUCKETS :]], 1)

    @staticmethod
    def _latent(x: np.ndarray, dims: int) -> np.ndarray:
        """Right singular vectors by subspace iteration from a fixed start."""
        q = np.random.default_rng(7).standard_normal((x.shape[1], dims)).astype(np.float32)
        for _ in range(6):
            q, _ = np.linalg.qr(x.T @ (x @ q))
        return q.astype(np.float32)

    def nearest(self, sim: np.ndarray) -> np.ndarray:
        """Columns of the largest of each row, of equal ones the first."""
        k = self.neighbours
        top = np.argpartition(-sim, k - 1, axis=1)[:, :k]
        least = np.take_along_axis(sim, top, 1).min(1, keepdims=True)
        for r in np.flatnonzero((sim >= least).sum(1) > k):  # a tie across the border
            top[r] = np.argsort(-sim[r], kind="stable")[:k]
        return top

    def score(self, x: np.ndarray) -> np.ndarray:
        v = _scaled(self._weighted(x) @ self.map).astype(np.float32)
        out = np.empty(len(v))
        for a in range(0, len(v), 256):
            sim = v[a : a + 256] @ self.vectors.T
            top = self.nearest(sim)
            near = np.maximum(np.take_along_axis(sim, top, 1), 0).astype(np.float64) ** POWER
            total = near.sum(1)
            vote = (near * self.labels[top]).sum(1)
            out[a : a + 256] = np.where(total > 1e-9, vote / np.maximum(total, 1e-9), self.share)
        return np.clip(np.round(out, 6), 0, 1)


def held_out() -> F.Column:
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))


def sample(docs: DataFrame, labels: DataFrame, most: int = MAX_LABELLED) -> DataFrame:
    """The labelled rows that teach: text, quality, fp and doc_id, at most `most`, in the labels' own proportions."""
    d = common.keyed(docs).filter(~held_out())
    y = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("quality")).filter("quality IN (0, 1)").distinct()
    picked = d.select("doc_id", "fp").join(y, "doc_id").distinct().orderBy("fp", "doc_id", "quality").limit(most)
    picked = F.broadcast(picked)  # at most `most` rows of three numbers
    return d.join(picked, ["doc_id", "fp"]).select("text", "quality", "fp", "doc_id").dropDuplicates(["fp", "doc_id", "quality"])


def _sampled(it):
    """Rows fp, doc_id, quality, features of each text, as half-precision numbers."""
    for rows, buf, offs in common.batches(it):
        x = features(buf, offs).astype(np.float16)
        cols = [rows.column(c) for c in ("fp", "doc_id", "quality")]
        yield pa.RecordBatch.from_arrays([*cols, pa.array([r.tobytes() for r in x], pa.binary())], names=["fp", "doc_id", "quality", "x"])


def _fitted(dims: int, neighbours: int):
    """One row: the voters of all rows, which come sorted."""

    def run(it):
        x, y = [], []
        for batch in it:
            x += [np.frombuffer(v.as_buffer(), np.float16) for v in batch.column("x")]
            y += batch.column("quality").to_pylist()
        if x:
            voters = Voters(np.array(x, np.float32), np.array(y), dims, neighbours)
            yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(voters)], pa.binary())], names=["voters"])

    return run


def fitted(docs: DataFrame, labels: DataFrame, most: int = MAX_LABELLED, dims: int = DIMS, neighbours: int = NEIGHBOURS) -> Voters | None:
    """The voters; None without any labelled row. At most `most` rows of features meet in one task."""
    x = sample(docs, labels, most).select("text", "quality", "fp", "doc_id").mapInArrow(_sampled, "fp long, doc_id long, quality int, x binary")
    row = x.repartition(1).sortWithinPartitions("fp", "doc_id", "quality").mapInArrow(_fitted(dims, neighbours), "voters binary").first()
    return pickle.loads(row.voters) if row else None


def _scorer(shared):
    def run(it):
        voters = shared.value
        for rows, buf, offs in common.batches(it):
            score = np.full(rows.num_rows, 0.5)
            for a in range(0, rows.num_rows if voters else 0, 256):
                at = offs[a : a + 257]
                score[a : a + 256] = voters.score(features(buf[at[0] : at[-1]], at - at[0]))
            yield pa.RecordBatch.from_arrays([rows.column("doc_id"), rows.column("fp"), pa.array(score)], names=["doc_id", "fp", "score"])

    return run


def scored(docs: DataFrame, labels: DataFrame, most: int = MAX_LABELLED) -> DataFrame:
    """doc_id, fp, held_out, score, predicted for each row."""
    spark = docs.sparkSession
    common.ship(spark)
    shared = spark.sparkContext.broadcast(fitted(docs, labels, most))
    out = common.keyed(docs).mapInArrow(_scorer(shared), "doc_id long, fp long, score double")
    return out.select("doc_id", "fp", held_out().alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))


def op5(spark, sf_dir: str) -> DataFrame:
    return scored(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "labels")).drop("fp")


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Rows of docs, all columns, that are not rejected."""
    return common.without(docs, scored(docs, labels).filter("predicted = 0"))
