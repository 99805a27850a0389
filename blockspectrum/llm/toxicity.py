"""Toxicity by non-negative positive-unlabelled learning.

Confirmed toxic documents are the positives; other documents count as unlabelled, whatever their label says. With the
class prior p, the risk of a linear classifier is p * R+(positives) + max(0, R-(unlabelled) - p * R-(positives)) under
the logistic loss: unlabelled text counts as clean except for the share of it that the prior expects to be toxic, and
the second term may not turn negative by overfitting. A few numpy classifiers, each on its own draw of the unlabelled
sample, are averaged (in log-odds, so that the average is one linear classifier again).

Inputs of a score are the lower-cased words of the whole text and their beginnings, hashed; nothing else. Labels are read from rows whose
crc32(doc_id as text) mod 3 is not 1 only. Training uses a bounded sample (most_positive, most_unlabelled rows, by hash
of doc_id, and of a row with more than MOST_FEATURES features as many, by hash of the feature), so what the driver gets
has a fixed bound in bytes; scoring reads every row and all of its features.

Nulls: a null or empty text has no words and gets the score of the intercept; a null doc_id counts as the empty text
in the fold and cannot be labelled. Documents labelled more than once are toxic if any label says so. Without any
positive every score is the prior. Empty tables give empty results.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import bytes_of, mix, pieces, span_hash, text_of

BITS = 22
#: Lengths in bytes of the word beginnings that are features beside the word.
HEADS = (5, 6, 7, 8)
#: Features of a training row that the fit uses.
MOST_FEATURES = 4096
_LETTER = np.zeros(256, bool)
_LETTER[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def remainder(doc_id: Column) -> Column:
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % 3


def features(texts: pa.Array, slot: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct feature buckets of each text, one text after another, and each text's start (one more at the end). slot: new number of each bucket, -1 for those to leave out."""
    buf, off = bytes_of(texts)
    buf = _LOWER[buf]
    inside = _LETTER[buf]
    begins, ends = inside.copy(), inside.copy()
    begins[1:] &= ~inside[:-1]
    ends[:-1] &= ~inside[1:]
    cut = off[:-1][(off[:-1] < len(buf)) & (off[:-1] > 0)]
    begins[cut], ends[cut - 1] = inside[cut], inside[cut - 1]
    start, end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
    doc = np.searchsorted(off, start, "right") - 1
    pairs = []
    for head in (0, *HEADS):
        long = (end - start > head) if head else np.ones(len(start), bool)
        bucket = (span_hash(buf, start[long], start[long] + head if head else end) >> np.uint64(64 - BITS)).astype(np.int64)
        owner = doc[long]
        if slot is not None:
            bucket = slot[bucket]
            owner, bucket = owner[bucket >= 0], bucket[bucket >= 0]
        pairs.append((owner << BITS) | bucket)
    pair = np.unique(np.concatenate(pairs))
    return (pair & ((1 << BITS) - 1)).astype(np.int32), np.searchsorted(pair >> BITS, np.arange(len(off)))


def _featured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for i, j in pieces(batch.column(1)):
            flat, at = features(batch.column(1).slice(i, j - i))
            bags = [thinned(flat[a:b]) for a, b in zip(at[:-1], at[1:])]
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i), pa.array([b.tobytes() for b in bags], pa.binary())], ["role", "buckets"])


def thinned(bag: np.ndarray, most: int = MOST_FEATURES) -> np.ndarray:
    """The `most` features with the least hashes, in order."""
    return bag if len(bag) <= most else np.sort(bag[np.argpartition(mix(bag.astype(np.uint64)), most)[:most]])


@dataclass
class Model:
    """used: the buckets that have weights."""

    used: np.ndarray
    weights: np.ndarray
    bias: float

    def slots(self) -> np.ndarray:
        slot = np.full(1 << BITS, -1, np.int32)
        slot[self.used] = np.arange(len(self.used))
        return slot

    def scores(self, texts: pa.Array, slot: np.ndarray) -> np.ndarray:
        flat, at = features(texts, slot)
        size = np.diff(at)
        z = np.bincount(np.repeat(np.arange(len(size)), size), self.weights[flat], len(size))  # the same for a text wherever it stands
        return np.round(0.5 * (1 + np.tanh((z + self.bias) / 2)), 9)


def _intercept(z: np.ndarray, share: float, score: float = 0.7) -> float:
    """The intercept with which that share of the unlabelled reaches the score."""
    return float(np.log(score / (1 - score)) - np.quantile(z, 1 - share))


def fit(positive: list[np.ndarray], unlabelled: list[np.ndarray], prior: float, classifiers: int = 3, epochs: int = 80, batch: int = 512, rate: float = 0.02, decay: float = 1e-4, least_docs: int = 3, least_z: float = 4.0, flagged: float = 0.92, seed: int = 7) -> Model:
    """Adam on the non-negative risk. Used are the buckets in least_docs documents of the sample or more whose share among
    the positives differs from the one among the unlabelled by least_z standard errors."""
    bias0 = float(np.log(prior / (1 - prior)))
    if not positive or not unlabelled:
        return Model(np.zeros(0, np.int64), np.zeros(0), bias0)
    seen = lambda docs: np.bincount(np.concatenate([*docs, np.zeros(0, np.int32)]), minlength=1 << BITS)
    in_p, in_u = seen(positive), seen(unlabelled)
    n_p, n_u = len(positive), len(unlabelled)
    share = (in_p + in_u) / (n_p + n_u)
    error = np.sqrt(np.maximum(share * (1 - share), 1e-12) * (1 / n_p + 1 / n_u))
    used = np.flatnonzero((in_u >= least_docs) & (np.abs(in_p / n_p - in_u / n_u) >= least_z * error))
    weights = np.zeros(len(used))
    slot = Model(used, weights, bias0).slots()
    thin = lambda docs: [slot[d][slot[d] >= 0] for d in docs]
    p_docs, u_all = thin(positive), thin(unlabelled)
    for c in range(classifiers):
        rng = np.random.default_rng(seed + c)
        u_docs = [u_all[i] for i in rng.permutation(len(u_all))[: max(1, len(u_all) * 4 // 5)]]
        w, b = np.zeros(len(used) + 1), bias0  # the last is a bias of the optimizer's
        m, v, t = np.zeros_like(w), np.zeros_like(w), 0
        w[-1] = b
        for _ in range(epochs):
            p_order, u_order = rng.permutation(len(p_docs)), rng.permutation(len(u_docs))
            steps = max(1, len(u_docs) // batch)
            for s in range(steps):
                u = [u_docs[i] for i in u_order[s::steps]]
                p = [p_docs[i] for i in p_order[s::steps]] or p_docs
                flat = np.concatenate(p + u).astype(np.int64)
                size = np.array([len(d) for d in p + u])
                owner = np.repeat(np.arange(len(size)), size)
                z = np.bincount(owner, w[flat], len(size)) + w[-1]
                y = 0.5 * (1 + np.tanh(z / 2))
                as_clean = np.logaddexp(0, z)
                k = len(p)
                g = np.empty_like(z)
                if as_clean[k:].mean() - prior * as_clean[:k].mean() < 0:  # step back along the term that turned negative
                    g[:k], g[k:] = prior * y[:k] / k, -y[k:] / len(u)
                else:
                    g[:k], g[k:] = -prior / k, y[k:] / len(u)
                grad = np.append(np.bincount(flat, g[owner], len(used)), g.sum())
                grad[:-1] += decay * w[:-1]
                t += 1
                m = 0.9 * m + 0.1 * grad
                v = 0.999 * v + 0.001 * grad * grad
                w -= rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
        weights += w[:-1] / classifiers
    return Model(used, weights, _intercept(np.array([weights[d].sum() for d in u_all]), flagged * prior))


def train(docs: DataFrame, labels: DataFrame, most_positive: int = 5_000, most_unlabelled: int = 15_000, **how) -> Model:
    known = labels.filter(remainder(F.col("doc_id")) != 1).filter("doc_id IS NOT NULL AND toxic IS NOT NULL").groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    n, toxic = known.agg(F.count("*"), F.coalesce(F.sum(F.col("toxic").cast("long")), F.lit(0))).first()
    prior = min(0.9, max(0.001, toxic / n)) if n else 0.01
    drawn = lambda ids, most: ids.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)  # noqa: E731  a bounded sample
    toxic_ids = drawn(known.filter("toxic = 1").select("doc_id"), most_positive).select("doc_id", F.lit(True).alias("positive"), F.lit(False).alias("drawn"))
    any_ids = drawn(docs.select("doc_id").filter((remainder(F.col("doc_id")) != 1) & F.col("doc_id").isNotNull()), most_unlabelled).select("doc_id", F.lit(False).alias("positive"), F.lit(True).alias("drawn"))
    picked = toxic_ids.unionByName(any_ids).groupBy(F.col("doc_id").alias("p_id")).agg(F.max("positive").alias("positive"), F.max("drawn").alias("drawn"))
    rows = docs.select("doc_id", text_of().alias("text")).join(F.broadcast(picked), F.col("doc_id") == F.col("p_id"))
    rows = rows.select((F.col("positive").cast("int") + 2 * F.col("drawn").cast("int")).alias("role"), "text")
    got = rows.mapInArrow(_featured, "role int, buckets binary").toArrow()
    bags = [np.frombuffer(b, np.int32) for b in got.column("buckets").to_pylist()]
    role = got.column("role").to_pylist()
    order = sorted(range(len(bags)), key=lambda i: (role[i], bags[i].tobytes()))  # rows come in any order; the model doesn't depend on it
    return fit([bags[i] for i in order if role[i] & 1], [bags[i] for i in order if role[i] & 2], prior, **how)


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id and score of every row."""
    rows = docs.select("doc_id", text_of().alias("text"))
    sent = docs.sparkSession.sparkContext.broadcast((model.used, model.weights, model.bias))  # at most 2^BITS buckets, whatever the input

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Model(*sent.value)
        slot = own.slots()
        for batch in batches:
            for i, j in pieces(batch.column(1)):
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i), pa.array(own.scores(batch.column(1).slice(i, j - i), slot))], ["doc_id", "score"])

    return rows.mapInArrow(run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, score double")
