"""Toxicity by non-negative positive-unlabelled learning.

Confirmed toxic texts (P) and unlabelled texts (U, which hold toxic ones at the class prior's rate) train a linear
classifier on the set of hashed lower-case words and word stems, with weight decay and an L1 term that keeps few features. The risk is prior * mean loss of P as positive, plus the
prior-corrected negative part, mean loss of U as negative less prior * mean loss of P as negative; where a step finds
that part below zero, it goes up that part instead, so that the model can't profit from calling U negative for its own
sake. The prior is the share of toxic rows among the labels that may be learnt from.

Samples: at most POSITIVES confirmed and UNLABELLED unlabelled texts, drawn by a hash of the id, whole texts each, and
no more of a kind once its features, which the driver has to take, hold half of SAMPLE_BYTES.
Labels come only from rows whose crc32(id) mod 4 is not 2, and so do the unlabelled texts. Scoring covers whole texts.
Null texts count as empty; an empty text scores as the bias alone; without a confirmed text every score is 0; repeated
rows are scored each; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplescout.llm import samples
from tuplescout.llm.arrays import BYTE_CODE, LETTERS, LOWER, Spans, U, groups_of, utf8, words
from tuplescout.llm.common import whole_text
from tuplescout.llm.quality import sigmoid

POSITIVES, UNLABELLED, SAMPLE_BYTES = 3000, 6000, 128 << 20
BITS = 20
#: Besides whole words, their first bytes are features: stems of so many bytes.
STEMS = (5, 7)
#: A word or stem counts as a feature if so many texts of the samples have it.
LEAST_TEXTS = 8
STEPS, RATE, DECAY, L1, BELOW = 300, 0.05, 3e-4, 4e-4, 0.0
THRESHOLD, MODULUS, HELD = 0.3, 4, 2


def features(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashed words and stems of each row, once each: the features, and where each row's begin (one more than rows)."""
    spans = Spans(BYTE_CODE[LOWER[data]])
    starts, ends, at = words(data, offsets, LETTERS)
    row = np.repeat(np.arange(at.size - 1, dtype=np.int64), np.diff(at)) << BITS
    found = [row | (spans.hash(starts, ends) >> U(64 - BITS)).astype(np.int64)]
    for k in STEMS:
        long = ends - starts > k
        found.append(row[long] | ((spans.hash(starts[long], starts[long] + k) + U(k)) >> U(64 - BITS)).astype(np.int64))
    both = np.unique(np.concatenate(found))
    return both & ((1 << BITS) - 1), np.searchsorted(both, np.arange(at.size, dtype=np.int64) << BITS)


@dataclass
class Linear:
    weights: np.ndarray
    bias: float

    def logits(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        f, at = features(data, offsets)
        sums = np.concatenate([[0.0], np.cumsum(self.weights[f])])
        return sums[at[1:]] - sums[at[:-1]] + self.bias


def train(positive: list[np.ndarray], unlabelled: list[np.ndarray], prior: float) -> Linear:
    """Adam over all samples at once on the non-negative risk with logistic loss; samples are rows' features."""
    rows, n_p = [*positive, *unlabelled], len(positive)
    n = len(rows)
    f = np.concatenate(rows).astype(np.int32)
    common = np.flatnonzero(np.bincount(f, minlength=1 << BITS) >= LEAST_TEXTS)
    slot = np.full(1 << BITS, -1, np.int32)
    slot[common] = np.arange(common.size)
    f = slot[f]
    row = np.repeat(np.arange(n, dtype=np.int32), [r.size for r in rows])[f >= 0]
    f = f[f >= 0]
    w, bias = np.zeros(common.size), np.log(prior / (1 - prior))
    m, v = np.zeros(common.size + 1), np.zeros(common.size + 1)
    is_p = np.arange(n) < n_p
    for step in range(1, STEPS + 1):
        z = np.bincount(row, w[f], n) + bias
        p = sigmoid(z)
        negative = np.logaddexp(0, z)
        rest = negative[~is_p].mean() - prior * negative[is_p].mean()
        up = np.where(is_p, prior * (p - 1) / n_p, 0.0)
        down = np.where(is_p, -prior * p / n_p, p / (n - n_p))
        g = up + down if rest >= BELOW else -down
        grad = np.concatenate([np.bincount(f, g[row], common.size) + DECAY * w, [g.sum()]])
        m += 0.1 * (grad - m)
        v += 0.001 * (grad * grad - v)
        move = RATE * (1 - step / (STEPS + 1)) * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
        w -= move[:-1]
        w = np.sign(w) * np.maximum(np.abs(w) - RATE * L1 * (1 - step / (STEPS + 1)) / (np.sqrt(v[:-1] / (1 - 0.999**step)) + 1e-8), 0)
        bias -= move[-1]
    weights = np.zeros(1 << BITS)
    weights[common] = w
    return Linear(weights, float(bias))


def learn(docs: DataFrame, labels: DataFrame) -> Linear | None:
    may = samples.fold(MODULUS) != HELD
    known = samples.labelled(labels, "toxic", may)
    n = dict(known.groupBy("y").count().collect())  # two rows
    if not n.get(1):
        return None
    confirmed = samples.drawn(known.where(F.col("y") == 1).select("doc_id"), POSITIVES)
    free = docs.select("doc_id").where(F.col("doc_id").isNotNull() & may).join(known.select("doc_id"), "doc_id", "left_anti").distinct()
    rest = samples.drawn(free, UNLABELLED)
    ids = confirmed.withColumn("p", F.lit(1)).unionByName(rest.withColumn("p", F.lit(0)))
    found = samples.texts_of(docs, ids).mapInArrow(_featured, "doc_id string, p int, features binary")
    rows = sorted(samples.gathered(found, "p", "features", SAMPLE_BYTES // 2), key=lambda r: (-r["p"], r["doc_id"]))
    p, u = ([np.frombuffer(r["features"], np.int32) for r in rows if r["p"] == k] for k in (1, 0))
    prior = min(0.9, n[1] / sum(n.values()))
    return train(p, u or p, prior) if p else None


def _featured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        f, at = features(*utf8(batch.column("text")))
        f = f.astype(np.int32)
        yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.string()), batch.column("p"), pa.array([f[a:b].tobytes() for a, b in zip(at[:-1], at[1:])], pa.binary())], names=["doc_id", "p", "features"])


def toxicity(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for each row."""
    shared = docs.sparkSession.sparkContext.broadcast(learn(docs, labels))  # of fixed size

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = utf8(batch.column("text"))
            if shared.value is None:
                scores = np.zeros(batch.num_rows)
            else:
                scores = np.concatenate([sigmoid(shared.value.logits(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a])) for a, b in groups_of(offsets, 1 << 20)] or [np.zeros(0)])
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(scores, pa.float64())], names=["doc_id", "score"])

    base = docs.select("doc_id", whole_text().alias("text"))
    scored = base.mapInArrow(run, f"doc_id {base.schema['doc_id'].dataType.simpleString()}, score double")
    return scored.select("doc_id", (samples.fold(MODULUS) == HELD).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
