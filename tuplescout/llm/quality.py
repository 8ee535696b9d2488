"""Quality classifier: a byte-level convolutional network in numpy.

A text's bytes are cut into overlapping chunks that cover all of it (CHUNK bytes, the next one CHUNK - OVERLAP later,
the last one padded). Bytes are embedded; learned filters of 8 bytes run over a chunk in steps of 4; ReLU, then the
maximum over the chunk for each filter; a linear layer gives the chunk's logit. The mean of a document's chunk logits,
scaled by two numbers fitted on documents kept out of the gradient steps, is its one probability.

Training: at most TRAIN_DOCS labelled documents (half of each label where there are enough; weights restore the true
shares), and no more of a label once its texts hold half of TRAIN_BYTES, which the driver has to take; all chunks of each, so that a document's chunks share its weight. Scoring covers whole texts. Null texts count as empty; an empty
text is one chunk of padding; without labels of both kinds every score is the share of 1 among the labels (0.5 without
labels); repeated rows are scored each; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplescout.llm import samples
from tuplescout.llm.arrays import groups_of, trimmed, utf8
from tuplescout.llm.common import unused, whole_text

CHUNK, OVERLAP, STEP = 512, 64, 4
DIMS, FILTERS = 4, 16
TRAIN_DOCS, TRAIN_BYTES = 4000, 128 << 20
EPOCHS, BATCH, RATE = 12, 256, 0.01
THRESHOLD = 0.3
MODULUS = 5
PAD = 256


@dataclass
class Chunks:
    """Where the chunks of rows of bytes begin and end, and each chunk's row."""

    padded: np.ndarray
    start: np.ndarray
    end: np.ndarray
    row: np.ndarray

    @classmethod
    def of(cls, data: np.ndarray, offsets: np.ndarray) -> Chunks:
        lens = np.diff(offsets)
        n = np.maximum(1, -(-(lens - OVERLAP) // (CHUNK - OVERLAP)))
        row = np.repeat(np.arange(lens.size), n)
        start = offsets[:-1][row] + (np.arange(row.size) - np.repeat(np.cumsum(n) - n, n)) * (CHUNK - OVERLAP)
        return cls(np.concatenate([data, np.zeros(CHUNK, np.uint8)]), start, np.minimum(start + CHUNK, offsets[1:][row]), row)

    def codes(self, which) -> np.ndarray:
        """Byte codes of some chunks, one a row, padded where the text ends."""
        start, end = self.start[which], self.end[which]
        codes = np.lib.stride_tricks.sliding_window_view(self.padded, CHUNK)[start].astype(np.int16)
        short = np.flatnonzero(end - start < CHUNK)
        codes[short] = np.where(np.arange(CHUNK) < (end - start)[short, None], codes[short], PAD)
        return codes


@dataclass
class Network:
    bytes_: np.ndarray  # (257, DIMS)
    filters: np.ndarray  # (2 * STEP * DIMS, FILTERS)
    bias: np.ndarray  # (FILTERS,)
    out: np.ndarray  # (FILTERS + 1,)
    scale: np.ndarray  # slope and shift of the mean logit

    def pooled(self, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Maximum of each filter over each chunk, and where it is."""
        blocks = self.bytes_[codes].reshape(len(codes), CHUNK // STEP, STEP * DIMS)
        half = STEP * DIMS
        # a filter covers two neighbouring blocks: one product for both halves, then a shifted sum
        both = blocks @ np.concatenate([self.filters[:half], self.filters[half:]], 1)
        seen = both[:, :-1, :FILTERS] + both[:, 1:, FILTERS:]
        at = seen.argmax(1)
        return np.take_along_axis(seen, at[:, None, :], 1)[:, 0], at

    def logits(self, codes: np.ndarray) -> np.ndarray:
        blocks = self.bytes_[codes].reshape(len(codes), CHUNK // STEP, STEP * DIMS)
        half = STEP * DIMS
        seen = blocks[:, :-1] @ self.filters[:half]
        seen += blocks[:, 1:] @ self.filters[half:]
        return np.maximum(seen.max(1) + self.bias, 0) @ self.out[:-1] + self.out[-1]

    def means(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        chunks = Chunks.of(data, offsets)
        z = np.concatenate([self.logits(chunks.codes(slice(a, a + 256))) for a in range(0, chunks.row.size, 256)] or [np.zeros(0)])
        return np.bincount(chunks.row, z, offsets.size - 1) / np.maximum(1, np.bincount(chunks.row, minlength=offsets.size - 1))

    def probabilities(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        return sigmoid(self.scale[0] * self.means(data, offsets) + self.scale[1])


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def packed(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    return np.frombuffer(b"".join(texts), np.uint8), np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)


def train(texts: list[bytes], y: np.ndarray, weight: np.ndarray, seed: int = 1) -> Network:
    """Adam on the weighted logistic loss of single chunks; the last sixth of the texts fits the final scale."""
    rng = np.random.default_rng(seed)
    order = rng.permutation(len(texts))
    held, used = order[: len(order) // 6], order[len(order) // 6 :]
    chunks = Chunks.of(*packed([texts[i] for i in used]))
    labels = y[used][chunks.row].astype(np.float32)
    weights = (weight[used] / np.bincount(chunks.row, minlength=used.size))[chunks.row].astype(np.float32)
    weights /= weights.mean()
    f32 = lambda *shape, by=1.0: (rng.standard_normal(shape) * by).astype(np.float32)
    net = Network(f32(257, DIMS, by=0.5), f32(2 * STEP * DIMS, FILTERS, by=0.25), np.zeros(FILTERS, np.float32), np.concatenate([f32(FILTERS, by=0.3), np.zeros(1, np.float32)]), np.array([1.0, 0.0]))
    params = [net.bytes_, net.filters, net.bias, net.out]
    first, second, step = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params], 0
    span = np.arange(2 * STEP)
    for epoch in range(EPOCHS):
        for batch in np.array_split(rng.permutation(labels.size), max(1, labels.size // BATCH)):
            c = chunks.codes(batch)
            top, at = net.pooled(c)
            h = np.maximum(top + net.bias, 0)
            g = (sigmoid(h @ net.out[:-1] + net.out[-1]) - labels[batch]) * weights[batch] / len(batch)
            g_out = np.concatenate([g @ h, [g.sum()]])
            g_top = g[:, None] * net.out[:-1] * (h > 0)
            where = c[np.arange(len(c))[:, None, None], at[:, :, None] * STEP + span]  # (batch, FILTERS, 8) byte codes
            x = net.bytes_[where].reshape(len(c), FILTERS, -1)
            g_filters = np.einsum("bf,bfd->df", g_top, x)
            g_x = (g_top[:, :, None] * net.filters.T[None]).reshape(-1, DIMS)
            flat = where.ravel()
            g_bytes = np.stack([np.bincount(flat, g_x[:, d], 257) for d in range(DIMS)], 1)
            step += 1
            rate = RATE * (1 - epoch / EPOCHS)
            for p, m, v, grad in zip(params, first, second, (g_bytes, g_filters, g_top.sum(0), g_out)):
                grad = grad.astype(np.float32) + np.float32(1e-5) * p
                m += np.float32(0.1) * (grad - m)
                v += np.float32(0.01) * (grad * grad - v)
                p -= np.float32(rate) * (m / np.float32(1 - 0.9**step)) / (np.sqrt(v / np.float32(1 - 0.99**step)) + np.float32(1e-7))
    fit = held if len(set(y[held].tolist())) == 2 else used
    net.scale = scaled(net.means(*packed([texts[i] for i in fit])), y[fit], weight[fit])
    return net


def scaled(z: np.ndarray, y: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Slope and shift by Newton's method on the weighted logistic loss, drawn a little to slope 1."""
    ab, x, w = np.array([1.0, 0.0]), np.stack([z, np.ones_like(z)], 1), w / w.mean()
    for _ in range(30):
        p = sigmoid(x @ ab)
        grad = x.T @ (w * (p - y)) + np.array([ab[0] - 1, 0]) * 1.0
        ab = ab - np.linalg.solve((x * (w * p * (1 - p))[:, None]).T @ x + np.eye(2) * 1.0, grad)
        ab[0] = max(ab[0], 0.05)
    return ab


def learn(docs: DataFrame, labels: DataFrame) -> Network | float:
    """A network, or the share of 1 where only one label is known."""
    known = samples.labelled(labels, "quality", samples.fold(MODULUS) != 0)
    n = dict(known.groupBy("y").count().collect())  # two rows
    if len(n) < 2:
        return float(next(iter(n), 0.5))
    ids = [samples.drawn(known.where(F.col("y") == k), TRAIN_DOCS // 2) for k in (0, 1)]
    rows = samples.gathered(samples.texts_of(docs, ids[0].unionByName(ids[1])), "y", "text", TRAIN_BYTES // 2)
    rows = sorted(rows, key=lambda r: r["doc_id"])
    y = np.array([r["y"] for r in rows], np.float64)
    if len(set(y.tolist())) < 2:
        return n[1] / (n[0] + n[1])
    weight = np.where(y == 1, n[1] / max(1, y.sum()), n[0] / max(1, (1 - y).sum()))
    return train([r["text"].encode() for r in rows], y, weight / weight.mean())


def score_column(docs: DataFrame, model: Network | float, keep: tuple[str, ...] = ("doc_id",), name: str = "score") -> DataFrame:
    """The kept columns of docs and a score, under a name that none of them has, for each row's whole text."""
    whole = unused(docs, "whole")
    base = docs.select(*keep, whole_text().alias(whole))
    kinds = [base.schema[c] for c in keep]
    shared = docs.sparkSession.sparkContext.broadcast(model)  # of fixed size

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = utf8(batch.column(whole))
            if isinstance(shared.value, float):
                scores = np.full(batch.num_rows, shared.value)
            else:
                scores = np.concatenate([shared.value.probabilities(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a]) for a, b in groups_of(offsets, 1 << 20)] or [np.zeros(0)])
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), pa.array(scores, pa.float64())], names=[*keep, name])

    schema = ", ".join(f"`{k.name}` {k.dataType.simpleString()}" for k in kinds) + f", `{name}` double"
    return base.mapInArrow(trimmed(run), schema)


def quality(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for each row."""
    return score_column(docs, learn(docs, labels)).select(
        "doc_id", (samples.fold(MODULUS) == 0).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
