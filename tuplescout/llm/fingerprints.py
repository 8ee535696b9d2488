"""Document fingerprints by consistent weighted sampling.

A document is its words (runs of anything but white space) weighted by their counts. For each term and each of K
samples there are r and c from Gamma(2, 1) and b from Uniform(0, 1), all functions of the term's hash; a weight w gives
the step t = floor(ln w / r + b) and the value ln c - r (t - b) - r, and the term with the smallest value is the
sample, together with its step. Two documents agree in a sample with probability sum of min weights by sum of max
weights (generalised Jaccard). The fingerprint holds 16 bits of each sample in hex. r and c come from tables of the
distribution's quantiles. The rows of a group of texts are made once for each distinct (term, weight).

To set each document beside the next one, rows are dealt out by ranges of doc_id and sorted there; the first document
of a range also goes to the range before it (and the very first to the last). Null ids come first, repeated ids are
ordered by text; null texts count as empty; texts without words have a fingerprint of their own, unlike all others; an
empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tuplescout.llm.arrays import NOT_SPACE, U, mixed, word_hashes, words
from tuplescout.llm.common import whole_text
from tuplescout.llm.quality import packed

SAMPLES = 128
#: Texts are taken in groups of about so many characters; values are held for so many (term, weight) keys at a time.
GROUP_CHARS, HELD_KEYS = 2 << 20, 1 << 16
ROWS_A_RANGE = 1000
MOST_RANGES = 200_000
#: Values are compared in steps of 1 / SCALE from LOWEST on; ties go to the smaller name.
LOWEST, SCALE = -60.0, 1024.0


def gamma_quantiles(q: np.ndarray) -> np.ndarray:
    """Quantiles of Gamma(2, 1), whose distribution function is 1 - (1 + x) exp(-x)."""
    x = np.exp(np.linspace(np.log(1e-5), np.log(60), 1 << 18))
    return np.exp(np.interp(np.log(q), np.log(-np.expm1(-x) - x * np.exp(-x)), np.log(x)))


class Sampler:
    def __init__(self, samples: int = SAMPLES):
        self.k = samples
        self.steps = mixed(np.arange(1, samples + 1, dtype=U) * U(0x9E3779B97F4A7C15))
        self.odd = (mixed(self.steps) >> U(32)).astype(np.uint32) | np.uint32(1)
        middle = (np.arange(1 << 16) + 0.5) / (1 << 16)
        self.gamma = gamma_quantiles(middle).astype(np.float32)
        # ln c has 24 bits: the low 256th, where a sample's winner comes from, has a table of its own
        self.ln_c, self.ln_c_low = np.log(self.gamma), np.log(gamma_quantiles(middle / 256)).astype(np.float32)

    def values(self, terms: np.ndarray, weights: np.ndarray) -> np.ndarray:
        """For each (term's hash, weight) and sample 32 bits: the value above, 16 bits that name term and step below."""
        h = mixed(terms)[:, None]
        with np.errstate(over="ignore"):
            x = (h ^ self.steps) * U(0xBF58476D1CE4E5B9)
            x ^= x >> U(29)
            x *= U(0x94D049BB133111EB)
            x ^= x >> U(32)
        # of a word of 64 bits 16 give r, 16 give b and 24 give c
        r = self.gamma.take(x.astype(np.uint16))
        b = ((x >> U(16)).astype(np.uint16).astype(np.float32) + np.float32(0.5)) * np.float32(2.0**-16)
        c = (x >> U(40)).astype(np.int32)
        ln_c = self.ln_c.take(c >> 8)
        low = np.flatnonzero(c < 1 << 16)
        ln_c.ravel()[low] = self.ln_c_low.take(c.ravel()[low])
        t = np.floor(np.log(weights.astype(np.float32))[:, None] / r + b)
        value = np.clip((ln_c - r * (t - b) - r - np.float32(LOWEST)) * np.float32(SCALE), 0, 65535).astype(np.uint32)
        with np.errstate(over="ignore"):
            name = ((h.astype(np.uint32) ^ t.astype(np.int32).view(np.uint32) * np.uint32(0x9E3779B1)) * self.odd) >> np.uint32(16)
        return value << np.uint32(16) | name

    def codes(self, texts: list[str]) -> list[np.ndarray | None]:
        """For each text 16 bits a sample, or none if it has no words."""
        data, offsets = packed([t.encode() for t in texts])
        starts, ends, at = words(data, offsets, NOT_SPACE)
        row, h = np.repeat(np.arange(len(texts)), np.diff(at)), word_hashes(data, starts, ends)
        if not h.size:
            return [None] * len(texts)
        h = h[np.lexsort((h, row))]
        first = np.flatnonzero(np.append(True, (h[1:] != h[:-1]) | (row[1:] != row[:-1])))
        row, h, weight = row[first], h[first], np.diff(np.append(first, h.size))
        order = np.lexsort((weight, h))
        h, weight = h[order], weight[order]
        new = np.append(True, (h[1:] != h[:-1]) | (weight[1:] != weight[:-1]))
        key = np.empty(order.size, np.int64)
        key[order] = np.cumsum(new) - 1
        h, weight = h[new], weight[new]
        best = np.full((len(texts), self.k), np.uint32(2**32 - 1))
        for lo in range(0, h.size, HELD_KEYS):
            hi = min(lo + HELD_KEYS, h.size)
            table = np.concatenate([self.values(h[a : min(a + 256, hi)], weight[a : min(a + 256, hi)]) for a in range(lo, hi, 256)])
            mine = np.flatnonzero((key >= lo) & (key < hi))
            there, begin = np.unique(row[mine], return_index=True)
            for i, a, b in zip(there.tolist(), begin.tolist(), [*begin[1:].tolist(), mine.size]):
                for c in range(a, b, 512):
                    np.minimum(best[i], table.take(key[mine[c : min(b, c + 512)]] - lo, 0).min(0), out=best[i])
        some = np.zeros(len(texts), bool)
        some[row] = True
        return [c if s else None for c, s in zip(best.astype(np.uint16), some.tolist())]


def written(codes: np.ndarray | None) -> str:
    return "-" if codes is None else codes.astype(">u2").tobytes().hex()


def likeness(a: np.ndarray | None, b: np.ndarray | None) -> float:
    if a is None or b is None:
        return float(a is b)
    return float((a == b).mean())


def edited(text: str, following: str) -> str:
    k = len(text) // 4
    return text[: len(text) - k] + following[:k]


OUT = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def _neighbours(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int | None, str, str, bool]]:
    """doc_id and text of each row, the text after it, and whether that one is the next row's own."""
    held = None  # part, doc_id, text of the row that waits for its next one
    for batch in batches:
        for part, ahead, doc_id, text in zip(*(batch.column(c) for c in ("part", "ahead", "doc_id", "text"))):
            part, ahead = part.as_py(), ahead.as_py()
            if ahead and (held is None or held[0] != part):
                continue  # only the first row at a bound is the next one of the range before
            text = text.as_py()
            if held is not None:
                yield held[1], held[2], text, not ahead
            held = None if ahead else (part, doc_id.as_py(), text)


_samplers: list[Sampler] = []


def _stream(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    if not _samplers:  # one for all tasks of a Python worker: its tables don't depend on the documents
        _samplers.append(Sampler())
    group, held = [], 0
    for row in _neighbours(batches):
        group.append(row)
        held += len(row[1])
        if held > GROUP_CHARS:
            yield _results(group, _samplers[0])
            group, held = [], 0
    if group:
        yield _results(group, _samplers[0])


def _results(group: list[tuple[int | None, str, str, bool]], sampler: Sampler) -> pa.RecordBatch:
    changed = [edited(text, following) for _, text, following, _ in group]
    # the text after a row is its successor in the group, but for the group's last row and those before a bound
    more = [following for k, (_, _, following, own) in enumerate(group) if not own or k + 1 == len(group)]
    codes = sampler.codes([*(row[1] for row in group), *changed, *more])
    n, extra = len(group), iter(codes[2 * len(group) :])
    out = []
    for k, (doc_id, text, _, own) in enumerate(group):
        c, x = codes[k], codes[n + k]
        after = codes[k + 1] if own and k + 1 < n else next(extra)
        out.append((doc_id, len(text), hashlib.sha256(changed[k].encode()).hexdigest(), written(c), written(x), likeness(c, x), likeness(c, after)))
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
    return pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*out), kinds)], names=[c.split()[0] for c in OUT.split(", ")])


def _tree(bounds: list[int], fan: int) -> tuple[Column, Column]:
    """The bounds in two levels of `fan` each at the end, as constants of the plan."""
    written_ = ";".join(",".join(map(str, bounds[a : a + fan])) for a in range(0, len(bounds), fan))
    fine = F.transform(F.split(F.lit(written_), ";"), lambda p: F.split(p, ",").cast("array<bigint>"))
    return F.transform(fine, lambda p: p[0]), fine


def _range_of(c: Column, bounds: list[int]) -> Column:
    """How many of the ascending bounds are at most c, by steps of the cube root of their number."""
    if not bounds:
        return F.lit(0)
    fan = max(2, round(len(bounds) ** (1 / 3)))
    wide = fan * fan
    upto = lambda xs: F.size(F.filter(xs, lambda x: x <= c))
    top = F.split(F.lit(",".join(map(str, bounds[::wide]))), ",").cast("array<bigint>")
    heads, fine = _tree(bounds, fan)
    first = upto(top)
    second = (first - 1) * fan + upto(F.slice(heads, (first - 1) * fan + 1, fan))
    return F.when(c.isNull() | (first == 0), 0).otherwise((second - 1) * fan + upto(F.get(fine, second - 1)))


def fingerprint(docs: DataFrame) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next for each row."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), whole_text().alias("text"))
    n, nulls, least = rows.agg(F.count(F.lit(1)), F.count_if(F.col("doc_id").isNull()), F.min("doc_id")).first()
    ranges = max(1, min(MOST_RANGES, n // ROWS_A_RANGE))
    found = rows.agg(F.percentile_approx("doc_id", [k / ranges for k in range(1, ranges)], 4 * ranges)).first()[0] if ranges > 1 else []
    # every bound is an id of the table, so the first document of a range is the one at its bound
    bounds = sorted({b for b in found or [] if b != least})
    part = _range_of(F.col("doc_id"), bounds)
    is_bound = F.col("doc_id") == F.get(F.split(F.lit(",".join(map(str, bounds))), ",").cast("array<bigint>"), F.col("part") - 1) if bounds else F.lit(False)
    very_first = F.col("doc_id").isNull() if nulls else F.col("doc_id") == least if least is not None else F.lit(False)
    own = F.struct(F.col("part").alias("part"), F.lit(False).alias("ahead"))
    before = F.struct((F.col("part") - 1).alias("part"), F.lit(True).alias("ahead"))
    last = F.struct(F.lit(len(bounds)).alias("part"), F.lit(True).alias("ahead"))
    places = F.when(very_first, F.array(own, last)).when(is_bound & (F.col("part") > 0), F.array(own, before)).otherwise(F.array(own))
    placed = rows.withColumn("part", part).select("doc_id", "text", F.explode(places).alias("p")).select("p.part", "p.ahead", "doc_id", "text")
    return placed.repartition("part").sortWithinPartitions("part", "ahead", "doc_id", "text").mapInArrow(_stream, OUT)
