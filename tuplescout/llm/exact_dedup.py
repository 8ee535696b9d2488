"""Exact duplicates by most-significant-digit radix partitioning; no digest decides equality.

1. Within each input partition the texts of a bounded buffer are split by successive bytes until every group is a
   single text or has ended. A group is one representative with a count, so that a text that fills a third of the
   table costs one row per buffer and not one per copy.
2. A histogram of leading bytes (8, 32, 128, ... bytes deep) gives the radix bucket of each text: the shortest prefix
   on that ladder whose documents hold at most BUCKET_BYTES. Only prefixes above that go one step deeper.
3. Representatives are dealt out by bucket and split by successive bytes again, now across the whole table. Texts that
   have ended within their bucket's prefix are equal to it: they need no split, only a count, and are dealt out over
   SALTS tasks first, whose heads then meet.

Null texts count as empty; rows with a null doc_id count as the smallest id; of repeated rows exactly one stays; an
empty table gives an empty result. Input columns besides doc_id and text are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplescout.llm.arrays import trimmed
from tuplescout.llm.common import cut, rows_of

BUCKET_BYTES = 4 << 20
#: Prefix tables of at most this many bytes are broadcast, larger ones joined by shuffle.
BROADCAST_BYTES = 4 << 20
BUFFER_BYTES = 24 << 20
#: Tasks that the copies of one text are spread over.
SALTS = 64
LADDER = (8, 32, 128, 512, 2048, 8192, 32768, 131072, 1 << 20, 1 << 24)


def radix_groups(texts: list[bytes]) -> np.ndarray:
    """A group number for each text, equal for equal texts only: splits by 8, later 64, bytes at a time."""
    n = len(texts)
    lens = np.fromiter(map(len, texts), np.int64, n)
    starts = np.concatenate([[0], np.cumsum(lens)[:-1]]).astype(np.int64) if n else lens
    data = np.frombuffer(b"".join(texts) + bytes(64), np.uint8)
    out, found, depth = np.full(n, -1, np.int64), 0, 0
    left, group = np.arange(n), np.zeros(n, np.int64)
    while left.size:
        width = 8 if depth < 32 else 64
        have = np.minimum(lens[left] - depth, width)
        digits = data[np.minimum((starts[left] + depth)[:, None] + np.arange(width), data.size - 1)]
        digits[np.arange(width) >= have[:, None]] = 0
        digit = digits.view(">u8" if width == 8 else "S64").ravel()
        order = np.lexsort((have, digit, group))
        left, group, have, digit = left[order], group[order], have[order], digit[order]
        first = np.ones(left.size, bool)
        first[1:] = (group[1:] != group[:-1]) | (digit[1:] != digit[:-1]) | (have[1:] != have[:-1])
        group = np.cumsum(first) - 1
        done = (np.bincount(group)[group] == 1) | (have < width)
        out[left[done]] = group[done] + found
        found += int(group[-1]) + 1
        left, group, depth = left[~done], group[~done], depth + width
    return np.unique(out, return_inverse=True)[1] if n else out


def _best(keys: list[tuple], groups: np.ndarray, weights: list[int]) -> tuple[dict[int, tuple], np.ndarray]:
    """Of each group the largest key, and the sum of weights."""
    best: dict[int, tuple] = {}
    for g, k in zip(groups.tolist(), keys):
        if g not in best or k > best[g]:
            best[g] = k
    return best, np.bincount(groups, weights=weights).astype(np.int64) if len(groups) else np.zeros(0, np.int64)


LOWEST = -(1 << 63)
LOCAL = "uid long, doc_id long, rep_uid long, top_id long, n long, text binary"


def _collapse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    def flush(ids: list, uids: list, texts: list) -> pa.RecordBatch:
        groups = radix_groups(texts)
        best, n = _best([(LOWEST if i is None else i, u) for i, u in zip(ids, uids)], groups, [1] * len(ids))
        gs = groups.tolist()
        rep = [best[g][1] for g in gs]
        mine = [u == r for u, r in zip(uids, rep)]
        return pa.RecordBatch.from_arrays([
            pa.array(uids, pa.int64()), pa.array(ids, pa.int64()), pa.array(rep, pa.int64()),
            pa.array([best[g][0] if m else None for g, m in zip(gs, mine)], pa.int64()),
            pa.array([int(n[g]) if m else None for g, m in zip(gs, mine)], pa.int64()),
            pa.array([t if m else None for t, m in zip(texts, mine)], pa.binary()),
        ], names=["uid", "doc_id", "rep_uid", "top_id", "n", "text"])

    ids, uids, texts, held = [], [], [], 0
    for batch in batches:
        for i, u, t in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "uid", "b"))):
            ids.append(i)
            uids.append(u)
            texts.append(t)
            held += len(t) + 64
            if held > BUFFER_BYTES:
                yield flush(ids, uids, texts)
                ids, uids, texts, held = [], [], [], 0
    if ids:
        yield flush(ids, uids, texts)


VERDICT = "rep_uid long, keep_uid long, keep_id long, group_size long, text binary"


def _settle(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by bucket, whole and salt. Rows of a whole bucket have ended in it, so they are equal and only
    counted; their head keeps the text, to meet the heads of other salts. Other buckets never straddle two buffers."""
    def out(rep: list, keep: list, ids: list, sizes: list, texts: list) -> pa.RecordBatch:
        ids = [None if i == LOWEST else i for i in ids]
        return pa.RecordBatch.from_arrays([*(pa.array(x, pa.int64()) for x in (rep, keep, ids, sizes)), pa.array(texts, pa.binary())],
                                          names=["rep_uid", "keep_uid", "keep_id", "group_size", "text"])

    def split(rows: list) -> pa.RecordBatch:
        groups = radix_groups([r[3] for r in rows])
        best, n = _best([(r[1], r[0]) for r in rows], groups, [r[2] for r in rows])
        gs = groups.tolist()
        return out([r[0] for r in rows], [best[g][1] for g in gs], [best[g][0] for g in gs], [int(n[g]) for g in gs], [None] * len(rows))

    def counted(rows: list, text: bytes) -> pa.RecordBatch:
        top, size = max((r[1], r[0]) for r in rows), sum(r[2] for r in rows)
        uids = [r[0] for r in rows]
        return out(uids, [top[1]] * len(rows), [top[0]] * len(rows), [size] * len(rows), [text if u == top[1] else None for u in uids])

    rows, held, last = [], 0, None
    equal, at = [], None
    for batch in batches:
        for uid, top, n, text, bucket, whole, salt in zip(*(batch.column(c).to_pylist() for c in ("rep_uid", "top_id", "n", "text", "bucket", "whole", "salt"))):
            if whole:
                if equal and at != (bucket, salt):
                    yield counted(equal, at[0])
                    equal = []
                at = bucket, salt
                equal.append((uid, top, n))
                continue
            if held > BUFFER_BYTES and bucket != last:
                yield split(rows)
                rows, held = [], 0
            last = bucket
            rows.append((uid, top, n, text))
            held += len(text) + 64
    if equal:
        yield counted(equal, at[0])
    if rows:
        yield split(rows)


def _heavy_prefixes(rows: DataFrame) -> list[tuple[int, DataFrame]]:
    """For each step of the ladder that is needed: prefixes whose documents, not ended there, exceed a bucket."""
    out: list[tuple[int, DataFrame]] = []
    rows = rows.select(F.col("text").cast("binary").alias("b"))
    for depth in LADDER:
        rows = rows.where(F.length("b") > depth)
        if out:
            before, heavy = out[-1]
            rows = rows.join(heavy, F.substring("b", 1, before) == heavy[f"p{before}"], "left_semi")
        sums = rows.groupBy(F.substring("b", 1, depth).alias(f"p{depth}")).agg(F.sum(F.length("b")).alias("held"))
        heavy = cut(sums.where(F.col("held") > BUCKET_BYTES).select(f"p{depth}"))
        if not (n := heavy.count()):
            break
        out.append((depth, F.broadcast(heavy) if n * (depth + 16) <= BROADCAST_BYTES else heavy))
    return out


def exact_dedup(docs: DataFrame) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 for each row; the largest doc_id of equal texts stays."""
    return exact_dedup_rows(docs).drop("uid")


def exact_dedup_rows(docs: DataFrame) -> DataFrame:
    """The same with uid, the place of the row."""
    rows = rows_of(docs)
    local = rows.select("uid", "doc_id", F.col("text").cast("binary").alias("b")).mapInArrow(trimmed(_collapse), LOCAL)
    reps = local.where(F.col("text").isNotNull()).select("rep_uid", "top_id", "n", "text")
    bucket, heavy = F.substring("text", 1, LADDER[0]), _heavy_prefixes(rows)
    for k, (depth, prefixes) in enumerate(heavy):
        deeper = LADDER[k + 1] if k + 1 < len(LADDER) else (1 << 31) - 1
        name = f"p{depth}"
        reps = reps.join(prefixes, F.substring("text", 1, depth) == prefixes[name], "left")
        bucket = F.when(F.col(name).isNotNull(), F.substring("text", 1, deeper)).otherwise(bucket)
    dealt = reps.select("rep_uid", "top_id", "n", "text", bucket.alias("bucket")).withColumn("whole", F.length("text") <= F.length("bucket"))
    # a text that a third of all rows have still has a row per buffer here: those are dealt out by a salt as well
    dealt = dealt.withColumn("salt", F.when(F.col("whole"), F.pmod(F.xxhash64("rep_uid"), F.lit(SALTS))).otherwise(0).cast("int"))
    dealt = dealt.withColumn("text", F.when(~F.col("whole"), F.col("text")))
    parts = ("bucket", "whole", "salt")
    settled = cut(dealt.repartition(*parts).sortWithinPartitions(*parts).mapInArrow(trimmed(_settle), VERDICT))
    # at most SALTS heads of equal texts meet
    top = F.max(F.struct(F.coalesce("keep_id", F.lit(LOWEST)).alias("id"), "keep_uid"))
    meet = settled.where(F.col("text").isNotNull()).groupBy("text").agg(top.alias("top"), F.sum("group_size").alias("size"), F.collect_list("keep_uid").alias("heads"))
    heads = meet.select(F.explode("heads").alias("keep_uid"), F.col("top.keep_uid").alias("top_uid"), F.nullif(F.col("top.id"), F.lit(LOWEST)).alias("top_id"), "size")
    verdicts = settled.drop("text").join(heads, "keep_uid", "left").select(
        "rep_uid", F.coalesce("top_uid", "keep_uid").alias("keep_uid"), F.when(F.col("size").isNull(), F.col("keep_id")).otherwise(F.col("top_id")).alias("keep_id"),
        F.coalesce("size", "group_size").alias("group_size"))
    members = rows.select("uid", "doc_id", F.col("text").cast("binary").alias("b"), F.sha2("text", 256).alias("sha"))
    mapped = members.mapInArrow(trimmed(_members), "uid long, doc_id long, rep_uid long, sha string")
    return mapped.join(verdicts, "rep_uid").select(
        "doc_id", "keep_id", "group_size", (F.col("uid") == F.col("keep_uid")).alias("kept"),
        F.col("sha").alias("text_sha256"), "uid")


def _members(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The same buffers as _collapse, without the texts."""
    shas: dict[int, str] = {}

    def watched() -> Iterator[pa.RecordBatch]:
        for b in batches:
            shas.update(zip(b.column("uid").to_pylist(), b.column("sha").to_pylist()))
            yield b

    for out in _collapse(watched()):
        uids = out.column("uid").to_pylist()
        yield pa.RecordBatch.from_arrays(
            [out.column("uid"), out.column("doc_id"), out.column("rep_uid"), pa.array([shas.pop(u) for u in uids])],
            names=["uid", "doc_id", "rep_uid", "sha"])


ORACLE = """
SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = max(doc_id) OVER w AS kept,
       sha256(coalesce(text, '')) AS text_sha256
FROM documents WINDOW w AS (PARTITION BY coalesce(text, ''))"""
