"""Repeated substrings by deep-shallow suffix sorting, and the texts without them.

A byte goes if some string of LENGTH bytes that covers it starts anywhere else too, in the same text or another.

1. Each window of LENGTH bytes has an anchor: the leftmost of its GRAM-byte grams with the smallest hash. Equal windows
   have equal anchors at equal places, so only windows of a repeated anchor can be repeated. Windows in a row with one
   anchor are a strip; strips are counted by anchor, and those of anchors that occur once end there.
2. Strips of one anchor with equal hashes are one strip with a count. The bytes of each such strip are fetched once and
   their windows, which are suffixes cut at LENGTH bytes, are sorted: a multikey quicksort on 8-byte digits down to
   SHALLOW bytes, then blind tries for the groups that still share a prefix: a suffix meets its trie by one comparison
   with a leaf, whose length tells the node. Windows that end in one leaf are equal, and repeated if the counts of their
   strips make two or more. Where bytes are removed, a digest of 128 bits shows that they are the strip's that was
   sorted; if two strips of an anchor ever shared a 64-bit hash, the job would fail and not remove anything wrongly.
3. An anchor with more than MOST_STRIPS different strips (a line in a third of all texts) is dealt out further: its
   windows in blocks of BLOCK by the anchor's place, each block by a hash of the bytes that all its windows share.

Null texts count as empty; texts shorter than LENGTH lose nothing; repeated rows and null ids are texts of their own;
an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplescout.llm.arrays import BYTE_CODE, Spans, U, groups_of, utf8
from tuplescout.llm.common import rows_of
from tuplescout.session import stored

LENGTH, GRAM = 200, 64
SHALLOW = 32
MOST_STRIPS, BLOCK = 2048, 16
#: Suffixes sorted at once.
SORTED = 1 << 19
SEGMENT = 1 << 20


# --- anchors and strips ------------------------------------------------------------------------------------------

def leftmost_minimum(values: np.ndarray, width: int) -> np.ndarray:
    """For each run of `width` values the place of the smallest, the first one among equals in 40 bits."""
    n = values.size
    packed = (values >> U(24)) << U(24) | np.arange(n, dtype=U)
    blocks = -(-n // width)
    padded = np.full(blocks * width, np.iinfo(np.uint64).max, U)
    padded[:n] = packed
    padded = padded.reshape(blocks, width)
    ahead = np.minimum.accumulate(padded[:, ::-1], 1)[:, ::-1].ravel()
    behind = np.minimum.accumulate(padded, 1).ravel()
    m = n - width + 1
    return (np.minimum(ahead[:m], behind[width - 1 : width - 1 + m]) & U(0xFFFFFF)).astype(np.int64)


def strips_of(data: np.ndarray, offsets: np.ndarray, length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """row, start within the row, number of windows, anchor's place in the strip, anchor key and strip key."""
    none = np.zeros(0, np.int64)
    if data.size < length:
        return none, none, none, none, none, none
    spans = Spans(BYTE_CODE[data])
    h = spans.slide(gram)
    anchor = leftmost_minimum(h, length - gram + 1)
    start = np.arange(anchor.size)
    row = np.repeat(np.arange(offsets.size - 1), np.diff(offsets))[: anchor.size]
    valid = np.flatnonzero(start + length <= offsets[1:][row])
    if not valid.size:
        return none, none, none, none, none, none
    a, r = anchor[valid], row[valid]
    new = np.ones(valid.size, bool)
    new[1:] = (a[1:] != a[:-1]) | (r[1:] != r[:-1])
    first = np.flatnonzero(new)
    n = np.diff(np.append(first, valid.size))
    at, place, rows = valid[first], a[first], r[first]
    with np.errstate(over="ignore"):
        strip = spans.hash(at, at + n - 1 + length) + (place - at).astype(U) * U(0x9FB21C651E98DF25)
    return rows, at - offsets[:-1][rows], n, place - at, h[place].view(np.int64), strip.view(np.int64)


def _strips(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, ...]]:
    """uid in place of the row; texts above a segment are taken in segments that overlap by a window less one byte."""
    for batch in batches:
        data, offsets = utf8(batch.column("text"))
        uids = batch.column("uid").to_numpy(zero_copy_only=False)
        for a, b in groups_of(offsets, SEGMENT):
            for lo in range(0, max(1, int(offsets[b] - offsets[a]) - LENGTH + 1), SEGMENT if b == a + 1 else 1 << 62):
                part = data[offsets[a] + lo : min(offsets[b], offsets[a] + lo + SEGMENT + LENGTH - 1) if b == a + 1 else offsets[b]]
                at = np.array([0, part.size]) if b == a + 1 else offsets[a : b + 1] - offsets[a]
                row, start, *rest = strips_of(part, at)
                yield uids[a:b][row], start + lo, *rest


def _anchor_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for *_, anchor, _strip in _strips(batches):
        key, n = np.unique(anchor, return_counts=True)
        yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(n)], names=["anchor", "n"])


def _strip_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for uid, start, n, place, anchor, strip in _strips(batches):
        yield pa.RecordBatch.from_arrays([pa.array(uid, pa.int64()), pa.array(start, pa.int64()), pa.array(n, pa.int32()), pa.array(place, pa.int32()), pa.array(anchor), pa.array(strip)],
                                         names=["uid", "start", "windows", "place", "anchor", "strip"])


# --- deep-shallow sorting ----------------------------------------------------------------------------------------

def _digits(data: np.ndarray, at: np.ndarray, depth: int, length: int) -> np.ndarray:
    """Eight bytes of each suffix as one number; bytes beyond the cut are zero."""
    view = np.ndarray((data.size - 7,), ">u8", data, strides=(1,))
    d = view[at + depth].astype(U)
    return d if depth + 8 <= length else d >> U(8 * (depth + 8 - length))


def deep_shallow(data: np.ndarray, at: np.ndarray, group: np.ndarray, length: int = LENGTH, shallow: int = SHALLOW) -> tuple[np.ndarray, np.ndarray]:
    """Sorts suffixes (cut at `length` bytes) within their groups; data has 8 bytes more than any suffix needs.

    Returns the suffixes in order, and for each of them a leaf number that equal suffixes of a group share."""
    order = np.lexsort((at, group))
    leaf = np.cumsum(np.append(True, group[order][1:] != group[order][:-1])) - 1
    # position in `order` is final up to the sorted group; `live` are positions whose group has several members
    depth = np.zeros(order.size, np.int64)
    live = np.arange(order.size)
    while True:  # multikey quicksort: each round splits all groups in three by their pivot's digit
        live = live[_several(leaf[live]) & (depth[live] < min(shallow, length))]
        if not live.size:
            break
        digit = np.empty(live.size, U)
        for d in np.unique(depth[live]).tolist():
            mine = depth[live] == d
            digit[mine] = _digits(data, at[order[live[mine]]], d, length)
        first = np.append(True, leaf[live][1:] != leaf[live][:-1])
        begin = np.flatnonzero(first)
        size = np.diff(np.append(begin, live.size))
        pivot = np.repeat(digit[begin + size // 2], size)
        side = (digit > pivot).astype(np.int8) - (digit < pivot)
        leaf[live], moved = _split(leaf[live], side)
        order[live], side = order[live[moved]], side[moved]
        depth[live] = depth[live[moved]] + 8 * (side == 0)
    _blind_tries(data, at, order, leaf, np.full(order.size, min(shallow, length)), length)
    return order, leaf


def _blind_tries(data: np.ndarray, at: np.ndarray, order: np.ndarray, leaf: np.ndarray, depth: np.ndarray, length: int) -> None:
    """Orders the groups that share `depth` bytes, in place, by a blind trie each; all groups grow together.

    A trie starts as the path to its pivot's leaf. One comparison of bytes, the longest common prefix with that leaf,
    tells for each suffix the node where it leaves the path, or that it is equal. A node keeps only its place and the
    byte there; the suffixes that leave at one node by one byte form a trie of their own, below it."""
    while True:
        live = np.flatnonzero(_several(leaf) & (depth < length))
        if not live.size:
            return
        begin = np.flatnonzero(np.append(True, leaf[live][1:] != leaf[live][:-1]))
        size = np.diff(np.append(begin, live.size))
        mine, path = at[order[live]], np.repeat(at[order[live[begin + size // 2]]], size)
        lcp = _common(data, mine, path, depth[live], length)
        side = np.ones(live.size, np.int64)  # 0: before the pivot, 2: after it
        off = np.flatnonzero(lcp < length)
        byte = np.zeros(live.size, np.int64)
        byte[off] = data[mine[off] + lcp[off]]
        side[off] = np.where(byte[off] < data[path[off] + lcp[off]], 0, 2)
        # what leaves early comes first before the pivot and last after it
        key = side << 48 | np.where(side == 0, lcp, np.where(side == 2, length - lcp, 0)) << 8 | byte
        leaf[live], moved = _split(leaf[live], key)
        order[live], depth[live] = order[live[moved]], lcp[moved] + 1


def _common(data: np.ndarray, a: np.ndarray, b: np.ndarray, depth: np.ndarray, length: int) -> np.ndarray:
    """Longest common prefix of pairs of suffixes that are known to share `depth` bytes, at most `length`."""
    view = np.ndarray((data.size - 7,), ">u8", data, strides=(1,))
    out, open_ = np.full(a.size, length), np.flatnonzero(a != b)
    at = depth[open_]
    while open_.size:
        differ = view[a[open_] + at].astype(U) ^ view[b[open_] + at].astype(U)
        end = np.flatnonzero(differ)
        zeros = np.zeros(end.size, np.int64)
        for k in range(1, 8):
            zeros += differ[end] < U(1 << (64 - 8 * k))
        out[open_[end]] = np.minimum(at[end] + zeros, length)
        on = (differ == 0) & (at + 8 < length)
        open_, at = open_[on], at[on] + 8
    return out


def _several(leaf: np.ndarray) -> np.ndarray:
    """Whether a neighbour has the same leaf; equal leaves stand together."""
    if not leaf.size:
        return np.zeros(0, bool)
    same = leaf[1:] == leaf[:-1]
    return np.append(same, False) | np.append(False, same)


_next = 1 << 40


def _split(leaf: np.ndarray, key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """New leaf numbers in sorted order of (leaf, key), and that order. Leaves are unique over all calls."""
    global _next
    moved = np.lexsort((key, np.cumsum(np.append(True, leaf[1:] != leaf[:-1]))))
    a, k = leaf[moved], key[moved]
    number = np.cumsum(np.append(True, (a[1:] != a[:-1]) | (k[1:] != k[:-1]))) - 1 + _next
    _next = int(number[-1]) + 1
    return number, moved


def _digest(strip: bytes) -> bytes:
    return hashlib.blake2b(strip, digest_size=16).digest()


def _repeats(rows: list[tuple]) -> list[tuple]:
    """rows: anchor, part, strip, count, place, skip, bytes of strips -> anchor, strip, packed runs of repeated windows,
    and of the bytes that they were found in the place, number and digest."""
    blob = np.frombuffer(b"".join(r[6] for r in rows) + bytes(16), np.uint8)
    size = np.array([len(r[6]) for r in rows])
    begin = np.cumsum(size) - size
    n = size - LENGTH + 1
    member = np.repeat(np.arange(len(rows)), n)
    offset = np.arange(member.size) - np.repeat(np.cumsum(n) - n, n)
    _, key = np.unique(np.array([(r[0], r[1]) for r in rows], np.int64), axis=0, return_inverse=True)
    place = np.array([r[4] for r in rows])
    group = key[member].astype(np.int64) << 20 | (place[member] - offset)  # equal windows have their anchor at one place
    order, leaf = deep_shallow(blob, begin[member] + offset, group)
    _, leaf = np.unique(leaf, return_inverse=True)
    count = np.array([r[3] for r in rows])
    total = np.bincount(leaf, count[member[order]])
    again = np.zeros(member.size, bool)
    again[order] = total[leaf] >= 2
    out = []
    ends = np.cumsum(n)
    for i, r in enumerate(rows):
        flags = again[ends[i] - n[i] : ends[i]]
        if flags.any():
            edges = np.flatnonzero(np.diff(np.concatenate([[0], flags.astype(np.int8), [0]]))).astype(np.int32)
            out.append((r[0], r[2], (edges + r[5]).astype(np.int32).tobytes(), r[5], len(r[6]), _digest(r[6])))
    return out


def _sorted_strips(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by anchor and part; groups are sorted together up to SORTED suffixes, never cut apart."""
    def flush(rows: list) -> Iterator[pa.RecordBatch]:
        if out := _repeats(rows):
            kinds = [pa.int64(), pa.int64(), pa.binary(), pa.int32(), pa.int32(), pa.binary()]
            yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*out), kinds)], names=[c.split()[0] for c in DECIDED.split(", ")])

    rows, held, last = [], 0, None
    for batch in batches:
        for r in zip(*(batch.column(c).to_pylist() for c in ("anchor", "part", "strip", "n", "place", "skip", "bytes"))):
            if held > SORTED and r[:2] != last:
                yield from flush(rows)
                rows, held = [], 0
            last = r[:2]
            rows.append(r)
            held += len(r[6]) - LENGTH + 1
    if rows:
        yield from flush(rows)


# --- fetching bytes, removing spans ------------------------------------------------------------------------------

DECIDED = "anchor long, strip long, runs binary, skip int, size int, digest binary"
FETCHED = "anchor long, part long, strip long, n long, place int, skip int, bytes binary"


def _fetch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Cuts the strips' bytes out of the texts; those of crowded anchors in blocks with their shared bytes' hash."""
    names = [c.split()[0] for c in FETCHED.split(", ")]
    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary()]
    out: list[tuple] = []
    for batch in batches:
        for text, wanted in zip(batch.column("text"), batch.column("wanted")):
            text = text.as_py().encode()
            for w in wanted.as_py():
                strip = text[w["start"] : w["start"] + w["windows"] - 1 + LENGTH]
                if not w["crowded"]:
                    out.append((w["anchor"], 0, w["strip"], w["n"], w["place"], 0, strip))
                    continue
                # windows have the anchor at place, place - 1, ...; blocks are aligned on that
                o = 0
                while o < w["windows"]:
                    inside = w["place"] - o
                    m = min(w["windows"] - o, inside % BLOCK + 1)
                    top = inside - inside % BLOCK + BLOCK - 1  # the leftmost window a block may have starts here before the anchor
                    core = text[w["start"] + w["place"] - (inside - inside % BLOCK) : w["start"] + w["place"] - top + LENGTH]
                    part = int.from_bytes(hashlib.blake2b(core + bytes([inside // BLOCK]), digest_size=8).digest(), "big", signed=True)
                    out.append((w["anchor"], part, w["strip"], w["n"], inside, o, strip[o : o + m - 1 + LENGTH]))
                    o += m
            if len(out) > 4000:
                yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*out), kinds)], names=names)
                out = []
    if out:
        yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*out), kinds)], names=names)


def without(text: bytes, spans: np.ndarray) -> tuple[int, int, bytes]:
    """Bytes removed, maximal removed runs, and what is left; spans: rows of from, to."""
    if not spans.size:
        return 0, 0, text
    spans = spans[np.argsort(spans[:, 0], kind="stable")]
    reach = np.maximum.accumulate(spans[:, 1])
    new = np.append(True, spans[1:, 0] > reach[:-1])
    lo, hi = spans[new, 0], reach[np.append(np.flatnonzero(new)[1:] - 1, len(spans) - 1)]
    kept, at = [], 0
    for a, b in zip(lo.tolist(), hi.tolist()):
        kept.append(text[at:a])
        at = b
    kept.append(text[at:])
    return int((hi - lo).sum()), int(lo.size), b"".join(kept)


def _spans_of(text: bytes, found: list[dict] | None) -> np.ndarray:
    out = []
    for f in found or []:
        at = f["start"] + f["skip"]
        if _digest(text[at : at + f["size"]]) != f["digest"]:
            raise RuntimeError("two different strips share an anchor and a 64-bit hash")
        runs = np.frombuffer(f["runs"], np.int32).reshape(-1, 2).astype(np.int64)
        out.append(np.stack([f["start"] + runs[:, 0], f["start"] + runs[:, 1] - 1 + LENGTH], 1))
    return np.concatenate(out) if out else np.zeros((0, 2), np.int64)


def _remove(keep_text: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for doc_id, text, found in zip(batch.column("doc_id"), batch.column("text"), batch.column("found")):
                text = text.as_py().encode()
                removed, n, kept = without(text, _spans_of(text, found.as_py()))
                rows.append((doc_id.as_py(), len(text), removed, n, hashlib.sha256(kept).hexdigest(), kept) if keep_text else (doc_id.as_py(), len(text), removed, n, hashlib.sha256(kept).hexdigest()))
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary()][: 5 + keep_text]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*rows), kinds)], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"][: 5 + keep_text])
    return run


def suffix_dedup(docs: DataFrame, keep_text: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 (and with keep_text the bytes kept) for each row."""
    texts = rows_of(docs).select("uid", F.col("doc_id").cast("long").alias("doc_id"), "text")
    scanned = texts.select("uid", "text")
    counts = scanned.mapInArrow(_anchor_counts, "anchor long, n long").groupBy("anchor").agg(F.sum("n").alias("n"))
    strips = scanned.mapInArrow(_strip_rows, "uid long, start long, windows int, place int, anchor long, strip long")
    # written first, so that the join has two plain exchanges and a crowded anchor's rows can be split over tasks
    repeated, _ = stored(counts.where("n > 1").select("anchor"), "anchors")
    strips, _ = stored(strips.join(repeated, "anchor"), "strips")
    kinds = strips.groupBy("anchor", "strip").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("uid", "start", "windows", "place")).alias("rep"))
    kinds, _ = stored(kinds, "kinds")
    crowd = kinds.groupBy("anchor").agg(F.count(F.lit(1)).alias("kinds"))
    # what occurs once in all, or is the only strip of its anchor and occurs once, has nothing to be compared with
    several = kinds.join(crowd, "anchor").where("kinds > 1 or n > 1").select(
        F.col("rep.uid").alias("uid"), F.struct("anchor", "strip", "n", "rep.start", "rep.windows", "rep.place", (F.col("kinds") > MOST_STRIPS).alias("crowded")).alias("w"))
    wanted = several.groupBy("uid").agg(F.collect_list("w").alias("wanted"))
    # doc_id is not needed there, but with it both joins shuffle the same columns of texts, once
    fetched = texts.join(wanted, "uid").select("doc_id", "text", "wanted").mapInArrow(_fetch, FETCHED)
    decided = fetched.repartition("anchor", "part").sortWithinPartitions("anchor", "part").mapInArrow(_sorted_strips, DECIDED)
    found = strips.join(decided, ["anchor", "strip"]).groupBy("uid").agg(F.collect_list(F.struct("start", "runs", "skip", "size", "digest")).alias("found"))
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept binary" * keep_text
    return texts.join(found, "uid", "left").select("doc_id", "text", "found").mapInArrow(_remove(keep_text), schema)

