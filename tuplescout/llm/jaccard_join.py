"""N-gram Jaccard self-join by blocked sparse products of the document by n-gram incidence matrix.

1. Documents with equal n-gram sets are one class.
2. Candidate keys that lose no link: if two sets have Jaccard at least t, they differ in at most
   D = (1 - t) / (1 + t) * (|x| + |y|) n-grams. N-grams are dealt by hash into more than D parts, so some part is the
   same in both; the hash of each part is a key. The number of parts follows from a size class (ratio 3/2; a set near
   the top of its class takes part in the next one too). Parts with fewer than two n-grams are no keys; the number of
   parts has a reserve for them, and a set with more such parts than its reserve issues keys for them as well.
   Keys meet in packed arrays dealt by key; equal keys in one input buffer are reduced to one first.
3. Sets that share a key, directly or through others, make a block. A block is one matrix: overlap counts with a
   pivot's n-grams are accumulated from rare columns to frequent ones, and a pair is discarded once its count plus what
   is left stays below the bound from the two sizes. Sets linked with a pivot need no product of their own; two such
   groups are compared row by row only if they are not joined yet and Jaccard distance, a metric, leaves it possible.
4. Blocks above MOST_SETS sets or MOST_GRAMS n-grams (a passage that a third of all texts share chains them up) are divided by rare n-grams:
   linked sets share one of their first few n-grams in any fixed order, and the order here puts frequent ones last.
5. What is above that still is cut into such parts by hash; their pivots meet in further rounds, and sets that are not
   in the block's largest component afterwards are multiplied with all of the block, tile by tile. So a third of a table
   that is near one text costs a few linear rounds, and no link is lost.

Null texts and texts without words have no n-grams and are linked with nothing; a text of fewer words than n is one
n-gram; repeated rows and null ids are rows of their own (a null id is never a component's name unless all its ids are
null); an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import struct
from collections.abc import Iterator
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tuplescout.llm.arrays import LOWER, NOT_SPACE, U, groups_of, mixed, trimmed, utf8, word_hashes, words
from tuplescout.llm.common import cut, freed, only, rows_of
from tuplescout.llm.components import Forest, connected, forest_of, roots_of_pairs

N, PERCENT = 4, 85
BUFFER_BYTES = 16 << 20
MOST_SETS = 2048
#: N-grams that one task multiplies at once, 8 bytes each and a few times that in indexes.
MOST_GRAMS = 1 << 22
BUCKET_BITS = 10  # at least; more where more tasks meet
#: Packed keys of about so many bytes meet in one task; a larger task issues fewer edges more than once.
MEETING_BYTES = 32 << 20
#: Bytes of text that one n-gram stands for, about; only the number of tasks depends on it.
GRAM_BYTES = 6
BROADCAST_BYTES = 8 << 20
#: Sets that are multiplied in tiles are written in rounds of at most so many times their bytes, or so many bytes.
TILE_COPIES, TILE_BYTES = 2, 1 << 28


# --- n-gram sets -------------------------------------------------------------------------------------------------

def ngram_sets(data: np.ndarray, offsets: np.ndarray, n: int = N) -> list[np.ndarray]:
    """For each row its sorted distinct n-gram hashes; words in lower case."""
    lowered = LOWER[data]
    starts, ends, at = words(data, offsets, NOT_SPACE)
    h = word_hashes(lowered, starts, ends)
    out = []
    whole = np.zeros(max(0, h.size - n + 1), U)
    for k in range(n):
        whole = _chained(whole, h[k : k + whole.size])
    for a, b in zip(at[:-1].tolist(), at[1:].tolist()):
        if b - a >= n:
            out.append(_distinct(whole[a : b - n + 1]))
        elif b > a:
            x = np.array([b - a], U)
            for w in h[a:b]:
                x = _chained(x, w)
            out.append(x)
        else:
            out.append(np.zeros(0, U))
    return out


def _distinct(x: np.ndarray) -> np.ndarray:
    """Sorted and once each; for arrays of this size faster than np.unique, which hashes first."""
    x = np.sort(x)
    new = np.empty(x.size, bool)
    new[:1] = True
    np.not_equal(x[1:], x[:-1], out=new[1:])
    return x[new]


def _chained(x: np.ndarray, h: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        return mixed(x * U(0x9FB21C651E98DF25) + h)


def name_of(s: np.ndarray) -> tuple[int, int]:
    """128 bits that name a set."""
    return struct.unpack("<qq", blake2b(s, digest_size=16).digest())


# --- keys --------------------------------------------------------------------------------------------------------

def class_tops(most: int) -> list[int]:
    """Largest size of each size class."""
    tops = [1]
    while tops[-1] < most:
        tops.append(max(tops[-1] + 1, tops[-1] * 3 // 2))
    return tops


TOPS = np.array(class_tops(1 << 40))


def differing(a: int, b: int, percent: int) -> int:
    """The most n-grams that linked sets of these sizes differ in."""
    return (100 - percent) * (a + b) // (100 + percent)


def keys_of(s: np.ndarray, percent: int = PERCENT) -> np.ndarray:
    n = s.size
    if not n:
        return np.zeros(0, U)
    own = int(np.searchsorted(TOPS, n))
    out = []
    for k in (own, own + 1):
        if k > own and n * 100 // percent <= TOPS[own]:
            break  # no partner in the next class
        top = int(TOPS[k])
        most = differing(top, top, percent)
        parts = most + 1 + (most // 12 + 1 if most else 0)
        with np.errstate(over="ignore"):
            salted = mixed(s + U(k + 1) * U(0xD1342543DE82EF95))
            part = ((salted >> U(32)) * U(parts) >> U(32)).astype(np.int64)
            count = np.bincount(part, minlength=parts)
            sums = np.arange(U(k) * U(1 << 40), U(k) * U(1 << 40) + U(parts), dtype=U)
            np.add.at(sums, part, salted)
            key = mixed(sums)
        light = count < (2 if most else 1)
        partner = min(top, n * 100 // percent)
        if light.sum() <= parts - 1 - differing(n, partner, percent):
            key = key[~light]
        out.append(key)
    return np.concatenate(out)


def _buffers(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[list, np.ndarray, np.ndarray]]:
    """Rows in buffers of bounded bytes: uids, data, offsets."""
    for batch in batches:
        data, offsets = utf8(batch.column("text"))
        uids = batch.column("uid").to_pylist()
        for a, b in groups_of(offsets, BUFFER_BYTES):
            yield uids[a:b], data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a]


def _packed_keys(n: int, percent: int, bits: int):
    """Per buffer and bucket: keys (once each) with the smallest uid that has them; and edges between equal keys. Rows of
    bucket -2 hold sizes and names of the sets, so that texts are cut into n-grams once for both."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for uids, data, offsets in _buffers(batches):
            keys, owner, seen, classes = [], [], {}, []
            sets = (x for a, b in groups_of(offsets, 1 << 20) for x in ngram_sets(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], n))
            for i, s in enumerate(sets):
                name = name_of(s)
                classes.append((s.size, *name))
                if s.size and seen.setdefault(name, i) == i:  # equal sets are one class anyway
                    keys.append(keys_of(s, percent))
                    owner.append(np.full(keys[-1].size, i))
            yield pa.RecordBatch.from_arrays([pa.array([-2], pa.int32()), pa.array([np.array(classes, np.int64).tobytes()], pa.binary()), pa.array([np.array(uids, np.int64).tobytes()], pa.binary())],
                                             names=["bucket", "keys", "uids"])
            yield from _packed(keys, owner, uids, bits)
    return run


def _packed(keys: list[np.ndarray], owner: list[np.ndarray], uids: list[int], bits: int) -> Iterator[pa.RecordBatch]:
    """Rows (bucket, keys, uids): each key once with its first uid; rows of bucket -1 hold pairs with equal keys."""
    if not keys:
        return
    key, own = np.concatenate(keys), np.concatenate(owner)
    order = np.lexsort((own, key))
    key, own = key[order], own[order]
    first = np.ones(key.size, bool)
    first[1:] = key[1:] != key[:-1]
    head = own[first][np.cumsum(first) - 1]
    root = roots_of_pairs(own[~first], head[~first], len(uids))
    ids = np.array(uids, np.int64)
    linked = np.flatnonzero(root != np.arange(len(uids)))
    key, own = key[first], ids[own[first]]
    bucket = (key >> U(64 - bits)).astype(np.int64)
    full, at = np.unique(bucket, return_index=True)
    at = np.append(at, bucket.size)
    yield pa.RecordBatch.from_arrays([
        pa.array([*full.tolist(), *[-1] * bool(linked.size)], pa.int32()),
        pa.array([*[key[a:b].tobytes() for a, b in zip(at[:-1], at[1:])], *[ids[linked].tobytes()] * bool(linked.size)], pa.binary()),
        pa.array([*[own[a:b].tobytes() for a, b in zip(at[:-1], at[1:])], *[ids[root[linked]].tobytes()] * bool(linked.size)], pa.binary()),
    ], names=["bucket", "keys", "uids"])


#: What `_meet` gives: edges (a, b), or of a row a its set's size and name.
MET = "a long, b long, n long, name_a long, name_b long"


def _meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by bucket: equal keys of a bucket become edges; edges are thinned to a forest now and then. Sizes
    and names of sets pass through."""
    pairs_a, pairs_b, held = [], [], 0
    keys, uids, last = [], [], None
    names = ["a", "b", "n", "name_a", "name_b"]

    def edges() -> Iterator[pa.RecordBatch]:
        for b in forest_of(np.concatenate(pairs_a), np.concatenate(pairs_b)):
            yield pa.RecordBatch.from_arrays([*b.columns, *[pa.nulls(b.num_rows, pa.int64())] * 3], names=names)

    def close() -> None:
        nonlocal held
        if not keys:
            return
        key, uid = np.concatenate([np.frombuffer(x, U) for x in keys]), np.concatenate([np.frombuffer(x, np.int64) for x in uids])
        order = np.lexsort((uid, key))
        key, uid = key[order], uid[order]
        first = np.ones(key.size, bool)
        first[1:] = key[1:] != key[:-1]
        head = uid[first][np.cumsum(first) - 1]
        pairs_a.append(uid[~first])
        pairs_b.append(head[~first])
        held += int((~first).sum())
        keys.clear()
        uids.clear()

    for batch in batches:
        for bucket, k, u in zip(*(batch.column(c).to_pylist() for c in ("bucket", "keys", "uids"))):
            if bucket == -2:
                of, ids = np.frombuffer(k, np.int64).reshape(-1, 3), np.frombuffer(u, np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(ids), pa.nulls(ids.size, pa.int64()), *map(pa.array, of.T.copy())], names=names)
                continue
            if bucket < 0:
                pairs_a.append(np.frombuffer(k, np.int64))
                pairs_b.append(np.frombuffer(u, np.int64))
                held += len(k) // 8
                continue
            if bucket != last:
                close()
                last = bucket
            keys.append(k)
            uids.append(u)
            if held > 1 << 21:
                yield from edges()
                pairs_a, pairs_b, held = [], [], 0
    close()
    if pairs_a:
        yield from edges()


# --- products ----------------------------------------------------------------------------------------------------

class Block:
    """Incidence rows of some sets; columns that only one set has carry no overlap and are left out."""

    def __init__(self, sets: list[np.ndarray], percent: int):
        self.percent, m = percent, len(sets)
        self.sizes = np.array([s.size for s in sets], np.int64)
        column, inverse, count = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
        rank = np.empty(column.size, np.int64)
        rank[np.argsort(count, kind="stable")] = np.arange(column.size)  # rare columns first
        row = np.repeat(np.arange(m), self.sizes)
        shared = count[inverse] > 1
        row, col = row[shared], rank[inverse[shared]]
        order = np.lexsort((col, row))
        self.col = col[order]
        self.at = np.searchsorted(row[order], np.arange(m + 1))
        self.mask = np.zeros(column.size, np.int32)
        self.central = np.bincount(row, count[inverse[shared]], m) / np.maximum(1, self.sizes)
        mids = (self.at[:-1] + self.at[1:]) // 2
        self.parts = [(self.at[:-1], mids), (mids, self.at[1:])]

    def _count(self, rows: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        n = hi - lo
        if not n.sum():
            return np.zeros(rows.size, np.int64)
        index = np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(n.sum())
        sums = np.concatenate([[0], np.cumsum(self.mask[self.col[index]])])
        ends = np.cumsum(n)
        return sums[ends] - sums[ends - n]

    def overlap(self, p: int, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Linked rows with p, and for each row an upper bound of its Jaccard with p (exact where it matters)."""
        q, n_p = self.percent, self.sizes[p]
        need = -(-q * (self.sizes[rows] + n_p) // (100 + q))  # the least overlap that links
        upper = np.minimum(self.sizes[rows], n_p).astype(np.float64)
        self.mask[self.col[self.at[p] : self.at[p + 1]]] = 1
        done, open_ = np.zeros(rows.size, np.int64), np.flatnonzero(np.minimum(self.sizes[rows], n_p) >= need)
        for k, (lo, hi) in enumerate(self.parts):
            r = rows[open_]
            done[open_] += self._count(r, lo[r], hi[r])
            rest = (self.at[r + 1] - self.at[r] - (hi[r] - self.at[r])) if k == 0 else 0
            upper[open_] = np.minimum(upper[open_], done[open_] + rest)
            open_ = open_[upper[open_] >= need[open_]]
        self.mask[self.col[self.at[p] : self.at[p + 1]]] = 0
        linked = np.zeros(rows.size, bool)
        linked[open_] = done[open_] >= need[open_]
        return linked, upper / np.maximum(1, self.sizes[rows] + n_p - upper)

    def components(self) -> tuple[np.ndarray, np.ndarray]:
        """Root of each row, and the pivot that each row is linked with or is itself."""
        m = self.sizes.size
        forest, pivot = Forest(m), np.full(m, -1)
        every, bounds, pivots = np.arange(m), {}, []
        for p in np.argsort(-self.central, kind="stable").tolist():
            if pivot[p] >= 0:
                continue
            linked, bounds[p] = self.overlap(p, every)
            linked[p] = True
            for i in np.flatnonzero(linked):
                forest.join(p, int(i))
            pivot[linked & (pivot < 0)] = p
            pivot[p] = p
            pivots.append(p)
        stars = {p: np.flatnonzero((pivot == p) & (every != p)) for p in pivots}
        wide = [p for p in pivots if stars[p].size]
        far = 1 - 3 * (1 - self.percent / 100) - 1e-9  # pivots further apart have no linked members
        for k, p in enumerate(wide):
            for q in wide[k + 1 :]:
                if forest.root(p) != forest.root(q) and bounds[p][q] >= far:
                    for x in stars[p].tolist():
                        linked, _ = self.overlap(x, stars[q])
                        if linked.any():
                            forest.join(x, int(stars[q][linked][0]))
                            break
        return forest.roots(), pivot


def _per_block(solve, columns: list[str], names: list[str]):
    """Rows come sorted by the columns; solve gets the rows of one block at a time, made into sets."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, last, out = [], None, []

        def flush(out: list) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*out)], names=names)

        for batch in batches:
            for r in batch.select([*columns, "uid", "grams"] + (["side", "label"] if "side" in batch.schema.names else [])).to_pylist():
                now = tuple(r[c] for c in columns)
                if now != last and rows:
                    out += solve(rows)
                    rows = []
                    if len(out) > 5000:
                        yield flush(out)
                        out = []
                last = now
                rows.append(r)
        if rows:
            out += solve(rows)
        if out:
            yield flush(out)
    return run


def _solve(percent: int):
    def solve(rows: list[dict]) -> list[tuple]:
        ids = [r["uid"] for r in rows]
        if len(ids) == 1:
            return [(rows[0]["block"], ids[0], ids[0], 1)]
        root, pivot = Block([np.frombuffer(r["grams"], U) for r in rows], percent).components()
        return [(rows[0]["block"], ids[i], ids[root[i]], int(pivot[i] == i)) for i in range(len(ids))]
    return solve


def _solve_tile(percent: int):
    """Sets of side 0 (outside the largest component) with those of side 1, where their components differ."""
    def solve(rows: list[dict]) -> list[tuple]:
        block = Block([np.frombuffer(r["grams"], U) for r in rows], percent)
        side, label = np.array([r["side"] for r in rows]), np.array([r["label"] for r in rows])
        out = []
        for x in np.flatnonzero(side == 0).tolist():
            others = np.flatnonzero((side == 1) & (label != label[x]))
            if others.size:
                linked, _ = block.overlap(x, others)
                # one link into each other component joins as much as all of them
                found = dict(zip(label[others[linked]].tolist(), others[linked].tolist()))
                out += [(rows[x]["uid"], rows[y]["uid"]) for y in found.values()]
        return out
    return solve


def _grams(n: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = utf8(batch.column("text"))
            for a, b in groups_of(offsets, 1 << 20):
                sets = ngram_sets(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], n)
                yield pa.RecordBatch.from_arrays([batch.column("block")[a:b], batch.column("uid")[a:b], pa.array([s.tobytes() for s in sets], pa.binary())], names=["block", "uid", "grams"])
    return run


def _parts(rows: Column, grams: Column) -> Column:
    """Into how many parts a block of so many sets and n-grams is cut; one if a task can take it whole."""
    return F.greatest(F.ceil(rows / MOST_SETS), F.ceil(grams / MOST_GRAMS)).cast("int")


def _parts_by(sets: DataFrame, *by: str) -> DataFrame:
    return sets.groupBy(*by).agg(F.count(F.lit(1)).alias("m"), F.sum(F.length("grams") / 8).alias("held")).withColumn("parts", _parts(F.col("m"), F.col("held")))


def _oversized(sets: DataFrame, percent: int) -> DataFrame:
    """Edges (a, b) that give the components of blocks that no task can take whole; sets: block, uid, grams."""
    solved = "block long, uid long, root long, pivot long"
    active, links, count = sets, None, None
    while True:
        dealt = active.join(_parts_by(active, "block"), "block").withColumn("sub", F.pmod(F.xxhash64("uid", F.col("m")), F.col("parts")))
        local = cut(dealt.select("block", "sub", "uid", "grams").repartition("block", "sub").sortWithinPartitions("block", "sub", "uid").mapInArrow(
            trimmed(_per_block(_solve(percent), ["block", "sub"], ["block", "uid", "root", "pivot"])), solved))
        # a row's link to its root stands for its component, so it suffices for the pivots of each part to meet
        links = local.select("uid", "root") if links is None else links.unionByName(local.select("uid", "root"))
        heads = local.where("pivot = 1").select("block", "uid")
        now = heads.count()
        active = sets.join(heads, ["block", "uid"], "left_semi")
        most = _parts_by(active, "block").agg(F.max("parts")).first()[0] or 0
        if count is not None and (most <= 1 or now * 2 > count):
            break
        count = now
    if most <= 1:
        last = active.repartition(F.xxhash64("block")).sortWithinPartitions("block", "uid").mapInArrow(
            trimmed(_per_block(_solve(percent), ["block"], ["block", "uid", "root", "pivot"])), solved)
        links = links.unionByName(last.select("uid", "root"))
    links = cut(links.select(F.col("uid").alias("a"), F.col("root").alias("b")))
    label = connected(links)
    labelled = sets.join(label.withColumnRenamed("node", "uid"), "uid", "left").withColumn("label", F.coalesce("root", "uid"))
    sizes = _parts_by(labelled, "block", "label")
    largest = sizes.groupBy("block").agg(F.max(F.struct("m", "label", "held")).alias("top"), F.sum("m").alias("all"), F.sum("held").alias("all_held"))
    odd = labelled.join(largest, "block").withColumn("out", F.col("label") != F.col("top.label"))
    odd = odd.withColumn("n_out", F.col("all") - F.col("top.m")).where("n_out > 0")
    outs, alls = _parts(F.col("n_out"), F.col("all_held") - F.col("top.held")), _parts(F.col("all"), F.col("all_held"))
    odd = cut(odd.select("block", "uid", "grams", "label", "out", outs.alias("outs"), alls.alias("alls")))
    size = F.length("grams")
    once, copied = odd.agg(F.sum(size), F.sum(size * (F.col("outs") + F.when(F.col("out"), F.col("alls")).otherwise(0)))).first()
    if not once:
        return links
    # a set goes to many tiles: no round writes more than some times what the sets hold, and its files go before the next
    own, rounds = F.xxhash64("uid"), -(-copied // max(TILE_COPIES * once, TILE_BYTES))
    for r in range(rounds):
        mine = F.pmod(F.xxhash64("block", "i", "j"), F.lit(rounds)) == r
        rows = odd.where("out").select("block", "uid", "grams", "label", F.lit(0).alias("side"), F.pmod(own, "outs").cast("int").alias("i"), F.explode(F.expr("sequence(0, alls - 1)")).alias("j")).where(mine)
        columns = odd.select("block", "uid", "grams", "label", F.lit(1).alias("side"), F.explode(F.expr("sequence(0, outs - 1)")).alias("i"), F.pmod(own, "alls").cast("int").alias("j")).where(mine)
        tiles = rows.unionByName(columns.select(*rows.columns)).repartition("block", "i", "j").sortWithinPartitions("block", "i", "j")
        links = links.unionByName(cut(tiles.mapInArrow(trimmed(_per_block(_solve_tile(percent), ["block", "i", "j"], ["a", "b"])), "a long, b long")))
        del rows, columns, tiles
        freed(sets.sparkSession)
    return links


def jaccard_components(docs: DataFrame, n: int = N, percent: int = PERCENT) -> DataFrame:
    """doc_id, n_shingles, component_id and kept-row marker `first` (one row of each component) for each row."""
    rows = rows_of(docs)
    texts = rows.select("uid", "text")
    held = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    tasks = max(1, held // GRAM_BYTES * 16 // 3 // MEETING_BYTES)  # about a third as many keys as n-grams, 16 bytes each
    # keys are issued for every row's set; a key row names the row, so links between rows of a class are harmless
    packed = texts.mapInArrow(trimmed(_packed_keys(n, percent, max(BUCKET_BITS, tasks.bit_length() + 3))), "bucket int, keys binary, uids binary")
    met = cut(_met(packed, tasks))
    del packed
    freed(docs.sparkSession)  # the keys' files are as large as the input
    edges, classes = met.where("n is null").select("a", "b").distinct(), met.where("n is not null").select(F.col("a").alias("uid"), "n", "name_a", "name_b")
    members = cut(rows.select("uid", "doc_id").join(classes, "uid"))
    # aggregates are written before they are joined back, so that a crowded key's rows can be split over tasks
    first = cut(members.where("n > 0").groupBy("name_a", "name_b").agg(F.min("uid").alias("rep")))
    # from rows to class representatives
    to_rep = members.where("n > 0").join(first, ["name_a", "name_b"]).select("uid", "rep")
    to_rep = cut(to_rep)
    edges = edges.join(to_rep.select(F.col("uid").alias("a"), F.col("rep").alias("ra")), "a").join(
        to_rep.select(F.col("uid").alias("b"), F.col("rep").alias("rb")), "b").select(F.col("ra").alias("a"), F.col("rb").alias("b"))
    blocks = cut(connected(edges).select(F.col("node").alias("uid"), F.col("root").alias("block")))
    del met, edges, classes
    freed(docs.sparkSession)
    held = blocks.join(members.select("uid", F.col("n").alias("grams")), "uid").groupBy("block").agg(_parts(F.count(F.lit(1)), F.sum("grams")).alias("parts"))
    wanted = cut(blocks.join(cut(held), "block"))
    n_wanted, n_large = wanted.agg(F.count(F.lit(1)), F.count_if(F.col("parts") > 1)).first()
    few = n_wanted * 32 <= BROADCAST_BYTES
    component = cut(_solved(_with_sets(texts, wanted.where("parts = 1").select("block", "uid"), n, few), percent))
    freed(docs.sparkSession)
    if n_large:  # smaller blocks by rare n-grams first; what is still large is cut and tiled
        sets = cut(_with_sets(texts, wanted.where("parts > 1").select("block", "uid"), n, few))
        finer = cut(connected(_by_rare_grams(sets, percent)).select(F.col("node").alias("uid"), F.col("root").alias("finer")))
        sets = cut(sets.drop("block").join(finer, "uid").withColumnRenamed("finer", "block").select("block", "uid", "grams"))
        sets = sets.join(cut(_parts_by(sets, "block").select("block", "parts")), "block")
        component = component.unionByName(cut(_solved(sets.where("parts = 1").drop("parts"), percent)))
        large = cut(sets.where("parts > 1").drop("parts"))
        del sets, finer
        freed(docs.sparkSession)
        if not large.isEmpty():
            found = connected(_oversized(large, percent))
            component = component.unionByName(found.select(F.col("node").alias("uid"), "root"))
    rooted = to_rep.join(component.withColumnRenamed("uid", "rep"), "rep", "left").select("uid", F.coalesce("root", "rep").alias("root"))
    rooted = cut(members.select("uid", "doc_id", "n").join(rooted, "uid", "left").select("uid", "doc_id", "n", F.coalesce("root", "uid").alias("root")))
    heads = cut(rooted.groupBy("root").agg(F.min("doc_id").alias("component_id"), F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "uid"))["uid"].alias("head")))
    return rooted.join(heads, "root").select("doc_id", F.col("n").alias("n_shingles"), "component_id", (F.col("uid") == F.col("head")).alias("first"), "uid")


def _solved(sets: DataFrame, percent: int) -> DataFrame:
    """(uid, root) for blocks that fit into one task.

    By a hash of the block: after a join by block Spark would drop a shuffle by the block itself as done already, and at
    run time make the join one without a shuffle, so that a block's sets are solved apart and lose their links."""
    return sets.repartition(F.xxhash64("block")).sortWithinPartitions("block", "uid").mapInArrow(
        trimmed(_per_block(_solve(percent), ["block"], ["block", "uid", "root", "pivot"])), "block long, uid long, root long, pivot long").select("uid", "root")


#: Of the table of slots: at least, and at most (16 MB, a byte a slot); between, a slot has 16 n-grams on average.
SLOT_BITS, MOST_SLOT_BITS = 20, 24


def _slot_bits(grams: int) -> int:
    return min(MOST_SLOT_BITS, max(SLOT_BITS, (grams >> 4).bit_length()))


def _slot_counts(bits: int):
    """How many n-grams of the task's sets fall into each of a fixed number of slots, in 16 pieces, filled slots only."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        slots, counts, fresh, held = np.zeros(0, np.int32), np.zeros(0, np.int64), [], 0

        def merged() -> tuple[np.ndarray, np.ndarray]:
            every, at = np.unique(np.concatenate([slots, *fresh]), return_inverse=True)
            return every, np.bincount(at, np.concatenate([counts, np.ones(held, np.int64)]), every.size).astype(np.int64)

        for batch in batches:
            for g in batch.column("grams"):
                fresh.append((np.frombuffer(g.as_py(), U) >> U(64 - bits)).astype(np.int32))
                held += fresh[-1].size
                if held > 1 << 21:
                    slots, counts = merged()
                    fresh, held = [], 0
        slots, counts = merged()
        at = np.searchsorted(slots, np.arange(17) << (bits - 4))
        yield pa.RecordBatch.from_arrays([pa.array(range(16), pa.int32()), pa.array([slots[a:b].tobytes() for a, b in zip(at[:-1], at[1:])], pa.binary()),
                                          pa.array([counts[a:b].tobytes() for a, b in zip(at[:-1], at[1:])], pa.binary())], names=["piece", "slots", "counts"])
    return run


def _levels(bits: int):
    """The logarithm of each slot's count, a byte each, by piece."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for piece, slots, counts in zip(*(batch.column(c).to_pylist() for c in ("piece", "slots", "counts"))):
                here = sums.setdefault(piece, np.zeros(1 << (bits - 4), np.int64))
                here[np.frombuffer(slots, np.int32) - (piece << (bits - 4))] += np.frombuffer(counts, np.int64)
        if sums:
            yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array([np.log2(c + 1).astype(np.uint8).tobytes() for c in sums.values()], pa.binary())], names=["piece", "levels"])
    return run


def _by_rare_grams(sets: DataFrame, percent: int) -> DataFrame:
    """Edges between sets of blocks that share an n-gram among their rarest.

    Linked sets of n and more share one of the first n - ceil(t n) + 1 n-grams of each in any fixed order. The order is
    by how full an n-gram's slot is (the table grows with the sets), so what thousands of sets have in common comes last."""
    grams = int(sets.agg(F.sum(F.length("grams") / 8)).first()[0] or 0)
    slot_bits = _slot_bits(grams)
    pieces = sets.mapInArrow(trimmed(_slot_counts(slot_bits)), "piece int, slots binary, counts binary").repartition(16, "piece").mapInArrow(trimmed(_levels(slot_bits)), "piece int, levels binary").collect()
    level = sets.sparkSession.sparkContext.broadcast(np.concatenate([np.frombuffer(r["levels"], np.uint8) for r in sorted(pieces, key=lambda r: r["piece"])]))
    tasks = max(1, grams * 16 // 5 // MEETING_BYTES)
    bits = max(BUCKET_BITS, tasks.bit_length() + 3)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys, owner = [], []
            for i, (block, g) in enumerate(zip(batch.column("block").to_pylist(), batch.column("grams"))):
                g = np.frombuffer(g.as_py(), U)
                order = np.lexsort((g, level.value[(g >> U(64 - slot_bits)).astype(np.int64)]))
                head = g[order[: g.size - -(-percent * g.size // 100) + 1]]
                keys.append(mixed(head ^ mixed(np.array([block], np.int64).view(U))))
                owner.append(np.full(head.size, i))
            yield from _packed(keys, owner, batch.column("uid").to_pylist(), bits)

    packed = sets.mapInArrow(trimmed(run), "bucket int, keys binary, uids binary")
    return _met(packed, tasks).select("a", "b").distinct()


def _met(packed: DataFrame, tasks: int) -> DataFrame:
    spread = F.when(F.col("bucket") < 0, F.xxhash64("uids")).otherwise(F.col("bucket").cast("long"))
    return packed.repartition(tasks, spread).sortWithinPartitions("bucket").mapInArrow(trimmed(_meet), MET)


def _with_sets(texts: DataFrame, wanted: DataFrame, n: int, few: bool) -> DataFrame:
    """block, uid and n-grams of the wanted rows; of texts only those are shuffled, or none if wanted has few rows."""
    joined = texts.join(F.broadcast(wanted), "uid") if few else only(texts, wanted, "uid").join(wanted, "uid")
    return joined.select("block", "uid", "text").mapInArrow(trimmed(_grams(n)), "block long, uid long, grams binary")


def jaccard_join(docs: DataFrame, n: int = N, percent: int = PERCENT) -> DataFrame:
    return jaccard_components(docs, n, percent).select("doc_id", "n_shingles", "component_id")
