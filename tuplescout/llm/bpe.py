"""Byte-level BPE encoding and decoding with a pair occurrence index.

The words that a partition has not met yet form one linked sequence of symbols. An index maps each symbol pair that has
a merge to all its positions there: one sorted array of (rank, position), so that a pair's positions lie together. In
each round the pairs' positions are taken where the pair's rank is the lowest of its word, and joined from left to right;
the index loses them and gains the pairs to the left and right of each join. Merges never cross words, so this equals the
greedy rule word by word, though many ranks are applied at once. Once the index has many positions for each word that is
left (words of hundreds of bytes), its lists are applied one by one, in ascending order from a heap, to the same sequence.
Known words keep their ids in a table of bounded bytes. Texts are taken in pieces, long ones too, so a worker's memory depends
neither on the texts' lengths nor on how many words they have (a single word is always merged whole).

Null texts count as empty; any text, special strings included, decodes to itself; an empty table gives an empty result.
The vocabulary file is a parameter: its content is read where the job starts and goes along with the function.
"""

from __future__ import annotations

import codecs
import gc
import hashlib
import heapq
import json
import re
from bisect import bisect_right
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from itertools import accumulate, islice

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from tuplescout.llm.arrays import trimmed
from tuplescout.llm.common import whole_text

#: Fixed value: how the vocabulary's format splits texts into words.
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: A word table starts anew once it holds about so many bytes.
KNOWN_BYTES = 24 << 20
#: What a word takes in the table besides its characters and ids: the objects and their place.
WORD_BYTES = 130
#: New words are merged together up to so many bytes; a byte takes about 150 in the index.
LEARN_BYTES = 1 << 17
#: Words are looked up in pieces of a text, or groups of texts, of about so many characters.
GROUP_CHARS = 1 << 19
#: Ids are written and decoded in groups of so many.
GROUP_IDS = 1 << 15


#: An entry of the index is rank << 32 | place.
PLACE, NO_RANK = (1 << 32) - 1, 1 << 30
#: With more entries than this for each word that is left, the index is applied rank by rank.
MOST_ENTRIES = 32


def entries(rank: np.ndarray, places: np.ndarray) -> np.ndarray:
    """Entries of an index for these places, ascending."""
    return np.sort(rank[places].astype(np.int64) << 32 | places)


def printable_bytes() -> dict[int, str]:
    """The format writes each byte as a visible character: itself if it is one, else the next from 256 on."""
    seen = [*range(33, 127), *range(161, 173), *range(174, 256)]
    out = {b: chr(b) for b in seen}
    for k, b in enumerate(b for b in range(256) if b not in out):
        out[b] = chr(256 + k)
    return out


def basic_split() -> re.Pattern:
    """SPLIT for texts of code points below 65,536, for which `re` is faster; it has no such classes, so they are spelled out."""
    points = "".join(map(chr, [*range(0xD800), *range(0xE000, 0x10000)]))
    letter, number, space = ("".join(rf"\u{ord(r[0]):04x}-\u{ord(r[-1]):04x}" for r in regex.findall(f"{c}+", points)) for c in (r"\p{L}", r"\p{N}", r"\s"))
    return re.compile(rf"'s|'t|'re|'ve|'m|'ll|'d| ?[{letter}]+| ?[{number}]+| ?[^{space}{letter}{number}]+|[{space}]+(?![^{space}])|[{space}]+")


@dataclass
class Vocabulary:
    """ids of single bytes, the merge of each rank as (left, right, made), bytes of each id, and special strings.

    A pair of ids is one number: left << 16 | right."""

    single: np.ndarray
    merges: list[tuple[int, int, int]]
    spelled: dict[int, bytes]
    special: dict[str, int] = field(default_factory=dict)

    def __post_init__(self):
        self.rank_of = {a << 16 | b: r for r, (a, b, _) in enumerate(self.merges)}
        self.pairs = np.array(sorted(self.rank_of), np.int64)
        self.ranks = np.array([self.rank_of[p] for p in self.pairs.tolist()], np.int64)
        self.made = np.array([m for _, _, m in self.merges], np.int64)
        one = self.single
        self.rank_of_bytes = self.rank(np.repeat(one, 256) << 16 | np.tile(one, 256)).astype(np.int32)
        self.bytes_of = [self.spelled.get(i, b"") for i in range(max(self.spelled, default=0) + 1)]
        # each id in decimal and a comma, filled up to 8 bytes with zero bytes
        self.written = np.array([f"{i}," for i in range(len(self.bytes_of))], "S8").view(np.uint64)

    @classmethod
    def load(cls, path: str) -> Vocabulary:
        with open(path, encoding="utf-8") as f:
            file = json.load(f)
        ids, as_char = file["model"]["vocab"], printable_bytes()
        if max(ids.values()) >= 1 << 16:
            raise ValueError("ids must fit into 16 bits")
        as_byte = {c: b for b, c in as_char.items()}
        pairs = [m.split(" ") if isinstance(m, str) else m for m in file["model"]["merges"]]
        special = {t["content"]: t["id"] for t in file.get("added_tokens", [])}
        spelled = {i: bytes(as_byte[c] for c in t) for t, i in ids.items() if t not in special}
        spelled |= {i: t.encode() for t, i in special.items()}
        return cls(np.array([ids[as_char[b]] for b in range(256)], np.int64), [(ids[a], ids[b], ids[a + b]) for a, b in pairs], spelled, special)

    def rank(self, code: np.ndarray) -> np.ndarray:
        """The rank of each pair, NO_RANK where it has no merge."""
        if not self.pairs.size:
            return np.full(code.size, NO_RANK)
        at = np.minimum(np.searchsorted(self.pairs, code), self.pairs.size - 1)
        return np.where(self.pairs[at] == code, self.ranks[at], NO_RANK)

    def encode_words(self, words: list[bytes]) -> list[list[int]]:
        """Ids of each word."""
        edges = np.concatenate([[0], np.cumsum([len(w) for w in words], dtype=np.int64)])
        ids, edges = self.merged(np.frombuffer(b"".join(words), np.uint8), edges)
        return [ids[x:y].tolist() for x, y in zip(edges, edges[1:])]

    def merged(self, text: np.ndarray, edges: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all words, merged together over one pair occurrence index, and where each word's ids begin and the last end.

        text has the words' bytes one after the other, edges where each begins and the last ends."""
        lens, n = np.diff(edges), text.size
        if not n:
            return np.zeros(0, np.uint16), edges
        symbol, word = self.single[text].astype(np.int32), np.repeat(np.arange(lens.size, dtype=np.int32), lens)
        first, last = edges[:-1][lens > 0], edges[1:][lens > 0] - 1
        after, before = np.arange(1, n + 1, dtype=np.int32), np.arange(-1, n - 1, dtype=np.int32)
        after[last], before[first] = -1, -1  # no neighbour beyond a word
        rank = np.full(n, NO_RANK, np.int32)  # of the pair that begins at each place
        rank[:-1] = self.rank_of_bytes[text[:-1].astype(np.uint16) << 8 | text[1:]]
        rank[last] = NO_RANK
        index = entries(rank, np.flatnonzero(rank < NO_RANK))
        lowest = np.empty(lens.size, np.int64)
        while index.size:
            ranks, places = index >> 32, index & PLACE
            own = word[places]
            lowest[own[::-1]] = ranks[::-1]  # ascending ranks: a word's first entry is written last
            now = lowest[own] == ranks
            i = places[now]
            if i.size * MOST_ENTRIES < index.size:
                del word, rank, lowest, ranks, places, own, now, i  # a long word needs the memory
                self._one_by_one(index, symbol, after, before)
                break
            # where one symbol is repeated, its pairs overlap: every other one of such a run is joined
            begins = np.ones(i.size, bool)
            begins[1:] = after[i[:-1]] != i[1:]
            nth = np.arange(i.size)
            taken = (nth - np.maximum.accumulate(np.where(begins, nth, 0))) % 2 == 0
            i = i[taken]
            j = after[i]
            k = after[j]
            symbol[i], symbol[j], rank[j], rank[i] = self.made[ranks[now][taken]], -1, NO_RANK, -1
            after[i] = k
            before[k[k >= 0]] = i[k >= 0]
            h = before[i]
            h = h[h >= 0]
            changed = np.concatenate([i, h[rank[h] >= 0]])  # -1: a join of this round itself
            beyond = after[changed]
            rank[changed] = np.where(beyond >= 0, self.rank(symbol[changed].astype(np.int64) << 16 | symbol[beyond]), NO_RANK)
            rest = index[~now]
            rest = rest[rank[rest & PLACE] == rest >> 32]  # else a join has changed this place
            index = np.concatenate([rest, entries(rank, changed[rank[changed] < NO_RANK])])
            index.sort(kind="stable")  # two ascending runs
        kept = symbol >= 0
        upto = np.concatenate([[0], np.cumsum(kept)])
        return symbol[kept].astype(np.uint16), upto[edges]

    def _one_by_one(self, index: np.ndarray, symbols: np.ndarray, afters: np.ndarray, befores: np.ndarray) -> None:
        """Applies the rest of an index rank by rank; `symbols` are changed in place."""
        found, begin = np.unique(index >> 32, return_index=True)
        places, edges = (index & PLACE).tolist(), [*begin.tolist(), index.size]
        where = {r: places[x:y] for r, x, y in zip(found.tolist(), edges, edges[1:])}
        symbol, after, before = symbols.tolist(), afters.tolist(), befores.tolist()
        active = sorted(where)  # a sorted list is a heap
        rank_of = self.rank_of.get
        while active:
            rank = heapq.heappop(active)
            a, b, made = self.merges[rank]
            places = where.pop(rank)
            places.sort()
            for i in places:
                j = after[i]
                if j < 0 or symbol[i] != a or symbol[j] != b:
                    continue  # a merge has changed this place
                symbol[i], symbol[j] = made, -1
                k = after[i] = after[j]
                if k >= 0:
                    before[k] = i
                    if (r := rank_of(made << 16 | symbol[k])) is not None:
                        if r in where:
                            where[r].append(i)
                        else:
                            where[r] = [i]
                            heapq.heappush(active, r)
                if (h := before[i]) >= 0 and (r := rank_of(symbol[h] << 16 | made)) is not None:
                    if r in where:
                        where[r].append(h)
                    else:
                        where[r] = [h]
                        heapq.heappush(active, r)
        symbols[:] = symbol

    def decode(self, ids: list[int]) -> str:
        return b"".join(map(self.spelled.__getitem__, ids)).decode("utf-8", "replace")


class Encoder:
    """Encodes texts; keeps a table of words of bounded bytes."""

    def __init__(self, vocabulary: Vocabulary):
        self.v, self.split, self.basic, self.beyond = vocabulary, regex.compile(SPLIT), basic_split(), re.compile("[^\0-\uffff]").search
        self.known: dict[str, bytes] = {}  # ids of 16 bits each
        self.held = 0
        self.parts = regex.compile("(" + "|".join(map(regex.escape, sorted(vocabulary.special, key=len, reverse=True))) + ")") if vocabulary.special else None

    def pieces(self, text: str) -> Iterator[list[str]]:
        """The words of a text in order; of a long one at most GROUP_CHARS // 4 at once."""
        special = self.parts and any(s in text for s in self.v.special)
        for k, part in enumerate(self.parts.split(text) if special else [text]):
            if k % 2:
                yield [part]
            elif len(part) <= GROUP_CHARS:
                yield self._splits(part).findall(part)
            else:
                words = (m.group() for m in self._splits(part).finditer(part))
                while piece := list(islice(words, GROUP_CHARS // 4)):
                    yield piece

    def _splits(self, part: str) -> re.Pattern | regex.Pattern:
        return self.split if self.beyond(part) else self.basic

    def learn(self, words: list[str]) -> None:
        """Adds words to the table, so many at once that the index of their pairs stays small."""
        if self.held > KNOWN_BYTES:
            self.known, self.held = {}, 0
        for w in self.v.special.keys() & words:
            self.known[w] = np.array([self.v.special[w]], np.uint16).tobytes()
        words = [w for w in words if w not in self.v.special]
        upto, a = [0, *accumulate(map(len, words))], 0
        while a < len(words):
            b = max(bisect_right(upto, upto[a] + LEARN_BYTES) - 1, a + 1)
            self._merge(words[a:b])
            a = b

    def _merge(self, words: list[str]) -> None:
        text = np.frombuffer("".join(words).encode(), np.uint8)
        begins = np.append(np.flatnonzero(text & 0xC0 != 0x80), text.size)  # of characters
        ids, edges = self.v.merged(text, begins[np.cumsum([0, *map(len, words)])])
        packed, edges = ids.tobytes(), (2 * edges).tolist()
        self.known.update(zip(words, [packed[x:y] for x, y in zip(edges, edges[1:])]))
        self.held += WORD_BYTES * len(words) + text.size + len(packed)

    def encode(self, text: str) -> list[int]:
        out = []
        for words in self.pieces(text):
            self.learn(self.fresh([words]))
            out += np.frombuffer(b"".join(map(self.known.__getitem__, words)), np.uint16).tolist()
        return out

    def fresh(self, pieces: Iterable[list[str]]) -> list[str]:
        """Each word that the table doesn't hold, once; all of them where the table is about to start anew."""
        words = set().union(*pieces)
        return list(words if self.held > KNOWN_BYTES else words.difference(self.known))

    def digests(self, texts: Iterable[str]) -> Iterator[tuple[int, str, str]]:
        """For each text the number of ids and the digests of the ids and of what they decode to."""
        group, held = [], 0  # pieces whose words are learned together, each with the digest of its text
        for text in texts:
            digest = Digest(self.v)
            for words in self.pieces(text):
                group.append((digest, words))
                held += sum(map(len, words))
                if held > GROUP_CHARS:
                    yield from self._taken(group)
                    group, held = [], 0
            group.append((digest, None))
        yield from self._taken(group)

    def _taken(self, group: list[tuple[Digest, list[str] | None]]) -> Iterator[tuple[int, str, str]]:
        self.learn(self.fresh(words for _, words in group if words))
        known = self.known.__getitem__
        for digest, words in group:
            if words is None:
                yield digest.end()
            else:
                digest.add(b"".join(map(known, words)))


class Digest:
    """Number of ids of a text and the digests of the ids and of what they decode to, piece by piece."""

    def __init__(self, vocabulary: Vocabulary):
        self.v, self.n, self.ids, self.decoded = vocabulary, 0, hashlib.sha256(), hashlib.sha256()
        self.decode = codecs.getincrementaldecoder("utf-8")("replace").decode

    def add(self, packed: bytes) -> None:
        """Adds ids of 16 bits each, GROUP_IDS at once."""
        for a in range(0, len(packed), 2 * GROUP_IDS):
            ids = np.frombuffer(packed[a : a + 2 * GROUP_IDS], np.uint16)
            written = self.v.written[ids].tobytes().translate(None, b"\0")[:-1]
            self.ids.update(b"," + written if self.n else written)
            self.decoded.update(self.decode(b"".join(map(self.v.bytes_of.__getitem__, ids.tolist()))).encode())
            self.n += ids.size

    def end(self) -> tuple[int, str, str]:
        self.decoded.update(self.decode(b"", True).encode())
        return self.n, self.ids.hexdigest(), self.decoded.hexdigest()


_encoders: dict[str, Encoder] = {}
#: Rows that leave a worker at once.
ROWS = 4096


def encode_digests(docs: DataFrame, vocabulary_path: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 for each row, over whole texts."""
    shared = docs.sparkSession.sparkContext.broadcast(Vocabulary.load(vocabulary_path))  # a file of fixed size

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # one for all tasks of a Python worker
        if vocabulary_path not in _encoders:
            _encoders[vocabulary_path] = Encoder(shared.value)
        encoder = _encoders[vocabulary_path]

        gc.disable()  # words and ids make many small objects and no cycles
        try:
            for batch in batches:
                # one row at a time becomes a string of Python's
                found = encoder.digests(t.as_py() for t in batch.column("text"))
                for a in range(0, batch.num_rows, ROWS):
                    n, ids, decoded = zip(*islice(found, min(ROWS, batch.num_rows - a)))
                    yield pa.RecordBatch.from_arrays([batch.column("doc_id")[a : a + len(n)].cast(pa.int64()), pa.array(n, pa.int64()), pa.array(ids), pa.array(decoded)],
                                                     names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])
        finally:
            gc.enable()
            encoder.known, encoder.held = {}, 0  # a worker that waits needn't hold them

    return docs.select("doc_id", whole_text().alias("text")).mapInArrow(
        trimmed(run), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
