"""Byte-level BPE encoding with a hierarchical-bitmap rank queue, and decoding.

A piece of text becomes a doubly linked list of parts. Each adjacent pair that has a merge rank
puts its left position into the bucket of that rank. The set of non-empty buckets is a bitmap of
three levels (one bit a rank, one bit a word below): find-first-set from the top yields the next
rank in constant time. A merge only forms pairs of higher rank, so a bucket
is complete when its turn comes: its positions leave in text order, and an entry whose pair has
changed since is stale and skipped. The work for n bytes is O(n) bucket operations plus the
ordering within buckets, so a very long piece without white space costs no more a byte than a
short one.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator
from itertools import compress

import numpy as np
import regex
from pyspark.sql import DataFrame

from . import common

#: Bits of a bitmap word; three levels hold WORD ** 3 ranks.
WORD_BITS = 6
WORD = 1 << WORD_BITS


class RankQueue:
    """Positions by merge rank; the smallest rank leaves first, with all its positions."""

    def __init__(self) -> None:
        self.top = 0
        self.middle: dict[int, int] = {}
        self.low: dict[int, int] = {}
        self.buckets: dict[int, list[np.ndarray]] = {}

    def push(self, ranks: np.ndarray, positions: np.ndarray) -> None:
        """Positions into the buckets of their ranks; negative ranks stand for no merge."""
        kept = ranks >= 0
        ranks, positions = ranks[kept], positions[kept]
        order = np.argsort(ranks, kind="stable")
        ranks, positions = ranks[order], positions[order]
        starts = np.nonzero(np.concatenate(([True], ranks[1:] != ranks[:-1])))[0].tolist() if len(ranks) else []
        for a, b in zip(starts, [*starts[1:], len(ranks)]):
            rank = int(ranks[a])
            if (held := self.buckets.get(rank)) is not None:
                held.append(positions[a:b])
                continue
            self.buckets[rank] = [positions[a:b]]
            word = rank >> WORD_BITS
            group = word >> WORD_BITS
            self.low[word] = self.low.get(word, 0) | 1 << (rank & WORD - 1)
            self.middle[group] = self.middle.get(group, 0) | 1 << (word & WORD - 1)
            self.top |= 1 << group

    def pop(self) -> tuple[int, np.ndarray]:
        """The smallest rank, by find-first-set at each level, and its positions in text order.
        An emptied word clears its bit one level up."""
        group = (self.top & -self.top).bit_length() - 1
        bits = self.middle[group]
        word = group << WORD_BITS | (bits & -bits).bit_length() - 1
        held = self.low[word]
        rank = word << WORD_BITS | (held & -held).bit_length() - 1
        self.low[word] = held & held - 1
        if not self.low[word]:
            self.middle[group] = bits & bits - 1
            if not self.middle[group]:
                self.top &= self.top - 1
        chunks = self.buckets.pop(rank)
        positions = chunks[0] if len(chunks) == 1 else np.concatenate(chunks)
        if len(positions) > 1:
            positions = np.sort(positions)
            positions = positions[np.concatenate(([True], positions[1:] != positions[:-1]))]
        return rank, positions


class Encoder:
    """Encodes matches of the splitting pattern, many at a time, by one rank queue."""

    def __init__(self, ranks: dict[bytes, int]) -> None:
        self.ranks = ranks
        self.single = np.array([ranks[bytes([b])] for b in range(256)], np.int64)
        pairs = {}
        for token, rank in ranks.items():
            for cut in range(1, len(token)):
                if (left := ranks.get(token[:cut])) is not None and (right := ranks.get(token[cut:])) is not None:
                    pairs[left << 20 | right] = rank
        keys = np.array(sorted(pairs), np.int64)
        self.keys = np.append(keys, np.iinfo(np.int64).max)
        self.merged = np.append(np.array([pairs[k] for k in keys.tolist()], np.int64), -1)

    def rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Merge ranks of pairs of ids; -1 where the pair does not merge."""
        key = left << 20 | right
        at = np.searchsorted(self.keys, key)
        return np.where(self.keys[at] == key, self.merged[at], -1)

    def encode(self, pieces: list[bytes]) -> list[list[int]]:
        """The ids of each piece."""
        offsets = np.concatenate(([0], np.cumsum([len(p) for p in pieces], dtype=np.int64)))
        ids, starts = self.encode_joined(b"".join(pieces), offsets)
        bounds = np.searchsorted(starts, offsets).tolist()
        return [ids[a:b].tolist() for a, b in zip(bounds, bounds[1:])]

    def encode_joined(self, joined: bytes, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids and their first bytes. Pieces begin at the offsets, the last of which is the end.
        They lie end to end in one linked list; no pair crosses from one into the next, so they
        share the queue and the cost of walking ranks. The positions of one bucket are merged
        together."""
        data = np.frombuffer(joined, np.uint8)
        n = len(data)
        edge = np.zeros(n + 1, bool)  # where a piece starts, and at the end
        edge[offsets] = True
        ids = self.single[data]
        end = np.arange(1, n + 1)  # where the part that starts here ends; 0 once merged away
        before = np.arange(-1, n)
        queue = RankQueue()
        inner = np.nonzero(~edge[1:n])[0] if n else end
        queue.push(self.rank(ids[inner], ids[inner + 1]), inner)
        while queue.top:
            rank, i = queue.pop()
            j = end[i]
            fresh = (j > 0) & ~edge[j]  # not merged away, not the last of its piece
            i, j = i[fresh], j[fresh]
            fresh = self.rank(ids[i], ids[j]) == rank  # the pair has not changed
            i, j = i[fresh], j[fresh]
            if not len(i):
                continue
            if len(i) > 1 and (chained := i[1:] == j[:-1]).any():
                # of pairs that share parts every other one merges, from the left
                starts = np.concatenate(([True], ~chained))
                at = np.arange(len(i))
                odd = (at - np.maximum.accumulate(np.where(starts, at, 0))) & 1
                i, j = i[odd == 0], j[odd == 0]
            k = end[j]
            end[i], end[j], ids[i] = k, 0, rank
            on = ~edge[k]
            left, right = i[on], k[on]
            before[right] = left
            tail = i[~edge[i]]
            head = before[tail]
            left, right = np.concatenate((left, head)), np.concatenate((right, tail))
            queue.push(self.rank(ids[left], ids[right]), left)
        alive = np.nonzero(end)[0]
        return ids[alive], alive


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as file:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, filter(None, file.read().splitlines()))}


class Codec:
    """Encoder and decoder of one rank file. Bytes are those of the text's UTF-8. ``together``: units
    encoded at once, if not all of a batch; bounds the arrays held for first texts, all of whose units are new."""

    def __init__(self, ranks: dict[bytes, int], pattern: str, together: int | None = None) -> None:
        self.ranks, self.encoder = ranks, Encoder(ranks)
        self.tokens = {rank: token for token, rank in ranks.items()}
        self.split = regex.compile(pattern).findall
        self.units = common.Units(lambda units: [ids for at in range(0, len(units), together or len(units)) for ids in self._solve(units[at : at + (together or len(units))])])
        # the public library gives a piece that is itself a token its id; merges do so as well,
        # but for tokens that merges don't reach
        own = list(ranks)
        self.odd = {t for t, ids in zip(own, self.encoder.encode(own)) if ids != [ranks[t]]}

    def _solve(self, units: list[str]) -> list[bytes]:
        """Ids of each unit as packed 32-bit integers. Units that start with white space and end
        without follow one another as in a text, so one pass splits them all."""
        flags = [u[0] in common.WHITE_SPACE and u[-1] not in common.WHITE_SPACE for u in units]
        plain, rest = list(compress(units, flags)), [u for u, f in zip(units, flags) if not f]
        pieces = self.split("".join(plain)) + [p for u in rest for p in self.split(u)]
        pieces = [p.encode() for p in pieces]
        offsets = np.concatenate(([0], np.cumsum(np.fromiter(map(len, pieces), np.int64, len(pieces)))))
        if self.odd and not self.odd.isdisjoint(pieces):
            parts = [[self.ranks[p]] if p in self.odd else e for p, e in zip(pieces, self.encoder.encode(pieces))]
            ids = np.array([i for e in parts for i in e], np.int64)
            starts = np.repeat(offsets[:-1], [len(e) for e in parts])
        else:
            ids, starts = self.encoder.encode_joined(b"".join(pieces), offsets)
        raw = ids.astype("<i4").tobytes()
        sizes = np.fromiter((len(u.encode()) for u in plain + rest), np.int64, len(units))
        bounds = (4 * np.searchsorted(starts, np.concatenate(([0], np.cumsum(sizes))))).tolist()
        solved = dict(zip(plain + rest, (raw[x:y] for x, y in zip(bounds, bounds[1:]))))
        return [solved[u] for u in units]

    def encode(self, texts: list[str]) -> Iterator[np.ndarray]:
        for units in self.units.of(texts):
            yield np.frombuffer(b"".join(units), "<i4")

    def decode(self, ids) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids.tolist() if isinstance(ids, np.ndarray) else ids))


def codec_of(path: str, pattern: str, together: int | None = None) -> Codec:
    return Codec(load_ranks(path), pattern, together)


def held_codec(path: str, pattern: str, together: int | None = None) -> Codec:
    """The codec of this Python worker, which later tasks use again with what it remembers; every
    executor must have the rank file."""
    return common.held(codec_of, path, pattern, together)


def encode(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """doc_id, ids array<int>: the ids of every whole text (null: empty, an empty array)."""
    def make():
        c = held_codec(path, pattern)
        return lambda rows: {"doc_id": rows["doc_id"], "ids": list(c.encode(rows["text"]))}

    return common.arrow_map(common.text_of(docs), make, "doc_id long, ids array<int>")


def decode(encoded: DataFrame, path: str, pattern: str) -> DataFrame:
    """doc_id, bytes binary: the bytes that the ids stand for (null ids: null)."""
    def make():
        c = held_codec(path, pattern)
        return lambda rows: {"doc_id": rows["doc_id"], "bytes": [None if x is None else c.decode(x) for x in rows["ids"]]}

    return common.arrow_map(encoded.select("doc_id", "ids"), make, "doc_id long, bytes binary")


def round_trip(docs: DataFrame, path: str, pattern: str, together: int | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: encodes, then decodes the ids, in one pass
    over each text, so that ids need not cross to the JVM and back. Repeated rows, nulls and
    empty texts keep their rows; an empty table gives an empty result."""
    def make():
        c = held_codec(path, pattern, together)

        def work(rows):
            out = {"doc_id": rows["doc_id"], "n_tokens": [], "ids_sha256": [], "decoded_sha256": []}
            for ids in c.encode(rows["text"]):
                out["n_tokens"].append(len(ids))
                out["ids_sha256"].append(hashlib.sha256(" ".join(map(str, ids.tolist())).encode()).hexdigest())
                out["decoded_sha256"].append(hashlib.sha256(c.decode(ids)).hexdigest())
            return out

        return work

    return common.arrow_map(common.text_of(docs), make, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
