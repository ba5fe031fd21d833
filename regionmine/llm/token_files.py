"""Token-id files in patched frame-of-reference blocks.

A table folder holds segments, rows of a Parquet container that any store takes: ``file`` (range
of doc_ids), ``seq`` (place in the file), ``before`` (ids of the file before it), ``n_docs``,
``n_ids`` and ``payload``. A payload is little-endian:

    4 bytes   "PFR2"
    3 x u32   documents, ids, block size
    u32 x 2   exceptions, bytes of packed values
    i64 x D   doc_ids          u8 x D   whether there is a doc_id (0: null)
    u32 x D   ids of each document
    u32 x B   minimum of each block       u8 x B  bit width       u8 x B  exceptions
    u32 x B   index: first packed byte of each block
    packed    (id - minimum) at the block's width, low bits only, least significant bit first
    u8 x E    place in its block, u32 x E the bits above the width, of each exception

The width of a block is the smallest that holds a chosen share of its offsets; those it does not
hold are exceptions. The last block is filled up with its own minimum.
"""

from __future__ import annotations

import os
import struct
from collections.abc import Iterator
from itertools import islice

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common
from .token_counts import byte_letters

MAGIC = b"PFR2"
BLOCK = 128
SHARE = 0.95


def bit_width(x: np.ndarray) -> np.ndarray:
    """Bits needed for unsigned values below 2 ** 32."""
    return np.frexp(x.astype(np.float64))[1].astype(np.int64)


def pack(ids: np.ndarray, doc_ids: pa.Array, sizes: np.ndarray, block: int = BLOCK, share: float = SHARE) -> bytes:
    """One segment; ``ids`` of all documents end to end, ``sizes`` ids a document."""
    n = len(ids)
    named = pc.is_valid(doc_ids).to_numpy(zero_copy_only=False)
    doc_ids = pc.fill_null(doc_ids, 0).to_numpy(zero_copy_only=False)
    blocks = -(-n // block)
    grid = np.empty(blocks * block, np.int64)
    grid[:n] = ids
    if blocks:
        grid[n:] = grid[(blocks - 1) * block : n].min()
    grid = grid.reshape(blocks, block)
    least = grid.min(axis=1) if blocks else np.zeros(0, np.int64)
    offset = (grid - least[:, None]).astype(np.uint32)
    rank = min(block - 1, max(0, int(np.ceil(share * block)) - 1))
    width = bit_width(np.partition(offset, rank, axis=1)[:, rank]) if blocks else np.zeros(0, np.int64)
    over = (offset >> width[:, None].astype(np.uint32)) if blocks else offset
    over[width == 32] = 0
    row, column = np.nonzero(over)
    start = np.concatenate(([0], np.cumsum(width * (block // 8))))
    packed = np.zeros(int(start[-1]), np.uint8)
    for w in np.unique(width).tolist():
        if w:
            at = np.nonzero(width == w)[0]
            raw = np.ascontiguousarray(offset[at]).astype("<u4").view(np.uint8).reshape(len(at), block, 4)
            bits = np.unpackbits(raw, axis=2, bitorder="little", count=w)
            size = w * block // 8
            packed[(start[at][:, None] + np.arange(size)).ravel()] = np.packbits(bits.reshape(len(at), -1), axis=1, bitorder="little").ravel()
    return b"".join((
        MAGIC, struct.pack("<5I", len(doc_ids), n, block, len(row), len(packed)),
        doc_ids.astype("<i8").tobytes(), named.astype(np.uint8).tobytes(), sizes.astype("<u4").tobytes(), least.astype("<u4").tobytes(), width.astype(np.uint8).tobytes(),
        np.bincount(row, minlength=blocks).astype(np.uint8).tobytes(), start[:-1].astype("<u4").tobytes(),
        packed.tobytes(), column.astype(np.uint8).tobytes(), over[row, column].astype("<u4").tobytes(),
    ))


class Segment:
    """A payload opened: documents and sizes at once, ids by block."""

    def __init__(self, payload: bytes) -> None:
        if payload[:4] != MAGIC:
            raise ValueError("not a token-id segment")
        docs, self.n, self.block, exceptions, size = struct.unpack_from("<5I", payload, 4)
        blocks, self.at = -(-self.n // self.block), 24
        self.payload = payload
        doc_ids, named = self._take("<i8", docs), self._take("u1", docs)
        self.doc_ids, self.sizes = pa.array(doc_ids, mask=named == 0), self._take("<u4", docs)
        self.least, self.width, self.patched = self._take("<u4", blocks), self._take("u1", blocks).astype(np.int64), self._take("u1", blocks)
        self.index, self.packed = self._take("<u4", blocks), self._take("u1", size)
        self.places, self.high = self._take("u1", exceptions), self._take("<u4", exceptions)
        self.first_exception = np.concatenate(([0], np.cumsum(self.patched, dtype=np.int64)))

    def _take(self, kind: str, n: int) -> np.ndarray:
        out = np.frombuffer(self.payload, kind, n, self.at)
        self.at += out.nbytes
        return out

    def ids(self, first: int = 0, last: int | None = None) -> np.ndarray:
        """Ids first..last (exclusive), from the blocks that hold them."""
        last = self.n if last is None else last
        if first >= last:
            return np.zeros(0, np.uint32)
        lo, hi = first // self.block, -(-last // self.block)
        out = np.zeros((hi - lo, self.block), np.uint32)
        width = self.width[lo:hi]
        for w in np.unique(width).tolist():
            if w:
                at = np.nonzero(width == w)[0]
                raw = self.packed[self.index[lo:hi][at].astype(np.int64)[:, None] + np.arange(w * self.block // 8)]
                bits = np.zeros((len(at), self.block, 32), np.uint8)
                bits[:, :, :w] = np.unpackbits(raw, axis=1, bitorder="little").reshape(len(at), self.block, w)
                out[at] = np.packbits(bits, axis=2, bitorder="little").view("<u4")[:, :, 0]
        a, b = self.first_exception[lo], self.first_exception[hi]
        row = np.repeat(np.arange(hi - lo), self.patched[lo:hi])
        out[row, self.places[a:b]] |= (self.high[a:b].astype(np.uint64) << width[row].astype(np.uint64)).astype(np.uint32)
        out += self.least[lo:hi, None]
        return out.ravel()[first - lo * self.block : last - lo * self.block]


class LibraryEncoder:
    """Ids by unit of text from the tokenizers library (32-bit integers, packed).

    A byte-level BPE file encodes each match of its splitting pattern by itself, so a distinct
    match goes through the library's model once while remembered, as a word already split and
    written in the vocabulary's letters. Units that hold an added special string go through the
    whole library pipeline.
    """

    def __init__(self, path: str, pattern: str, most: int = 500_000) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core
        from tokenizers import Tokenizer

        self.full = Tokenizer.from_file(path)
        self.special = [t.content for t in self.full.get_added_tokens_decoder().values()]
        self.words = Tokenizer(self.full.model)  # the model alone
        self.mark = self.special[0] if self.special else "<end>"
        self.words.add_special_tokens([self.mark])
        self.mark_id = self.words.token_to_id(self.mark)
        self.letters = {b: c for c, b in byte_letters().items()}
        self.split = regex.compile(pattern).findall
        self.known: dict[str, bytes] = {}
        self.most = most
        self.units = common.Units(self._solve, most=700_000)

    def _encode_words(self, words: list[str]) -> list[bytes]:
        """Ids of each word: a stretch of words goes through the model in one call, parted by a mark."""
        out: list[bytes] = []
        for at in range(0, len(words), 20_000):
            line = self.mark.join(words[at : at + 20_000]).encode().decode("latin-1").translate(self.letters)
            ids = np.array(self.words.encode_batch_fast([line], add_special_tokens=False)[0].ids, "<u4")
            marks = (4 * np.nonzero(ids == self.mark_id)[0]).tolist()
            raw = ids.tobytes()
            out += [raw[a:b] for a, b in zip([0, *(m + 4 for m in marks)], [*marks, len(raw)])]
        return out

    def _pieces(self, pieces: list[str]) -> list[bytes]:
        known = self.known
        if len(known) > self.most:
            for p in list(islice(known, len(known) // 2)):
                del known[p]
        new = list(set(pieces) - known.keys())
        known.update(zip(new, self._encode_words(new) if new else ()))
        out = list(map(known.__getitem__, pieces))
        for p in new:
            if len(p) > 64:
                del known[p]
        return out

    def _solve(self, units: list[str]) -> list[bytes]:
        odd = []
        if any(x in text for text in ["\n".join(units)] for x in self.special):
            odd = [u for u in units if any(x in u for x in self.special)]
        solved = {u: np.array(e.ids, "<u4").tobytes() for u, e in zip(odd, self.full.encode_batch_fast(odd, add_special_tokens=False))} if odd else {}
        # a space and letters only are one match of the pattern
        words, rest = [], []
        for u in units:
            (words if u[0] == " " and u[1:].isalpha() else rest).append(u)
        if odd:
            rest = [u for u in rest if u not in solved]
        order, pieces, ends = common.split_units(rest, self.split)
        parts = self._pieces(words + pieces)
        solved.update(zip(words, parts))
        parts = parts[len(words) :]
        solved.update(zip(order, (b"".join(parts[a:b]) for a, b in zip([0, *ends], ends))))
        return list(map(solved.__getitem__, units))


def held_encoder(path: str, pattern: str) -> LibraryEncoder:
    """The encoder of this Python worker, which later tasks use again with what it remembers."""
    return common.held(LibraryEncoder, path, pattern)


def write(docs: DataFrame, folder: str, path: str, pattern: str, end_id: int = 2, files: int | None = None) -> None:
    """Encode every whole text (null: empty), append the end id, and write segments in ascending
    doc_id order, rows without a doc_id first. The texts are dealt by ranges of doc_id, so a file is one range; a rerun task
    writes the same file again."""
    files = files or int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with common.collector_off():
            yield from segments(batches)

    def segments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        common.begin()
        units = held_encoder(path, pattern).units
        file, seq, before, end = TaskContext.get().partitionId(), 0, 0, np.array([end_id], "<u4").tobytes()
        for batch in batches:
            for part in common.portions(batch):
                texts = [b"".join(x) + end for x in units.of(part.column("text").to_pylist())]
                sizes = np.array([len(t) // 4 for t in texts])
                ids = np.frombuffer(b"".join(texts), "<u4")
                payload = pack(ids, part.column("doc_id"), sizes)
                row = {"file": file, "seq": seq, "before": before, "n_docs": len(texts), "n_ids": len(ids), "payload": payload}
                yield pa.RecordBatch.from_pylist([row], schema=SCHEMA)
                seq, before = seq + 1, before + len(ids)

    ordered = common.text_of(docs).repartitionByRange(files, "doc_id").sortWithinPartitions("doc_id", F.crc32(F.col("text").cast("binary")))
    ordered.mapInArrow(run, "file int, seq int, before long, n_docs int, n_ids long, payload binary").write.option("compression", "none").parquet(folder)


SCHEMA = pa.schema([("file", pa.int32()), ("seq", pa.int32()), ("before", pa.int64()), ("n_docs", pa.int32()), ("n_ids", pa.int64()), ("payload", pa.binary())])


def read(spark: SparkSession, folder: str) -> DataFrame:
    """doc_id, start, n_tokens, ids (binary, little-endian u32) from the files, one row a
    document. Only the totals of the files, one number each, pass through the driver."""
    table = spark.read.parquet(folder)
    totals = dict(table.groupBy("file").agg(F.sum("n_ids")).collect())
    starts = np.concatenate(([0], np.cumsum([totals.get(i, 0) for i in range(max(totals, default=-1) + 1)]))).tolist()

    def make():
        def work(rows):
            out = {"doc_id": [], "start": [], "n_tokens": [], "ids": []}
            for file, before, payload in zip(rows["file"], rows["before"], rows["payload"]):
                s = Segment(payload)
                ids, bounds = s.ids().astype("<u4").tobytes(), np.concatenate(([0], np.cumsum(s.sizes, dtype=np.int64)))
                out["doc_id"] += s.doc_ids.to_pylist()
                out["start"] += (bounds[:-1] + before + starts[file]).tolist()
                out["n_tokens"] += s.sizes.tolist()
                ends = (4 * bounds).tolist()
                out["ids"] += [ids[a:b] for a, b in zip(ends, ends[1:])]
            return out

        return work

    return common.arrow_map(table.select("file", "before", "payload"), make, "doc_id long, start long, n_tokens long, ids binary")
