"""Harmonic packing of token sequences, independently in each partition.

A length in (C/(k+1), C/k] is of class k: k of them fill a bin of capacity C. Each worker keeps one open bin a class and
closes it at its k-th piece, so it holds at most one bin a class in memory and needs no word from the others; there is
no shuffle. Padding is kept low by cutting: full sequences are cut off a long document first, and a piece that would
leave more than ``1 / slack`` of its share unused is cut to exactly ``C // (k+1)``, which fills class k+1; what is left
over shrinks quadratically. Pieces below C / ``classes`` go together in one bin until the next doesn't fit. When the
partition ends, the open bins of all classes are poured together and cut at the capacity; the last sequence is cut at
powers of two, which need no padding.

Defined results: a null or empty text is the end id alone; rows with a null id are packed like others; repeated rows
are packed each; an empty table gives no sequence. A sequence number is the partition's number times 2**32 plus a count.
The input's other columns are not carried (the pieces of a document join back by its id).
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common, tokenise

_OUT = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("ids", pa.binary()), ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64()), ("sequence_id", pa.int64()), ("offset", pa.int64())])
_OUT_SQL = "doc_id long, start long, length long, ids binary, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def cut_lengths(total: int, capacity: int, slack: int = 64, classes: int = 64) -> list[int]:
    """Lengths of the pieces of a document of ``total`` tokens, in order."""
    out = [capacity] * (total // capacity)
    left = total % capacity
    while left:
        k = capacity // left
        if k >= classes or (capacity // k - left) * slack <= capacity // k:
            return [*out, left]
        out.append(capacity // (k + 1))
        left -= out[-1]
    return out


class HarmonicPacker:
    """One worker: takes pieces (any tuple whose second field is its length) and yields full bins."""

    def __init__(self, capacity: int, classes: int = 64):
        self.capacity, self.classes, self.open, self.small, self.small_size = capacity, classes, {}, [], 0

    def add(self, piece: tuple) -> list | None:
        length = piece[1]
        k = self.capacity // length
        if k < self.classes:
            held = self.open.setdefault(k, [])
            held.append(piece)
            return self.open.pop(k) if len(held) == k else None
        full = None
        if self.small_size + length > self.capacity:
            full, self.small, self.small_size = self.small, [], 0
        self.small.append(piece)
        self.small_size += length
        return full

    def rest(self) -> list:
        """Pieces of the bins that are still open, by class."""
        left = [p for k in sorted(self.open) for p in self.open[k]] + self.small
        self.open, self.small, self.small_size = {}, [], 0
        return left


def final_cuts(total: int, capacity: int) -> list[int]:
    """Lengths of sequences for ``total`` tokens poured together: full ones, then powers of two."""
    out = [capacity] * (total // capacity)
    left = total % capacity
    return out + [1 << b for b in reversed(range(left.bit_length())) if left >> b & 1]


def _bins(docs: Iterator[tuple[int | None, bytes]], capacity: int, slack: int, classes: int) -> Iterator[list]:
    """Bins of pieces (start, length, ids, doc id, document's tokens)."""
    packer = HarmonicPacker(capacity, classes)
    for doc, ids in docs:
        total, start = len(ids) // 4, 0
        for length in cut_lengths(total, capacity, slack, classes):
            if full := packer.add((start, length, ids[4 * start : 4 * (start + length)], doc, total)):
                yield full
            start += length
    left = packer.rest()
    for size in final_cuts(sum(p[1] for p in left), capacity):
        held = []
        while size:
            start, length, ids, doc, total = left.pop(0)
            if length > size:
                left.insert(0, (start + size, length - size, ids[4 * size :], doc, total))
                length, ids = size, ids[: 4 * size]
            held.append((start, length, ids, doc, total))
            size -= length
        yield held


def _pack(path: str, end_id: int, capacity: int, slack: int, classes: int, with_ids: bool):
    def run(iterator):
        encoder, base, made, rows = tokenise.encoder(path, end_id), TaskContext.get().partitionId() << 32, 0, []

        def docs():
            for batch in iterator:
                for group in tokenise.groups(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)):
                    yield from zip((d for d, _ in group), encoder.encode([t for _, t in group]), strict=True)

        def flush():
            return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), _OUT, strict=True)], schema=_OUT)

        size = 0
        for held in _bins(docs(), capacity, slack, classes):
            offset = 0
            for start, length, ids, doc, total in held:
                rows.append((doc, start, length, ids if with_ids else None, zlib.crc32(ids), total, base + made, offset))
                offset += length
                size += length
            made += 1
            if size > 1 << 21:
                yield flush()
                rows, size = [], 0
        if rows:
            yield flush()
        encoder.known.clear()  # a worker that waits needs none, and a task meets its words soon

    return run


def pack(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", vocabulary: str | None = None, end_id: int = tokenise.END_ID, capacity: int = 4096, slack: int = 64, classes: int = 64, with_ids: bool = True) -> DataFrame:
    """One row a piece: its document, place in it, ids (little-endian 32-bit) and their checksum, sequence and offset."""
    rows = docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("string"))
    return rows.mapInArrow(common.lean(_pack(vocabulary or tokenise.vocabulary_path(), end_id, capacity, slack, classes, with_ids)), _OUT_SQL)


def padding(pieces: DataFrame, capacity: int = 4096) -> DataFrame:
    """One row: sequences, tokens and padding, where a sequence of a power of two isn't padded."""
    fill = pieces.groupBy("sequence_id").agg(F.sum("length").alias("n"))
    pad = F.when(F.expr("bit_count(n) = 1"), 0).otherwise(F.lit(capacity) - F.col("n"))
    return fill.agg(F.count("*").alias("sequences"), F.sum("n").alias("tokens"), F.sum(pad).alias("padding"))
