"""Token ids as directly addressable codes, in a binary image a shard.

An id is cut into chunks of bits, low first. Level one holds the first chunk of every id and a bitmap that says which go
on; level two holds the next chunk of those, and so on. The number of set bits before a position, from a directory of
counts a 64-bit word plus one popcount, is the position on the next level, so any token is read without decoding others.

An image starts with a magic word, the counts and chunk widths, then document ids, token offsets and the levels. Images
are rows of a table that Spark's own writer commits, so a lost executor leaves no half file and any file system that
Spark reaches will do. Rows are in ascending document order, shard by shard.

Defined results: a null or empty text is the end id alone; equal ids are ordered by a hash of their texts; rows with a null
id come first, nulls being smallest; an empty table gives an empty store.
"""

from __future__ import annotations

import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common, tokenise

MAGIC = b"DACTOK01"
_IMAGE = pa.schema([("part", pa.int64()), ("piece", pa.int64()), ("n_docs", pa.int64()), ("n_tokens", pa.int64()), ("image", pa.binary())])
_IMAGE_SQL = "part long, piece long, n_docs long, n_tokens long, image binary"
#: Tokens of an image at most, unless one document has more.
IMAGE_TOKENS = 1 << 21
#: Images whose starts (three longs each) are sent to every task; the starts of more are joined by a shuffle.
MAX_SENT_IMAGES = 1 << 20
_KINDS = {8: "<u1", 16: "<u2", 32: "<u4"}


class AddressableCodes:
    """Levels of chunks with continuation bitmaps and rank directories."""

    def __init__(self, n: int, widths: list[int], chunks: list[np.ndarray], maps: list[np.ndarray]):
        self.n, self.widths, self.chunks, self.maps = n, widths, chunks, maps
        self.ranks = [np.concatenate([[0], np.cumsum(np.bitwise_count(m).astype(np.int64))[:-1]]) if len(m) else np.zeros(0, np.int64) for m in maps]

    @classmethod
    def encode(cls, ids: np.ndarray, widths: tuple[int, ...] = (8, 8, 16)) -> AddressableCodes:
        """Widths are of 8, 16 or 32 bits; levels that no id reaches are left out."""
        left, chunks, maps, used = ids.astype(np.uint64), [], [], []
        for width in widths:
            used.append(width)
            chunks.append((left & np.uint64((1 << width) - 1)).astype(_KINDS[width]))
            left = left >> np.uint64(width)
            more = left > 0
            bits = np.zeros(-(-len(left) // 64) * 64, np.uint8)
            bits[: len(left)] = more
            left = left[more]
            if not len(left):
                break
            maps.append(np.packbits(bits, bitorder="little").view("<u8"))
        if len(left):
            raise ValueError("an id is wider than the chunks together")
        return cls(len(ids), used, chunks, maps)

    def __getitem__(self, at: np.ndarray) -> np.ndarray:
        """Ids at any positions."""
        at = np.asarray(at, np.int64)
        out, who, shift = np.zeros(len(at), np.uint64), np.arange(len(at)), 0
        for level, width in enumerate(self.widths):
            out[who] |= self.chunks[level][at].astype(np.uint64) << np.uint64(shift)
            shift += width
            if level == len(self.maps):
                break
            word, bit = at >> 6, (at & 63).astype(np.uint64)
            on = (self.maps[level][word] >> bit) & np.uint64(1) == 1
            who, word, bit = who[on], word[on], bit[on]
            at = self.ranks[level][word] + np.bitwise_count(self.maps[level][word] & ((np.uint64(1) << bit) - np.uint64(1)))
        return out.astype(np.uint32)

    def decode(self) -> np.ndarray:
        """All ids in order."""
        out, who, shift = self.chunks[0].astype(np.uint32), None, 0
        for level, bitmap in enumerate(self.maps):
            shift += self.widths[level]
            on = np.flatnonzero(np.unpackbits(bitmap.view(np.uint8), bitorder="little"))
            who = on if who is None else who[on]
            out[who] |= self.chunks[level + 1].astype(np.uint32) << np.uint32(shift)
        return out


class Image:
    """A shard's documents: ids, token offsets and codes."""

    def __init__(self, docs: list[int | None], offsets: np.ndarray, codes: AddressableCodes):
        self.docs, self.offsets, self.codes = docs, offsets, codes

    def to_bytes(self) -> bytes:
        c = self.codes
        head = np.array([len(self.docs), c.n, len(c.widths), len(c.maps), *c.widths, *map(len, c.chunks), *map(len, c.maps)], "<i8")
        known = np.array([d is not None for d in self.docs], "u1")
        ids = np.array([d or 0 for d in self.docs], "<i8")
        return b"".join([MAGIC, head.tobytes(), known.tobytes(), ids.tobytes(), self.offsets.astype("<i8").tobytes(), *(m.astype("<u8").tobytes() for m in c.maps), *(x.tobytes() for x in c.chunks)])

    @classmethod
    def from_bytes(cls, data: bytes) -> Image:
        if data[:8] != MAGIC:
            raise ValueError("not a token image")
        at = 8

        def take(kind, count):
            nonlocal at
            out = np.frombuffer(data, kind, count, at)
            at += out.nbytes
            return out

        docs, n, levels, maps = take("<i8", 4).tolist()
        widths, sizes, map_sizes = take("<i8", levels).tolist(), take("<i8", levels).tolist(), take("<i8", maps).tolist()
        known, ids, offsets = take("u1", docs), take("<i8", docs), take("<i8", docs + 1)
        bitmaps = [take("<u8", s) for s in map_sizes]
        chunks = [take(_KINDS[w], s) for w, s in zip(widths, sizes, strict=True)]
        return cls([i if k else None for i, k in zip(ids.tolist(), known.tolist(), strict=True)], offsets, AddressableCodes(n, widths, chunks, bitmaps))

    def tokens(self, doc: int, low: int = 0, high: int | None = None) -> np.ndarray:
        """Tokens ``low`` to ``high`` of the document at this place, read directly."""
        a, b = int(self.offsets[doc]), int(self.offsets[doc + 1])
        return self.codes[np.arange(a + low, b if high is None else min(b, a + high))]


def _write(path: str, end_id: int, widths: tuple[int, ...]):
    def run(iterator):
        encoder, part, piece, docs, held, size = tokenise.encoder(path, end_id), TaskContext.get().partitionId(), 0, [], [], 0

        def flush():
            data = Image(docs, np.cumsum([0, *(len(x) // 4 for x in held)]), AddressableCodes.encode(np.frombuffer(b"".join(held), "<u4"), widths)).to_bytes()
            return common.record(_IMAGE, {"part": [part], "piece": [piece], "n_docs": [len(docs)], "n_tokens": [size], "image": [data]})

        for batch in iterator:
            for group in tokenise.groups(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)):
                for (doc, _), ids in zip(group, encoder.encode([t for _, t in group]), strict=True):
                    docs.append(doc)
                    held.append(ids)
                    size += len(ids) // 4
                    if size >= IMAGE_TOKENS:
                        yield flush()
                        piece, docs, held, size = piece + 1, [], [], 0
        if docs:
            yield flush()

    return run


def write_tokens(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", vocabulary: str | None = None, end_id: int = tokenise.END_ID, widths: tuple[int, ...] = (8, 8, 16)) -> None:
    """Write the tokens of ``docs`` in ascending id order under ``path``."""
    rows = docs.select(F.col(id_col).cast("long").alias("_id"), F.col(text_col).cast("string").alias("_text"))
    parts = common.part_count(rows)
    rows = rows.withColumn("_tie", F.xxhash64("_text")).repartitionByRange(parts, "_id", "_tie").sortWithinPartitions("_id", "_tie", "_text").select("_id", "_text")
    rows.mapInArrow(_write(vocabulary or tokenise.vocabulary_path(), end_id, widths), _IMAGE_SQL).write.option("compression", "zstd").parquet(path)


def read_images(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(_IMAGE_SQL).parquet(path)


def _read(iterator):
    schema = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64())])
    for batch in iterator:
        for before, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            image = Image.from_bytes(data)
            ids, off = image.codes.decode(), image.offsets.tolist()
            yield common.record(schema, {"doc_id": image.docs, "start": [before + o for o in off[:-1]], "n_tokens": np.diff(image.offsets), "ids_crc32": [zlib.crc32(ids[a:b].tobytes()) for a, b in zip(off, off[1:], strict=False)]})


def read_documents(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) of every document, decoded from the files.

    Only the counts of the images (one row each, no payload) are put in order to find the start of each.
    """
    images = read_images(spark, path)
    sizes = images.select("part", "piece", "n_tokens")
    # partitions of the writer first, then the images of each by itself
    earlier = lambda w: F.coalesce(F.sum("n").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    parts = sizes.groupBy("part").agg(F.sum("n_tokens").alias("n")).withColumn("start", earlier(Window.orderBy("part"))).drop("n")
    own = sizes.withColumnRenamed("n_tokens", "n").withColumn("inside", earlier(Window.partitionBy("part").orderBy("piece"))).drop("n")
    before = own.join(parts, "part").select("part", "piece", (F.col("start") + F.col("inside")).alias("before"))
    if images.select("part").count() <= MAX_SENT_IMAGES:
        before = F.broadcast(before)
    return images.join(before, ["part", "piece"]).select("before", "image").mapInArrow(_read, "doc_id long, start long, n_tokens long, ids_crc32 long")


def tokens_by_document(docs: DataFrame, **options) -> DataFrame:
    """Write ``docs`` to a folder of the shared directory and read them back."""
    path = f"{common.shared_dir(docs.sparkSession)}/tokens-{uuid.uuid4().hex}"
    write_tokens(docs, path, **options)
    return read_documents(docs.sparkSession, path)
