"""Line deduplication by sharded minimal perfect hashes.

Lines are hashed to 128 bits; no line text is shuffled or joined. Each shard of the hash space builds a minimal perfect
hash over its distinct lines, which numbers the slots of three flat arrays: fingerprint, number of documents, first
document. This index is a table, a row a shard. Then the blocks of documents probe it: a block sends its distinct line
hashes in order, once a line, the shard looks each up in its arrays, where a slot counts only if its fingerprint agrees
and its count is two or more, and answers with places in the block's own order, so nothing is joined by line. A line that
a third of all documents hold weighs as many entries as there are blocks.

Defined results: a null or empty text is one empty line and stays as it is; rows with a null id neither mark lines as
repeated nor lose lines; rows that share an id count as one document; an empty table gives an empty result; input
columns named ``n_lines`` or ``n_dropped`` are replaced by the operator's if it gives them.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from . import common
from .mph import MinimalPerfectHash

_POST = pa.schema([("shard", pa.int32()), ("block", pa.int32()), ("key", pa.binary()), ("mark", pa.binary()), ("low", pa.binary()), ("docs", pa.binary())])
_POST_SQL = "shard int, block int, key binary, mark binary, low binary, docs binary"
_INDEX_SQL = "shard int, n_lines long, mph binary, mark binary, count binary, first binary, twins binary"
_REPLY = pa.schema([("block", pa.int32()), ("shard", pa.int32()), ("at", pa.binary()), ("first", pa.binary())])
_REPLY_SQL = "block int, shard int, at binary, first binary"
_LOW64 = (1 << 64) - 1


def line_key(line: str, min_chars: int) -> int | None:
    """128-bit hash of the line without surrounding ASCII white space and with A-Z lower-cased; None if it is short."""
    raw = line.encode("utf-8", "surrogatepass").strip().lower()
    if len(raw) < min_chars or len(raw) < 4 * min_chars and len(raw.decode("utf-8", "surrogatepass")) < min_chars:
        return None
    return xxhash.xxh3_128_intdigest(raw)


def block_lines(rows, min_chars: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[list[int]]]:
    """Of (doc, text) rows: key, mark and document of each line that counts, and to each row the places of its lines.

    A row's places are -1 for lines that don't count: short ones, and all of a row without id or text.
    """
    found, docs, places = [], [], []
    for doc, text in rows:
        own = []
        for line in (text or "").split("\n"):
            key = line_key(line, min_chars) if doc is not None and text else None
            own.append(-1 if key is None else len(found))
            if key is not None:
                found.append(key)
                docs.append(doc)
        places.append(own)
    key = np.fromiter((k >> 64 for k in found), np.uint64, len(found))
    return key, np.fromiter((k & _LOW64 for k in found), np.uint64, len(found)), np.array(docs, np.int64), places


def _starts(*sorted_columns: np.ndarray) -> np.ndarray:
    """Where a new value begins in sorted columns taken together."""
    new = np.ones(len(sorted_columns[0]), bool)
    new[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in sorted_columns])
    return np.flatnonzero(new)


def _block_rows(batches):
    for batch in batches:
        yield from zip(batch.column("_id").to_pylist(), batch.column("_text").to_pylist(), strict=True)


def _postings(shards: int, min_chars: int):
    bounds = common.bucket_bounds(shards, 64)

    def run(iterator):
        for block, batches in common.batches_by_block(iterator):
            key, mark, doc, _ = block_lines(_block_rows(batches), min_chars)
            if not len(key):
                continue
            order = np.lexsort((doc, mark, key))
            key, mark, doc = key[order], mark[order], doc[order]
            once = _starts(key, mark, doc)
            key, mark, doc = key[once], mark[once], doc[once]
            start = _starts(key, mark)
            docs = np.diff(np.append(start, len(key))).astype("<u4")
            key, mark, low = key[start], mark[start], doc[start]
            rows = [(s, block, key[a:b].tobytes(), mark[a:b].tobytes(), low[a:b].tobytes(), docs[a:b].tobytes()) for s, a, b in common.slices(key, bounds)]
            yield common.record(_POST, dict(zip(_POST.names, zip(*rows, strict=True), strict=True)))

    return run


class LineIndex:
    """Index of the distinct lines of a shard: a minimal perfect hash and flat arrays addressed by it.

    ``twins`` are lines whose key another line has too (columns key, mark, count, first); they are told apart beside it.
    """

    def __init__(self, mph: MinimalPerfectHash, mark: np.ndarray, count: np.ndarray, first: np.ndarray, twins: np.ndarray):
        self.mph, self.mark, self.count, self.first, self.twins = mph, mark, count, first, twins

    @classmethod
    def build(cls, key: np.ndarray, mark: np.ndarray, low: np.ndarray, docs: np.ndarray) -> LineIndex:
        order = np.lexsort((mark, key))
        key, mark, low, docs = (x[order] for x in (key, mark, low, docs))
        start = _starts(key, mark)
        first, count = np.minimum.reduceat(low, start), np.minimum(np.add.reduceat(docs.astype(np.int64), start), 0xFFFFFFFF).astype("<u4")
        key, mark = key[start], mark[start]
        twin = np.zeros(len(key), bool)
        twin[1:] = key[1:] == key[:-1]
        twins = np.array([key[twin], mark[twin], count[twin].astype(np.uint64), first[twin].view(np.uint64)])
        key, mark, first, count = (x[~twin] for x in (key, mark, first, count))
        mph = MinimalPerfectHash.build(key)
        slot = mph.index(key)
        arrays = [np.zeros(len(key), x.dtype) for x in (mark, count, first)]
        for array, values in zip(arrays, (mark, count, first), strict=True):
            array[slot] = values
        return cls(mph, *arrays, twins)

    def probe(self, key: np.ndarray, mark: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(number of documents, first document) of each probed line; 0 documents for a line that isn't there."""
        count, first = np.zeros(len(key), np.int64), np.zeros(len(key), np.int64)
        if len(self.mph):
            slot = self.mph.index(key)
            known = np.flatnonzero(slot >= 0)
            known = known[self.mark[slot[known]] == mark[known]]
            count[known], first[known] = self.count[slot[known]], self.first[slot[known]]
        for k, m, n, d in self.twins.T:
            same = (key == k) & (mark == m)
            count[same], first[same] = int(n), d.view(np.int64)
        return count, first

    def to_row(self) -> dict:
        return {"n_lines": len(self.mph) + self.twins.shape[1], "mph": self.mph.to_bytes(), "mark": self.mark.astype("<u8").tobytes(), "count": self.count.astype("<u4").tobytes(), "first": self.first.astype("<i8").tobytes(), "twins": self.twins.astype("<u8").tobytes()}

    @classmethod
    def from_row(cls, row: dict) -> LineIndex:
        mark, count, first, twins = (np.frombuffer(row[c], t) for c, t in (("mark", "<u8"), ("count", "<u4"), ("first", "<i8"), ("twins", "<u8")))
        return cls(MinimalPerfectHash.from_bytes(row["mph"]), mark, count, first, twins.reshape(4, -1))


def _index_shard(tables: pa.Table) -> pa.Table:
    columns = [np.concatenate([np.frombuffer(x, kind) for x in tables.column(name).to_pylist()]) for name, kind in (("key", "<u8"), ("mark", "<u8"), ("low", "<i8"), ("docs", "<u4"))]
    row = LineIndex.build(*columns).to_row()
    return pa.table({"shard": tables.column("shard").slice(0, 1), "n_lines": pa.array([row["n_lines"]], pa.int64()), **{n: pa.array([row[n]], pa.binary()) for n in ("mph", "mark", "count", "first", "twins")}})


def _probe_shard(key, requests: pa.Table, index: pa.Table) -> pa.Table:
    """To each block the places of its lines, in the order it sent them, that two documents or more hold."""
    rows = []
    if requests.num_rows and index.num_rows:
        arrays = LineIndex.from_row(index.to_pylist()[0])
        for block, k, m in zip(requests.column("block").to_pylist(), requests.column("key").to_pylist(), requests.column("mark").to_pylist(), strict=True):
            count, first = arrays.probe(np.frombuffer(k, "<u8"), np.frombuffer(m, "<u8"))
            at = np.flatnonzero(count >= 2)
            if len(at):
                rows.append((block, key[0].as_py(), at.astype("<i4").tobytes(), first[at].astype("<i8").tobytes()))
    columns = list(zip(*rows, strict=True)) if rows else [[]] * 4
    return pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(columns, _REPLY, strict=True)], schema=_REPLY)


def _drop(schema: pa.Schema, min_chars: int, shards: int):
    bounds = common.bucket_bounds(shards, 64)

    def run(_, docs: pa.Table, replies: pa.Table) -> pa.Table:
        rows = list(zip(docs.column("_id").to_pylist(), docs.column("_text").to_pylist(), strict=True))
        key, mark, doc, places = block_lines(rows, min_chars)
        gone = np.zeros(len(key) + 1, bool)  # the last is for lines that don't count
        if replies.num_rows:
            order = np.lexsort((mark, key))
            start = _starts(key[order], mark[order])
            number = np.empty(len(key), np.int64)  # of each line among the block's distinct ones, as they were sent
            number[order] = np.repeat(np.arange(len(start)), np.diff(np.append(start, len(key))))
            begin = {s: a for s, a, _ in common.slices(key[order][start], bounds)}
            repeated, first = np.zeros(len(start), bool), np.zeros(len(start), np.int64)
            for shard, at, own in zip(*(replies.column(c).to_pylist() for c in ("shard", "at", "first")), strict=True):
                at = begin[shard] + np.frombuffer(at, "<i4")
                repeated[at], first[at] = True, np.frombuffer(own, "<i8")
            gone[:-1] = repeated[number] & (first[number] != doc)
        kept, lines, dropped = [], [], []
        for (_, text), own in zip(rows, places, strict=True):
            out = gone[own]
            n = int(out.sum())
            kept.append("\n".join(x for x, g in zip(text.split("\n"), out.tolist(), strict=True) if not g) if n else text)
            lines.append(len(own))
            dropped.append(n)
        values = {"_row": docs.column("_row"), "_kept": kept, "_lines": lines, "_dropped": dropped}
        return pa.table([values[n] if n == "_row" else pa.array(values[n], schema.field(n).type) for n in schema.names], names=schema.names)

    return run


def _laid_out(docs: DataFrame, id_col: str, text_col: str, min_chars: int):
    blocks = common.part_count(docs)
    rows = common.with_blocks(common.carried(docs, id_col, text_col), "_id", blocks)
    post = rows.mapInArrow(common.lean(_postings(blocks, min_chars)), _POST_SQL).repartitionById(blocks, "shard")
    return rows, post, blocks


def build_line_index(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = 10) -> DataFrame:
    """One row a shard: the serialised minimal perfect hash and its arrays, to be stored and probed by others."""
    _, post, _ = _laid_out(docs.select(id_col, text_col), id_col, text_col, min_chars)
    return post.groupBy("shard").applyInArrow(common.lean(_index_shard), _INDEX_SQL)


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = 10, counts: bool = True) -> DataFrame:
    """``docs`` with repeated lines gone from ``text_col``, plus ``n_lines`` (before) and ``n_dropped`` if asked for.

    A line whose key has at least ``min_chars`` code points and lies in two documents or more stays only in the
    document with the smallest id.
    """
    rows, post, blocks = _laid_out(docs, id_col, text_col, min_chars)
    index = post.groupBy("shard").applyInArrow(common.lean(_index_shard), _INDEX_SQL).repartitionById(blocks, "shard")
    # the blocks' requests are what the index was built from, so Spark reads the same exchange again
    replies = post.groupBy("shard").cogroup(index.groupBy("shard")).applyInArrow(common.lean(_probe_shard), _REPLY_SQL).repartitionById(blocks, "block")
    result = rows.select("_row").schema.add("_kept", "string").add("_lines", "long").add("_dropped", "long")
    out = rows.groupBy("_block").cogroup(replies.groupBy("block")).applyInArrow(common.lean(_drop(to_arrow_schema(result), min_chars, blocks)), result)
    extra = {"n_lines": "_lines", "n_dropped": "_dropped"} if counts else {}
    own = [c for c in docs.columns if c not in extra]
    return out.select(*[F.col("_kept").alias(c) if c == text_col else F.col(f"_row.`{c}`").alias(c) for c in own], *[F.col(v).alias(k) for k, v in extra.items()])
