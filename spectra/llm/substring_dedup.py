"""Removal of repeated word passages by difference-cover anchors.

A match of ``size`` words may lie at any word offsets i and j of two documents. For a difference cover D of a period v
there is a shift below v that puts both i and j on cover positions, so it is enough to hash anchor windows of
``size - v + 1`` words at the positions whose residue is in D: every long match shares an anchor at the same shift.
Anchors that two documents hold are extended to the full windows around them, and only those windows are compared, by
a 96-bit hash. With v = 7 and D = {1, 2, 4} that is three positions in seven, and 7-word anchors for 13-word windows.

Both rounds go by blocks (see ``common``): each distinct anchor or window leaves its block once, with its smallest
document, and the answer returns to the block.

Defined results: a null or empty text has no words and stays as it is in ``docs`` (``kept`` is empty); rows with a null
id mark nothing and lose nothing; rows that share an id count as one document, so they don't mark each other; documents
shorter than a window lose nothing; input columns named ``n_words``, ``n_removed`` or ``kept`` are replaced.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from . import common
from .hashing import WordHashes, mix, plain_words, windows

_ANCHOR = pa.schema([("bucket", pa.int32()), ("block", pa.int32()), ("one", pa.binary()), ("many", pa.binary())])
_ANCHOR_SQL = "bucket int, block int, one binary, many binary"
_WINDOW = pa.schema([("bucket", pa.int32()), ("block", pa.int32()), ("key", pa.binary()), ("mark", pa.binary()), ("low", pa.binary()), ("high", pa.binary())])
_WINDOW_SQL = "bucket int, block int, key binary, mark binary, low binary, high binary"
_LOST_SQL = "block int, key binary, mark binary, low binary"
#: Words handled at once by a worker.
CHUNK_WORDS = 1 << 19


def covers(period: int, cover: tuple[int, ...]) -> bool:
    """Whether every difference modulo the period is one of two members of the cover."""
    return {(a - b) % period for a in cover for b in cover} == set(range(period))


class Chunk:
    """Word hashes of consecutive documents end to end."""

    def __init__(self, docs: list[int | None], words: list[np.ndarray]):
        self.docs, self.n = docs, np.array([len(w) for w in words], np.int64)
        self.words = np.concatenate(words) if words else np.empty(0, np.uint64)
        self.start = np.cumsum(self.n) - self.n
        self.doc = np.repeat(np.array([d if d is not None else 0 for d in docs], np.int64), self.n)
        self.pos = np.arange(len(self.words)) - np.repeat(self.start, self.n)
        self.left = np.repeat(self.n, self.n) - self.pos  # words from here to the end of the document
        self.named = np.repeat(np.array([d is not None for d in docs], bool), self.n)

    def starts(self, size: int) -> np.ndarray:
        """Positions where a window of ``size`` words of one named document starts."""
        return np.flatnonzero((self.left >= size) & self.named)


def _chunks(batches, cache: WordHashes, tables: bool = False):
    docs, words, rows, held = [], [], [], 0
    for batch in batches:
        for doc, text in zip(batch.column("_id").to_pylist(), batch.column("_text").to_pylist(), strict=True):
            own = plain_words(text)
            docs.append(doc)
            words.append(cache.of(own))
            rows.append(own if tables else None)
            held += len(own)
            if held >= CHUNK_WORDS:
                yield Chunk(docs, words), rows
                docs, words, rows, held = [], [], [], 0
    if docs:
        yield Chunk(docs, words), rows


def _anchors(chunk: Chunk, size: int, period: int, cover: tuple[int, ...]) -> tuple[np.ndarray, np.ndarray]:
    """(48-bit anchor hash, position) at the cover positions from which a full window can be reached."""
    span = size - period + 1
    at = chunk.starts(span)
    at = at[np.isin(chunk.pos[at] % period, cover)]
    return windows(chunk.words, span)[at] >> np.uint64(16), at


def _reduced(key: np.ndarray, doc: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted distinct keys with their smallest and largest document."""
    order = np.argsort(key)
    key, doc = key[order], doc[order]
    start = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
    return key[start], np.minimum.reduceat(doc, start), np.maximum.reduceat(doc, start)


def _merged(parts: list[tuple[np.ndarray, np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    if len(parts) == 1:
        return parts[0]
    key, low, high = (np.concatenate(x) for x in zip(*parts, strict=True))
    order = np.argsort(key)
    key, low, high = key[order], low[order], high[order]
    start = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
    return key[start], np.minimum.reduceat(low, start), np.maximum.reduceat(high, start)


def _anchor_postings(buckets: int, size: int, period: int, cover: tuple[int, ...]):
    bounds = common.bucket_bounds(buckets, 48)

    def run(iterator):
        cache = WordHashes()
        for block, batches in common.batches_by_block(iterator):
            parts = []
            for chunk, _ in _chunks(batches, cache):
                key, at = _anchors(chunk, size, period, cover)
                if len(key):
                    parts.append(_reduced(key, chunk.doc[at]))
            if not parts:
                continue
            key, low, high = _merged(parts)
            many = low != high
            rows = []
            for b, i, j in common.slices(key, bounds):
                k, m = key[i:j], many[i:j]
                rows.append((b, block, common.pack_sorted(k[~m]), common.pack_sorted(k[m])))
            yield common.record(_ANCHOR, dict(zip(_ANCHOR.names, zip(*rows, strict=True), strict=True)))

    return run


def _shared_anchors(rows: pa.Table) -> pa.Table:
    """To each block its anchors that another document holds too."""
    one = [common.unpack_sorted(x) for x in rows.column("one").to_pylist()]
    many = [common.unpack_sorted(x) for x in rows.column("many").to_pylist()]
    every = np.sort(np.concatenate(one + many))
    twice = np.unique(np.concatenate([every[1:][every[1:] == every[:-1]], *many]))
    out = []
    for block, a, b in zip(rows.column("block").to_pylist(), one, many, strict=True):
        if len(twice):
            at = np.minimum(np.searchsorted(twice, a), len(twice) - 1)
            b = np.concatenate([b, a[twice[at] == a]])
        if len(b):
            out.append((block, common.pack_sorted(np.sort(b))))
    cols = list(zip(*out, strict=True)) if out else [[], []]
    return pa.table({"block": pa.array(cols[0], pa.int32()), "one": pa.array(cols[1], pa.binary())})


def _window_hashes(chunk: Chunk, size: int) -> tuple[np.ndarray, np.ndarray]:
    key = windows(chunk.words, size)
    return key, (windows(mix(chunk.words, chunk.words), size) >> np.uint64(32)).astype(np.uint32)


def _window_postings(buckets: int, size: int, period: int, cover: tuple[int, ...]):
    bounds = common.bucket_bounds(buckets, 64)
    span = size - period + 1

    def run(key, docs: pa.Table, replies: pa.Table) -> pa.Table:
        cache, parts = WordHashes(), []
        shared = np.sort(np.concatenate([np.empty(0, np.uint64), *(common.unpack_sorted(x) for x in replies.column("one").to_pylist())]))
        for chunk, _ in _chunks(docs.to_batches(), cache) if len(shared) else ():
            anchor, at = _anchors(chunk, size, period, cover)
            found = np.minimum(np.searchsorted(shared, anchor), len(shared) - 1)
            at = at[shared[found] == anchor]
            edge = np.zeros(len(chunk.words) + 1, np.int64)  # windows from at - (period - 1) to at
            np.add.at(edge, at - np.minimum(chunk.pos[at], size - span), 1)
            np.add.at(edge, at + 1, -1)
            wanted = np.flatnonzero((np.cumsum(edge[:-1]) > 0) & (chunk.left >= size) & chunk.named)
            if len(wanted):
                k, m = _window_hashes(chunk, size)
                k, m, d = k[wanted], m[wanted], chunk.doc[wanted]
                parts.append((k, m, d))
        rows = []
        if parts:
            k, m, d = (np.concatenate(x) for x in zip(*parts, strict=True))
            k, m, low, high = _extremes(k, m, d)
            block = docs.column("_block")[0].as_py()
            rows = [(b, block, k[i:j].tobytes(), m[i:j].tobytes(), low[i:j].tobytes(), high[i:j].tobytes()) for b, i, j in common.slices(k, bounds)]
        cols = list(zip(*rows, strict=True)) if rows else [[]] * 6
        return pa.table([pa.array(c, f.type) for c, f in zip(cols, _WINDOW, strict=True)], schema=_WINDOW)

    return run


def _extremes(key, mark, doc):
    """Distinct (key, mark) in order, with the smallest and the largest document."""
    order = np.lexsort((mark, key))
    key, mark, doc = key[order], mark[order], doc[order]
    start = np.flatnonzero(np.concatenate([[True], (key[1:] != key[:-1]) | (mark[1:] != mark[:-1])]))
    return key[start], mark[start], np.minimum.reduceat(doc, start), np.maximum.reduceat(doc, start)


def _smaller_elsewhere(rows: pa.Table) -> pa.Table:
    """To each block its windows of which some document starts one later than the smallest document anywhere."""
    parts = [[np.frombuffer(x, kind) for x in rows.column(name).to_pylist()] for name, kind in (("key", "<u8"), ("mark", "<u4"), ("low", "<i8"), ("high", "<i8"))]
    key, mark, doc, high = (np.concatenate(x) for x in parts)
    owner = np.repeat(np.arange(rows.num_rows), [len(x) for x in parts[0]])
    order = np.lexsort((mark, key))
    key, mark, doc, high, owner = key[order], mark[order], doc[order], high[order], owner[order]
    new = np.concatenate([[True], (key[1:] != key[:-1]) | (mark[1:] != mark[:-1])])
    low = np.minimum.reduceat(doc, np.flatnonzero(new))[np.cumsum(new) - 1]
    lost = low < high
    key, mark, low, owner = key[lost], mark[lost], low[lost], owner[lost]
    order = np.argsort(owner, kind="stable")
    cut = np.searchsorted(owner[order], np.arange(rows.num_rows + 1))
    blocks, out = rows.column("block").to_pylist(), []
    for r in np.flatnonzero(cut[1:] > cut[:-1]):
        o = order[cut[r] : cut[r + 1]]
        out.append((blocks[r], key[o].tobytes(), mark[o].tobytes(), low[o].tobytes()))
    cols = list(zip(*out, strict=True)) if out else [[]] * 4
    return pa.table({"block": pa.array(cols[0], pa.int32()), **{n: pa.array(c, pa.binary()) for n, c in zip(("key", "mark", "low"), cols[1:], strict=True)}})


def _cut_out(schema: pa.Schema, size: int):
    """Removes the words of windows that a smaller document starts, in this block or elsewhere."""

    def finish(key, docs: pa.Table, replies: pa.Table) -> pa.Table:
        cache = WordHashes()
        parts = [np.concatenate([np.empty(0, kind), *(np.frombuffer(x, kind) for x in replies.column(name).to_pylist())]) for name, kind in (("key", "<u8"), ("mark", "<u4"), ("low", "<i8"))]
        lows = _extremes(*parts)[:3] if len(parts[0]) else None
        kept, n_words, n_removed = [], [], []
        for chunk, rows in _chunks(docs.to_batches(), cache, True):
            gone = np.zeros(len(chunk.words), bool)
            if lows is not None and len(chunk.words) >= size:
                at = chunk.starts(size)
                k, m = _window_hashes(chunk, size)
                k, m = k[at], m[at]
                i = np.minimum(np.searchsorted(lows[0], k), len(lows[0]) - 1)
                hit = (lows[0][i] == k) & (lows[1][i] == m) & (lows[2][i] < chunk.doc[at])
                edge = np.zeros(len(chunk.words) + 1, np.int64)
                np.add.at(edge, at[hit], 1)
                np.add.at(edge, at[hit] + size, -1)
                gone = np.cumsum(edge[:-1]) > 0
            for start, n, words in zip(chunk.start.tolist(), chunk.n.tolist(), rows, strict=True):
                mine = gone[start : start + n]
                out = int(mine.sum())
                stay = words if not out else [words[i] for i in np.flatnonzero(~mine)]
                kept.append(b" ".join(stay).decode("utf-8", "surrogatepass"))
                n_words.append(n)
                n_removed.append(out)
        out = {"_row": docs.column("_row"), "_kept": kept, "_words": n_words, "_removed": n_removed}
        return pa.table([out[n] if n == "_row" else pa.array(out[n], schema.field(n).type) for n in schema.names], names=schema.names)

    return finish


def dedup_passages(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 13, period: int = 7, cover: tuple[int, ...] = (1, 2, 4)) -> DataFrame:
    """``docs`` with ``n_words``, ``n_removed`` and ``kept``: the words left, joined by one space.

    A word goes if a window of ``size`` words over it is also started by a document with a smaller id. Windows are
    judged on the input, not on what is left of it.
    """
    if not covers(period, cover) or period > size:
        raise ValueError("cover must be a difference cover of a period of at most the window size")
    blocks = common.part_count(docs)
    rows = common.with_blocks(common.carried(docs, id_col, text_col), "_id", blocks)
    anchors = rows.mapInArrow(_anchor_postings(blocks, size, period, cover), _ANCHOR_SQL).repartitionById(blocks, "bucket")
    shared = anchors.groupBy("bucket").applyInArrow(_shared_anchors, "block int, one binary").repartitionById(blocks, "block")
    wide = rows.groupBy("_block").cogroup(shared.groupBy("block")).applyInArrow(_window_postings(blocks, size, period, cover), _WINDOW_SQL).repartitionById(blocks, "bucket")
    lost = wide.groupBy("bucket").applyInArrow(_smaller_elsewhere, _LOST_SQL).repartitionById(blocks, "block")
    result = rows.select("_row").schema.add("_kept", "string").add("_words", "long").add("_removed", "long")
    out = rows.groupBy("_block").cogroup(lost.groupBy("block")).applyInArrow(_cut_out(to_arrow_schema(result), size), result)
    own = [c for c in docs.columns if c not in (text_col, "n_words", "n_removed", "kept")]
    return out.select(*[F.col(f"_row.`{c}`").alias(c) for c in own], F.col("_words").alias("n_words"), F.col("_removed").alias("n_removed"), F.col("_kept").alias("kept"))
