"""The directory of shards against one built bucket by bucket, and overflow pages."""

import hashlib
from collections import Counter

import pytest

from spectra.llm import sharding


def hash_of(doc, text):
    return int(hashlib.md5(f"{'-' if doc is None else doc}:{text or ''}".encode()).hexdigest()[:16], 16)


def brute(rows, limit):
    """(prefix, depth) of every bucket, in hash order, by splitting whatever is over the limit."""
    todo, out = [(0, 0)], []
    while todo:
        p, d = todo.pop()
        own = [(hash_of(i, t), len((t or "").encode())) for i, t in rows if hash_of(i, t) >> (64 - d) == p]
        if sum(n for _, n in own) <= limit or len({h for h, _ in own}) < 2:
            out.append((p, d))
        else:
            todo += [(2 * p + 1, d + 1), (2 * p, d + 1)]
    return out


@pytest.mark.parametrize(("limit", "spare", "more"), [(400, 3, 12), (150, -3, 2), (10**6, 3, 12)])
def test_directory(spark, monkeypatch, limit, spare, more):
    """Rounds that end too early go on with more bits, and find the same buckets."""
    monkeypatch.setattr(sharding, "SPARE_BITS", spare)
    monkeypatch.setattr(sharding, "ROUND_BITS", more)
    rows = [(i, "x" * (i * 37 % 90)) for i in range(150)] + [(None, None), (None, "null id"), (7, "twin"), (7, "twin"), (200, "long" * 200)]
    got = sharding.shard(spark.createDataFrame(rows, "doc_id long, text string"), limit).collect()
    want = brute(rows, limit)
    starts = [(p << (64 - d)) for p, d in want]
    assert starts == sorted(starts) and sum(2.0**-d for _, d in want) == 1
    assert len(got) == len(rows)
    sizes = Counter()
    for r in got:
        sizes[r.shard_id, r.page] += r.n_bytes
    texts = {}
    for i, t in rows:
        texts.setdefault((i, len((t or "").encode())), t)
    for r in got:
        h, (p, d) = hash_of(r.doc_id, texts[r.doc_id, r.n_bytes]), want[r.shard_id]
        assert r.depth == d and h >> (64 - d) == p
        assert r.shard_bytes == sizes[r.shard_id, r.page] and r.oversize == (r.shard_bytes > limit)
        if d:  # the bucket's parent was over the limit
            assert sum(len((t or "").encode()) for i, t in rows if hash_of(i, t) >> (65 - d) == p >> 1) > limit


def test_overflow_pages(spark, monkeypatch):
    monkeypatch.setattr(sharding, "PAGE_ROWS", 30)
    rows = [(1, "y" * 100)] * 100 + [(2, "z" * 900)] * 3 + [(3, None)] * 20 + [(i, "u" * 30) for i in range(10, 60)]
    got = sharding.shard(spark.createDataFrame(rows, "doc_id long, text string").repartition(4), 450).collect()
    sizes = Counter()
    for r in got:
        sizes[r.shard_id, r.page] += r.n_bytes
    assert len(got) == len(rows)
    for r in got:
        assert r.shard_bytes == sizes[r.shard_id, r.page] and (r.shard_bytes <= 450 or r.n_bytes == 900)
    pages = sorted({r.page for r in got if r.doc_id == 1})
    assert pages == list(range(len(pages))) and 25 <= len(pages) <= 30
    assert sorted(r.page for r in got if r.doc_id == 2) == [0, 1, 2]
