"""Nulls, empty and very long texts, ties, repeated rows, empty tables and clashing names, for every operator and stage."""

import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from spectra.llm import ann, decontam, jaccard_join, line_dedup, packing, quality, secret_scan, sharding, substring_dedup, token_store

LONG = " ".join(f"w{i % 997}x{i}" for i in range(40_000))
ROWS = [
    (1, None, "en", "s", None),
    (2, "", "en", None, 0),
    (3, "one line that repeats here\nother", "en", "s", 3),
    (4, "one line that repeats here\nother", None, "s", 3),
    (4, "one line that repeats here\nother", None, "s", 3),
    (5, LONG, "en", "s", 4),
    (6, LONG + " tail", "en", "s", 4),
    (None, "one line that repeats here\nother", "en", "s", 5),
    (7, " \n\t\n", "en", "s", 5),
    (8, "a b", "de", "s", 5),
]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
CLASHES = "doc_id long, text string, block int, key binary, n long, sig string, score double, n_lines int, component_id string, _id int, _text string, _row string, ids int, base string, page int, shard_id string, kept int, predicted string"


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(ROWS, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def clashing(spark):
    return spark.createDataFrame([(i, t, 1, b"k", 2, "x", 0.5, 3, "c", 4, "t", "r", 5, "b", 6, "s", 7, "p") for i, t, *_ in ROWS], CLASHES)


def labels(spark):
    return spark.createDataFrame([(3, 1, 0), (4, 1, 0), (8, 0, 0), (99, 0, 1), (None, 1, None), (5, None, 0)], "doc_id long, quality int, toxic int")


def items(spark):
    return spark.createDataFrame([(1, None), (2, ""), (None, "x"), (3, " ".join(LONG.split()[100:130])), (4, "too short")], "item_id long, text string")


def test_line_dedup(docs):
    got = line_dedup.dedup_lines(docs).collect()
    assert len(got) == len(ROWS)
    by = {}
    for r in got:
        by.setdefault(r.doc_id, []).append(r)
    assert by[1][0].text is None and by[1][0].n_lines == 1 and by[2][0].n_dropped == 0
    assert by[3][0].n_dropped == 0 and all(r.text == "other" and r.n_dropped == 1 for r in by[4]) and len(by[4]) == 2
    assert by[None][0].n_dropped == 0
    assert by[7][0].n_lines == 3


def test_line_index_round_trip(spark):
    from spectra.llm.mph import MinimalPerfectHash

    keys = np.unique(np.random.default_rng(1).integers(0, 1 << 63, 20_000).astype(np.uint64))
    m = MinimalPerfectHash.from_bytes(MinimalPerfectHash.build(keys).to_bytes())
    assert sorted(m.index(keys).tolist()) == list(range(len(keys))) and len(m) == len(keys)
    assert len(MinimalPerfectHash.build(np.empty(0, np.uint64))) == 0
    d = spark.createDataFrame([(i, f"line number {j % 50}\nshared by all of them") for i, j in enumerate(range(100))], "doc_id long, text string")
    assert line_dedup.build_line_index(d).agg(F.sum("n_lines")).first()[0] == 51


def test_line_index_tells_lines_apart():
    """Counts of documents decide; lines with one key are told apart by their marks, unknown ones have no documents."""
    key, mark = np.array([5, 5, 9, 7, 5, 9], np.uint64), np.array([1, 2, 3, 4, 1, 3], np.uint64)
    x = line_dedup.LineIndex.build(key, mark, np.array([10, -3, 8, 6, 4, 2]), np.array([1, 2, 1, 1, 1, 1], "<u4"))
    x = line_dedup.LineIndex.from_row(x.to_row())
    count, first = x.probe(np.array([5, 5, 5, 9, 7, 7, 8], np.uint64), np.array([1, 2, 3, 3, 4, 9, 4], np.uint64))
    assert count.tolist() == [2, 2, 0, 2, 1, 0, 0] and first[count > 0].tolist() == [4, -3, 2, 6]


def test_near_duplicates(docs):
    got = {(r.doc_id, r.component_id, r.n_shingles) for r in jaccard_join.near_duplicate_components(docs).collect()}
    assert {(1, 1, 0), (2, 2, 0), (7, 7, 0), (8, 8, 1), (None, None, 2)} <= got
    assert {(3, 3), (4, 3), (5, 5), (6, 5)} <= {g[:2] for g in got}
    assert jaccard_join.keep_one_of_each(docs).count() == 7


def test_substring_dedup(docs):
    got = {r.doc_id: r for r in substring_dedup.dedup_passages(docs).collect()}
    assert got[1].n_words == 0 and got[1].kept == "" and got[5].n_removed == 0
    assert got[6].n_removed == 40_000 and got[6].kept == "tail" and got[3].n_removed == 0


def test_packing(docs):
    rows = packing.pack(docs).collect()
    for doc in {r.doc_id for r in rows}:
        pieces = sorted((r.start, r.length, r.doc_tokens) for r in rows if r.doc_id == doc)
        assert sum(n for _, n, _ in pieces) % pieces[0][2] == 0
    seq = {}
    for r in rows:
        seq.setdefault(r.sequence_id, []).append((r.offset, r.length))
        assert len(r.ids) == 4 * r.length and zlib.crc32(r.ids) == r.ids_crc32
    for parts in seq.values():
        parts.sort()
        assert all(o == sum(n for _, n in parts[:i]) for i, (o, _) in enumerate(parts)) and sum(n for _, n in parts) <= 4096
    assert min(r.doc_tokens for r in rows) == 1


def test_token_store(docs):
    got = token_store.tokens_by_document(docs).orderBy("start").collect()
    assert [r.doc_id for r in got] == [None, 1, 2, 3, 4, 4, 5, 6, 7, 8]
    assert all(a.start + a.n_tokens == b.start for a, b in zip(got, got[1:], strict=False))
    assert got[1].n_tokens == 1 and got[1].ids_crc32 == zlib.crc32(np.array([2], "<u4").tobytes())


def test_sharding(docs, spark):
    got = sharding.shard(docs, 200_000).collect()
    assert len(got) == len(ROWS) and {r.n_bytes for r in got if r.doc_id in (1, 2)} == {0}
    assert all(r.oversize for r in got if r.doc_id in (5, 6))
    same = spark.createDataFrame([(1, "x" * 100)] * 50 + [(i, "y" * 30) for i in range(400)], "doc_id long, text string")
    sizes = {}
    for r in sharding.shard(same, 1000).collect():
        sizes[r.shard_id, r.page] = sizes.get((r.shard_id, r.page), 0) + r.n_bytes
    assert max(sizes.values()) <= 1000 and sum(sizes.values()) == 17_000


def test_quality(docs, spark):
    model = quality.train(docs, labels(spark))
    got = quality.score(docs, model).collect()
    assert len(got) == len(ROWS) and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3) for r in got)
    assert {r.held_out for r in got if r.doc_id is None} == {False}
    assert {r.held_out for r in got if r.doc_id == 3} == {zlib.crc32(b"3") % 5 == 0}
    assert quality.keep_good(docs, model).columns == docs.columns
    untaught = quality.train(docs, labels(spark).where("false"))
    assert {r.predicted for r in quality.score(docs, untaught).collect()} == {1}


def test_decontamination(docs, spark):
    index = decontam.build_index(items(spark))
    assert [x.value.ids for x in index] == [[3, 4]]
    assert {(r.doc_id, r.item_id) for r in decontam.find_leaks(docs, index).collect()} == {(5, 3), (6, 3)}
    assert decontam.drop_leaked(docs, index).count() == len(ROWS) - 2
    empty = decontam.build_index(items(spark).where("false"))
    assert decontam.find_leaks(docs, empty).count() == 0


def test_secrets(docs):
    assert all(r.base == [] for r in secret_scan.find_secrets(docs).collect())
    assert secret_scan.redact(docs).select("text").exceptAll(docs.select("text")).count() == 0


def test_search(spark):
    rows = [(1, [1.0, 0.0]), (2, [1.0, 0.0]), (2, [0.5, 0.5]), (3, None), (4, [0.0, 0.0]), (5, [None, 1.0]), (6, [float("nan"), 1.0]), (7, [float("inf"), 1.0]), (8, [1.0]), (None, [1.0, 1.0]), (9, [0.9, 0.1])]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = ann.search(v, v).orderBy("query_id", "rank").collect()
    assert [(r.vec_id, r.rank) for r in got if r.query_id == 1] == [(2, 1), (9, 2), (2, 3)]
    assert {r.query_id for r in got} == {1, 2, 9} and all(r.query_id != r.vec_id for r in got)
    assert ann.search(v.where("false"), v).count() == 0


def test_search_lengths_repeats_and_huge_values(spark):
    rows = [(i, [float(i), 1.0, 2.0]) for i in range(1, 30)] + [(100, [1e300, 1e300, 0.0]), (101, [1e-300, 0.0, 0.0])]
    d = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    asked = spark.createDataFrame([(1, [1.0, 0.0]), (2, [1.0, 2.0]), (3, [1.0, 0.0, 0.0]), (3, [0.0, -1.0, 0.0]), (3, [1.0, 0.0, 0.0])], "vec_id long, embedding array<double>")
    got = ann.search(d, asked, top=5).collect()
    assert {r.query_id for r in got} == {3} and len(got) == 15  # vectors of the searched table's length; three queries
    first = sorted((r.vec_id, r.score) for r in got if r.rank == 1)
    assert first == [(101, 0.0), (100, 1e300), (100, 1e300)] or first == [(100, 1e300), (100, 1e300), (101, 0.0)]
    clash = d.selectExpr("vec_id", "embedding", "1 as key", "'m' as mark", "2L as _id", "3 as q", "4 as score")
    assert ann.search(clash, clash, top=2).count() == 2 * len(rows)


def test_empty_tables(none, spark):
    assert line_dedup.dedup_lines(none).count() == 0
    assert jaccard_join.near_duplicate_components(none).count() == 0
    assert substring_dedup.dedup_passages(none).count() == 0
    assert packing.pack(none).count() == 0
    assert token_store.tokens_by_document(none).count() == 0
    assert sharding.shard(none, 100).count() == 0
    assert quality.score(none, quality.train(none, labels(spark))).count() == 0
    assert decontam.find_leaks(none, decontam.build_index(items(spark))).count() == 0
    assert secret_scan.find_secrets(none).count() == 0


def test_clashing_names(clashing, spark):
    n = len(ROWS)
    out = line_dedup.dedup_lines(clashing)
    assert out.count() == n and out.columns.count("n_lines") == 1 and "_row" in out.columns
    assert jaccard_join.near_duplicate_components(clashing).count() == n
    assert substring_dedup.dedup_passages(clashing).count() == n
    assert packing.pack(clashing).where("doc_tokens > 0").count() > n
    assert token_store.tokens_by_document(clashing).count() == n
    assert sharding.shard(clashing, 1000).count() == n
    model = quality.train(clashing, labels(spark))
    assert quality.score(clashing, model).count() == n and quality.keep_good(clashing, model).columns == clashing.columns
    assert decontam.drop_leaked(clashing, decontam.build_index(items(spark))).columns == clashing.columns
    assert secret_scan.find_secrets(clashing).count() == n


def test_search_is_exact_on_rows_that_codes_cannot_tell_apart(spark):
    """Near copies, lengths over many orders of magnitude, and one vector outside of all sampled ones."""
    rng = np.random.default_rng(5)
    near = rng.normal(size=8) + 1e-4 * rng.normal(size=(1500, 8))
    long = rng.normal(size=(1500, 8)) * np.exp(6 * rng.normal(size=1500))[:, None]
    for x in (near, long, np.concatenate([near[:900], long[:600]])):
        d = spark.createDataFrame(list(enumerate(x.tolist())), "vec_id long, embedding array<double>")
        got = {}
        for r in ann.search(d, d.where("vec_id % 50 = 0"), rerank=64).collect():
            got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
        for q in range(0, len(x), 50):
            score = (x * x[q]).sum(1)
            order = [int(i) for i in np.lexsort((np.arange(len(x)), -score)) if i != q][:20]
            assert sorted(got[q]) == [(k + 1, i, score[i]) for k, i in enumerate(order)]
