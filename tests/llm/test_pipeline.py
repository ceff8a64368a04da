"""The pipeline's stages on the small table, against a brute-force version of what each keeps."""

import ctypes
import random
import re
from pathlib import Path
from types import SimpleNamespace
from unittest import mock

import pyarrow as pa
import pytest

import corpus_pipeline
from spectra.llm import common, jaccard_join, line_dedup, packing, quality, tokenise

SF = "/root/testdata/sf0.001"


def test_stages(spark):
    docs = common.table(spark, SF, "documents")
    columns, kept = docs.columns, [docs.count()]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before = {r.doc_id: r.text for r in docs.collect()}
        docs = common.materialize(stage(spark, docs, SF), "test-stage")
        assert sorted(docs.columns) == sorted(columns)
        after = {r.doc_id: r.text for r in docs.collect()}
        assert set(after) <= set(before)
        if name == "quality classifier":
            good = {r.doc_id for r in common.table(spark, SF, "labels").collect() if r.quality == 1}
            assert len(good - set(after)) <= 0.03 * len(good)
        elif name == "line dedup":
            seen = {}
            for d in sorted(before):
                for x in before[d].split("\n"):
                    if line_dedup.line_key(x, 10) is not None:
                        seen.setdefault(x.strip(" \t\n\x0b\x0c\r").lower() if x.isascii() else line_dedup.line_key(x, 10), d)
            for d, t in after.items():
                want = [x for x in before[d].split("\n") if seen.get(x.strip(" \t\n\x0b\x0c\r").lower() if x.isascii() else line_dedup.line_key(x, 10), d) == d]
                assert t == "\n".join(want)
        elif name == "benchmark decontamination":
            items = [r.text for r in common.table(spark, SF, "benchmark").collect()]
            assert not any(x in t for t in after.values() for x in items)
            assert all(any(x.split("\n")[0][:30] in before[d] for x in items) for d in set(before) - set(after))
        else:
            assert text_components_single(spark, after)
        kept.append(len(after))
    assert kept == sorted(kept, reverse=True) and kept[-1] < kept[0]
    pieces = corpus_pipeline.STAGES[-1][1](spark, docs, SF)
    assert {r.doc_id for r in pieces.select("doc_id").distinct().collect()} == set(after)


def text_components_single(spark, texts):
    d = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    return jaccard_join.near_duplicate_components(d).where("doc_id <> component_id").count() == 0




HARD = [
    (1, None, "en", None, None),
    (2, "", None, "s", 0),
    (3, "The committee will meet on Monday to talk about the new library and its opening hours.\nShared footer line of all pages", "en", "s", 9),
    (4, "The committee will meet on Monday to talk about the new library and its opening hours.\nShared footer line of all pages", "en", "s", 9),
    (4, "The committee will meet on Monday to talk about the new library and its opening hours.\nShared footer line of all pages", "en", "s", 9),
    (None, "A text without an id, which says a few plain things about the weather of the last week.", "en", "s", 9),
    (6, " \n\t\n", "de", "s", 5),
    (7, " ".join(f"word{i % 89} and others{i}" for i in range(30_000)), "en", "s", 9),
    (8, " ".join(f"word{i % 89} and others{i}" for i in range(30_000)) + " with another end", "en", "s", 9),
]
EXTRA = {"n_lines": 5, "n_dropped": "x", "_row": "r", "_id": 3, "score": 0.5, "component_id": 8, "block": 2, "text_": "t", "_gone": 1, "predicted": 7, "kept": "k"}


def small_tables(spark, folder, rows):
    from pyspark.sql import functions as F

    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").repartition(3)
    docs.withColumns({k: F.lit(v) for k, v in EXTRA.items()}).write.parquet(f"{folder}/documents.parquet")
    item = " ".join(HARD[6 + 1][1].split()[200:240])
    spark.createDataFrame([(1, item), (2, None), (None, "x")], "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")
    labels = [(3, 1, 0), (4, 1, 0), (7, 1, 0), (8, None, 0), (None, 0, 0), (99, 0, 0)]
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")


def test_stages_on_hard_rows(spark, tmp_path):
    """Nulls, empty and long texts, repeated rows and clashing names, stage by stage, each on the same input."""
    small_tables(spark, str(tmp_path), HARD)
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    got = {name: common.materialize(stage(spark, docs, str(tmp_path)), "hard-stage") for name, stage in corpus_pipeline.STAGES}
    for name in list(got)[:-1]:
        assert got[name].columns == docs.columns
        for r in got[name].collect():
            assert all(r[k] == v for k, v in EXTRA.items())
    ids = {name: sorted((r.doc_id is None, r.doc_id or 0) for r in x.select("doc_id").collect()) for name, x in got.items()}
    every = sorted((d is None, d or 0) for d, *_ in HARD)
    assert ids["quality classifier"] == every  # labels of one kind reject nothing
    assert ids["line dedup"] == every
    texts = [r.text for r in got["line dedup"].where("doc_id = 4").collect()]
    assert texts == ["", ""] and got["line dedup"].where("doc_id = 3").first().text == HARD[2][1]
    assert got["line dedup"].where("doc_id = 1").first().text is None and got["line dedup"].where("doc_id = 4").first().n_chars == 0
    assert ids["n-gram Jaccard join"] == sorted((d is None, d or 0) for d in (1, 2, 3, None, 6, 7))
    assert ids["benchmark decontamination"] == [x for x in every if x[1] not in (7, 8)]
    assert {r.doc_id for r in got["packing"].select("doc_id").distinct().collect()} == {d for d, *_ in HARD}
    out = corpus_pipeline.run(spark, str(tmp_path))
    assert {r.doc_id for r in out.select("doc_id").distinct().collect()} == {1, 2, 3, None, 4, 6}


def test_stages_on_empty_tables(spark, tmp_path):
    small_tables(spark, str(tmp_path), [])
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, str(tmp_path)).count() == 0
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_near_duplicates_stage_keeps_the_smallest_of_each_group(spark):
    """Against sets of shingles compared pair by pair."""
    docs = common.table(spark, SF, "documents")
    texts = {r.doc_id: r.text or "" for r in docs.collect()}
    sets = {}
    for d, t in texts.items():
        w = t.translate({i: i + 32 for i in range(65, 91)}).replace("\x0b", " ").replace("\x0c", " ")
        w = [x for x in w.replace("\t", " ").replace("\r", " ").replace("\n", " ").split(" ") if x]
        sets[d] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or ({tuple(w)} if w else set())
    up = {d: d for d in sets}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[:i]:
            if sets[a] and sets[b] and 100 * (o := len(sets[a] & sets[b])) >= 80 * (len(sets[a]) + len(sets[b]) - o):
                x, y = find(a), find(b)
                up[max(x, y)] = min(x, y)
    got = {r.doc_id for r in corpus_pipeline.STAGES[2][1](spark, docs, SF).collect()}
    assert got == {d for d in ids if find(d) == d}


def own_mb() -> float:
    return sum(map(int, re.findall(r"\nPss_Anon:\s+(\d+)", Path("/proc/self/smaps_rollup").read_text()))) / 1024


@pytest.mark.skipif(not hasattr(ctypes.CDLL(None), "malloc_trim"), reason="this C library gives memory back by itself or not at all")
def test_a_worker_keeps_no_freed_memory():
    """The function that a stage sends to the workers, run here: what it freed goes back to the system."""
    words = [f"word{i}" for i in range(50_000)]
    draw = random.Random(1)
    batch = pa.RecordBatch.from_pydict({"doc_id": list(range(4000)), "text": [" ".join(draw.choices(words, k=1500)) for _ in range(4000)]})
    docs = mock.Mock()
    docs.sparkSession.sparkContext.broadcast = lambda model: SimpleNamespace(value=model)
    quality.keep_good(docs, quality.AdditiveModel([], [], 30.0, [], []))
    run = docs.mapInArrow.call_args[0][0]
    pa.default_memory_pool().release_unused()
    ctypes.CDLL(None).malloc_trim(0)
    before = own_mb()
    assert sum(b.num_rows for b in run(iter([batch]))) == 4000
    assert own_mb() - before < 20


def test_all_functions_of_the_pipeline_give_memory_back(spark, monkeypatch):
    sent = []
    for kind, name in (("pyspark.sql.classic.dataframe.DataFrame", "mapInArrow"), ("pyspark.sql.group.GroupedData", "applyInArrow"), ("pyspark.sql.pandas.group_ops.PandasCogroupedOps", "applyInArrow")):
        owner = pytest.importorskip(kind.rpartition(".")[0]).__dict__[kind.rpartition(".")[2]]
        real = getattr(owner, name)
        monkeypatch.setattr(owner, name, lambda self, run, *rest, real=real: sent.append(run) or real(self, run, *rest))
    docs = common.table(spark, SF, "documents")
    for _, stage in corpus_pipeline.STAGES:
        stage(spark, docs, SF)
    assert len(sent) >= 12 and {f.__qualname__.partition(".")[0] for f in sent} == {"lean"}


def test_a_worker_that_waits_remembers_no_pieces(spark, monkeypatch):
    monkeypatch.setattr(packing, "TaskContext", mock.Mock(**{"get.return_value.partitionId.return_value": 0}))
    docs = mock.Mock()
    packing.pack(docs)
    run = docs.select.return_value.mapInArrow.call_args[0][0]
    batch = pa.RecordBatch.from_pydict({"doc_id": [1, 2], "text": ["some words to remember", None]})
    assert {x for b in run(iter([batch])) for x in b.column("doc_id").to_pylist()} == {1, 2}
    assert not tokenise.encoder(tokenise.vocabulary_path(), tokenise.END_ID).known
