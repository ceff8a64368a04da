"""Benchmark decontamination: BM25 over an inverted index of the items, searched with block-max WAND.

Every training document is cut into overlapping passages, twice as long as the longest item and starting every such
length, so each place where an item may lie is inside of one passage. Each passage is a query. An item's postings carry
its BM25 impact divided by the sum of its impacts, so a score is the share of the item's weight that the passage covers
and one threshold serves all items. All items at or above the threshold are retrieved: the search skips by the largest
impact of a term, then by the largest impact of a block of its postings, and never stops at a number of results.
Before that, terms are parted as in max-score pruning: the commonest terms are set aside as long as no item draws more
than half of the threshold from them. A passage is searched only if, for some item, the postings of its other terms add
up to the threshold less what the set-aside terms can give; all passages of a document are bounded at once.

A retrieved pair is verified on words: the item's question (all sentences but the last, or its first half) and its
answer (the rest) must both lie in the passage to the given share of their word trigrams.

An item of fewer than ``min_words`` words has too few trigrams for shares: all its words must lie in the passage, one
after the other.

Words are runs of letters and digits in lower case, and single characters of Han and kana, which are written without
spaces. The index is built on the driver from the benchmark table and sent to the tasks; the documents are read once,
whole, without a shuffle. A benchmark of more than ``PART_BYTES`` is cut by item into several indexes, one built and sent
at a time, which share the counts of the whole benchmark, so they find what one index would; the documents are read once
an index.

Defined results: null and empty texts match nothing, nor do items without a word or with a null id; repeated items count
once, and the texts of one item id give one hit with the best of their scores; rows with a null id give hits with a null
id, and ``drop_leaked`` keeps them or not by their text like any other row; repeated rows give repeated hits; an empty
benchmark gives no hits. ``find_leaks`` has its own columns, ``drop_leaked`` those of its input.
"""

from __future__ import annotations

import functools
import math
import re
from collections import Counter
from dataclasses import dataclass
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

_NO_SPACES = "\u3040-\u30ff\u3400-\u9fff\uf900-\ufaff"
_WORD = re.compile(rf"[^\W_{_NO_SPACES}]+|[{_NO_SPACES}]")
_SENTENCE = re.compile(r"(?<=[.!?])\s+")
_HIT = pa.schema([("doc_id", pa.int64()), ("item_id", pa.int64()), ("score", pa.float64()), ("question_share", pa.float64()), ("answer_share", pa.float64()), ("n_passages", pa.int64())])
_HIT_SQL = "doc_id long, item_id long, score double, question_share double, answer_share double, n_passages long"
#: Bytes of benchmark items of an index, which is sent to every task.
PART_BYTES = 32 << 20
BLOCK = 16


def words_of(text: str | None) -> list[str]:
    return _WORD.findall(text.lower()) if text else []


def question_and_answer(text: str) -> tuple[list[str], list[str]]:
    parts = [w for w in map(words_of, _SENTENCE.split(text.strip())) if w]
    if len(parts) > 1 and len(parts[-1]) >= 3:
        return [w for p in parts[:-1] for w in p], parts[-1]
    every = [w for p in parts for w in p]
    return every[: (len(every) + 1) // 2], every[(len(every) + 1) // 2 :]


def _grams(words: list[str]) -> Counter:
    n = min(3, len(words))
    return Counter(zip(*(words[i:] for i in range(n)), strict=False)) if n else Counter()


def overlap(part: list[str], passage: list[str]) -> float:
    """Share of the part's word trigrams (with their number) that the passage has; 1 for an empty part."""
    own = _grams(part)
    n = min(3, len(part))
    there = Counter(zip(*(passage[i:] for i in range(n)), strict=False)) if n else Counter()
    return (own & there).total() / own.total() if own else 1.0


@dataclass
class Counts:
    """What the scores of an item take from the whole benchmark."""

    items: int
    words: int
    longest: int
    freq: dict[str, int]

    @classmethod
    def of(cls, words: list[list[str]]) -> Counts:
        return cls(len(words), sum(map(len, words)), max(map(len, words), default=1), Counter(t for w in words for t in set(w)))


class ItemIndex:
    """Inverted index of the items: postings by term in item order, cut into blocks with their largest impact."""

    def __init__(self, items: list[tuple[int, str]], min_words: int = 8, k1: float = 1.2, b: float = 0.75, counts: Counts | None = None):
        held = [(i, t, w) for i, t in dict.fromkeys(items) if i is not None and t and (w := words_of(t))]
        counts = counts or Counts.of([w for _, _, w in held])
        self.ids, self.texts = [i for i, _, _ in held], [t for _, t, _ in held]
        self.longest = counts.longest
        mean, freq = counts.words / max(1, counts.items), counts.freq
        self.term = {t: k for k, t in enumerate(sorted({t for _, _, w in held for t in w}))}
        postings: list[list[tuple[int, float]]] = [[] for _ in self.term]
        for at, (_, _, w) in enumerate(held):
            tf = Counter(w)
            weight = {t: math.log(1 + (counts.items - freq[t] + 0.5) / (freq[t] + 0.5)) * n * (k1 + 1) / (n + k1 * (1 - b + b * len(w) / mean)) for t, n in tf.items()}
            whole = sum(weight.values())
            for t, x in weight.items():
                postings[self.term[t]].append((at, x / whole))
        self.items = [np.array([i for i, _ in p], np.int64) for p in postings]
        self.impact = [np.array([x for _, x in p]) for p in postings]
        self.block_max = [np.maximum.reduceat(x, np.arange(0, len(x), BLOCK)) for x in self.impact]
        self.top = np.array([x.max() for x in self.impact] + [0.0])  # the last is for words that no item has
        self.parts = [question_and_answer(t) for t in self.texts]
        self.short = [f" {' '.join(w)} " if len(w) < min_words else "" for _, _, w in held]
        self._bounds: dict[float, tuple] = {}

    def bounds(self, threshold: float) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(start of each term's essential postings, their items, their impacts, what each item needs from them)."""
        if threshold not in self._bounds:
            aside = np.zeros(len(self.ids))
            essential = np.ones(len(self.term), bool)
            for t in sorted(range(len(self.term)), key=lambda t: -len(self.items[t])):
                if (aside[self.items[t]] + self.impact[t]).max() <= threshold / 2:
                    aside[self.items[t]] += self.impact[t]
                    essential[t] = len(self.items[t]) == 0
            kept = [(self.items[t], self.impact[t]) if essential[t] else (self.items[t][:0], self.impact[t][:0]) for t in range(len(self.term))]
            kept.append((np.empty(0, np.int64), np.empty(0)))
            first = np.concatenate([[0], np.cumsum([len(i) for i, _ in kept])])
            self._bounds[threshold] = first, np.concatenate([i for i, _ in kept]), np.concatenate([x for _, x in kept]), threshold - aside
        return self._bounds[threshold]

    def may_hold(self, terms: np.ndarray, threshold: float) -> np.ndarray:
        """Numbers of the passages that some item may be found in; passage p spans strides p and p + 1."""
        first, items, impacts, need = self.bounds(threshold)
        at = np.flatnonzero(first[terms + 1] > first[terms])
        if not len(at):
            return at
        cell, n = at // self.longest, len(self.term)
        own = np.unique(np.concatenate([cell, cell - 1]) * n + np.concatenate([terms[at], terms[at]]))  # a term counts once a passage
        term, passage = own % n, own // n
        size = first[term + 1] - first[term]
        posting = np.repeat(first[term] - np.cumsum(size) + size, size) + np.arange(int(size.sum()))
        key = np.repeat(passage, size) * len(self.ids) + items[posting]
        order = np.argsort(key, kind="stable")
        key = key[order]
        start = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        reach, keys = np.add.reduceat(impacts[posting][order], start), key[start]
        found = np.unique(keys[reach >= need[keys % len(self.ids)] - 1e-9] // len(self.ids))
        last = max(0, -(-len(terms) // self.longest) - 2)
        return np.unique(np.clip(found, 0, last))

    def search(self, terms: list[int], threshold: float) -> list[tuple[int, float]]:
        """(item, score) of all items whose score over the distinct terms is at least the threshold."""
        cursors, out = [[t, 0] for t in terms], []
        low = threshold - 1e-12
        while True:
            cursors = [c for c in cursors if c[1] < len(self.items[c[0]])]
            cursors.sort(key=lambda c: self.items[c[0]][c[1]])
            reach, pivot = 0.0, None
            for at, c in enumerate(cursors):
                reach += self.top[c[0]]
                if reach >= low:
                    pivot = at
                    break
            if pivot is None:
                return out
            item = int(self.items[cursors[pivot][0]][cursors[pivot][1]])
            while pivot + 1 < len(cursors) and self.items[cursors[pivot + 1][0]][cursors[pivot + 1][1]] == item:
                pivot += 1
            ahead, ends = 0.0, []
            for c in cursors[: pivot + 1]:  # the block that may hold the item, without moving the cursor
                at = c[1] + int(np.searchsorted(self.items[c[0]][c[1] :], item))
                if at < len(self.items[c[0]]):
                    block = at // BLOCK
                    ahead += self.block_max[c[0]][block]
                    ends.append(int(self.items[c[0]][min(len(self.items[c[0]]), (block + 1) * BLOCK) - 1]))
            if ahead < low:  # no item up to the nearest end of a block, or before the next cursor's, can reach it
                target = min(ends, default=item) + 1
                if pivot + 1 < len(cursors):
                    target = min(target, int(self.items[cursors[pivot + 1][0]][cursors[pivot + 1][1]]))
                target = max(target, item + 1)
                for c in cursors[: pivot + 1]:
                    c[1] += int(np.searchsorted(self.items[c[0]][c[1] :], target))
                continue
            score = 0.0
            for c in cursors[: pivot + 1]:
                c[1] += int(np.searchsorted(self.items[c[0]][c[1] :], item))
                if c[1] < len(self.items[c[0]]) and self.items[c[0]][c[1]] == item:
                    score += float(self.impact[c[0]][c[1]])
                    c[1] += 1
            if score >= low:
                out.append((item, score))

    def leaks(self, text: str | None, threshold: float, share: float) -> list[tuple[int, float, float, float, int]]:
        """(item id, best score, question share, answer share, passages) of the items that the text holds."""
        words = words_of(text)
        if not words or not self.ids:
            return []
        none = len(self.term)
        get = self.term.get
        terms = np.fromiter(map(get, words, repeat(none)), np.int64, len(words))
        found: dict[int, list] = {}
        for at in self.may_hold(terms, threshold).tolist():
            a = at * self.longest
            z = min(a + 2 * self.longest, len(words))
            own = np.unique(terms[a:z])
            own = own[own < none]
            for item, score in self.search(own.tolist(), threshold):
                passage = words[a:z]
                if self.short[item]:
                    question = answer = float(self.short[item] in f" {' '.join(passage)} ")
                else:
                    question, answer = (overlap(p, passage) for p in self.parts[item])
                if question >= share and answer >= share:
                    best = found.setdefault(self.ids[item], [0.0, 0.0, 0.0, set()])
                    best[:3] = max(best[:3], [score, question, answer])
                    best[3].add(at)
        return [(i, *found[i][:3], len(found[i][3])) for i in sorted(found)]


def _item_words(items: DataFrame) -> DataFrame:
    """(part, word or null, n): a row for each distinct word of each item, and one for the item with its number of words."""

    def run(iterator):
        for b in iterator:
            for part, text in zip(b.column(0).to_pylist(), b.column(2).to_pylist(), strict=True):
                if own := words_of(text):
                    every = [None, *set(own)]
                    yield pa.RecordBatch.from_pydict({"part": pa.array([part] * len(every), pa.int64()), "word": pa.array(every, pa.string()), "n": pa.array([len(own)] * len(every), pa.int64())})

    return items.mapInArrow(common.lean(run), "part long, word string, n long")


def build_index(items: DataFrame, id_col: str = "item_id", text_col: str = "text", part_bytes: int = PART_BYTES, **options) -> list:
    """Indexes of the items, sent to the tasks (broadcasts of :class:`ItemIndex`): one, or more of a large benchmark.

    The driver holds the items of one index at a time, ``part_bytes`` on average.
    """
    own = items.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text")).where("id is not null and text <> ''").distinct()
    spark = items.sparkSession
    total = own.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    parts = max(1, -(-total // part_bytes))
    if parts == 1:
        return [spark.sparkContext.broadcast(ItemIndex([tuple(r) for r in own.orderBy("id", "text").collect()], **options))]
    own = common.materialize(own.select(F.pmod(F.xxhash64("id"), F.lit(parts)).alias("part"), "id", "text"), "benchmark")
    words = common.materialize(_item_words(own), "benchmark-words")
    whole = words.where("word is null").agg(F.count("*"), F.sum("n"), F.max("n")).first()
    freq = common.materialize(words.where("word is not null").groupBy("word").agg(F.count("*").alias("f")), "benchmark-frequencies")
    out = []
    for part in range(parts):
        held = freq.join(words.where((F.col("part") == part) & F.col("word").isNotNull()).select("word").distinct(), "word", "left_semi")
        counts = Counts(whole[0], whole[1] or 0, whole[2] or 1, {r.word: r.f for r in held.toLocalIterator()})
        rows = own.where(F.col("part") == part).orderBy("id", "text")
        out.append(spark.sparkContext.broadcast(ItemIndex([(r.id, r.text) for r in rows.toLocalIterator()], counts=counts, **options)))
    return out


def find_leaks(docs: DataFrame, indexes: list, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.5, share: float = 0.5) -> DataFrame:
    """One row a document and item that it holds: best score, shares of question and answer, number of passages."""
    rows = docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("string"))

    def hits(sent):
        def run(iterator):
            for b in iterator:
                found = [(doc, *hit) for doc, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True) for hit in sent.value.leaks(text, threshold, share)]
                if found:
                    yield common.record(_HIT, dict(zip(_HIT.names, zip(*found, strict=True), strict=True)))

        return rows.mapInArrow(common.lean(run), _HIT_SQL)

    return functools.reduce(DataFrame.unionAll, [hits(sent) for sent in indexes])


def drop_leaked(docs: DataFrame, indexes: list, text_col: str = "text", threshold: float = 0.5, share: float = 0.5) -> DataFrame:
    """``docs`` without the rows whose text holds an item; the documents are read once, whatever the number of indexes."""

    def clean(sent):
        def run(iterator):
            for b in iterator:
                yield b.filter(pa.array([not sent.value.leaks(t, threshold, share) for t in b.column(b.schema.get_field_index(text_col)).to_pylist()], pa.bool_()))

        return run

    for sent in indexes:
        docs = docs.mapInArrow(common.lean(clean(sent)), docs.schema)
    return docs
