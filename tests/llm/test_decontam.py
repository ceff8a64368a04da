"""Short items, benchmarks in parts, altered passages, ties and repeated items."""

import numpy as np

from spectra.llm import decontam

DOCS = "doc_id long, text string"
ITEMS = "item_id long, text string"


def hits(docs, index):
    return sorted(map(tuple, decontam.find_leaks(docs, index).collect()))


def test_short_items(spark):
    """Items of 1 to 7 words are found where their words follow each other, and nowhere else."""
    items = [(n, " ".join(f"s{n}w{i}" for i in range(n))) for n in range(1, 8)] + [(20, " ".join(f"long{i}" for i in range(30)))]
    docs = [(n, f"before it {t.upper()}, after it") for n, t in items] + [(100 + n, " x ".join(t.split())) for n, t in items if n > 1] + [(300, "nothing")]
    index = decontam.build_index(spark.createDataFrame(items, ITEMS))
    assert {r[:2] for r in hits(spark.createDataFrame(docs, DOCS), index)} == {(n, n) for n, _ in items}
    assert {r.doc_id for r in decontam.drop_leaked(spark.createDataFrame(docs, DOCS), index).collect()} == {d for d, _ in docs if d >= 100}


def test_words_without_spaces(spark):
    index = decontam.build_index(spark.createDataFrame([(1, "東京は日本の首都です"), (2, "大阪")], ITEMS))
    docs = spark.createDataFrame([(1, "問い:東京は日本の首都ですか"), (2, "東京と大阪"), (3, "大きな坂")], DOCS)
    assert {r[:2] for r in hits(docs, index)} == {(1, 1), (2, 2)}


def made(seed=3):
    rng = np.random.default_rng(seed)
    word = lambda: f"w{int(rng.zipf(1.3)) % 400}"
    items = [(i, " ".join(word() for _ in range(int(rng.integers(1, 40))))) for i in range(60)]
    items += [(70, " ".join(f"q{i}" for i in range(20)) + ". The answer is forty two."), (71, None), (None, "no id here at all"), (5, items[5][1]), (6, "another text of the same item id entirely")]
    docs = []
    for d in range(80):
        words = [word() for _ in range(int(rng.integers(0, 200)))]
        if d % 3 == 0:
            text = items[int(rng.integers(60))][1].split()
            for _ in range(int(rng.integers(0, 4))):
                text[int(rng.integers(len(text)))] = f"edit{d}"
            words[len(words) // 2 : len(words) // 2] = text
        docs.append((d, " ".join(words)))
    return items, docs + [(200, None), (201, ""), (None, items[70 - 10][1] if items[60][1] else "")]


def brute(items, docs, threshold=0.5, share=0.5):
    """Every passage scored against every item by the index's own impacts, then verified on trigrams or whole words."""
    index = decontam.ItemIndex(items)
    want = {}
    for d, text in docs:
        words = decontam.words_of(text)
        for at in range(max(1, -(-len(words) // index.longest) - 1)):
            passage = words[at * index.longest : (at + 2) * index.longest]
            for k, (i, own) in enumerate(zip(index.ids, index.texts, strict=True)):
                score = sum(float(x[j]) for t, ids, x in zip(index.term, index.items, index.impact, strict=True) if t in set(passage) and (j := int(np.searchsorted(ids, k))) < len(ids) and ids[j] == k)
                words_own = decontam.words_of(own)
                if len(words_own) < 8:
                    fine = any(passage[a : a + len(words_own)] == words_own for a in range(len(passage)))
                else:
                    fine = all(decontam.overlap(p, passage) >= share for p in decontam.question_and_answer(own))
                if score >= threshold - 1e-9 and fine:
                    want.setdefault((d, i), set()).add(at)
    return {(d, i, len(at)) for (d, i), at in want.items()}


def test_against_brute_force_whole_and_in_parts(spark):
    items, docs = made()
    table, rows = spark.createDataFrame(items, ITEMS), spark.createDataFrame(docs, DOCS)
    one = hits(rows.where("doc_id is not null"), decontam.build_index(table))
    want = brute(items, [x for x in docs if x[0] is not None])
    assert {(r[0], r[1], r[5]) for r in one} == want and len(want) > 20
    parts = decontam.build_index(table, part_bytes=900)
    assert len(parts) > 3
    many = hits(rows.where("doc_id is not null"), parts)
    assert [r[:2] + r[5:] for r in many] == [r[:2] + r[5:] for r in one]
    assert np.allclose([r[2:5] for r in many], [r[2:5] for r in one])
    kept = [sorted((r.doc_id is None, r.doc_id or 0) for r in decontam.drop_leaked(rows, x).collect()) for x in (decontam.build_index(table), parts)]
    assert kept[0] == kept[1] and (False, 200) in kept[0] and (False, 201) in kept[0]


def test_answer_must_be_there(spark):
    question, answer = " ".join(f"q{i}" for i in range(20)) + ".", "The answer is forty two."
    index = decontam.build_index(spark.createDataFrame([(1, f"{question} {answer}")], ITEMS))
    docs = spark.createDataFrame([(1, f"so {question} {answer} yes"), (2, f"so {question} nobody knows it"), (3, f"{answer} that was all")], DOCS)
    assert [r[:2] for r in hits(docs, index)] == [(1, 1)]


def test_clashing_names(spark):
    docs = spark.createDataFrame([(1, "a leaked line of text with more than eight words in it", "x", 1)], "doc_id long, text string, item_id string, score int")
    index = decontam.build_index(spark.createDataFrame([(9, "a leaked line of text with more than eight words in it")], ITEMS))
    assert [r[:2] for r in hits(docs, index)] == [(1, 9)]
    assert decontam.drop_leaked(docs, index).columns == docs.columns
