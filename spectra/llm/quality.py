"""Quality classifier: a generalised additive model with pairwise interactions over text features.

Features are binned at quantiles of the training rows. Cyclic boosting visits the features in turn and adds a shallow
tree, fitted to the current gradients over that feature's bins, to the feature's lookup table; then the pairs of
features with the largest remaining gain get tables of their own on coarser bins, boosted by trees of two cuts, one on
each feature, that part the pair's bins into quadrants. A score is the
logistic of a constant plus one table entry a feature and a pair, added for whole batches at once.

The model is trained on the driver on at most ``max_rows`` labelled rows, those whose hashed ids come first; the ids are
the only thing that is sorted. Scoring reads every document once, whole, without a shuffle.

Defined results: a null or empty text has all counts zero and gets a score like any other; labels that are null, or of
a document that isn't there, are ignored; without labelled rows of both kinds every score is the share of label 1 (1.0
without any); ``score`` has its own columns only, ``keep_good`` those of its input.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

#: Words of a text whose repetition within this distance counts as stutter.
FEATURES = ("log_chars", "log_words", "word_length", "word_length_sd", "letters", "digits", "upper", "stops", "symbols", "spaces", "non_ascii", "distinct_words", "top_word", "stutter", "odd_endings", "repeated_lines", "line_length", "byte_entropy")
_BYTES = np.arange(256)
_CLASS = np.full(256, 4)  # other symbols
_CLASS[[b for b in range(256) if chr(b).isascii() and chr(b).isalpha()]] = 0
_CLASS[48:58] = 1
_CLASS[[9, 10, 11, 12, 13, 32]] = 2
_CLASS[[ord(c) for c in ".,;:!?'\"()-"]] = 3
_CLASS[128:] = 5
_UPPER = (_BYTES >= 65) & (_BYTES <= 90)


def features(text: str | None) -> list[float]:
    text = text or ""
    raw = text.encode("utf-8", "surrogatepass")
    counts = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    kinds = np.bincount(_CLASS, counts, 6)
    total = max(1, len(raw))
    words = raw.split()
    n = len(words)
    lengths = np.fromiter(map(len, words), np.int64, n)
    seen: dict[bytes, int] = {}
    for w in words:
        seen[w] = seen.get(w, 0) + 1
    lines = [x for x in raw.split(b"\n") if x]
    share = counts[counts > 0] / total
    some = max(1, n)
    return [
        float(np.log1p(len(text))), float(np.log1p(n)), float(lengths.mean()) if n else 0.0, float(lengths.std()) if n else 0.0,
        kinds[0] / total, kinds[1] / total, counts[_UPPER].sum() / total, kinds[3] / total, kinds[4] / total, kinds[2] / total, kinds[5] / total,
        len(seen) / some, max(seen.values(), default=0) / some, sum(map(bytes.__eq__, words, words[1:])) / some,
        sum(w[-1] < 128 and _CLASS[w[-1]] == 4 for w in words) / some, 1 - len(set(lines)) / max(1, len(lines)), float(np.log1p(total / max(1, len(lines)))), float(-(share * np.log2(share)).sum()),
    ]


def _feature_table(texts) -> np.ndarray:
    return np.array([features(t) for t in texts], np.float64).reshape(-1, len(FEATURES))


def _step(g: np.ndarray, h: np.ndarray, leaves: int, ridge: float) -> np.ndarray:
    """A tree of at most ``leaves`` ranges over ordered bins that fits -g/h: the best split first, again and again."""
    cg, ch = np.concatenate([[0], np.cumsum(g)]), np.concatenate([[0], np.cumsum(h)])

    def best(a: int, b: int):
        if b - a < 2:
            return 0.0, a
        at = np.arange(a + 1, b)
        gl, hl = cg[at] - cg[a], ch[at] - ch[a]
        gr, hr = cg[b] - cg[at], ch[b] - ch[at]
        gain = gl**2 / (hl + ridge) + gr**2 / (hr + ridge) - (cg[b] - cg[a]) ** 2 / (ch[b] - ch[a] + ridge)
        i = int(np.argmax(gain))
        return float(gain[i]), int(at[i])

    parts = [(*best(0, len(g)), 0, len(g))]
    while len(parts) < leaves:
        i = max(range(len(parts)), key=lambda k: parts[k][0])
        gain, cut, a, b = parts[i]
        if gain <= 1e-9:
            break
        parts[i : i + 1] = [(*best(a, cut), a, cut), (*best(cut, b), cut, b)]
    out = np.zeros(len(g))
    for _, _, a, b in parts:
        out[a:b] = -(cg[b] - cg[a]) / (ch[b] - ch[a] + ridge)
    return out


def _quadrants(g: np.ndarray, h: np.ndarray, ridge: float) -> tuple[float, np.ndarray]:
    """(gain, step table) of the tree with one cut on each axis, or none on one, that fits -g/h best over a grid of bins."""

    def corners(x):
        """Sums of the four quadrants of every pair of cuts; a cut at 0 parts nothing."""
        low = np.zeros((x.shape[0] + 1, x.shape[1] + 1))
        low[1:, 1:] = x.cumsum(0).cumsum(1)
        a, rows, cols, whole = low[:-1, :-1], low[:-1, -1:], low[-1:, :-1], low[-1, -1]
        return np.stack([a, rows - a, cols - a, whole - rows - cols + a])

    gs, hs = corners(g), corners(h)
    gain = (gs**2 / (hs + ridge)).sum(0)
    i, j = np.unravel_index(int(gain.argmax()), gain.shape)
    value = (-gs[:, i, j] / (hs[:, i, j] + ridge)).reshape(2, 2)
    return float(gain[i, j] - gs[3, 0, 0] ** 2 / (hs[3, 0, 0] + ridge)), value[np.ix_((np.arange(g.shape[0]) >= i).astype(int), (np.arange(g.shape[1]) >= j).astype(int))]


class AdditiveModel:
    """Lookup tables by feature and by pair of features."""

    def __init__(self, edges, coarse, base, tables, pairs):
        self.edges, self.coarse, self.base, self.tables, self.pairs = edges, coarse, base, tables, pairs

    def bins(self, x: np.ndarray, edges) -> list[np.ndarray]:
        return [np.searchsorted(e, x[:, j], "right") for j, e in enumerate(edges)]

    def margin(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.base)
        if self.tables:
            for table, b in zip(self.tables, self.bins(x, self.edges), strict=True):
                out += table[b]
            rough = self.bins(x, self.coarse)
            for (i, j), table in self.pairs:
                out += table[rough[i], rough[j]]
        return out

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.margin(x), -30, 30)))

    @classmethod
    def fit(cls, x: np.ndarray, y: np.ndarray, rounds: int = 60, pair_rounds: int = 30, n_pairs: int = 6, rate: float = 0.15, bins: int = 64, leaves: int = 3, ridge: float = 1.0) -> AdditiveModel:
        if not len(y) or y.min() == y.max():
            p = float(y.mean()) if len(y) else 1.0
            return cls([], [], 30.0 if p == 1 else -30.0, [], [])
        p = y.mean()
        edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(x.shape[1])]
        coarse = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, 9)[1:-1])) for j in range(x.shape[1])]
        model = cls(edges, coarse, float(np.log(p / (1 - p))), [np.zeros(len(e) + 1) for e in edges], [])
        at, rough = model.bins(x, edges), model.bins(x, coarse)
        margin = np.full(len(y), model.base)

        def slopes():
            q = 1 / (1 + np.exp(-margin))
            return q - y, np.maximum(q * (1 - q), 1e-6)

        for _ in range(rounds):
            for table, b in zip(model.tables, at, strict=True):
                g, h = slopes()
                step = rate * _step(np.bincount(b, g, len(table)), np.bincount(b, h, len(table)), leaves, ridge)
                table += step
                margin += step[b]
        g, h = slopes()
        shape = [len(e) + 1 for e in coarse]

        def grid(i: int, j: int, values):
            return np.bincount(rough[i] * shape[j] + rough[j], values, shape[i] * shape[j]).reshape(shape[i], shape[j])

        gains = {(i, j): _quadrants(grid(i, j, g), grid(i, j, h), ridge)[0] for i in range(len(shape)) for j in range(i)}
        for i, j in sorted(gains, key=gains.get, reverse=True)[:n_pairs]:
            model.pairs.append(((i, j), np.zeros((shape[i], shape[j]))))
        for _ in range(pair_rounds):
            for (i, j), table in model.pairs:
                g, h = slopes()
                step = rate * _quadrants(grid(i, j, g), grid(i, j, h), 4 * ridge)[1]
                table += step
                margin += step[rough[i], rough[j]]
        return model


def held_out(id_col: str = "doc_id"):
    """Rows that no model has seen."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", max_rows: int = 20_000) -> AdditiveModel:
    """Fit on at most ``max_rows`` labelled rows outside of the held-out fifth."""
    known = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull() & ~held_out(id_col))
    known = known.select(F.col(id_col).alias("_key"), F.col(label_col).cast("double").alias("_y")).orderBy(F.xxhash64("_key"), "_key", "_y").limit(max_rows)
    rows = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text")).join(F.broadcast(known), F.col("_id") == F.col("_key"))
    schema = pa.schema([("id", pa.int64()), ("y", pa.float64()), ("x", pa.list_(pa.float64()))])

    def run(iterator):
        for b in iterator:
            x = _feature_table(b.column(1).to_pylist())
            yield pa.RecordBatch.from_arrays([b.column(0).cast(pa.int64()), b.column(2), pa.array(list(x), schema.field("x").type)], schema=schema)

    found = rows.select("_id", "_text", "_y").mapInArrow(common.lean(run), "id long, y double, x array<double>").toArrow().sort_by("id")
    x = np.array(found.column("x").to_pylist(), np.float64).reshape(-1, len(FEATURES))
    order = np.lexsort((*x.T, found.column("y").to_numpy(), found.column("id").to_numpy()))
    return AdditiveModel.fit(x[order], found.column("y").to_numpy()[order])


def score(docs: DataFrame, model: AdditiveModel, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.3) -> DataFrame:
    """(id, held_out, score, predicted) of every row."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    schema = pa.schema([("id", pa.int64()), ("score", pa.float64())])

    def run(iterator):
        for b in iterator:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sent.value.score(_feature_table(b.column(1).to_pylist())), pa.float64())], schema=schema)

    out = docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("string")).mapInArrow(common.lean(run), "id long, score double")
    return out.select(F.col("id").alias(id_col), held_out("id").alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, model: AdditiveModel, text_col: str = "text", threshold: float = 0.3) -> DataFrame:
    """Rows of ``docs`` that the model doesn't reject, with all their columns."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(iterator):
        for b in iterator:
            good = sent.value.score(_feature_table(b.column(b.schema.get_field_index(text_col)).to_pylist())) >= threshold
            yield b.filter(pa.array(good))

    return docs.mapInArrow(common.lean(run), docs.schema)
