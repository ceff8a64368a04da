"""Maximum inner product search by score-aware (anisotropic) product quantisation.

A vector is cut into short subvectors, each coded by one of 16 centres, four bits. Centres and codes are fitted to a
loss that weighs the residual's part parallel to the vector more than its orthogonal part: for a query that scores high
with a vector, only the parallel part changes the score. Codes are improved coordinate by coordinate, as the parallel
part couples the subspaces; centres solve the weighted least squares of the loss.

Equal vectors are one candidate that keeps its smallest ids, so a vector that a third of all rows hold takes one place
among a query's best. Each candidate is coded once; the index is a table of blocks of ids and four-bit codes. Queries are
laid out in blocks; a block of queries meets a group of blocks of codes in a task of its own, which scans them with a
table of 16 products a subspace and query and keeps each query's ``rerank`` best approximate scores. The best of all
groups are merged, and only of those the vectors are fetched, once a block of queries, for exact products in double
precision. The model is fitted on the driver on at most ``sample`` vectors, those whose hashed ids come first; every
vector is coded and searched. Directions are coded and lengths kept beside the codes, so long and short vectors are coded
alike.

Whatever the rows, the result is exact: the last of a query's best so far bounds what can still enter, the length of each
vector's residual bounds how far its score by code may be off, and every vector whose code leaves it a chance is scored
exactly. How many those are depends on the rows: with vectors far from any centres the bound leaves out few.

Defined results: vectors that are null, zero, of another length than the commonest of the searched table, or that hold
null or non-finite components take no part, neither as queries nor as candidates; equal scores go to the smaller id;
repeated ids are each candidates but a query never finds its own id; each row of a repeated query id is a query of its
own; an empty table gives an empty result; columns other than id and vector are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common

#: Vectors of a candidate block, queries of a query block, blocks of codes that a task scans, and queries scanned at once.
BLOCK_ROWS, QUERY_ROWS, GROUP_BLOCKS, SCAN_QUERIES = 8192, 1024, 64, 128
#: Queries of a block of the check, which meets one block of codes and vectors in a task.
CHECK_QUERIES = 8192


class Quantiser:
    """Centres (subspace, 16, width) of a four-bit product quantiser with anisotropic loss."""

    def __init__(self, centres: np.ndarray, weight: float):
        self.centres, self.weight = centres, weight

    @property
    def width(self) -> int:
        return self.centres.shape[2]

    def _parts(self, x: np.ndarray) -> np.ndarray:
        m, _, w = self.centres.shape
        return np.pad(x, ((0, 0), (0, m * w - x.shape[1]))).reshape(len(x), m, w)

    def encode(self, x: np.ndarray, sweeps: int = 2) -> np.ndarray:
        """Codes (rows, subspaces) that lower the anisotropic loss coordinate by coordinate."""
        parts = self._parts(x)
        unit = parts / np.linalg.norm(x, axis=1)[:, None, None]
        m = parts.shape[1]
        square = ((parts[:, :, None, :] - self.centres[None]) ** 2).sum(3)
        along = np.einsum("nmw,nmkw->nmk", unit, parts[:, :, None, :] - self.centres[None])
        codes = square.argmin(2)
        rows = np.arange(len(x))
        total = np.take_along_axis(along, codes[:, :, None], 2)[:, :, 0].sum(1)
        for _ in range(sweeps):
            for j in range(m):
                others = total - along[rows, j, codes[:, j]]
                loss = square[:, j] + (self.weight - 1) * (others[:, None] + along[:, j]) ** 2
                codes[:, j] = loss.argmin(1)
                total = others + along[rows, j, codes[:, j]]
        return codes.astype(np.uint8)

    def decode(self, codes: np.ndarray) -> np.ndarray:
        """The vectors that the codes stand for, with zeros up to whole subvectors."""
        return self.centres[np.arange(codes.shape[1])[None], codes].reshape(len(codes), -1)

    def tables(self, queries: np.ndarray) -> np.ndarray:
        """Products of each query with the 16 centres of each subspace."""
        return np.einsum("qmw,mkw->qmk", self._parts(queries), self.centres)

    @classmethod
    def fit(cls, x: np.ndarray, width: int = 2, weight: float = 4.0, rounds: int = 6, seed: int = 7) -> Quantiser:
        random = np.random.default_rng(seed)
        m = -(-x.shape[1] // width)
        parts = np.pad(x, ((0, 0), (0, m * width - x.shape[1]))).reshape(len(x), m, width)
        start = parts[random.choice(len(x), 16, replace=len(x) < 16)].transpose(1, 0, 2)
        model = cls(start.copy(), weight)
        unit = parts / np.linalg.norm(x, axis=1)[:, None, None]
        for _ in range(rounds):
            codes = model.encode(x, 1)
            chosen = model.centres[np.arange(m)[None], codes]
            residual = ((parts - chosen) * unit).sum((1, 2))
            for j in range(m):  # weighted least squares of each centre, the other subspaces held
                others = residual - ((parts[:, j] - chosen[:, j]) * unit[:, j]).sum(1)
                u = unit[:, j]
                target = parts[:, j] + (weight - 1) * u * (others + (u * parts[:, j]).sum(1))[:, None]
                outer = np.eye(width)[None] + (weight - 1) * u[:, :, None] * u[:, None, :]
                for k in range(16):
                    own = codes[:, j] == k
                    if own.any():
                        model.centres[j, k] = np.linalg.solve(outer[own].sum(0), target[own].sum(0))
                chosen[:, j] = model.centres[j, codes[:, j]]
                residual = others + ((parts[:, j] - chosen[:, j]) * u).sum(1)
        return model


def pack4(codes: np.ndarray) -> np.ndarray:
    """Two codes a byte."""
    if codes.shape[1] % 2:
        codes = np.pad(codes, ((0, 0), (0, 1)))
    return codes[:, 0::2] | codes[:, 1::2] << 4


def scan(packed: np.ndarray, tables: np.ndarray) -> np.ndarray:
    """Approximate scores (queries, rows): one table look-up a byte, which adds two subspaces."""
    q, m, _ = tables.shape
    if m % 2:
        tables = np.pad(tables, ((0, 0), (0, 1), (0, 0)))
    pair = (tables[:, 1::2, :, None] + tables[:, 0::2, None, :]).reshape(q, -1, 256).astype(np.float32)
    pair = np.ascontiguousarray(pair.transpose(1, 2, 0))
    out = np.zeros((len(packed), q), np.float32)
    for j in range(packed.shape[1]):  # the queries lie side by side, so a look-up copies a run
        out += pair[j].take(packed[:, j], 0)
    return out.T


def usable(df: DataFrame, id_col: str, vec_col: str, length: int | None = None) -> tuple[DataFrame, int]:
    """Rows (_id, _v) that take part, and the length of their vectors: the given one, or the commonest."""
    v = F.col("_v")
    rows = df.select(F.col(id_col).cast("long").alias("_id"), F.col(vec_col).cast("array<double>").alias("_v")).where(F.col("_id").isNotNull() & v.isNotNull())
    fine = F.forall(v, lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c) < float("inf"))) & F.exists(v, lambda c: c != 0)
    rows = rows.where(fine)
    if length is None:
        size = rows.groupBy(F.size("_v").alias("n")).count().orderBy(F.desc("count"), "n").first()
        length = size.n if size else 0
    return rows.where(F.size("_v") == length), length


def train(rows: DataFrame, sample: int = 8192, **options) -> Quantiser | None:
    """Fit on the directions of the ``sample`` vectors whose hashed ids come first."""
    found = rows.orderBy(F.xxhash64("_id"), "_id").limit(sample).toArrow().column("_v")
    return Quantiser.fit(_directions(_matrix(found))[0], **options) if len(found) else None


def _matrix(column: pa.ChunkedArray) -> np.ndarray:
    """A column of vectors of one length as rows."""
    return np.asarray(pa.concat_arrays(column.chunks).flatten(), np.float64).reshape(len(column), -1)


def _directions(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rows of length one, and their lengths; no square of a component overflows or vanishes."""
    top = np.abs(x).max(1)
    x = x / top[:, None]
    norm = np.linalg.norm(x, axis=1)
    with np.errstate(over="ignore"):
        return x / norm[:, None], np.minimum(top * norm, np.finfo(float).max)


def distinct_vectors(rows: DataFrame, top: int) -> DataFrame:
    """(key, ids, _v): each vector once, with its ``top + 1`` smallest ids, the first of which is its key."""
    place = Window.partitionBy("_v").orderBy("_id")
    few = rows.withColumn("at", F.row_number().over(place)).where(F.col("at") <= top + 1)
    out = few.groupBy("_v").agg(F.sort_array(F.collect_list("_id")).alias("ids"))
    # of vectors with one id, one has it as its key; the others are told apart by their contents
    return out.select(F.col("ids")[0].alias("key"), F.xxhash64("_v").alias("mark"), "ids", "_v")


_CODES = pa.schema([("c", pa.int32()), *[(n, pa.binary()) for n in ("keys", "marks", "norms", "codes", "misses", "vectors", "many", "ids")]])
_CODES_SQL = ", ".join(["c int", *[f"{f.name} binary" for f in list(_CODES)[1:]]])


def _code_block(model: Quantiser):
    """One row a block, with each column end to end: keys, lengths and codes; for the check, residuals, vectors and ids."""

    def run(t: pa.Table) -> pa.Table:
        key, mark = (t.column(n).to_numpy() for n in ("key", "mark"))
        order = np.lexsort((mark, key))
        x = _matrix(t.column("_v"))[order]
        unit, norm = _directions(x)
        codes = model.encode(unit)
        miss = np.linalg.norm(model.decode(codes)[:, : x.shape[1]] - unit, axis=1)
        ids = t.column("ids").take(pa.array(order)).to_pylist()
        cols = [key[order].astype("<i8"), mark[order].astype("<i8"), norm, pack4(codes), miss, x, np.array([len(i) for i in ids], "<i8"), np.concatenate([np.array(i, "<i8") for i in ids])]
        return pa.Table.from_arrays([t.column("c").slice(0, 1), *[pa.array([v.tobytes()], pa.binary()) for v in cols]], schema=_CODES)

    return run


def build_index(distinct: DataFrame, model: Quantiser, n: int) -> DataFrame:
    """The stored codes of ``n`` distinct vectors, a row a block; blocks of long vectors have fewer rows."""
    rows = max(64, min(BLOCK_ROWS, BLOCK_ROWS * 256 // (model.centres.shape[0] * model.width)))
    blocks = max(1, -(-n // rows))
    laid = distinct.select("key", "mark", "ids", "_v").withColumn("c", F.pmod(F.xxhash64("key", "mark"), F.lit(blocks)).cast("int")).repartitionById(blocks, "c")
    return common.materialize(laid.groupBy("c").applyInArrow(_code_block(model), _CODES_SQL), "codes")


_NEAR = pa.schema([("q", pa.int32()), ("qid", pa.int64()), ("near", pa.list_(pa.struct([("far", pa.float64()), ("key", pa.int64()), ("mark", pa.int64())])))])
_NEAR_SQL = "q int, qid long, near array<struct<far: double, key: long, mark: long>>"


def best_of_scan(codes: list[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]], tables: np.ndarray, keep: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Approximate scores, keys and marks (queries, at most ``keep``) of the best of several blocks of codes."""
    score = np.empty((len(tables), 0))
    key = mark = np.empty((len(tables), 0), np.int64)
    for k, m, norm, packed in codes:
        near = scan(packed, tables) * norm
        score, key, mark = (np.concatenate(x, 1) for x in ((score, near), (key, np.broadcast_to(k, near.shape)), (mark, np.broadcast_to(m, near.shape))))
        if score.shape[1] > keep:
            best = np.argpartition(-score, keep - 1, axis=1)[:, :keep]
            score, key, mark = (np.take_along_axis(x, best, 1) for x in (score, key, mark))
    return score, key, mark


def _scan_group(model: Quantiser, keep: int):
    """A group of blocks of codes against a block of queries."""

    def run(key, codes: pa.Table, queries: pa.Table) -> pa.Table:
        if not codes.num_rows or not queries.num_rows:
            return _NEAR.empty_table()
        order = np.argsort(codes.column("c").to_numpy())
        held = []
        for i in order.tolist():
            k, m, norm, packed = (np.frombuffer(codes.column(n)[i].as_py(), kind) for n, kind in (("keys", "<i8"), ("marks", "<i8"), ("norms", "<f8"), ("codes", np.uint8)))
            held.append((k, m, norm, packed.reshape(len(k), -1)))
        qid, x, out = queries.column("qid").to_numpy(), _directions(_matrix(queries.column("_v")))[0], []
        for low in range(0, len(x), SCAN_QUERIES):
            s, k, m = best_of_scan(held, model.tables(x[low : low + SCAN_QUERIES]), keep)
            rows = pa.StructArray.from_arrays([pa.array(v.ravel(), t) for v, t in ((-s, pa.float64()), (k, pa.int64()), (m, pa.int64()))], names=["far", "key", "mark"])
            out.append(pa.ListArray.from_arrays(pa.array(np.arange(len(s) + 1) * s.shape[1], pa.int32()), rows))
        return pa.Table.from_arrays([pa.array(np.full(len(qid), key[2].as_py()), pa.int32()), pa.array(qid), pa.chunked_array(out)], schema=_NEAR)

    return run


_LEAST_SQL = "qid long, _id long, _v array<double>, least double"


def _products(x: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Inner products of rows, summed in the same order wherever they are made."""
    with np.errstate(over="ignore", invalid="ignore"):
        return (x * q).sum(1)


def _bound_exactly(top: int):
    """A block of queries with their best keys, and the vectors of those keys: the score of each query's last of ``top``.

    It is minus infinity for a query with fewer than ``top`` scores.
    """

    def run(key, queries: pa.Table, vectors: pa.Table) -> pa.Table:
        least = np.full(queries.num_rows, -np.inf)
        if queries.num_rows and vectors.num_rows:
            c, own = _matrix(vectors.column("_v")), vectors.column("ids").to_pylist()
            place = {km: i for i, km in enumerate(zip(vectors.column("key").to_pylist(), vectors.column("mark").to_pylist(), strict=True))}
            near = pa.concat_arrays(queries.column("near").chunks)
            many, near = near.value_lengths().to_numpy(), near.flatten()
            pool = np.array([place[km] for km in zip(near.field("key").to_pylist(), near.field("mark").to_pylist(), strict=True)], np.int64)
            for at, (q_id, q, end, n) in enumerate(zip(queries.column("_id").to_pylist(), _matrix(queries.column("_v")), np.cumsum(many), many, strict=True)):
                own_pool = pool[end - n : end]
                score = np.repeat(_products(c[own_pool], q[None]), [len(own[i]) - own[i].count(q_id) for i in own_pool])
                score = score[~np.isnan(score)]
                if len(score) >= top:
                    least[at] = np.partition(score, len(score) - top)[len(score) - top]
        return queries.select(["qid", "_id", "_v"]).append_column("least", pa.array(least))

    return run


_RANKED = pa.schema([("qid", pa.int64()), ("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.float64())])
_RANKED_SQL = "qid long, query_id long, vec_id long, score double"


def may_enter(model: Quantiser, packed: np.ndarray, miss: np.ndarray, norm: np.ndarray, unit: np.ndarray, length: np.ndarray, least: np.ndarray) -> np.ndarray:
    """(queries, rows): whether a row's score may reach the query's least one, by its code and the length of its residual."""
    slack = (model.centres.shape[0] + 16) * 1.2e-7 * (1 + miss)  # of sums in single precision
    with np.errstate(over="ignore"):
        most = (scan(packed, model.tables(unit)) + (miss + slack)) * norm * length[:, None] + 1e-320
    return ~(most < least[:, None])


def _check_block(model: Quantiser, top: int):
    """A block of codes and vectors against a block of queries: the best ``top`` of all rows that may reach a query's least score."""

    def exact(x, norm, rows, q, length, least, keep):
        """(query, row, score) of those kept whose score reaches the least one."""
        with np.errstate(over="ignore", invalid="ignore"):
            about = q @ x[rows].T
            keep = keep[:, rows] & ~(about < least[:, None] - 1e-12 * length[:, None] * norm[rows])
        i, j = np.nonzero(keep)
        score = np.concatenate([np.empty(0), *(_products(x[rows[j[a : a + (1 << 17)]]], q[i[a : a + (1 << 17)]]) for a in range(0, len(i), 1 << 17))])
        fine = (score >= least[i]) | (least[i] == -np.inf)
        return i[fine], rows[j[fine]], score[fine]

    def run(key, block: pa.Table, queries: pa.Table) -> pa.Table:
        out = []
        for row in block.to_pylist() if queries.num_rows else []:
            miss, norm, many, ids = (np.frombuffer(row[n], kind) for n, kind in (("misses", "<f8"), ("norms", "<f8"), ("many", "<i8"), ("ids", "<i8")))
            packed, x = np.frombuffer(row["codes"], np.uint8).reshape(len(norm), -1), np.frombuffer(row["vectors"], "<f8").reshape(len(norm), -1)
            first = np.cumsum(many) - many
            qid, own, least, v = queries.column("qid").to_numpy(), queries.column("_id").to_numpy(), queries.column("least").to_numpy(), _matrix(queries.column("_v"))
            for low in range(0, len(v), SCAN_QUERIES):
                some = slice(low, low + SCAN_QUERIES)
                unit, length = _directions(v[some])
                keep = may_enter(model, packed, miss, norm, unit, length, least[some])
                i, j, score = exact(x, norm, np.flatnonzero(keep.any(0)), v[some], length, least[some], keep)
                n = many[j]
                at = np.repeat(first[j] - np.cumsum(n) + n, n) + np.arange(int(n.sum()))
                i, score, vec = np.repeat(i, n) + low, np.repeat(score, n), ids[at]
                other = vec != own[i]
                i, score, vec = i[other], score[other], vec[other]
                order = np.lexsort((vec, -score, i))
                i, score, vec = i[order], score[order], vec[order]
                start = np.searchsorted(i, i)
                best = np.arange(len(i)) - start < top
                out.append((qid[i[best]], own[i[best]], vec[best], score[best]))
        if not out:
            return _RANKED.empty_table()
        return pa.Table.from_arrays([pa.array(np.concatenate(x), f.type) for x, f in zip(zip(*out, strict=True), _RANKED, strict=True)], schema=_RANKED)

    return run


def _met(codes: DataFrame, asked: DataFrame, groups: int, query_blocks: int):
    """Each group g of codes with each block q of queries, as grouped sides for a cogroup."""
    pairs = min(groups * query_blocks, 1 << 16)
    place = (F.col("g").cast("long") * query_blocks + F.col("q")).alias("pair")
    left = codes.withColumn("q", F.explode(F.sequence(F.lit(0), F.lit(query_blocks - 1))))
    right = asked.withColumn("g", F.explode(F.sequence(F.lit(0), F.lit(groups - 1))))
    left, right = (x.withColumn("part", F.pmod(place, F.lit(pairs)).cast("int")).repartitionById(pairs, "part") for x in (left, right))
    return left.groupBy("part", "g", "q").cogroup(right.groupBy("part", "g", "q"))


def search(df: DataFrame, queries: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", top: int = 20, rerank: int = 256, sample: int = 8192, width: int = 2, weight: float = 4.0) -> DataFrame:
    """(query_id, rank, vec_id, score): the ``top`` rows of ``df`` with the largest inner product for each query.

    Of each query's candidates the ``rerank`` best by their codes are scored exactly first, then all others that their codes
    don't rule out.
    """
    rows, length = usable(df, id_col, vec_col)
    distinct = common.materialize(distinct_vectors(rows, top), "vectors")
    model = train(distinct.select(F.col("key").alias("_id"), "_v"), sample, width=width, weight=weight) if length else None
    if model is None:
        return df.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    index = build_index(distinct, model, distinct.count())
    asked = usable(queries, id_col, vec_col, length)[0].withColumn("qid", F.monotonically_increasing_id())
    asked = common.materialize(asked, "queries")
    n_asked, n_blocks = asked.count(), index.count()
    blocks_of = lambda rows: max(1, -(-n_asked // rows))
    block = lambda n: F.pmod(F.xxhash64("qid"), F.lit(n)).cast("int")
    query_blocks, groups = blocks_of(QUERY_ROWS), max(1, -(-n_blocks // GROUP_BLOCKS))
    asked = asked.withColumn("q", block(query_blocks))
    codes = index.select("c", "keys", "marks", "norms", "codes").withColumn("g", F.pmod("c", F.lit(groups)).cast("int"))
    near = _met(codes, asked, groups, query_blocks).applyInArrow(_scan_group(model, rerank), _NEAR_SQL)
    # the best of 64 groups and then of all, so that no merge holds more than 64 or groups / 64 lists
    best = lambda x: F.slice(F.sort_array(F.flatten(F.collect_list("near"))), 1, rerank).alias("near")
    if groups > 64:
        near = near.groupBy("q", "qid", F.pmod(F.xxhash64(F.col("near")[0]), F.lit(-(-groups // 64))).alias("part")).agg(best(near))
    pool = common.materialize(near.groupBy("q", "qid").agg(best(near)), "pools")
    wanted = pool.select("q", F.explode("near").alias("x")).select("q", "x.key", "x.mark").distinct()
    vectors = wanted.join(distinct, ["key", "mark"]).select(F.col("q").alias("vq"), "key", "mark", "ids", "_v")
    own = pool.join(asked.select("qid", "_id", "_v"), "qid").select("q", "qid", "_id", "_v", "near")
    bounds = own.groupBy("q").cogroup(vectors.groupBy("vq")).applyInArrow(_bound_exactly(top), _LEAST_SQL)
    query_blocks = blocks_of(CHECK_QUERIES)
    found = _met(index.withColumn("g", F.col("c")), bounds.withColumn("q", block(query_blocks)), n_blocks, query_blocks).applyInArrow(_check_block(model, top), _RANKED_SQL)
    place = Window.partitionBy("qid").orderBy(F.isnan("score"), F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(place)).where(F.col("rank") <= top).select("query_id", "rank", "vec_id", "score")
