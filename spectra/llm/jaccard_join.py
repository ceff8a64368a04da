"""Exact word-shingle Jaccard join by vertical partitioning, and the components of its links.

The global shingle order is the order of the shingles' hashes; it is cut into equal ranges, the *fragments*. Round one
sends each block's distinct shingles to their fragments, where document frequencies are added up, and returns those of
shared shingles to the blocks. There each document orders its shingles by (frequency, hash). Two sets of similarity t
share one of the first ``n - ceil(t n) + 1`` shingles of that order, and shingles of frequency one come first, so most
documents have no shared shingle in their prefix and are done.

The shared shingles of the others are cut at the bounds of ``FRAGMENTS`` wider fragments and stored, a row a set and
fragment. Candidate pairs come from the postings of prefix shingles. Each fragment counts the partial overlaps of its
segments of the pairs, whatever other fragments find; the partial overlaps are summed per pair, and
``100 * overlap >= percent * union`` is tested on integers.

A pair is a candidate by its first common shingle: what stands before it in either set is not shared, which bounds the
overlap. So a set whose shingle stands behind more than a ninth (at 80 %) of its own, here a *late* one, can only be linked
with a smaller set that is not late, and of two late ones no pair is made.

Of a posting of more than ``SMALL`` sets not all pairs are made either. Rounds pair its members with one of them, drawn by
a hash that changes with the round; members that are already joined need no pair, so a group of near copies costs rows in
proportion to its size. When pairs of members that aren't late, between different components, are few, or a round joins
little, those that are left are counted, and late ones with members of the sizes that they can be linked with; both in
chunk pairs of bounded size. Identical sets are one candidate, whatever their number. Shingles are compared by 48-bit
hashes; the sizes of the sets are those of 64-bit hashes.

Defined results: null and empty texts have size 0 and link with nothing; texts shorter than a shingle are one shingle;
rows that share an id are one node, linked with whatever any of them is linked with; rows with a null id link with
nothing and keep a null component; only the two columns named are read, and the results have their own columns.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common
from .components import components
from .hashing import WordHashes, ascii_lower_words, shingle_set

_POST = pa.schema([("fragment", pa.int32()), ("block", pa.int32()), ("key", pa.binary()), ("docs", pa.binary())])
_POST_SQL = "fragment int, block int, key binary, docs binary"
_SET_SQL = "doc_id long, n long, sig binary, shared binary, alone long, prefix array<long>"
#: Fragments of candidate sets (more if a set is long) and the bytes that a segment of the longest set is meant to have.
FRAGMENTS, SEGMENT_BYTES = 8, 1 << 20
#: Sets of a posting of which all pairs are made at once, and of a chunk of a larger one at the end.
SMALL, CHUNK = 8, 512
#: Pairs of a set that are counted in one place, and shingles that are compared at a time.
PAIRS_A_TASK, KEYS_AT_ONCE = 256, 1 << 20

def _sets(batches, size: int, cache: WordHashes):
    for batch in batches:
        for doc, text in zip(batch.column("_id").to_pylist(), batch.column("_text").to_pylist(), strict=True):
            yield doc, shingle_set(ascii_lower_words(text), size, cache)


def _postings(fragments: int, size: int):
    bounds = common.bucket_bounds(fragments, 48)

    def run(iterator):
        cache = WordHashes()
        for block, batches in common.batches_by_block(iterator):
            sets = [np.unique(x >> np.uint64(16)) for doc, x in _sets(batches, size, cache) if doc is not None and len(x)]
            if not sets:
                continue
            key, docs = np.unique(np.concatenate(sets), return_counts=True)
            docs = docs.astype("<u4")
            rows = [(f, block, common.pack_sorted(key[a:b]), docs[a:b].tobytes()) for f, a, b in common.slices(key, bounds)]
            yield common.record(_POST, dict(zip(_POST.names, zip(*rows, strict=True), strict=True)))

    return run


def _frequencies(rows: pa.Table) -> pa.Table:
    """To each block the shingles it has of this fragment that two documents or more hold, with their number."""
    keys = [common.unpack_sorted(x) for x in rows.column("key").to_pylist()]
    docs = [np.frombuffer(x, "<u4") for x in rows.column("docs").to_pylist()]
    every, counts = np.concatenate(keys), np.concatenate(docs).astype(np.int64)
    order = np.argsort(every)
    every, counts = every[order], counts[order]
    start = np.flatnonzero(np.concatenate([[True], every[1:] != every[:-1]]))
    every, counts = every[start], np.add.reduceat(counts, start)
    every, counts = every[counts > 1], counts[counts > 1]
    out = []
    if len(every):
        for block, key in zip(rows.column("block").to_pylist(), keys, strict=True):
            at = np.minimum(np.searchsorted(every, key), len(every) - 1)
            hit = every[at] == key
            if hit.any():
                out.append((block, common.pack_sorted(key[hit]), np.minimum(counts[at[hit]], 0xFFFFFFFF).astype("<u4").tobytes()))
    cols = list(zip(*out, strict=True)) if out else [[]] * 3
    return pa.table({"block": pa.array(cols[0], pa.int32()), "key": pa.array(cols[1], pa.binary()), "docs": pa.array(cols[2], pa.binary())})


def _prefixes(size: int, percent: int):
    """Size and signature of each document's set; of candidates, once a block and set, also the shared shingles."""

    def run(key, docs: pa.Table, replies: pa.Table) -> pa.Table:
        known = np.concatenate([np.empty(0, np.uint64), *(common.unpack_sorted(x) for x in replies.column("key").to_pylist())])
        freq = np.concatenate([np.empty(0, "<u4"), *(np.frombuffer(x, "<u4") for x in replies.column("docs").to_pylist())])
        order = np.argsort(known)
        known, freq = known[order], freq[order]
        ids, ns, sigs, lists, heads, alone, seen = [], [], [], [], [], [], {}
        for doc, own in _sets(docs.to_batches(), size, WordHashes()):
            sig = xxhash.xxh3_128_digest(own.tobytes()) if len(own) and doc is not None else None
            ids.append(doc)
            ns.append(len(own))
            sigs.append(sig)
            lists.append(None)
            heads.append(None)
            alone.append(None)
            if sig is None:
                continue
            if sig in seen:  # the block's smallest document speaks for its equals
                other = seen[sig]
                if ids[other] > doc:
                    here = len(ids) - 1
                    for own_list in (lists, heads, alone):
                        own_list[here], own_list[other] = own_list[other], None
                    seen[sig] = here
                continue
            seen[sig] = len(ids) - 1
            if not len(known):
                continue
            own = np.unique(own >> np.uint64(16))
            at = np.minimum(np.searchsorted(known, own), len(known) - 1)
            hit = known[at] == own
            n = len(own)
            need = n + (-percent * n) // 100 + 1 - (n - int(hit.sum()))
            if need > 0:
                shared, f = own[hit], freq[at[hit]]
                lists[-1], alone[-1] = common.pack_sorted(shared), n - len(shared)
                heads[-1] = shared[np.lexsort((shared, f))[:need]].astype(np.int64)
        return pa.table({"doc_id": pa.array(ids, pa.int64()), "n": pa.array(ns, pa.int64()), "sig": pa.array(sigs, pa.binary()), "shared": pa.array(lists, pa.binary()), "alone": pa.array(alone, pa.int64()), "prefix": pa.array(heads, pa.list_(pa.int64()))})

    return run


def _cut(fragments: int):
    """A row a set and fragment that it has shingles in."""
    bounds = common.bucket_bounds(fragments, 48)
    schema = pa.schema([("sig", pa.binary()), ("fragment", pa.int32()), ("segment", pa.binary())])

    def run(iterator):
        for batch in iterator:
            rows = []
            for sig, shared in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                keys = common.unpack_sorted(shared)
                rows += [(sig, f, common.pack_sorted(keys[a:b])) for f, a, b in common.slices(keys, bounds)]
            if rows:
                yield common.record(schema, dict(zip(schema.names, zip(*rows, strict=True), strict=True)))

    return run


def least_overlap(n1, n2, percent: int):
    """Smallest overlap of linked sets of these sizes: o with 100 o >= percent (n1 + n2 - o)."""
    return -(-percent * (n1 + n2) // (100 + percent))


_PART = pa.schema([("sig_a", pa.binary()), ("sig_b", pa.binary()), ("a", pa.int64()), ("b", pa.int64()), ("n_a", pa.int64()), ("n_b", pa.int64()), ("part", pa.int64())])


def partial_overlaps(own: np.ndarray, others: list[np.ndarray]) -> np.ndarray:
    """Overlap of a sorted segment with each of others of the same fragment (none of them empty)."""
    ends = np.cumsum([len(x) for x in others])
    every = np.concatenate(others)
    at = np.minimum(np.searchsorted(own, every), len(own) - 1)
    return np.add.reduceat((own[at] == every).astype(np.int64), np.concatenate([[0], ends[:-1]]))


def _count(percent: int):
    """Partial overlaps of each set a with its partners b in one fragment; a's segment comes first.

    A partial is left out if the pair can't be linked even if all shingles outside of the fragment agree.
    """

    def flush(head, own, held):
        parts = partial_overlaps(own, [x for *_, x in held])
        n = np.array([x[2] for x in held], np.int64)
        rest = np.minimum(head[2] - len(own), n - np.array([len(x[3]) for x in held]))
        hit = np.flatnonzero((parts > 0) & (parts + rest >= least_overlap(head[2], n, percent)))
        cols = [[head[0]] * len(hit), [held[i][0] for i in hit], [head[1]] * len(hit), [held[i][1] for i in hit], [head[2]] * len(hit), n[hit], parts[hit]]
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, _PART, strict=True)], schema=_PART)

    def run(iterator):
        at, head, own, held, size = None, None, None, [], 0
        for batch in iterator:
            for sig_a, salt, fragment, sig_b, b, n, segment in zip(*(batch.column(c).to_pylist() for c in ("sig_a", "salt", "fragment", "sig_b", "b", "n", "segment")), strict=True):
                if (sig_a, salt, fragment) != at or size >= KEYS_AT_ONCE:
                    if held:
                        yield flush(head, own, held)
                    held, size = [], 0
                    if (sig_a, salt, fragment) != at:
                        at, own = (sig_a, salt, fragment), None
                if sig_b is None:
                    head, own = (sig_a, b, n), common.unpack_sorted(segment)
                elif own is not None:
                    held.append((sig_b, b, n, common.unpack_sorted(segment)))
                    size += len(held[-1][3])
        if held:
            yield flush(head, own, held)

    return run


def count_overlaps(pairs: DataFrame, segments: DataFrame, percent: int, parts: int) -> DataFrame:
    """(a, b, sig_a, sig_b, overlap, n_union) of the linked ones of ``pairs`` (sig_a, a, n_a, sig_b, b, n_b)."""
    pairs = common.materialize(pairs, "pairs")
    total = pairs.count()
    many = pairs.groupBy("sig_a").agg(F.count("*").alias("_n"))
    work = common.join_by_key(pairs, many, "sig_a", total)
    work = work.withColumn("salt", F.pmod(F.xxhash64("sig_b"), F.ceil(F.col("_n") / PAIRS_A_TASK)).cast("int"))
    heads = work.select("sig_a", "salt", F.col("a").alias("b"), F.col("n_a").alias("n")).distinct().join(segments.withColumnRenamed("sig", "sig_a"), "sig_a")
    others = work.select("sig_a", "salt", "sig_b", "b", F.col("n_b").alias("n")).join(segments.withColumnRenamed("sig", "sig_b"), "sig_b")
    rows = heads.withColumn("sig_b", F.lit(None).cast("binary")).unionByName(others).withColumn("h", F.xxhash64("sig_a", "salt", "fragment"))
    rows = rows.repartition(parts, "h").sortWithinPartitions("h", "sig_a", "salt", "fragment", F.col("sig_b").asc_nulls_first()).drop("h")
    partial = rows.mapInArrow(common.lean(_count(percent)), "sig_a binary, sig_b binary, a long, b long, n_a long, n_b long, part long")
    sums = partial.groupBy("sig_a", "sig_b").agg(*[F.first(c).alias(c) for c in ("a", "b", "n_a", "n_b")], F.sum("part").alias("overlap"))
    return sums.withColumn("n_union", F.col("n_a") + F.col("n_b") - F.col("overlap")).where(100 * F.col("overlap") >= percent * F.col("n_union")).drop("n_a", "n_b")


def _plausible(percent: int):
    """Whether sets a and b may be linked if their first common shingle stands at these places."""
    return (100 + percent) * F.least(F.col("n_a") - F.col("p_a"), F.col("n_b") - F.col("p_b")) >= percent * (F.col("n_a") + F.col("n_b"))


def _late(percent: int):
    """Whether a set can't be linked through this shingle with sets of its size or larger ones."""
    return (100 + percent) * (F.col("n") - F.col("p")) < 2 * percent * F.col("n")


def _side(rows: DataFrame, s: str, *more: str) -> DataFrame:
    return rows.select("key", *more, *[F.col(c).alias(f"{c}_{s}") for c in ("sig", "n", "p", "c")], F.col("rep").alias(s))


def _as_pairs(met: DataFrame, percent: int) -> DataFrame:
    fine = met.where((F.col("sig_a") != F.col("sig_b")) & (F.col("c_a") != F.col("c_b")) & _plausible(percent))
    return fine.select("sig_a", "a", "n_a", "sig_b", "b", "n_b").distinct()


def _ordered(pairs: DataFrame) -> DataFrame:
    """Each pair once, with the smaller signature first."""
    turned = [F.when(F.col("sig_a") < F.col("sig_b"), F.col(x)).otherwise(F.col(y)).alias(x) for x, y in (("sig_a", "sig_b"), ("a", "b"), ("n_a", "n_b"), ("sig_b", "sig_a"), ("b", "a"), ("n_b", "n_a"))]
    return pairs.select(*turned).distinct()


def _star(at: DataFrame, live: DataFrame, turn: int, percent: int) -> DataFrame:
    """Each member of a posting with one of them that isn't late if there is such a one, if they aren't joined yet."""
    first = F.col("p") / F.col("n") if not turn else F.lit(0.0)
    hub = F.min(F.struct(_late(percent), first, F.xxhash64("rep", F.lit(turn)), "rep", "sig", "n", "p", "c"))
    hubs = at.groupBy("key").agg(hub.alias("h"), F.count("*").alias("_n")).select("key", "_n", F.col("h.rep").alias("a"), *[F.col(f"h.{c}").alias(f"{c}_a") for c in ("sig", "n", "p", "c")])
    return _as_pairs(common.join_by_key(_side(at, "b"), hubs.join(live, "key", "left_semi"), "key", at.count()), percent)


def _grid(left: DataFrame, right: DataFrame, on: list[str], percent: int) -> DataFrame:
    """Pairs of rows with the same key, a chunk of one side against a chunk of the other in one place."""
    m = F.ceil(F.col("k") / CHUNK)
    chunk = F.pmod(F.xxhash64("rep"), m)
    every = F.explode(F.sequence(F.lit(0).cast("long"), m - 1))
    a = _side(left.withColumn("i", chunk).withColumn("j", every), "a", *on[1:], "i", "j")
    b = _side(right.withColumn("j", chunk).withColumn("i", every), "b", *on[1:], "i", "j")
    return _as_pairs(a.join(b, [*on, "i", "j"]), percent)


def _cross(at: DataFrame, percent: int) -> DataFrame:
    """All plausible pairs of a posting between sets that aren't joined yet.

    Those that aren't late meet each other, but for members of the posting's largest component among themselves; late ones
    meet those of the sizes that they can be linked with, by classes of size.
    """
    early, late = at.where(~_late(percent)), at.where(_late(percent))
    own = early.groupBy("key", "c").agg(F.count("*").alias("x")).groupBy("key").agg(F.max_by("c", F.struct("x", "c")).alias("most"), F.sum("x").alias("_n"))
    apart = common.join_by_key(early, own, "key", early.count()).where("c <> most").drop("most", "_n")
    step = F.lit(1.02)
    size = lambda n: F.floor(F.log(n.cast("double")) / F.log(step) + 1e-9)
    # n_b of plausible partners: n_a - p_a and n_b bound the overlap
    most = ((100 + percent) * (F.col("n") - F.col("p")) / percent - F.col("n")).cast("double")
    reach = late.withColumn("most", most).where("most >= 1").withColumn("size", F.explode(F.sequence(size(F.col("n") * percent / 100), F.greatest(size(F.col("most")), size(F.col("n") * percent / 100)))))
    return _ordered(_grid(apart, early, ["key"], percent).unionByName(_grid(reach, early.withColumn("size", size(F.col("n"))), ["key", "size"], percent)))


def _prepared(docs: DataFrame, id_col: str, text_col: str, size: int, percent: int, fragments: int) -> tuple[DataFrame, DataFrame, DataFrame, int]:
    """(documents with set size and signature, postings of prefix shingles, segments of the candidates' sets, parts)."""
    blocks = common.part_count(docs)
    rows = common.with_blocks(docs.select(F.col(id_col).cast("long").alias("_id"), F.col(text_col).cast("string").alias("_text")), "_id", blocks)
    post = rows.mapInArrow(common.lean(_postings(blocks, size)), _POST_SQL).repartitionById(blocks, "fragment")
    freq = post.groupBy("fragment").applyInArrow(common.lean(_frequencies), "block int, key binary, docs binary").repartitionById(blocks, "block")
    found = common.materialize(rows.groupBy("_block").cogroup(freq.groupBy("block")).applyInArrow(common.lean(_prefixes(size, percent)), _SET_SQL), "sets")

    # of equal sets one is a candidate; the sets themselves stay where they are written until the postings are known
    some = found.where("shared is not null").select("sig", F.struct("doc_id", "n", F.length("shared").alias("bytes"), "alone", "prefix").alias("c"))
    cands = common.materialize(some.groupBy("sig").agg(F.min_by("c", "c.doc_id").alias("c")).select("sig", F.col("c.doc_id").alias("rep"), "c.n", "c.bytes", "c.alone", "c.prefix"), "candidates")
    heads = cands.select("sig", "rep", "n", "bytes", "alone", F.posexplode("prefix").alias("p", "key")).withColumn("p", F.col("p") + F.col("alone")).drop("alone")
    keys = common.materialize(heads.groupBy("key").agg(F.count("*").alias("k")).where("k > 1"), "posting-sizes")
    total = keys.agg(F.sum("k")).first()[0] or 0
    posted = common.join_by_key(heads, keys.withColumnRenamed("k", "_n"), "key", total).withColumnRenamed("_n", "k")
    posted = common.materialize(posted, "postings")
    longest = posted.agg(F.max("bytes")).first()[0] or 0
    some = posted.select("sig", F.col("rep").alias("doc_id")).distinct()
    sets = found.where("shared is not null").join(some, ["doc_id", "sig"], "left_semi").select("sig", "shared")
    segments = sets.mapInArrow(common.lean(_cut(max(fragments, -(-longest // SEGMENT_BYTES)))), "sig binary, fragment int, segment binary")
    return found.select("doc_id", "n", "sig"), posted.drop("bytes"), common.materialize(segments, "segments"), blocks


def shingle_links(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 5, percent: int = 80, fragments: int = FRAGMENTS) -> tuple[DataFrame, DataFrame]:
    """(documents with set size and signature, every link between different sets).

    A link (a, b, sig_a, sig_b, overlap, n_union) is between two sets, a and b being their smallest documents; copies
    are not expanded, the signature of a document tells its set.
    """
    members, posted, segments, parts = _prepared(docs, id_col, text_col, size, percent, fragments)
    # every set is a component of its own, so all pairs of all postings are counted
    return members, count_overlaps(_cross(posted.withColumn("c", F.col("sig")), percent), segments, percent, parts)


def _spanning(posted: DataFrame, segments: DataFrame, percent: int, parts: int) -> DataFrame:
    """(node, component) of the sets' smallest documents that any link joins."""
    at = posted.withColumn("c", F.col("rep"))
    large = posted.where(F.col("k") > SMALL)
    live = large.select("key").distinct()
    pairs = _cross(at.where(F.col("k") <= SMALL), percent).unionByName(_star(at.where(F.col("k") > SMALL), live, 0, percent))
    links = common.materialize(count_overlaps(pairs.distinct(), segments, percent, parts).select("a", "b"), "links")
    joined, before, turn = components(links, "a", "b"), None, 0
    while True:
        at = large.join(joined.withColumnRenamed("node", "rep"), "rep", "left").withColumn("c", F.coalesce("component", "rep")).drop("component")
        early = at.where(~_late(percent))
        own = early.groupBy("key", "c").agg(F.count("*").alias("x")).groupBy("key").agg(F.sum("x").alias("k"), F.sum(F.col("x") * F.col("x")).alias("xx"))
        live = common.materialize(own.where("xx < k * k"), "live")
        rest, rows = live.agg(F.coalesce(F.sum(((F.col("k") * F.col("k") - F.col("xx")) / 2).cast("double")), F.lit(0.0)), F.coalesce(F.sum("k"), F.lit(0))).first()
        turn += 1
        last = rest <= 4 * rows or before is not None and rest > 0.9 * before
        before = rest
        if last:
            pairs = _cross(common.materialize(at, "open-postings"), percent)
        else:
            pairs = _star(common.materialize(common.join_by_key(early, live.select("key", F.col("k").alias("_n")), "key", rows).drop("_n"), "open-postings"), live.select("key"), turn, percent)
        found = common.materialize(count_overlaps(pairs, segments, percent, parts).select("a", "b"), "links")
        if not found.isEmpty():
            links = links.unionAll(found)
            joined = components(links, "a", "b")
        if last:
            return joined


def near_duplicate_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 5, percent: int = 80, fragments: int = FRAGMENTS) -> DataFrame:
    """(doc_id, n_shingles, component_id) of every row: the smallest id that links reach from it, itself included."""
    members, posted, segments, parts = _prepared(docs, id_col, text_col, size, percent, fragments)
    joined = _spanning(posted, segments, percent, parts)
    classes = common.materialize(members.where("sig is not null").groupBy("sig").agg(F.min("doc_id").alias("rep"), F.count("*").alias("_n")), "classes")
    total = classes.agg(F.sum("_n")).first()[0] or 0
    known = members.where("sig is not null")
    # an id that has several sets joins them
    twice = known.groupBy("doc_id").agg(F.count("*").alias("rows")).where("rows > 1").select("doc_id")
    if not twice.isEmpty():
        owned = common.join_by_key(known.join(twice, "doc_id", "left_semi"), classes, "sig", total).where("doc_id <> rep").select(F.col("doc_id").alias("a"), F.col("rep").alias("b"))
        joined = components(owned.unionAll(joined.select(F.col("node").alias("a"), F.col("component").alias("b"))), "a", "b")
    reps = classes.join(joined, F.col("rep") == F.col("node"), "left").select("sig", "_n", F.coalesce("component", "rep").alias("component_id"))
    out = common.join_by_key(known, reps, "sig", total).drop("_n").unionByName(members.where("sig is null").withColumn("component_id", F.col("doc_id")))
    return out.select(F.col("doc_id").alias(id_col), F.col("n").alias("n_shingles"), "component_id")


def keep_one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 5, percent: int = 80) -> DataFrame:
    """``docs`` without the near duplicates of a document with a smaller id; rows with a null id stay."""
    drop = near_duplicate_components(docs, id_col, text_col, size, percent).where(f"`{id_col}` <> component_id").select(F.col(id_col).alias("_gone")).distinct()
    return docs.alias("all").join(drop.alias("drop"), F.col(f"all.`{id_col}`") == F.col("drop._gone"), "left_anti")
