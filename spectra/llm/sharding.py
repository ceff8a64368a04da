"""Sharding by extendible hashing under a byte limit.

A document's shard is a prefix of its 64-bit hash. The directory is built from byte totals a prefix: a bucket splits on
its next bit only while it is over the limit and holds more than one hash value. Totals come from one grouped sum over
as many prefix bits as the data and the limit call for; buckets still too large at that depth are summed again, alone,
with more bits. Both the directory and the totals are tables, whatever their size; nothing of them is collected. A row
finds its shard by its prefix; prefixes of very many rows are joined apart.

The hash is the first half of the MD5 of id and text, so that other engines can state the same directory.

Defined results: a null text has 0 bytes and hashes like an empty one; repeated rows share a bucket; rows that can't be
told apart by 64 bits and exceed the limit together are cut into overflow pages; a single row over the limit is a page
of its own, marked ``oversize``; an empty table gives an empty result; other columns are not carried.
"""

from __future__ import annotations

import functools

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import common

#: Bits that a round adds below the buckets still too large, and bits of the first round beyond the number of shards.
ROUND_BITS, SPARE_BITS = 12, 3
#: Equal rows that are numbered in one place, and groups of buckets that are numbered apart.
PAGE_ROWS, NUMBER_BITS = 100_000, 10


def _hashed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    size = F.coalesce(F.octet_length(text_col), F.lit(0)).cast("long")
    digest = F.md5(F.concat_ws(":", F.coalesce(F.col(id_col).cast("string"), F.lit("-")), F.coalesce(F.col(text_col), F.lit(""))).cast("binary"))
    high, low = (F.conv(F.substring(digest, at, 8), 16, 10).cast("long") for at in (1, 9))
    return docs.select(F.col(id_col).alias("_id"), size.alias("_bytes"), F.shiftleft(high, 32).bitwiseOR(low).alias("_h"))


def _prefix(h: Column, bits: int) -> Column:
    return F.shiftrightunsigned(h, 64 - bits) if bits else F.lit(0).cast("long")


def _shifted(p: str, bits: int) -> Column:
    """The node at ``depth`` above a prefix of ``bits`` bits; a shift by 64 would shift nothing."""
    return F.expr(f"if(depth = 0, 0L, shiftrightunsigned({p}, {bits} - depth))")


def _totals(rows: DataFrame, bits: int) -> DataFrame:
    """(p, bytes, rows, low, high) of each prefix of so many bits."""
    return rows.groupBy(_prefix(F.col("_h"), bits).alias("p")).agg(F.sum("_bytes").alias("bytes"), F.count("*").alias("rows"), F.min("_h").alias("low"), F.max("_h").alias("high"))


def split_round(leaves: DataFrame, top: int, bits: int, limit: int) -> tuple[DataFrame, DataFrame]:
    """Buckets (depth, p, bytes, rows) below prefixes of ``top`` bits, and the nodes of ``bits`` bits that must split on.

    ``leaves`` are the totals of ``bits`` bits. A node that splits has both halves as children, an empty one too.
    """
    above = leaves.withColumn("depth", F.explode(F.sequence(F.lit(top), F.lit(bits))))
    above = above.withColumn("p", _shifted("p", bits))
    nodes = above.groupBy("depth", "p").agg(F.sum("bytes").alias("bytes"), F.sum("rows").alias("rows"), F.min("low").alias("low"), F.max("high").alias("high"))
    nodes = common.materialize(nodes, "nodes")
    split = nodes.where((F.col("bytes") > limit) & (F.col("low") < F.col("high")))
    halves = split.where(F.col("depth") < bits).select((F.col("depth") + 1).alias("depth"), F.explode(F.array(2 * F.col("p"), 2 * F.col("p") + 1)).alias("p"))
    tops = nodes.where(F.col("depth") == top).select("depth", "p")
    found = tops.unionByName(halves).join(nodes, ["depth", "p"], "left").fillna(0, ["bytes", "rows"])
    grows = (F.col("bytes") > limit) & (F.col("low") < F.col("high"))
    done = found.where(~F.coalesce(grows, F.lit(False)))
    return done.select("depth", "p", "bytes", "rows"), split.where(F.col("depth") == bits).select("p")


def directory(rows: DataFrame, limit: int) -> tuple[DataFrame, list[tuple[int, int, DataFrame]]]:
    """(depth, p, bytes, rows) of every bucket of hashed ``rows``, and the rounds: top and end bits, totals of the end."""
    total = rows.agg(F.sum("_bytes")).first()[0] or 0
    top, rounds, out = 0, [], None
    while True:
        bits = min(64, top + (ROUND_BITS if rounds else max(1, -(-total // limit)).bit_length() + SPARE_BITS))
        leaves = common.materialize(_totals(rows, bits), "totals")
        done, more = split_round(leaves, top, bits, limit)
        rounds.append((top, bits, leaves))
        out = done if out is None else out.unionByName(done)
        if bits == 64 or more.isEmpty():
            return common.materialize(out, "directory"), rounds
        rows = rows.join(more.withColumnRenamed("p", "_p"), _prefix(F.col("_h"), bits) == F.col("_p"), "left_semi")
        top = bits


def _numbered(found: DataFrame) -> DataFrame:
    """Buckets with ``shard_id``, dense from 0 in hash order; numbered in groups by their first bits, then shifted."""
    start = F.expr("if(depth = 0, 0L, shiftleft(p, 64 - depth))")
    # signed order of the start with its highest bit turned is the unsigned order
    rows = found.withColumn("at", start.bitwiseXOR(F.lit(-(1 << 63)))).withColumn("g", F.shiftright("at", 64 - NUMBER_BITS))
    groups = rows.groupBy("g").agg(F.count("*").alias("x"))
    before = groups.withColumn("before", F.coalesce(F.sum("x").over(Window.orderBy("g").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("x")
    own = F.row_number().over(Window.partitionBy("g").orderBy("at")) - 1
    return rows.join(F.broadcast(before), "g").withColumn("shard_id", own + F.col("before")).select("shard_id", "depth", "p", "bytes", "rows")


def _pages(rows: DataFrame, limit: int) -> DataFrame:
    """``rows`` of shards that can't split, with pages of at most ``limit`` bytes, dense from 0 in each shard.

    Equal rows are dealt to places of about ``PAGE_ROWS`` rows, which are paged apart. What is dealt is written first, so
    that a lost task finds the same.
    """
    dealt = rows.withColumn("place", F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.ceil(F.col("_r") / PAGE_ROWS)))
    dealt = common.materialize(dealt, "overflow")
    group = ["shard_id", "_h", "_id", "_bytes", "place"]
    each = F.greatest(F.lit(1).cast("long"), F.floor(F.lit(limit) / F.greatest("_bytes", F.lit(1))))
    sizes = dealt.groupBy(*group).agg(F.count("*").alias("x")).withColumn("pages", F.ceil(F.col("x") / each))
    before = F.sum("pages").over(Window.partitionBy("shard_id").orderBy("_h", F.col("_id").asc_nulls_first(), "_bytes", "place").rowsBetween(Window.unboundedPreceding, -1))
    sizes = sizes.withColumn("before", F.coalesce(before, F.lit(0))).drop("pages", "x")
    own = F.floor((F.row_number().over(Window.partitionBy(*group).orderBy("_h")) - 1) / each)
    same = dealt.withColumn("own", own).alias("d").join(sizes.alias("s"), F.expr(" and ".join(f"d.`{c}` <=> s.`{c}`" for c in group)))
    paged = same.select(*[F.col(f"d.{c}").alias(c) for c in ("_id", "_bytes", "shard_id", "depth")], (F.col("own") + F.col("before")).cast("long").alias("page"))
    paged = common.materialize(paged, "pages")
    return paged.join(paged.groupBy("shard_id", "page").agg(F.sum("_bytes").alias("_b")), ["shard_id", "page"])


def shard(docs: DataFrame, limit: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_bytes, shard_id, page, depth, shard_bytes, oversize) of every row; ``shard_bytes`` are of the row's page."""
    rows = _hashed(docs, id_col, text_col)
    found, rounds = directory(rows, limit)
    found = common.materialize(_numbered(found), "shards")
    n, out = found.agg(F.sum("rows")).first()[0] or 0, []
    for top, bits, leaves in rounds:
        own = found.where((F.col("depth") <= bits) & (F.col("depth") > (top if top else -1)))
        shallow = own.agg(F.min("depth")).first()[0]
        if shallow is None:
            continue
        above = leaves.select(F.col("p").alias("key"), F.col("rows").alias("_n"), F.explode(F.sequence(F.lit(shallow), F.lit(bits))).alias("depth"))
        above = above.withColumn("p", _shifted("key", bits))
        keys = above.join(own.withColumnsRenamed({"bytes": "_b", "rows": "_r"}), ["depth", "p"]).drop("p")
        out.append(common.join_by_key(rows.withColumn("key", _prefix(F.col("_h"), bits)), keys, "key", n).drop("key", "_n"))
    every = functools.reduce(DataFrame.unionByName, out) if out else rows.selectExpr("*", "0L as shard_id", "0 as depth", "0L as _b", "0L as _r").where("false")
    over = (F.col("_b") > limit) & (F.col("_r") > 1)
    done = every.where(~over).withColumn("page", F.lit(0).cast("long")).select("_id", "_bytes", "shard_id", "depth", "page", "_b")
    if not found.where((F.col("bytes") > limit) & (F.col("rows") > 1)).isEmpty():
        done = done.unionByName(_pages(every.where(over), limit))
    return done.select(F.col("_id").alias(id_col), F.col("_bytes").alias("n_bytes"), "shard_id", "page", F.col("depth").cast("int").alias("depth"), F.col("_b").alias("shard_bytes"), (F.col("_b") > limit).alias("oversize"))
