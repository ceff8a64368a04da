"""Reading, sizing, block layout and materialisation shared by the operators.

Documents are laid out in *blocks*: a block is one shuffle partition of bounded text size, chosen by a hash of the
document id. Keys (lines, shingles, windows) are first reduced inside their block, so a key that a third of all
documents holds reaches its key bucket as one entry per block, whatever its frequency. Answers go back per block, and
the exchange that laid out the blocks is the same plan node both times, so Spark reuses its shuffle files.
"""

from __future__ import annotations

import ctypes
import inspect
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Estimated input bytes of a block of documents.
BLOCK_BYTES = 12 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def size_bytes(df: DataFrame) -> int:
    """Catalyst's estimate of the size of ``df``, where it rests on the sizes of files; it reads no data then.

    Plans without such sizes, and joins, whose estimate is a product, are measured: a sum of text lengths.
    """
    plan = df._jdf.queryExecution().optimizedPlan()
    leaves = plan.collectLeaves()
    known = sum(int(leaves.apply(i).stats().sizeInBytes()) for i in range(leaves.size()))
    found = int(plan.stats().sizeInBytes())
    if found <= 4 * known < 1 << 60:
        return found
    wide = [F.sum(F.octet_length(f"`{c}`")) for c, kind in df.dtypes if kind in ("string", "binary")]
    measured = df.agg(F.count("*"), *wide).first()
    return 16 * measured[0] + sum(x or 0 for x in measured[1:])


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))


def part_count(df: DataFrame, bytes_each: int = BLOCK_BYTES) -> int:
    """At least the session's shuffle partitions, and more as the input grows."""
    return max(shuffle_partitions(df.sparkSession), -(-size_bytes(df) // bytes_each))


def shared_dir(spark: SparkSession) -> str:
    """The shared folder that the cluster names; a folder of the warehouse where none is named."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    return (found or spark.conf.get("spark.sql.warehouse.dir") + "/_scratch").rstrip("/")


#: Paths of this process's tables that were written and not deleted.
_LIVE: list[str] = []


def materialize(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    _LIVE.append(path)
    return out


def written() -> int:
    """A mark for :func:`discard_since`."""
    return len(_LIVE)


def discard_since(spark: SparkSession, mark: int, keep: int = 0) -> None:
    """Delete the tables written since the mark, but for the last ``keep``, when nothing reads them any more."""
    gone = _LIVE[mark : len(_LIVE) - keep]
    del _LIVE[mark : len(_LIVE) - keep]
    for name in gone:
        path = spark._jvm.org.apache.hadoop.fs.Path(name)
        path.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(path, True)


def with_blocks(df: DataFrame, id_col: str, blocks: int) -> DataFrame:
    """One partition per block; null ids share a block by their text."""
    return df.withColumn("_block", F.pmod(F.xxhash64(id_col), F.lit(blocks)).cast("int")).repartitionById(blocks, "_block")


#: Keys that are joined by sending their rows of the right side to all tasks, at most.
HOT_KEYS = 256


def join_by_key(left: DataFrame, right: DataFrame, key: str, total: int) -> DataFrame:
    """Inner join with a table of one row a key, whose column ``_n`` counts the key's rows on the left.

    Keys with more than 1 in ``HOT_KEYS`` of all ``total`` rows, at most that many, are sent to the tasks, so no task gets
    a hot key; the others meet by a shuffle.
    """
    hot = F.col("_n") > max(1, total // HOT_KEYS)
    few = F.broadcast(right.where(hot))
    cold = left.join(F.broadcast(right.where(hot).select(key)), key, "left_anti").join(right.where(~hot), key)
    return left.join(few, key).unionByName(cold)


def batches_by_block(iterator):
    """(block, list of record batches) of a partition; a partition of :func:`with_blocks` holds one block."""
    held, block = [], None
    for batch in iterator:
        if batch.num_rows:
            column = batch.column(batch.schema.get_field_index("_block"))
            here = column[0].as_py()
            if block is not None and here != block:
                yield block, held
                held = []
            block = here
            held.append(batch)
    if held:
        yield block, held


def give_back() -> None:
    """Return to the system what this process has freed; allocators keep it otherwise, for as long as the process lives."""
    pa.default_memory_pool().release_unused()
    if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):  # not every C library has it
        trim(0)


def lean(run):
    """``run``, a function for mapInArrow (a generator) or applyInArrow, that gives freed memory back when it ends.

    Workers outlive their tasks, and what they keep counts in their executor's memory beside the JVM's.
    """
    if inspect.isgeneratorfunction(run):

        def mapped(iterator):
            try:
                yield from run(iterator)
            finally:
                give_back()

        return mapped

    def ended(*tables):
        try:
            return run(*tables)
        finally:
            give_back()

    # Spark tells by the number of arguments what a function takes
    return {1: lambda rows: ended(rows), 2: lambda a, b: ended(a, b), 3: lambda key, a, b: ended(key, a, b)}[len(inspect.getfullargspec(run).args)]


def bucket_bounds(buckets: int, bits: int) -> np.ndarray:
    """Inner bounds of equal ranges of the key space of ``bits`` bits."""
    return np.array([(i << bits) // buckets for i in range(1, buckets)], np.uint64)


def slices(sorted_keys: np.ndarray, bounds: np.ndarray):
    """(bucket, start, end) of the non-empty ranges of sorted keys."""
    cuts = np.concatenate([[0], np.searchsorted(sorted_keys, bounds, "left"), [len(sorted_keys)]])
    for b in np.flatnonzero(cuts[1:] > cuts[:-1]):
        yield int(b), int(cuts[b]), int(cuts[b + 1])


def pack_sorted(keys: np.ndarray) -> bytes:
    """Ascending keys as the first one and differences, all in as many bytes as the largest difference needs."""
    keys = np.ascontiguousarray(keys, "<u8")
    if not len(keys):
        return b""
    gaps = np.diff(keys)
    width = max(1, (int(gaps.max()).bit_length() + 7) // 8) if len(gaps) else 1
    return bytes([width]) + keys[:1].tobytes() + gaps.view(np.uint8).reshape(-1, 8)[:, :width].tobytes()


def unpack_sorted(data: bytes) -> np.ndarray:
    if not data:
        return np.empty(0, np.uint64)
    width, raw = data[0], np.frombuffer(data, np.uint8, offset=9).reshape(-1, data[0])
    wide = np.zeros((len(raw) + 1, 8), np.uint8)
    wide[1:, :width] = raw
    out = wide.view("<u8").ravel()
    out[0] = np.frombuffer(data, "<u8", 1, 1)[0]
    return np.cumsum(out, dtype=np.uint64)


def record(schema: pa.Schema, columns: dict) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(columns[f.name], f.type) for f in schema], schema=schema)


def carried(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``_id``, ``_text`` and the columns other than the text as the struct ``_row`` (no name can clash)."""
    return df.select(F.col(id_col).cast("long").alias("_id"), F.col(text_col).cast("string").alias("_text"), F.struct(*[F.col(f"`{c}`") for c in df.columns if c != text_col]).alias("_row"))
