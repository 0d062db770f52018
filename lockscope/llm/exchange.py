"""Moving NumPy columns between Spark tasks: packed blobs, keyed by partition or by document.

A row per record would cost more than the record. So a task packs the records that go to one partition into one binary
value, column after column, and the receiving task reads it back without copying.
"""

from __future__ import annotations

import contextlib
from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

BLOBS = "part int, kind int, blob binary"
PER_KEY = "key long, blob binary"
_BLOB_SCHEMA = pa.schema([("part", pa.int32()), ("kind", pa.int32()), ("blob", pa.binary())])
_KEY_SCHEMA = pa.schema([("key", pa.int64()), ("blob", pa.binary())])
NULL_ID = np.iinfo(np.int64).max


def partitions(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def keyed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: Sequence[str] = ()) -> DataFrame:
    """(key, id, text, *keep), key a long that orders rows by id.

    The key is the id itself where ids are whole numbers, unique and not null, which one narrow aggregate finds out.
    Otherwise rows of equal id and text share a key, different texts of one id get keys of their own in order of a text
    hash, and null ids come last. Ids of other types (text, say) are in the order of their type.
    """
    whole = docs.schema[id_col].dataType.typeName() in ("long", "integer", "short", "byte")
    id_ = F.col(id_col).cast("long") if whole else F.col(id_col)
    rows = docs.select(id_.alias("id"), F.col(text_col).cast("string").alias("text"), *keep)
    ids = docs.select(id_.alias("id"))
    if whole and not ids.groupBy("id").count().where("count > 1 or id is null").limit(1).count():
        return rows.select(F.col("id").alias("key"), "id", "text", *keep)
    rows = rows.withColumn("digest", F.xxhash64("text"))
    named = rows.select("id", "digest").distinct().orderBy(F.col("id").asc_nulls_last(), "digest")
    kind = named.schema["id"].dataType.simpleString()
    order = named.rdd.zipWithIndex().map(lambda x: (x[0][0], x[0][1], x[1])).toDF(f"same_id {kind}, same_digest long, key long")
    return rows.join(order, F.col("id").eqNullSafe(F.col("same_id")) & (F.col("digest") == F.col("same_digest"))).select("key", "id", "text", *keep)


def mapped(df: DataFrame, run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema) -> DataFrame:
    """df.mapInArrow(run, schema) by workers that give memory back when a task ends.

    Workers live on and serve later stages. What one stage freed would otherwise stay with its process, and the peaks of
    all stages add up.
    """

    def lean(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pa.set_memory_pool(pa.system_memory_pool())
        try:
            yield from run(batches)
        finally:
            release()

    return df.mapInArrow(lean, schema)


def release() -> None:
    """Hand freed pages back to the system, where the C library can."""
    import ctypes
    import gc

    gc.collect()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def pack(columns: Sequence[np.ndarray]) -> bytes:
    return b"".join([len(columns[0]).to_bytes(8, "little"), *(np.ascontiguousarray(c).tobytes() for c in columns)])


def unpack(blob: bytes, types: Sequence[str]) -> list[np.ndarray]:
    n, at, out = int.from_bytes(blob[:8], "little"), 8, []
    for t in types:
        size = n * np.dtype(t).itemsize
        out.append(np.frombuffer(blob, dtype=t, count=n, offset=at) if n else np.zeros(0, dtype=t))
        at += size
    return out


def unpack_all(blobs: Sequence[bytes], types: Sequence[str]) -> list[np.ndarray]:
    if not blobs:
        return [np.zeros(0, dtype=t) for t in types]
    return [np.concatenate(c) for c in zip(*(unpack(b, types) for b in blobs), strict=True)]


def scatter(part: np.ndarray, columns: Sequence[np.ndarray], kind: int) -> pa.RecordBatch:
    """One blob for each partition number that occurs in part."""
    order = np.argsort(part, kind="stable")
    part = part[order]
    cut = np.flatnonzero(np.r_[True, part[1:] != part[:-1]]) if len(part) else np.zeros(0, dtype=np.int64)
    columns = [c[order] for c in columns]
    ends = np.r_[cut[1:], len(part)]
    blobs = [pack([c[a:b] for c in columns]) for a, b in zip(cut, ends, strict=False)]
    return pa.record_batch([pa.array(part[cut].astype(np.int32)), pa.array(np.full(len(cut), kind, dtype=np.int32)), pa.array(blobs, type=pa.binary())], schema=_BLOB_SCHEMA)


def part_of(key: np.ndarray, parts: int) -> np.ndarray:
    """Partition number of a document key or hash, by its high bits after mixing."""
    from lockscope.llm.textbytes import mix

    return ((mix(key.astype(np.uint64)) >> np.uint64(33)) % np.uint64(parts)).astype(np.int32)


def deal(blobs: DataFrame, parts: int) -> DataFrame:
    """Send each blob to the partition it names."""
    return blobs.repartitionById(parts, "part")


def gathered(batches: Iterator[pa.RecordBatch]) -> dict[int, list[bytes]]:
    """All blobs of this task by kind."""
    out: dict[int, list[bytes]] = {}
    for b in batches:
        for kind, blob in zip(b.column("kind").to_pylist(), b.column("blob").to_pylist(), strict=True):
            out.setdefault(kind, []).append(blob)
    return out


def by_key(blobs: DataFrame, parts: int, types: Sequence[str], merge: Callable[..., list[np.ndarray]] | None = None) -> DataFrame:
    """Blobs dealt by key, first column the key, into one row a key; merge may shrink a task's sorted columns."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        columns = unpack_all([x for v in gathered(batches).values() for x in v], types)
        order = np.argsort(columns[0], kind="stable")
        columns = [c[order] for c in columns]
        if merge:
            columns = [c.astype(t) for c, t in zip(merge(*columns), types, strict=True)]
        key = columns[0]
        if not len(key):
            return
        cut = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
        ends = np.r_[cut[1:], len(key)]
        for i in range(0, len(cut), 5000):
            a, b = cut[i : i + 5000], ends[i : i + 5000]
            yield pa.record_batch([pa.array(key[a]), pa.array([pack([c[x:y] for c in columns[1:]]) for x, y in zip(a, b, strict=True)], type=pa.binary())], schema=_KEY_SCHEMA)

    return mapped(deal(blobs, parts), run, PER_KEY)


def merge_spans(key: np.ndarray, start: np.ndarray, end: np.ndarray) -> list[np.ndarray]:
    """Union of spans of each key; touching spans become one."""
    if not len(key):
        return [key, start, end]
    order = np.lexsort((start, key))
    key, start, end = key[order], start[order].astype(np.int64), end[order].astype(np.int64)
    group = np.cumsum(np.r_[True, key[1:] != key[:-1]]) - 1
    step = int(end.max()) + 2
    reach = np.maximum.accumulate(end + group * step)
    new = np.r_[True, (start[1:] + group[1:] * step) > reach[:-1]]
    first = np.flatnonzero(new)
    last = np.r_[first[1:] - 1, len(key) - 1]
    return [key[first], start[first], reach[last] - group[last] * step]


def attach(docs: DataFrame, replies: DataFrame) -> DataFrame:
    """docs (key, id, text) with the blob of their key or null. The replies, one short row a key, are the hashed side."""
    return docs.join(replies.hint("shuffle_hash"), "key", "left")


def use_checkpoints(spark) -> None:
    """The shared folder the session names; a folder of our own only where none is named, as in tests.

    Executors of a cluster would write that to disks of their own: without a named folder, a cluster is refused.
    """
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named:
            if not context.master.startswith("local["):
                raise ValueError("spark.checkpoint.dir names no shared folder")
            import tempfile

            named = tempfile.mkdtemp(prefix="checkpoints-")
        context.setCheckpointDir(named)


def stored(df: DataFrame) -> DataFrame:
    """df written as Parquet in the shared checkpoint folder and read again: its lineage ends there."""
    import uuid

    spark = df.sparkSession
    use_checkpoints(spark)
    path = f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/stored-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)
