"""Small pieces shared by the operators of this package."""

from __future__ import annotations

import ctypes
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator
from typing import Any

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_own: list[str] = []


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or a temporary one where that is unset (tests)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    if not _own:
        _own.append("file://" + tempfile.mkdtemp(prefix="traceflow-"))
    return _own[0]


def materialize(df: DataFrame, tag: str, compression: str = "zstd") -> DataFrame:
    """Cut the lineage with a Parquet table in the shared folder; it survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_root(spark)}/{tag}-{uuid.uuid4().hex}"
    df.write.option("compression", compression).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def shuffled(df: DataFrame) -> DataFrame:
    """A side of a join that grows with the input. Spark takes the size of its Parquet file for its own, and compressed columns may be many times larger in memory, so such a side is never
    gathered in the driver to be broadcast."""
    return df.hint("merge")


def maybe_in(ids: DataFrame, column: str, most_bits: int = 1 << 26) -> Callable[[str], Column]:
    """A test of id columns against a Bloom filter of ids[column]: true for every id that is there, and for few others, so rows that cannot match need not be shuffled.
    Sixteen bits an id, two hashes; the filter is bounded by most_bits (8 MB). Beyond some four million ids more rows pass than need to: more work, the same result."""
    bits = 64
    n = ids.count()
    while bits < min(16 * n, most_bits):
        bits *= 2
    hashed = ids.select(F.xxhash64(F.col(column).cast("long")).alias("h"))
    spots = hashed.select(F.explode(F.array(F.expr(f"h & {bits - 1}L"), F.expr(f"shiftrightunsigned(h, 32) & {bits - 1}L"))).alias("p"))
    words = spots.groupBy(F.expr("p div 64").alias("w")).agg(F.expr("bit_or(shiftleft(1L, cast(p % 64 as int)))").alias("v")).toArrow()  # at most most_bits / 64 rows
    filled = np.zeros(bits // 64, np.int64)
    filled[words.column("w").to_numpy()] = words.column("v").to_numpy()
    sent = ids.sparkSession.sparkContext.broadcast(filled.view(np.uint64))

    @F.arrow_udf("boolean")
    def test(h: pa.Array) -> pa.Array:
        h = h.to_numpy(zero_copy_only=False).view(np.uint64)
        found = np.ones(len(h), bool)
        for p in (h & np.uint64(bits - 1), (h >> np.uint64(32)) & np.uint64(bits - 1)):
            found &= (sent.value[(p >> np.uint64(6)).astype(np.int64)] >> (p & np.uint64(63)) & np.uint64(1)).astype(bool)
        return pa.array(found)

    return lambda name: test(F.xxhash64(F.col(name).cast("long")))


_held: dict[Any, Any] = {}


def sole(key: Any, make: Callable[[], Any]) -> Any:
    """The one large object that a Python worker holds between tasks: a model, a vocabulary or what was remembered of words. Asking for another one frees it, so the memory of a
    worker that serves several operators in turn is that of the largest, not of all."""
    if key not in _held:
        _held.clear()
        release()
        _held[key] = make()
    return _held[key]


def _libc() -> ctypes.CDLL | None:
    try:
        return ctypes.CDLL("libc.so.6")
    except OSError:
        return None  # another C library


def release() -> None:
    """Give free memory back to the system."""
    gc.collect()
    if (c := _libc()) is not None:
        c.malloc_trim(0)


_lean: list[bool] = []


def lean(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The same function for mapInArrow, in a worker that keeps little memory between batches and tasks: large blocks, those of Arrow too, come from the system one by one and go
    back when they are freed."""

    def leaner(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if not _lean:
            _lean.append(True)
            pa.set_memory_pool(pa.system_memory_pool())
            if (c := _libc()) is not None:
                c.mallopt(-3, 256 << 10)  # blocks from 256 KB on are mapped
                c.mallopt(-1, 1 << 20)  # a free end of the heap is given back
                c.mallopt(-8, 2)  # two heaps for all threads
        yield from run(batches)
        if (c := _libc()) is not None:
            c.malloc_trim(0)

    return leaner


class Memo(dict):
    """What was met first, within `room` bytes by a rough count of what Python needs for it."""

    def __init__(self, room: int):
        super().__init__()
        self.room = room

    def keep(self, key: Any, value: Any, size: int) -> None:
        if size <= self.room:
            self.room -= size
            self[key] = value


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def slices(batches: Iterator[pa.RecordBatch], column: str = "text", max_bytes: int = 4 << 20, max_rows: int = 2000) -> Iterator[pa.RecordBatch]:
    """Cut Arrow batches so that one piece holds at most max_bytes of text (or a single longer row)."""
    for batch in batches:
        if not batch.num_rows:
            continue
        ends = np.cumsum(_lengths(batch.column(column)))
        at = 0
        while at < batch.num_rows:
            base = ends[at - 1] if at else 0
            to = min(int(np.searchsorted(ends, base + max_bytes, side="right")), at + max_rows)
            to = max(to, at + 1)
            yield batch.slice(at, to - at)
            at = to


def _lengths(col: pa.Array) -> np.ndarray:
    import pyarrow.compute as pc

    return pc.fill_null(pc.binary_length(col), 0).to_numpy(zero_copy_only=False).astype(np.int64)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def held_out_col(column: str = "doc_id"):
    """crc32 of the id as text, modulo 4, is 2."""
    return F.coalesce(F.crc32(F.col(column).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def mix(x: np.ndarray) -> np.ndarray:
    """Finalizer of a 64-bit mixing hash."""
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0x9E3779B97F4A7C15)
    x ^= x >> np.uint64(29)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(32)
    return x
