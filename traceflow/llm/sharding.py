"""Balanced shards of indivisible groups by Karmarkar-Karp differencing.

Documents with equal texts form a group that stays together. Groups are dealt to buckets of bounded size by hash; inside a bucket the differencing method
keeps a heap of partial partitions, takes the two with the largest spread, and adds them oppositely ordered, until one partition is left. Its sums, one for
each shard, are again a partial partition, so buckets are combined by the same step, level by level, until the driver combines at most one bucket's worth.

Size is the number of UTF-8 bytes plus one; a null text counts as an empty one. Law `bytes`: sizes near equal, nothing is split; ties go by heap order, which
depends on sizes and keys only. Repeated rows are separate members of one group. An empty table gives no rows.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from traceflow.llm.common import documents, lean, materialize, partitions

BUCKET = 16_384


def difference(items: list[tuple], shards: int) -> tuple[list[list[int]], list[int]]:
    """items: lists of `shards` sums each. Returns for each item the shard of each of its slots, and the sums of the shards."""
    heap, nodes = [], []

    def add(sums: list[int], parts: tuple | None) -> None:
        order = sorted(range(shards), key=lambda k: (-sums[k], k))
        nodes.append((parts, order))
        ranked = [sums[k] for k in order]
        heapq.heappush(heap, (ranked[-1] - ranked[0], len(nodes) - 1, ranked))

    for sums in items:
        add(list(sums), None)
    if not heap:
        return [], [0] * shards
    while len(heap) > 1:
        _, a, left = heapq.heappop(heap)
        _, b, right = heapq.heappop(heap)
        add([left[k] + right[shards - 1 - k] for k in range(shards)], (a, b))
    _, root, ranked = heap[0]
    where: list[list[int] | None] = [None] * len(nodes)  # for each node the shard of its ranked slots
    where[root] = list(range(shards))
    for n in range(root, -1, -1):
        (parts, order), at = nodes[n], where[n]
        slot = [0] * shards
        for rank, k in enumerate(order):
            slot[k] = at[rank]
        if parts:
            where[parts[0]] = slot
            where[parts[1]] = slot[::-1]
        else:
            where[n] = slot
    return [where[i] for i in range(len(items))], ranked


def _level(items: DataFrame, buckets: int, shards: int) -> DataFrame:
    """item, bucket, place (shard of each slot), sums (of the bucket, on one row of it). items: item string, sums array<long>."""
    schema = "item string, bucket string, place array<int>, sums array<long>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held = None, []

        def done() -> Iterator[pa.RecordBatch]:
            held.sort(key=lambda h: (h[1], h[0]), reverse=True)
            place, sums = difference([h[1] for h in held], shards)
            for at in range(0, len(held), 10_000):
                part = held[at : at + 10_000]
                yield pa.RecordBatch.from_arrays(
                    [pa.array([h[0] for h in part]), pa.array([str(key)] * len(part)), pa.array(place[at : at + 10_000], pa.list_(pa.int32())), pa.array([sums if at + k == 0 else None for k in range(len(part))], pa.list_(pa.int64()))],
                    ["item", "bucket", "place", "sums"],
                )

        for b in batches:
            for bucket, item, sums in zip(*[b.column(c).to_pylist() for c in ("bucket", "item", "sums")], strict=True):
                if bucket != key:
                    if held:
                        yield from done()
                    key, held = bucket, []
                held.append((item, sums))
        if held:
            yield from done()

    dealt = items.withColumn("bucket", F.pmod(F.xxhash64("item"), F.lit(buckets)).cast("int"))
    spread = dealt.repartition(max(1, min(buckets, 8 * partitions(items.sparkSession))), "bucket").sortWithinPartitions("bucket")
    return spread.select("bucket", "item", "sums").mapInArrow(lean(run), schema)


def assign(groups: DataFrame, shards: int, bucket: int = BUCKET) -> DataFrame:
    """item, shard from item string, size long."""
    zeros = F.array(*[F.lit(0).cast("long")] * (shards - 1))
    items = groups.select("item", F.concat(F.array(F.col("size")), zeros).alias("sums"))
    n, levels = items.count(), []
    while True:
        buckets = max(1, -(-n // bucket))
        level = materialize(_level(items, buckets, shards), "differenced")
        levels.append(level)
        if buckets == 1:
            break
        items, n = level.where("sums is not null").select(F.col("bucket").alias("item"), "sums"), buckets
    place = levels[-1].select("item", "place")
    for below in reversed(levels[:-1]):
        up = place.select(F.col("item").alias("bucket"), F.col("place").alias("up"))
        place = below.join(up, "bucket").select("item", F.transform("place", lambda s: F.element_at("up", s + 1)).alias("place"))
    return place.select("item", F.element_at("place", 1).alias("shard"))


def shard_documents(docs: DataFrame, shards: int = 8) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard."""
    raw = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select("doc_id", (F.octet_length(raw) + 1).cast("long").alias("size"), F.crc32(F.encode(raw, "UTF-8")).alias("text_crc32"), F.concat(F.sha2(F.encode(raw, "UTF-8"), 256), F.lit("-"), F.octet_length(raw).cast("string")).alias("item"))
    rows = materialize(rows, "sized")
    groups = rows.groupBy("item").agg(F.sum("size").alias("size"))
    placed = rows.join(materialize(assign(groups, shards), "placed"), "item")
    # slots: ranks inside (shard, chunk) after the rows of the chunks before; chunks keep any one task small
    chunks = max(64, 2 * partitions(docs.sparkSession))
    placed = materialize(placed.withColumn("chunk", F.pmod(F.xxhash64("doc_id", "item"), F.lit(chunks)).cast("int")), "chunked")
    before = placed.groupBy("shard", "chunk").agg(F.count("*").alias("n"))
    at = Window.partitionBy("shard").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    before = before.select("shard", "chunk", F.coalesce(F.sum("n").over(at), F.lit(0)).alias("base"))  # shards * chunks rows
    w = Window.partitionBy("shard", "chunk").orderBy("doc_id", "item")
    out = placed.withColumn("r", F.row_number().over(w)).join(F.broadcast(before), ["shard", "chunk"])
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", (F.col("base") + F.col("r") - 1).alias("slot"), F.lit(None).cast(T.IntegerType()).alias("grown_shard"))


def op8_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shard_documents(documents(spark, sf_dir), 8)
