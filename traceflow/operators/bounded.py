"""Bounded window buffers: a record that meets a full buffer is dropped and does not take a place."""

from __future__ import annotations

from collections import deque
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def tumbling(df: DataFrame, span: int, most: int, keys: tuple[str, ...] = ()) -> DataFrame:
    """Fixed windows: the first `most` records of each are kept. Adds kept."""
    w = Window.partitionBy(*keys, F.floor(F.col("__t") / span)).orderBy("__t", "__pos")
    return df.withColumn("kept", F.row_number().over(w) <= most)


def moving(df: DataFrame, span: int, most: int, keys: tuple[str, ...] = ()) -> DataFrame:
    """Moving time windows (t - span, t]: whether a record is kept depends on which earlier ones were, so each substream is scanned in order. Without keys the stream is
    one sequence and one task, as each decision hangs on the one before; use keys at scale. Adds kept."""
    if keys:
        part = F.to_json(F.struct(*keys))  # null, empty and joined keys differ
    else:
        part = F.lit("")
    rows, columns = df.withColumn("__part", part), df.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held = None, deque()
        for b in batches:
            kept = []
            for p, t in zip(b.column("__part").to_pylist(), b.column("__t").to_pylist(), strict=True):
                if p != key:
                    key, held = p, deque()
                while held and held[0] <= t - span:
                    held.popleft()
                ok = len(held) < most
                if ok:
                    held.append(t)
                kept.append(ok)
            yield pa.RecordBatch.from_arrays([*[b.column(c) for c in columns], pa.array(kept)], [*columns, "kept"])

    schema = df.withColumn("kept", F.lit(True)).schema
    if keys:
        return rows.repartition("__part").sortWithinPartitions("__part", "__t", "__pos").mapInArrow(run, schema)
    return rows.coalesce(1).sortWithinPartitions("__t", "__pos").mapInArrow(run, schema)
