"""The same operators on a live stream, by Structured Streaming. Sources are sorted, so the watermark may be short; late rows are dropped by it."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from traceflow.flow import micros
from traceflow.functions.aggregates import Agg, whole


def split_fold(stream: DataFrame, keys: list[str], aggs: dict[str, Agg]) -> DataFrame:
    """One row of aggregates for each substream, updated as records come."""
    return stream.groupBy(*keys).agg(*[whole(a).alias(n) for n, a in aggs.items()])


def tumble_fold(stream: DataFrame, span: str, aggs: dict[str, Agg], keys: tuple[str, ...] = (), delay: str = "0 seconds") -> DataFrame:
    """Fixed time windows, closed by the watermark; __win counts spans since the epoch, as in batch."""
    timed = stream.withColumn("__ts", F.timestamp_micros("__t")).withWatermark("__ts", delay)
    width = micros(span)
    folded = timed.groupBy(F.window("__ts", f"{width} microseconds").alias("w"), *keys).agg(*[whole(a).alias(n) for n, a in aggs.items()])
    return folded.select(*keys, F.floor(F.unix_micros("w.start") / width).alias("__win"), *aggs)


def lookback_semi(stream: DataFrame, key: str, rows: int) -> DataFrame:
    """Records, with all their fields, whose key occurred in the last `rows` positions; state is the last position of each key. Keyed, so it scales with the keys."""
    schema, columns = stream.schema, stream.columns

    def run(k: tuple, pieces: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        (last,) = state.get if state.exists else (None,)
        for part in [pd.concat(list(pieces)).sort_values(["__t", "__pos"])]:
            before = part["__pos"].shift(1)
            if last is not None:
                before.iloc[0] = last
            hit = (part["__pos"] - before) <= rows
            last = int(part["__pos"].iloc[-1])
            yield part.loc[hit, columns]
        state.update((last,))

    return stream.where(F.col(key).isNotNull()).groupBy(key).applyInPandasWithState(run, schema, "last bigint", "append", GroupStateTimeout.NoTimeout)


def assemble(stream: DataFrame, key: str, part: str, last: str, facts: tuple[str, ...] = ()) -> DataFrame:
    """Packets of each substream, emitted at their closing fragment with that fragment's `facts`; the open packet is state."""
    kinds = dict(stream.dtypes)
    schema = f"{key} string, __t bigint, packet binary, n_parts bigint" + "".join(f", {f} {kinds[f]}" for f in facts)

    def run(k: tuple, pieces: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held, n = state.get if state.exists else (b"", 0)
        out, parts = [], [bytes(held)]
        for t, raw, closes, *known in pd.concat(list(pieces)).sort_values(["__t", "__pos"])[["__t", part, last, *facts]].itertuples(index=False, name=None):
            parts.append(bytes(raw))
            n += 1
            if closes:
                out.append((k[0], t, b"".join(parts), n, *known))
                parts, n = [], 0
        state.update((b"".join(parts), n))
        yield pd.DataFrame(out, columns=[key, "__t", "packet", "n_parts", *facts])

    return stream.select(key, "__t", "__pos", part, last, *facts).groupBy(key).applyInPandasWithState(run, schema, "held binary, n bigint", "append", GroupStateTimeout.NoTimeout)


def _root(spark: SparkSession) -> str:
    import tempfile

    root = spark.conf.get("spark.checkpoint.dir", None) or "file://" + tempfile.mkdtemp(prefix="traceflow-")
    return root.rstrip("/")


def replay(df: DataFrame, files: int, tag: str) -> DataFrame:
    """A recorded stream as a live one: written in time order to `files` files, read one file at a time."""
    import uuid

    spark = df.sparkSession
    path = f"{_root(spark)}/{tag}-{uuid.uuid4().hex}"
    cuts = df.approxQuantile("__t", [k / files for k in range(1, files)], 0.01)
    for lo, hi in zip([None, *cuts], [*cuts, None], strict=True):  # one after the other: files are read by age
        part = df if lo is None else df.where(F.col("__t") >= lo)
        part = part if hi is None else part.where(F.col("__t") < hi)
        part.coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)


def relay(stream: DataFrame) -> DataFrame:
    """What a live query appends, as the source of the next one: operators whose state hangs on another's output run as two queries with a folder between them."""
    rows = collect(stream, "append")
    folder = rows.inputFiles()[0].rpartition("/")[0] if rows.inputFiles() else None
    return stream.sparkSession.readStream.schema(rows.schema).parquet(folder) if folder else rows


def collect(stream: DataFrame, mode: str) -> DataFrame:
    """Run to the end of what is there; the result is a Parquet table in the shared folder, never in the driver. Append mode adds files with each batch; in complete mode a batch
    writes the whole result anew, and the last one is read."""
    import uuid

    spark = stream.sparkSession
    path = f"{_root(spark)}/live-{uuid.uuid4().hex}"
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").option("path", f"{path}/rows").start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{path}/rows")
    done: list[int] = []

    def put(df: DataFrame, batch: int) -> None:
        df.write.mode("overwrite").parquet(f"{path}/rows-{batch}")
        done.append(batch)

    writer.foreachBatch(put).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/rows-{done[-1]}") if done else spark.createDataFrame([], stream.schema)
