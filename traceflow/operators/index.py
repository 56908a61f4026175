"""Coarse index on the sort field: one entry for about `ratio` bytes of the recorded stream; a range scan reads from the last entry strictly below its lower end."""

from __future__ import annotations

from dataclasses import dataclass

import tempfile
import uuid

from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from traceflow.operators.order import prefix_sum


@dataclass
class SparseIndex:
    """entries (key, position) in position order; data is the recorded stream with __t and __pos."""

    entries: DataFrame
    ratio: int

    @classmethod
    def build(cls, df: DataFrame, ratio: int, width: str = "64") -> SparseIndex:
        sized = df.select("__t", "__pos", F.expr(width).cast("bigint").alias("__w"))
        summed = prefix_sum(sized, F.col("__w"), "__bytes")
        bucket = F.floor((F.col("__bytes") - F.col("__w")) / ratio)
        entries = summed.groupBy(bucket.alias("entry")).agg(F.min("__pos").alias("position"), F.min_by("__t", "__pos").alias("key"))
        return cls(entries, ratio)

    @classmethod
    def store(cls, df: DataFrame, ratio: int, width: str = "64", path: str | None = None) -> str:
        """Build once and write the entries; the path, in the shared folder unless one is given."""
        spark = df.sparkSession
        if path is None:
            root = spark.conf.get("spark.checkpoint.dir", None) or "file://" + tempfile.mkdtemp(prefix="traceflow-")
            path = f"{root.rstrip('/')}/index-{uuid.uuid4().hex}"
        entries = cls.build(df, ratio, width).entries
        entries.repartitionByRange(max(1, entries.count() // 1_000_000), "key").sortWithinPartitions("key").write.parquet(path)
        return path

    @classmethod
    def is_there(cls, spark: SparkSession, path: str) -> bool:
        try:
            spark.read.parquet(path)
        except AnalysisException:
            return False
        return True

    @classmethod
    def read(cls, spark: SparkSession, path: str, ratio: int) -> SparseIndex:
        return cls(spark.read.schema("entry long, position long, key long").parquet(path), ratio)

    def bounds(self, lo: int, hi: int) -> tuple[int, int | None, int | None, int | None]:
        """First position to read and the first that needs no reading, each with its key (four numbers come to the driver). Entries are sorted by key, so the two look-ups
        read little of them."""
        below = self.entries.where(F.col("key") < lo).agg(F.max(F.struct("key", "position")).alias("a")).first()["a"]
        above = self.entries.where(F.col("key") > hi).agg(F.min(F.struct("key", "position")).alias("z")).first()["z"]
        return (below["position"] if below else 0), (above["position"] if above else None), (below["key"] if below else None), (above["key"] if above else None)

    def near(self, df: DataFrame, lo: int, hi: int) -> DataFrame:
        """What is read: whole stretches between entries. The raw time, where the source has it, lets the scan pass over files and row groups."""
        a, z, t0, t1 = self.bounds(lo, hi)
        out = df.where(F.col("__pos") >= a)
        if z is not None:
            out = out.where(F.col("__pos") < z)
        return out.where(raw_range(df, t0, t1))

    def scan(self, df: DataFrame, lo: int, hi: int) -> DataFrame:
        return self.near(df, lo, hi).where((F.col("__t") >= lo) & (F.col("__t") <= hi))

    def overscan(self, df: DataFrame, lo: int, hi: int) -> DataFrame:
        """wanted, beside: records in the range, and records that are read beside them."""
        inside = (F.col("__t") >= lo) & (F.col("__t") <= hi)
        return self.near(df, lo, hi).agg(F.count_if(inside).alias("wanted"), F.count_if(~inside).alias("beside"))


def raw_range(df: DataFrame, lo: int | None, hi: int | None) -> Column:
    """A range of the clock, ends included, as a condition on the source's raw time column, which a Parquet scan understands; TRUE for sources without one. Zones other than UTC get a
    day of room, as their clocks are not monotone: the condition only prunes."""
    out = F.lit(True)
    if "__raw" not in df.columns:
        return out
    room = 0 if df.sparkSession.conf.get("spark.sql.session.timeZone") in ("UTC", "Etc/UTC", "Z", "GMT") else 86_400_000_000
    at = lambda t: F.timestamp_micros(F.lit(t).cast("long")).cast("timestamp_ntz")
    if lo is not None:
        out = out & (F.col("__raw") >= at(lo - room))
    if hi is not None:
        out = out & (F.col("__raw") <= at(hi + room))
    return out


def scan(df: DataFrame, lo: int, hi: int, index: SparseIndex | None = None) -> DataFrame:
    """Through the index where there is one, by a full scan for live or unsorted sources."""
    return index.scan(df, lo, hi) if index else df.where((F.col("__t") >= lo) & (F.col("__t") <= hi))


def most_in_span(df: DataFrame, span: int) -> DataFrame:
    """Upper bound of the records in any window of `span`: the largest sum of two neighbouring buckets."""
    b = df.groupBy(F.floor(F.col("__t") / span).alias("b")).agg(F.count("*").alias("n"))
    nxt = b.select((F.col("b") - 1).alias("b"), F.col("n").alias("m"))
    return b.join(nxt, "b", "left").agg(F.max(F.col("n") + F.coalesce("m", F.lit(0))).alias("most"))
