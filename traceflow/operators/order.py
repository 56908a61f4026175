"""Positions, neighbour copies and running totals over the whole stream, without a window that gathers it into one task."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


#: Sizes of blocks, read at each call: records of a block of totals, least records of a block with copied edges, and how many times the edge such a block is long.
SUM_BLOCK, ROW_BLOCK, EDGES = 1_000_000, 10_000, 100


def with_position(df: DataFrame, order: list[str], bucket: Column, name: str = "__pos") -> DataFrame:
    """0-based rank in the given order. bucket rises with the first order column: ranks start from the rows of all buckets before. The bucket table is
    small by choice of the bucket (at most a million rows) and is summed in its own small job."""
    keyed = df.withColumn("__b", bucket)
    counts = keyed.groupBy("__b").agg(F.count("*").alias("__n"))
    span = F.floor(F.col("__b") / 1000)
    coarse = counts.groupBy(span.alias("__c")).agg(F.sum("__n").alias("__m"))
    above = Window.orderBy("__c").rowsBetween(Window.unboundedPreceding, -1)  # one row for each thousand buckets
    coarse = coarse.select("__c", F.coalesce(F.sum("__m").over(above), F.lit(0)).alias("__base"))
    inside = Window.partitionBy("__c").orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.withColumn("__c", span).withColumn("__s", F.coalesce(F.sum("__n").over(inside), F.lit(0))).join(coarse, "__c")
    starts = starts.select("__b", (F.col("__base") + F.col("__s")).alias("__start"))
    rank = F.row_number().over(Window.partitionBy("__b").orderBy(*order)) - 1
    return keyed.withColumn("__r", rank).join(starts, "__b").withColumn(name, F.col("__start") + F.col("__r")).drop("__b", "__r", "__start")


def with_rank(df: DataFrame, name: str = "__rank", block: int = 100_000) -> DataFrame:
    """0-based rank of each record on the stream's clock, for streams whose positions have gaps or repeat. Records of one position are ordered by their fields, so
    that the rank is the same whenever it is computed."""
    clock = [c for c in ("__pos", "__t") if c in df.columns]
    return with_position(df, [*clock, *[c for c in tie_breakers(df) if c not in clock]], F.coalesce(F.floor(F.col("__pos") / block), F.lit(-1)), name)


def with_halo_rows(df: DataFrame, k: int, block: int | None = None, pos: str = "__pos") -> DataFrame:
    """Blocks of positions; the last k rows of each block also stand, as guests, in the next. Adds __block and __home."""
    block = block or max(EDGES * k, ROW_BLOCK)
    if block < k:
        raise ValueError("a block must hold the rows looked back at")
    b = F.floor(F.col(pos) / block)
    near = F.pmod(F.col(pos), F.lit(block)) >= block - k
    return df.withColumn("__block", F.explode(F.when(near, F.array(b, b + 1)).otherwise(F.array(b)))).withColumn("__home", F.col("__block") == b)


def with_halo_span(df: DataFrame, span: int, block: int | None = None, t: str = "__t") -> DataFrame:
    """The same on time: rows of the last `span` of a block also stand in the next."""
    block = block or EDGES * span
    if block < span:
        raise ValueError("a block must be as long as the span looked back at")
    b = F.floor(F.col(t) / block)
    near = F.pmod(F.col(t), F.lit(block)) > block - span
    return df.withColumn("__block", F.explode(F.when(near, F.array(b, b + 1)).otherwise(F.array(b)))).withColumn("__home", F.col("__block") == b)


def join_keys(left: DataFrame, right: DataFrame, keys: list[str]) -> DataFrame:
    """Inner join on equal keys, nulls equal; the right side's keys go."""
    r = right.select(*[F.col(c).alias(f"__k{keys.index(c)}") if c in keys else F.col(c) for c in right.columns])
    on = [F.col(k).eqNullSafe(F.col(f"__k{i}")) for i, k in enumerate(keys)]
    both = on[0]
    for c in on[1:]:
        both = both & c
    return left.join(r, both).drop(*[f"__k{i}" for i in range(len(keys))])


def prefix_sum(df: DataFrame, value: Column, name: str, block: int | None = None, pos: str = "__pos", tie: list[str] | None = None, keys: tuple[str, ...] = ()) -> DataFrame:
    """Running total in position order including the row itself, for the stream or for each key: inside blocks of positions, plus the totals of the blocks before. No task gets more
    than a block, however many records one key has."""
    keyed = df.withColumn("__v", value).withColumn("__b", F.floor(F.col(pos) / (block or SUM_BLOCK)))
    totals = keyed.groupBy(*keys, "__b").agg(F.sum("__v").alias("__m"))
    before = Window.partitionBy(*keys).orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)  # one row for each block (and key)
    totals = totals.select(*keys, "__b", F.coalesce(F.sum("__m").over(before), F.lit(0)).alias("__base"))
    inside = F.sum("__v").over(Window.partitionBy(*keys, "__b").orderBy(pos, *(tie or [])).rowsBetween(Window.unboundedPreceding, 0))
    return join_keys(keyed.withColumn("__in", inside), totals, [*keys, "__b"]).withColumn(name, F.col("__base") + F.col("__in")).drop("__v", "__b", "__in", "__base")


def tie_breakers(df: DataFrame) -> list[str]:
    """Fields that order records of one position, so that a rank is the same whenever it is computed."""
    return [c for c, t in df.dtypes if c != "__pos" and "map<" not in t and "variant" not in t]


def with_keyed_rank(df: DataFrame, keys: tuple[str, ...], name: str = "__rank", block: int | None = None) -> DataFrame:
    """0-based rank of each record among those of its key, in two passes over blocks."""
    return prefix_sum(df, F.lit(1).cast("long"), name, block, tie=tie_breakers(df), keys=keys).withColumn(name, F.col(name) - 1)


def as_of_rank(probe: DataFrame, window: DataFrame, name: str = "__seen", block: int | None = None) -> DataFrame:
    """For each probe row the number of window rows strictly before it on the shared clock (__pos)."""
    both = probe.withColumn("__side", F.lit(0)).unionByName(window.select("__pos").withColumn("__side", F.lit(1)), allowMissingColumns=True)
    ranked = prefix_sum(both, F.col("__side").cast("long"), name, block, tie=["__side"])  # probes come before window rows of their own position
    return ranked.where("__side = 0").drop("__side")
