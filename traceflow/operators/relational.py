"""Outside the stream operators, on purpose: joins with reference tables and other relational help a trace analyst needs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from traceflow.operators.order import join_keys


def last_before(df: DataFrame, win: str, block: int = 1024, keys: tuple[str, ...] = (), along: tuple[str, ...] = ()) -> DataFrame:
    """Each window's row with the values of the last window before it (of its key) that has one, as <name>_before. Blocks of window numbers are tasks; each block also gets the last row
    of the blocks before it. along: hidden columns to keep."""
    values = [c for c in df.columns if c != win and c not in keys and not c.startswith("__")]
    along = tuple(c for c in along if c in df.columns)
    b = df.withColumn("__b", F.floor(F.col(win) / block)).withColumn("__guest", F.lit(False))
    lasts = b.groupBy(*keys, "__b").agg(F.max_by(F.struct(win, *along, *values), win).alias("r"))
    order = Window.partitionBy(*keys).orderBy("__b")  # one row for each thousand windows (and key)
    guests = lasts.select(*keys, F.lead("__b").over(order).alias("__b"), "r").where("__b IS NOT NULL").select(*keys, "r.*", "__b", F.lit(True).alias("__guest"))
    both = b.select(*keys, win, *along, *values, "__b", "__guest").unionByName(guests)
    w = Window.partitionBy(*keys, "__b").orderBy(win)
    return both.select(*keys, win, *along, *values, "__guest", *[F.lag(v).over(w).alias(f"{v}_before") for v in values]).where("NOT __guest").drop("__guest")


def grouping_sets(df: DataFrame, sets: list[tuple[str, ...]], aggs: dict[str, Column]) -> DataFrame:
    """Several splits of one stream in one pass."""
    keys = list(dict.fromkeys(k for s in sets for k in s))
    return df.groupingSets([[F.col(k) for k in s] for s in sets], *[F.col(k) for k in keys]).agg(*[c.alias(n) for n, c in aggs.items()])


def as_of(left: DataFrame, right: DataFrame, on: list[str], t: str, take: list[str], block: int = 86_400_000_000) -> DataFrame:
    """Each left row with the latest right row of its key at or before its time: a union sorted once, no range join. Keys are cut into blocks of time; the last right row of the blocks
    before is carried in, so one key may hold any share of the rows."""
    l = left.withColumn("__side", F.lit(1)).select(*left.columns, "__side", F.lit(None).cast(right.select(F.struct(*take).alias("r")).schema["r"].dataType).alias("__r"))
    r = right.withColumn("__side", F.lit(0)).select(*[F.col(c) if c in right.columns else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns], "__side", F.struct(*take).alias("__r"))
    both = l.unionByName(r).withColumn("__b", F.floor(F.col(t) / block))
    w = Window.partitionBy(*on, "__b").orderBy(t, "__side").rowsBetween(Window.unboundedPreceding, 0)
    lasts = both.groupBy(*on, "__b").agg(F.max_by("__r", F.when(F.col("__side") == 0, F.col(t))).alias("__own"))
    earlier = Window.partitionBy(*on).orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)  # one row for each block and key
    carried = lasts.select(*on, "__b", F.last("__own", ignorenulls=True).over(earlier).alias("__before"))
    seen = join_keys(both.withColumn("__last", F.last("__r", ignorenulls=True).over(w)).where("__side = 1"), carried, [*on, "__b"])
    found = F.coalesce("__last", "__before")
    for k in on:
        found = F.when(F.col(k).isNotNull(), found)
    return seen.withColumn("__found", found).select(*left.columns, *[F.col("__found")[c].alias(c) for c in take])


def range_join(left: DataFrame, right: DataFrame, point: str, lo: str, hi: str, width: int) -> DataFrame:
    """Points inside [lo, hi): intervals are spread over the buckets of `width` they touch, then joined by bucket."""
    l = left.withColumn("__k", F.floor(F.col(point) / width))
    r = right.withColumn("__k", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor((F.col(hi) - 1) / width))))
    return l.join(r, "__k").where((F.col(point) >= F.col(lo)) & (F.col(point) < F.col(hi))).drop("__k")
