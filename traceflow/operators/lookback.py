"""Comparing the current record with the records of a bounded window before it."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from traceflow.operators import order
from traceflow.operators.order import as_of_rank, with_halo_rows

#: Cost units of one comparison, one insertion, one removal and one probe, for choosing an implementation.
COSTS = {"compare": 1.0, "insert": 6.0, "delete": 4.0, "probe": 4.0}


def choose(rows: int, equality: bool) -> str:
    """Hash if the records' hash work is cheaper than comparing with every record of the window."""
    return "hash" if equality and rows * COSTS["compare"] > COSTS["insert"] + COSTS["delete"] + COSTS["probe"] else "loop"


def exists(df: DataFrame, key: str, rows: int, pos: str = "__pos", keys: tuple[str, ...] = (), block: int | None = None) -> DataFrame:
    """The stream with __hit: whether the key occurred in the last `rows` records before this one. Only the latest earlier occurrence matters, and it stands in the record's block or
    among the block's guests, so a key that holds most records is spread over blocks."""
    spread = with_halo_rows(df, rows, block, pos)
    last = F.lag(pos).over(Window.partitionBy(*keys, "__block", key).orderBy(pos))
    hit = F.coalesce((F.col(pos) - last <= rows) & F.col(key).isNotNull(), F.lit(False))
    return spread.withColumn("__hit", hit).where("__home").drop("__home", "__block")


def semi(df: DataFrame, key: str, rows: int, pos: str = "__pos", keys: tuple[str, ...] = (), block: int | None = None) -> DataFrame:
    return exists(df, key, rows, pos, keys, block).where("__hit").drop("__hit")


def anti(df: DataFrame, key: str, rows: int, pos: str = "__pos", keys: tuple[str, ...] = (), block: int | None = None) -> DataFrame:
    return exists(df, key, rows, pos, keys, block).where("NOT __hit").drop("__hit")


def semi_across(probe: DataFrame, window: DataFrame, key: str, rows: int, block: int = 1_000_000) -> DataFrame:
    """Records of one stream whose key is among the last `rows` records of another, on the clock that both share. Both sides get their rank in the window's stream; a probe meets the
    window's records of its block of ranks and the last `rows` of the block before, and per key only the latest of them matters."""
    if block < rows:
        raise ValueError("a block must hold the rows looked back at")
    asked = as_of_rank(probe, window, "__rank", block)
    held = as_of_rank(window.select(key, "__pos"), window, "__held", block).select(key, "__pos", "__held")
    spread = with_halo_rows(held, rows, block, "__held").drop("__home")
    both = asked.withColumn("__block", F.floor(F.col("__rank") / block)).withColumn("__side", F.lit(0)).unionByName(spread.withColumn("__side", F.lit(1)), allowMissingColumns=True)
    w = Window.partitionBy(key, "__block").orderBy("__pos", "__side").rowsBetween(Window.unboundedPreceding, 0)
    latest = both.withColumn("__last", F.last("__held", ignorenulls=True).over(w)).where((F.col("__side") == 0) & F.col(key).isNotNull())
    return latest.where(F.col("__rank") - F.col("__last") <= rows).select(*probe.columns)


def pairs_hash(df: DataFrame, key: str, rows: int, emit: dict[str, str], block: int | None = None, pos: str = "__pos", keys: tuple[str, ...] = ()) -> DataFrame:
    """Equality pairs by a join on (key, block): the window's side holds its neighbours' copies, probes stand in their home block only."""
    block = block or max(order.EDGES * rows, order.ROW_BLOCK)
    fields = sorted({f.split(".")[1] for f in emit.values()} | {key, pos, *keys})
    home = df.select(*[F.col(f).alias(f"p_{f}") for f in fields], F.floor(F.col(pos) / block).alias("__block"))
    seen = with_halo_rows(df.select(*fields), rows, block, pos).select(*[F.col(f).alias(f"w_{f}") for f in fields], F.col("__block").alias("__wblock"))
    gap = F.col(f"p_{pos}") - F.col(f"w_{pos}")
    same = (F.col(f"p_{key}") == F.col(f"w_{key}")) & (F.col("__block") == F.col("__wblock")) & (gap > 0) & (gap <= rows)
    for k in keys:
        same = same & F.col(f"p_{k}").eqNullSafe(F.col(f"w_{k}"))
    out = home.join(seen, same)
    return out.select(*[F.col(("p_" if f.startswith("now.") else "w_") + f.split(".")[1]).alias(n) for n, f in emit.items()])


def pairs_loop(df: DataFrame, predicate, rows: int, emit: dict[str, str], block: int | None = None, pos: str = "__pos", keys: tuple[str, ...] = ()) -> DataFrame:
    """Pairs under any predicate(now, then), a function of columns or an SQL expression over now and then: the window's records are gathered beside each record and filtered."""
    used = {f.split(".")[1] for f in emit.values()}
    if isinstance(predicate, str):
        named = set(re.findall(r"\b(?:now|then)\.(\w+)", predicate))
    else:
        named = {c for c in df.columns if not c.startswith("__")}
    fields = sorted(used | named | {pos, *keys})
    spread = with_halo_rows(df.select(*fields), rows, block, pos)
    w = Window.partitionBy(*keys, "__block").orderBy(pos).rowsBetween(-rows, -1)
    beside = spread.withColumn("__window", F.collect_list(F.struct(*fields)).over(w)).where("__home")
    now = F.struct(*[F.col(f) for f in fields])
    if isinstance(predicate, str):
        out = beside.select(now.alias("now"), F.explode("__window").alias("then")).where(predicate)
        return out.select(*[F.col(f).alias(n) for n, f in emit.items()])
    hits = F.filter("__window", lambda then: predicate(now, then))
    out = beside.withColumn("__then", F.explode(hits))
    return out.select(*[(F.col(f.split(".")[1]) if f.startswith("now.") else F.col("__then")[f.split(".")[1]]).alias(n) for n, f in emit.items()])


def previous_window(df: DataFrame, span: int, statistics: dict[str, Column], predicate: str, keys: tuple[str, ...] = ()) -> DataFrame:
    """Records compared with statistics of the fixed window before theirs. The statistics are one row for each window (and key)."""
    at = df.withColumn("__win", F.floor(F.col("__t") / span))
    stats = at.groupBy(*keys, "__win").agg(*[c.alias(n) for n, c in statistics.items()]).withColumn("__win", F.col("__win") + 1)
    return order.join_keys(at, stats, [*keys, "__win"]).where(predicate).drop("__win")


def from_list(df: DataFrame, listed: DataFrame, on: str, how: str = "left_semi", small: int = 10_000) -> DataFrame:
    """Records whose field is in a list from a file; the list is broadcast if it is counted to be small, joined by shuffle otherwise."""
    listed = listed.select(on).distinct()
    few = listed.limit(small + 1).count() <= small
    return df.join(F.broadcast(listed) if few else listed, on, how)
