"""Connected components of an edge table, without gathering it anywhere."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from traceflow.llm.common import lean, materialize, shuffled


def local_forest(edges: Iterable[tuple[int, int]]) -> list[tuple[int, int]]:
    """(node, root) for the nodes of the given edges, root the smallest node reached; roots themselves are left out."""
    parent: dict[int, int] = {}

    def root(x: int) -> int:
        top = x
        while (up := parent.setdefault(top, top)) != top:
            top = up
        while parent[x] != top:
            parent[x], x = top, parent[x]
        return top

    for a, b in edges:
        a, b = root(a), root(b)
        if a != b:
            parent[max(a, b)] = min(a, b)
    return [(r, x) for x in parent if (r := root(x)) != x]


def _contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        pairs = local_forest(zip(b.column("a").to_pylist(), b.column("b").to_pylist(), strict=True))
        if pairs:
            a, z = zip(*pairs, strict=True)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(z, pa.int64())], ["a", "b"])


def connected_components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """node, component (the smallest node reached) for every node of edges (a, b). Alternates two steps until nothing moves: each node's larger
    neighbours are tied to the smallest neighbour, then each node's smaller neighbours are; both keep components and flatten them to stars."""
    now = materialize(edges.select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b")).mapInArrow(lean(_contract), "a long, b long").distinct(), "edges")
    for _ in range(most_rounds):
        both = now.select("a", "b").union(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        # a < b in every row of now: larger neighbours of a node go to its smallest known node
        large = now.join(shuffled(least), "a").select(F.col("m").alias("a"), "b")
        up = large.groupBy("b").agg(F.min("a").alias("m"))
        small = large.join(shuffled(up), "b").select(F.col("m").alias("a"), F.when(F.col("a") == F.col("m"), F.col("b")).otherwise(F.col("a")).alias("b"))
        small = small.union(up.select(F.col("m").alias("a"), "b")).where("a <> b").distinct()
        new = materialize(small, "edges")
        mids = new.select("a").distinct().join(shuffled(new.select(F.col("b").alias("a")).distinct()), "a", "left_semi").limit(1).count()
        twice = new.groupBy("b").count().where("count > 1").limit(1).count()
        now = new
        if not mids and not twice:
            break
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("b").alias("node"), F.col("a").alias("component")).union(now.select(F.col("a").alias("node"), F.col("a").alias("component")).distinct())
