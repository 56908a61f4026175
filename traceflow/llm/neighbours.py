"""Approximate nearest neighbours by hierarchical navigable small worlds.

Equal vectors are one node (the smallest top + 1 ids of each are kept, more can never be returned). Up to 65,536 nodes are one graph, so the work of a query does not follow their number; more
are dealt to cells of near nodes, each a graph (or several, by hash, if it is too large for one), and a query visits as many cells as a bounded sample of queries, answered by brute force,
shows to be needed. Nodes are tied by slices, so that one graph is the work of many tasks. A graph travels as flat arrays: vectors, and per level a matrix of neighbours. Queries go in blocks
to the graphs that they visit; each returns its best, found with a beam that a few queries of the block,
answered by brute force, show to be wide enough, and scored in double precision on the original vectors, and the answers are merged. Nearness is the inner product; on vectors of equal length
that is the cosine, which the graph needs to work well.

Null, zero and non-finite vectors take no part; vectors of different dimension never meet; ties go to the smaller id; repeated ids are separate candidates, but none equal to
the query's own.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, StructField, StructType
from pyspark.sql.window import Window

from traceflow.llm.common import lean, materialize, shuffled


def _nearest(s: np.ndarray, most: int, group: int = 16) -> tuple[np.ndarray, np.ndarray]:
    """Of each row the columns of its `most` largest values, largest first, and the values. Those lie in the `most` groups of columns with the largest maxima, or in no group; the columns of a
    group lie far apart, so that the maxima of all groups are taken at once."""
    rows, n = s.shape
    most, at = min(most, n), None
    if n > 4 * group * most:
        wide = n // group
        best = np.argpartition(s[:, : wide * group].reshape(rows, group, wide).max(axis=1), wide - most, axis=1)[:, wide - most :]
        rest = np.broadcast_to(np.arange(wide * group, n), (rows, n - wide * group))
        at = np.concatenate([(best[:, None] + wide * np.arange(group)[:, None]).reshape(rows, group * most), rest], axis=1)
        s = np.take_along_axis(s, at, 1)
    part = np.argpartition(s, s.shape[1] - most, axis=1)[:, s.shape[1] - most :]
    values = np.take_along_axis(s, part, 1)
    order = np.argsort(-values, axis=1, kind="stable")
    part = np.take_along_axis(part, order, 1)
    return part if at is None else np.take_along_axis(at, part, 1), np.take_along_axis(values, order, 1)


class Graph:
    """Flat neighbour matrices, -1 is no neighbour: level 0 has 2 * links columns and a row for each node, the others `links` columns and rows for the first nodes only, which are those
    that reach so high. Queries are answered many at a time, in step; none depends on the others."""

    def __init__(self, vectors: np.ndarray, levels: list[np.ndarray]):
        self.v, self.n = np.concatenate([vectors, np.zeros((1, vectors.shape[1]), np.float32)]), len(vectors)
        # node n stands for no neighbour
        self.levels = [np.concatenate([np.where(m < 0, self.n, m), np.full((1, m.shape[1]), self.n, np.int32)]) for m in levels]

    def beam(self, q: np.ndarray, ids: np.ndarray, scores: np.ndarray, level: int, width: int, at_once: int = 8) -> tuple[np.ndarray, np.ndarray]:
        """For each query the nearest `width` nodes found from the starts, nearest first; node n where there are fewer."""
        links, n, k = self.levels[level], self.n, len(q)
        none = len(links) - 1
        rows = np.arange(k)[:, None]
        seen = np.full((k, n + 1), -1, np.int32)
        seen[rows, ids] = 0
        seen[:, n] = 0
        done, step = ids == n, 0
        while not done.all():
            pick = np.argsort(done, axis=1, kind="stable")[:, :at_once]  # the nearest open ones
            nodes = np.where(np.take_along_axis(done, pick, 1), none, np.take_along_axis(ids, pick, 1))
            np.put_along_axis(done, pick, True, 1)
            near = links[nodes].reshape(k, -1)
            new = seen[rows, near] < 0
            place = step * near.shape[1] + 1 + np.broadcast_to(np.arange(near.shape[1], dtype=np.int32), near.shape)
            r, c = np.nonzero(new)
            seen[r, near[r, c]] = place[r, c]
            new[r, c] = seen[r, near[r, c]] == place[r, c]  # a node that several of the opened ones name counts once
            r, c = np.nonzero(new)
            got = np.full(near.shape, -np.inf, np.float32)
            got[r, c] = np.einsum("ij,ij->i", self.v[near[r, c]], q[r])
            ids = np.concatenate([ids, np.where(new, near, n)], axis=1)
            done = np.concatenate([done, ~new], axis=1)
            keep, scores = _nearest(np.concatenate([scores, got], axis=1), width)
            ids, done = np.take_along_axis(ids, keep, 1), np.take_along_axis(done, keep, 1)
            step += 1
        return ids, scores

    def search(self, q: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
        top = len(self.levels) - 1
        m = len(self.levels[top]) - 1
        s = np.einsum("id,jd->ij", q, self.v[:m])
        ids, scores = _nearest(s, 16)
        for level in range(top, -1, -1):
            ids, scores = self.beam(q, ids, scores, level, 16 if level else width)
        return ids, scores

    def enough(self, q: np.ndarray, width: int, top: int, share: float = 0.95) -> int:
        """The width, doubled until `share` of the true `top` nearest nodes of these queries, found by brute force, are found."""
        true, _ = _nearest(q @ self.v[: self.n].T, top + 1)
        real = (self.v[true] != q[:, None]).any(axis=2)  # not the query's own node
        real &= np.cumsum(real, axis=1) <= top
        while width < self.n and real.any():
            found = self.search(q, width)[0][:, : top + 8]
            if (true[:, :, None] == found[:, None]).any(axis=2)[real].mean() >= share:
                break
            width *= 2
        return width


def _diverse(v: np.ndarray, ids: np.ndarray, scores: np.ndarray, most: int) -> np.ndarray:
    """Of each row's candidates (nearest first, -1 at the end) at most `most`: one is passed over if it is nearer to a chosen one than to the node; what is missing is filled up with
    the nearest passed over."""
    x = v[ids]
    mutual = x @ x.transpose(0, 2, 1)
    real = ids >= 0
    out, kept, count = ~real, np.zeros(ids.shape, bool), np.zeros(len(ids), int)
    for k in range(ids.shape[1]):
        take = ~out[:, k] & (count < most)
        kept[:, k] = take
        count += take
        out |= take[:, None] & (mutual[:, k] > scores)
    order = np.argsort(np.where(kept, 0, np.where(real, 1, 2)), axis=1, kind="stable")[:, :most]
    chosen = np.full((len(ids), most), -1, np.int32)
    chosen[:, : order.shape[1]] = np.take_along_axis(ids, order, 1)
    return chosen


def level_sizes(n: int, links: int = 16, seed: int = 7) -> list[int]:
    """How many nodes reach each level; they are the first ones."""
    height = np.minimum((-np.log(np.random.default_rng(seed).random(n)) / np.log(links)).astype(int), 6)
    return [int((height >= level).sum()) for level in range(int(height.max()) + 1)]


def tie(vectors: np.ndarray, sizes: list[int], first: int, end: int, links: int = 16, width: int = 100, step: int = 256) -> list[np.ndarray]:
    """Per level the ties of the nodes from first to end: diverse ones of the `width` nearest before it, found exactly by products of blocks. Nodes after the end are not needed."""
    tied = []
    for m in sizes:
        ties = np.full((max(0, min(end, m) - first), links), -1, np.int32)
        for a in range(first, min(end, m), step):
            z = min(end, m, a + step)
            s = vectors[a:z] @ vectors[:z].T
            s[:, a:][np.triu_indices(z - a)] = -np.inf
            ids, scores = _nearest(s, width)
            ties[a - first : z - first] = _diverse(vectors, np.where(scores > -np.inf, ids, -1), scores, links)
        tied.append(ties)
    return tied


def close(vectors: np.ndarray, tied: list[np.ndarray], links: int = 16, width: int = 100, step: int = 256) -> list[np.ndarray]:
    """The levels of a graph: each node keeps diverse ones of its ties in both directions."""
    levels = []
    for level, ties in enumerate(tied):
        m, cap = len(ties), links * (1 if level else 2)
        i, c = np.nonzero(ties >= 0)
        j = ties[i, c]
        near = np.concatenate([np.einsum("ij,ij->i", vectors[i[a : a + 65_536]], vectors[j[a : a + 65_536]]) for a in range(0, max(1, len(i)), 65_536)])
        i, j, near = np.r_[i, j], np.r_[j, i], np.r_[near, near]
        order = np.lexsort((-near, i))
        i, j, near = i[order], j[order], near[order]
        rank = np.arange(len(i)) - np.searchsorted(i, i)
        i, j, near, rank = (x[rank < width] for x in (i, j, near, rank))
        made = np.full((m, cap), -1, np.int32)
        for a in range(0, m, step):
            lo, hi = np.searchsorted(i, [a, a + step])
            wide = int(rank[lo:hi].max()) + 1 if hi > lo else 1
            ids, scores = np.full((min(m, a + step) - a, wide), -1, np.int64), np.full((min(m, a + step) - a, wide), -np.inf, np.float32)
            ids[i[lo:hi] - a, rank[lo:hi]], scores[i[lo:hi] - a, rank[lo:hi]] = j[lo:hi], near[lo:hi]
            made[a : a + step] = _diverse(vectors, ids, scores, cap)
        levels.append(made)
    return levels


def build(vectors: np.ndarray, links: int = 16, width: int = 100, seed: int = 7, step: int = 256) -> list[np.ndarray]:
    """The levels of a graph into which the nodes were put one after the other, the highest first."""
    return close(vectors, tie(vectors, level_sizes(len(vectors), links, seed), 0, len(vectors), links, width, step), links, width, step)


def usable(df: DataFrame, column: str = "embedding") -> DataFrame:
    v = F.col(column)
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    return df.where(v.isNotNull() & F.coalesce(fine, F.lit(False)))


def shard_size(n: int) -> int:
    """So many nodes are tied by one task: a twelfth of all, so that twelve tasks share the work however many nodes there are; 65,536 at most, and 4,096 at least."""
    return min(65_536, max(4096, -(-n // 12)))


def graph_size(dim: int) -> int:
    """The most nodes of one graph, for the memory of a task: 65,536, and 32 MB of vectors."""
    return max(1, min(65_536, (32 << 20) // (4 * dim)))


def _by_dim(b: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """Of each dimension its rows in the batch and their vectors."""
    dims = b.column("dim").to_numpy()
    for dim in np.unique(dims):
        rows = np.flatnonzero(dims == dim)
        yield int(dim), rows, b.column("embedding").take(pa.array(rows)).flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)


def centers_of(sample: np.ndarray, cells: int, rounds: int = 8, seed: int = 7) -> np.ndarray:
    """Directions to which the sampled vectors are near, by alternating between the nearest direction of each vector and the mean direction of each cell."""
    x = sample / np.linalg.norm(sample, axis=1, keepdims=True)
    found = x[np.random.default_rng(seed).permutation(len(x))[:cells]]
    for _ in range(rounds):
        cell = np.concatenate([(x[a : a + 4096] @ found.T).argmax(axis=1) for a in range(0, len(x), 4096)])
        sums = np.zeros_like(found)
        np.add.at(sums, cell, x)
        long = np.linalg.norm(sums, axis=1, keepdims=True)
        found = np.where(long > 0, sums / np.maximum(long, 1e-30), found).astype(np.float32)
    return found


def fine_centers(cells: int) -> int:
    """Sixteen for each cell, 4,096 at most unless there are more cells."""
    return max(cells, min(16 * cells, 4096))


class Cells:
    """Cells of near fine centers: a cell is as near to a vector as the nearest of its centers, so a small group of near vectors is seldom cut."""

    def __init__(self, sample: np.ndarray, cells: int):
        fine = centers_of(sample, fine_centers(cells))
        of = (fine @ centers_of(fine, cells).T).argmax(axis=1)
        order = np.argsort(of, kind="stable")
        self.fine, self.starts = fine[order], np.unique(of[order], return_index=True)[1]

    def __len__(self) -> int:
        return len(self.starts)

    def scores(self, v: np.ndarray) -> np.ndarray:
        return np.maximum.reduceat(v @ self.fine.T, self.starts, axis=1)


def _visits(nodes: DataFrame, asked: DataFrame, centers: dict[int, Cells], top: int, most: int = 256, share: float = 0.98) -> dict[int, int]:
    """For each dimension with cells how many a query has to visit, the nearest first: of the true `top` nearest nodes of at most `most` sampled queries, found by brute force among all
    nodes, `share` lie in so many."""
    first = Window.partitionBy("dim").orderBy(F.xxhash64("query_id"), "query_id")
    some = asked.where(F.col("dim").isin(list(centers))).withColumn("r", F.row_number().over(first)).where(F.col("r") <= most)
    by: dict[int, list] = {}
    for r in some.select("dim", "embedding").collect():  # at most `most` rows for each dimension
        by.setdefault(r["dim"], []).append(r["embedding"])
    queries = {dim: np.array(vs, np.float32) for dim, vs in by.items()}

    def truth(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for b in batches:
            for dim, _, v in _by_dim(b):
                if dim not in queries:
                    continue
                q = queries[dim]
                ids, s = _nearest(q @ v.T, top + 1)
                s = np.where((v[ids] == q[:, None]).all(axis=2), -np.inf, s)  # the query's own node
                cell = centers[dim].scores(v[ids].reshape(-1, dim)).argmax(axis=1).reshape(ids.shape)
                if dim in best:
                    s, cell = np.concatenate([best[dim][0], s], axis=1), np.concatenate([best[dim][1], cell], axis=1)
                at, s = _nearest(s, top)
                best[dim] = s, np.take_along_axis(cell, at, 1)
        for dim, (s, cell) in best.items():
            r, c = np.nonzero(s > -np.inf)
            cols = (np.full(len(r), dim), r, s[r, c], cell[r, c])
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(cols, (pa.int32(), pa.int32(), pa.float32(), pa.int32()), strict=True)], ["dim", "q", "score", "cell"])

    near = Window.partitionBy("dim", "q").orderBy(F.desc("score"), "cell")
    true = nodes.select("dim", "embedding").mapInArrow(lean(truth), "dim int, q int, score float, cell int").withColumn("r", F.row_number().over(near)).where(F.col("r") <= top)
    places: dict[int, list[int]] = {}
    scores = {dim: centers[dim].scores(q) for dim, q in queries.items()}
    for r in true.collect() if queries else []:  # at most `top` rows for each of these queries
        c = scores[r["dim"]][r["q"]]
        places.setdefault(r["dim"], []).append(int((c > c[r["cell"]]).sum()) + 1)
    return {dim: int(np.quantile(places[dim], share, method="inverted_cdf")) if dim in places else len(c) for dim, c in centers.items()}


def search(df: DataFrame, queries: DataFrame, top: int = 20, shard_rows: int | None = None, links: int = 16, width: int = 100, beam: int = 200, block: int = 16_384, tasks: int = 32) -> DataFrame:
    """query_id, rank, vec_id, score for queries (vec_id, embedding) against all rows of df (vec_id, embedding). A graph has `shard_rows` nodes at most and travels once for each block of queries:
    blocks hold up to some `block` queries, and fewer (512 at least) only while graphs alone give fewer than `tasks` tasks."""
    clean = F.transform("embedding", lambda x: x + F.lit(0.0).cast("float"))  # no negative zero
    rows = usable(df).select("vec_id", clean.alias("embedding"))
    w = Window.partitionBy("embedding").orderBy("vec_id")
    some = rows.withColumn("r", F.row_number().over(w)).where(F.col("r") <= top + 1)
    nodes = some.groupBy("embedding").agg(F.sort_array(F.collect_list("vec_id")).alias("ids"))
    nodes = materialize(nodes.withColumn("dim", F.size("embedding")), "nodes")
    sizes = {r["dim"]: r["count"] for r in nodes.groupBy("dim").count().collect()}  # one row for each dimension
    spark = rows.sparkSession
    if not sizes:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    fits = {dim: min(shard_rows or 65_536, graph_size(dim)) for dim in sizes}
    asked = usable(queries).select(F.col("vec_id").alias("query_id"), clean.alias("embedding")).withColumn("dim", F.size("embedding"))

    cells = {dim: -(-3 * n // (2 * fits[dim])) for dim, n in sizes.items() if n > fits[dim]}
    centers, visits = {}, {}
    if cells:  # fitted on a sample by hash of some 64 nodes for each fine center, 65,536 at most unless there are more centers
        fine = {dim: fine_centers(c) for dim, c in cells.items()}
        rate = F.create_map(*[F.lit(x) for dim, c in fine.items() for x in (dim, max(1, sizes[dim] // max(c, min(64 * c, 65_536))))])
        sampled: dict[int, list] = {}
        for r in nodes.where(F.col("dim").isin(list(cells)) & (F.pmod(F.xxhash64("embedding", F.lit("sample")), F.element_at(rate, F.col("dim"))) == 0)).select("dim", "embedding").toLocalIterator():
            sampled.setdefault(r["dim"], []).append(np.array(r["embedding"], np.float32))
        centers = {dim: Cells(np.array(sorted(vs, key=bytes)), cells[dim]) for dim, vs in sampled.items()}
        visits = _visits(nodes, asked, centers, top)

    def in_cells(df: DataFrame, name: str, visits: dict[int, int]) -> DataFrame:
        """df (name, embedding, dim) with a row for each of the nearest cells."""
        if not centers:
            return df.select(name, "embedding", "dim", F.lit(0).alias("cell"))

        def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for whole in batches:
                for b in (whole.slice(a, 1024) for a in range(0, whole.num_rows, 1024)):
                    for dim, rows, v in _by_dim(b):
                        c = _nearest(centers[dim].scores(v), min(len(centers[dim]), visits.get(dim, 1)))[0] if dim in centers else np.zeros((len(rows), 1), int)
                        taken = b.take(pa.array(np.repeat(rows, c.shape[1])))
                        yield pa.RecordBatch.from_arrays([taken.column(x) for x in (name, "embedding", "dim")] + [pa.array(c.ravel(), pa.int32())], [name, "embedding", "dim", "cell"])

        df = df.select(name, "embedding", "dim")
        return df.mapInArrow(lean(assign), StructType([*df.schema.fields, StructField("cell", IntegerType())]))

    def counts(df: DataFrame) -> dict[tuple[int, int], int]:
        return {(r["dim"], r["cell"]): r["count"] for r in df.groupBy("dim", "cell").count().collect()}  # one row for each cell

    def dealt(df: DataFrame, name: str, among: dict[tuple[int, int], int]) -> DataFrame:
        plan = spark.createDataFrame([(d, c, n) for (d, c), n in among.items()], f"dim int, cell int, {name} int")
        return df.join(F.broadcast(plan), ["dim", "cell"])  # one row for each cell

    located, routed = in_cells(nodes, "ids", {}), in_cells(asked, "query_id", visits)
    parts = {(d, c): -(-n // fits[d]) for (d, c), n in counts(located).items()}
    total = sum(parts.values())
    blocks = {c: max(1, -(-n // block), min(-(-n // 512), -(-tasks // total))) for c, n in counts(routed).items()}
    keys = ["dim", "cell", "part"]

    size = {d: -(-min(shard_size(n), fits[d]) // 256) * 256 for d, n in sizes.items()}  # of a slice, in whole blocks
    slices = max(-(-min(n, fits[d]) // size[d]) for d, n in sizes.items())
    types = [pa.int32(), pa.int32(), pa.int32(), pa.int32(), pa.binary(), pa.list_(pa.list_(pa.int64())), pa.list_(pa.int32()), pa.binary()]
    names = [*keys, "n", "vectors", "ids", "levels", "neighbours"]
    schema = "dim int, cell int, part int, n int, vectors binary, ids array<array<long>>, levels array<int>, neighbours binary"

    def flat(levels: list[np.ndarray]) -> list:
        return [[len(m) for m in levels], b"".join(m.tobytes() for m in levels)]

    def make(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held, ids = None, [], []

        def done() -> pa.RecordBatch:
            order = np.array(sorted(range(len(ids)), key=ids.__getitem__))[np.random.default_rng(7).permutation(len(ids))]
            v = np.concatenate(held)[order]
            row = [*key, len(ids), v.tobytes(), [ids[i] for i in order], *flat(build(v, links, width) if slices == 1 else [])]
            return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(row, types, strict=True)], names)

        for b in batches:
            of = np.stack([b.column(c).to_numpy() for c in keys], axis=1)
            cuts = [0, *(np.flatnonzero((of[1:] != of[:-1]).any(axis=1)) + 1).tolist(), len(of)]
            for a, z in zip(cuts, cuts[1:]):
                if a == z:
                    continue
                if key != (new := tuple(of[a].tolist())):
                    if held:
                        yield done()
                    key, held, ids = new, [], []
                held.append(b.column("embedding").slice(a, z - a).flatten().to_numpy(zero_copy_only=False).reshape(z - a, key[0]))
                ids += b.column("ids").slice(a, z - a).to_pylist()
        if held:
            yield done()

    parted = dealt(located, "parts", parts).withColumn("part", F.pmod(F.xxhash64("embedding"), F.col("parts")).cast("int")).drop("parts")
    parted = parted.repartition(total, *keys).sortWithinPartitions(*keys)
    graphs = materialize(parted.mapInArrow(lean(make), schema), "graphs" if slices == 1 else "packed")

    def tied(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in range(b.num_rows):
                r = {c: b.column(c)[k].as_py() for c in b.schema.names}
                n, first = r["n"], r["slice"] * size[r["dim"]]
                if first < n:
                    found = tie(np.frombuffer(r["vectors"], np.float32).reshape(n, r["dim"]), level_sizes(n, links), first, min(n, first + size[r["dim"]]), links, width)
                    row = [*(r[c] for c in keys), r["slice"], flat(found)[1]]
                    yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(row, types[:5], strict=True)], [*keys, "slice", "ties"])

    def closed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in range(b.num_rows):
                r = {c: b.column(c)[k].as_py() for c in ("dim", "n", "vectors", "slices")}
                n, reach = r["n"], level_sizes(r["n"], links)
                per = [[] for _ in reach]
                for x in r["slices"]:
                    ties, at, first = np.frombuffer(x["ties"], np.int32).reshape(-1, links), 0, x["slice"] * size[r["dim"]]
                    for level, m in enumerate(reach):
                        there = max(0, min(m, first + size[r["dim"]]) - first)
                        per[level].append(ties[at : at + there])
                        at += there
                made = flat(close(np.frombuffer(r["vectors"], np.float32).reshape(n, r["dim"]), [np.concatenate(x) for x in per], links, width))
                yield pa.RecordBatch.from_arrays([b.column(c).slice(k, 1) for c in names[:6]] + [pa.array([x], t) for x, t in zip(made, types[6:], strict=True)], names)

    if slices > 1:
        each = [graphs.select(*keys, "n", "vectors", F.lit(k).alias("slice")) for k in range(slices)]  # every task reads its graph; it need not be shuffled to it
        ties = materialize(reduce(DataFrame.union, each).mapInArrow(lean(tied), "dim int, cell int, part int, slice int, ties binary"), "ties")
        ties = ties.groupBy(*keys).agg(F.sort_array(F.collect_list(F.struct("slice", "ties"))).alias("slices"))
        graphs = materialize(graphs.join(shuffled(ties), keys).mapInArrow(lean(closed), schema), "graphs")

    spots = max(1, min(2 * sum(n * parts.get(c, 0) for c, n in blocks.items()), 4096))
    sent = dealt(dealt(routed, "blocks", blocks), "parts", parts).withColumn("block", F.pmod(F.xxhash64("query_id"), F.col("blocks")).cast("int"))
    sent = sent.withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    sent = sent.groupBy(*keys, "block").agg(F.sort_array(F.collect_list(F.struct("query_id", "embedding"))).alias("asked"))

    def answer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in range(b.num_rows):
                r = {c: b.column(c)[k].as_py() for c in b.schema.names if c != "asked"}
                v = np.frombuffer(r["vectors"], np.float32).reshape(r["n"], r["dim"])
                flat, levels, at = np.frombuffer(r["neighbours"], np.int32), [], 0
                for level, m in enumerate(r["levels"]):
                    wide = links * (2 if level == 0 else 1)
                    levels.append(flat[at : at + m * wide].reshape(m, wide))
                    at += m * wide
                g, asked = Graph(v, levels), b.column("asked")[k].values
                names = asked.field("query_id").to_pylist()
                vectors = asked.field("embedding").flatten().to_numpy(zero_copy_only=False).reshape(-1, r["dim"])
                wide = g.enough(vectors[:32], beam, top)
                for first in range(0, len(names), 128):  # queries in step; answers leave in small batches
                    out = []
                    some = vectors[first : first + 128]
                    nearest = g.search(some, wide)[0][:, : top + 8]
                    for name, q, near in zip(names[first : first + 128], some, nearest, strict=True):
                        near = near[near < r["n"]].tolist()
                        exact = v[near].astype(np.float64) @ q.astype(np.float64)
                        best = sorted((-s, i) for s, n in zip(exact.tolist(), near, strict=True) for i in r["ids"][n] if i != name)
                        out += [(name, i, -s) for s, i in best[:top]]
                    cols = zip(*out, strict=True) if out else ((), (), ())
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.float64()), strict=True)], ["query_id", "vec_id", "score"])

    joined = sent.join(shuffled(graphs), keys).repartition(spots, *keys, "block")
    found = joined.mapInArrow(lean(answer), "query_id long, vec_id long, score double")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= top).select("query_id", "rank", "vec_id", "score")


def op2_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select(F.col("vec_id").cast("long").alias("vec_id"), "embedding")
    return search(df, df.where(F.col("vec_id") % 20 == 0))
