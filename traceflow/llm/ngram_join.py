"""Self-join of documents by the Jaccard similarity of their word n-grams, with grouped prefixes.

Shingles are ordered from rare to common by the counts of their words (a count sketch of fixed size over all documents), ties by hash: any order that depends
on the shingle alone is right, a rare-first one is fast. Two sets of similarity t or more share an element among the first |x| - ceil(t |x|) + 1 of each.
Documents with equal sets form a class; classes with equal prefix and size form a group. Groups that share a prefix element are expanded
to their classes, and pairs whose sizes and cell counts allow t become candidates, of which a forest is kept; finer counts then split their components. Inside a component of candidates, in blocks of bounded size, every pair is verified exactly from its sets' differences to the component's first set, counted for the number of links, and only a spanning forest
of the true links leaves the task. The components of the true links are the result.

Shingles are known by 64-bit hashes, sets by 128-bit ones, prefixes with sizes by 64-bit ones: answers are exact but for collisions of these (two shingles of one pair of documents
that collide change its counts by one; two different prefixes that collide are met as one, which loses only pairs that the other prefix would have met).

Null texts and texts without words have an empty set and link with nothing; texts shorter than n words are one shingle; rows that repeat an id count
as one document with the smallest of their texts; rows with a null id keep their sizes and are linked with nothing (component null).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from traceflow.llm.common import documents, lean, materialize, maybe_in, mix, partitions, shuffled, slices, sole
from traceflow.llm.components import connected_components, local_forest

SKETCH = 1 << 18
CELLS = 64


class WordHashes(dict):
    """Word -> 64-bit hash; forgets everything when full."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= 150_000:
            self.clear()
        h = self[word] = xxhash.xxh64_intdigest(word)
        return h


def word_hashes(text: str | None) -> np.ndarray:
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()  # bytes: A-Z and ASCII white space only
    return np.fromiter(map(sole("word hashes", WordHashes).__getitem__, words), np.uint64, len(words))


def shingle_set(h: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingles and, for each, the position of its first word."""
    if not len(h):
        return h, np.zeros(0, np.int64)
    k = min(n, len(h))
    total = np.zeros(len(h) - k + 1, np.uint64)
    for i in range(k):
        total = mix(total + h[i : len(h) - k + 1 + i] + np.uint64(i + 1))
    return np.unique(total, return_index=True)


def fine_counts(s: np.ndarray) -> np.ndarray:
    """Counts of a set in cells whose number, a power of two, grows with the set: eight shingles a cell at most on average."""
    cells = 1 << max(3, (len(s) // 8).bit_length())
    return np.bincount((s & np.uint64(cells - 1)).astype(np.int64), minlength=cells).astype(np.uint16)


def word_weights(docs: DataFrame) -> np.ndarray:
    """For each cell of the sketch the rounded logarithm of how many words fell into it; the sketch has a fixed size for any input."""
    parts = 16

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(SKETCH, np.int64)
        for b in slices(batches):
            h = np.concatenate([word_hashes(t) for t in b.column("text").to_pylist()])
            total += np.bincount((h & np.uint64(SKETCH - 1)).astype(np.int64), minlength=SKETCH)
        cut = total.reshape(parts, -1)
        yield pa.RecordBatch.from_arrays([pa.array(range(parts), pa.int32()), pa.array([c.tobytes() for c in cut], pa.binary())], ["k", "cells"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for b in batches:
            for k, cells in zip(b.column("k").to_pylist(), b.column("cells").to_pylist(), strict=True):
                v = np.frombuffer(cells, np.int64)
                sums[k] = sums[k] + v if k in sums else v
        if sums:
            yield pa.RecordBatch.from_arrays([pa.array([*sums], pa.int32()), pa.array([v.tobytes() for v in sums.values()], pa.binary())], ["k", "cells"])

    schema = "k int, cells binary"
    summed = docs.select("text").mapInArrow(lean(count), schema).repartition(parts, "k").mapInArrow(lean(add), schema)
    total = np.zeros((parts, SKETCH // parts), np.int64)
    for r in summed.collect():  # 16 rows: the sketch
        total[r["k"]] += np.frombuffer(r["cells"], np.int64)
    return np.round(np.log2(1 + total.ravel()) * 256).astype(np.int32)


def prefixes(docs: DataFrame, n: int, percent: int) -> DataFrame:
    """doc_id, n_shingles, digest of the set, prefix (rarest shingles first)."""
    weights = docs.sparkSession.sparkContext.broadcast(word_weights(docs))
    schema = "doc_id long, n_shingles long, digest binary, prefix array<long>, cells binary, sketch binary"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = weights.value
        for b in slices(batches):
            sizes, digests, firsts, cells, sketches = [], [], [], [], []
            for t in b.column("text").to_pylist():
                h = word_hashes(t)
                s, at = shingle_set(h, n)
                sizes.append(len(s))
                digests.append(xxhash.xxh3_128_digest(s.tobytes()))
                cells.append(np.bincount((s & np.uint64(CELLS - 1)).astype(np.int64), minlength=CELLS).astype(np.uint32).tobytes())
                sketches.append(fine_counts(s).tobytes())
                if len(s):
                    each = w[(h & np.uint64(SKETCH - 1)).astype(np.int64)]
                    k = min(n, len(h))
                    rarity = np.zeros(len(s), np.int32)
                    for i in range(k):
                        rarity += each[at + i]
                    keep = len(s) - -(-percent * len(s) // 100) + 1
                    order = np.lexsort((s, rarity))[:keep]
                    firsts.append(s[order].astype(np.int64))
                else:
                    firsts.append(np.zeros(0, np.int64))
            ends = np.cumsum([0, *map(len, firsts)]).astype(np.int32)
            lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(firsts)))
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), pa.array(sizes, pa.int64()), pa.array(digests, pa.binary()), lists, pa.array(cells, pa.binary()), pa.array(sketches, pa.binary())], ["doc_id", "n_shingles", "digest", "prefix", "cells", "sketch"])

    return docs.select("doc_id", "text").mapInArrow(lean(run), schema)


def heat(classes: DataFrame, most: int, share: int = 64) -> DataFrame:
    """element, blocks of the prefix elements that some `most` classes or more hold, estimated from the classes whose hash is divisible by `share`: it decides how work is dealt out,
    not what is found, and depends on the classes alone, so every task that asks sees the same."""
    some = classes.where(F.pmod(F.xxhash64("rep"), F.lit(share)) == 0).select(F.explode("prefix").alias("element"))
    counted = some.groupBy("element").count().where(F.col("count") * share >= most)
    return counted.select("element", F.ceil(F.col("count") * share * 2 / most).cast("int").alias("blocks"))


def candidate_components(groups: DataFrame, classes: DataFrame, percent: int, most: int = 2048, share: int = 64) -> DataFrame:
    """node, component over class representatives. groups (gid, n_shingles, prefix); classes (gid, rep, n_shingles, prefix, cells). The smaller set of a pair has the first shared element
    among its leading |y| - ceil(2t / (1 + t) |y|) + 1, so only such rows are met by larger sets, and rows without a partner of fitting size are dropped before any counts travel.
    Groups that share a prefix element are expanded to their classes, and those, sorted by size, meet only the ones before them whose size allows the similarity and whose cell
    counts do: shared elements of a cell are at most the smaller count, so the sum bounds the intersection from above. A forest of what is left leaves the task. The classes of a
    frequent element are dealt into blocks by hash, and each pair of blocks meets in a task of its own, so no task gets all of them."""
    hot = heat(classes, most, share)
    rows = groups.select("gid", "n_shingles", F.posexplode("prefix").alias("pos", "element"))
    leads = F.expr(f"pos <= n_shingles - ({2 * percent} * n_shingles + {99 + percent}) div {100 + percent}")
    sized = rows.select("element", "gid", F.col("n_shingles").cast("int").alias("size"), leads.alias("leads")).join(hot, "element", "left")
    by_size = Window.partitionBy("element").orderBy("size", F.desc("leads"), "gid")
    lower = F.last(F.when(F.col("leads"), F.col("size")), ignorenulls=True).over(by_size.rowsBetween(Window.unboundedPreceding, -1))
    near = sized.where("blocks is null").withColumn("lower", lower).withColumn("upper", F.lead("size").over(by_size))
    frequent = sized.where(F.coalesce(F.col("blocks"), F.col("size") * 0) > 0)  # names both sides, so the join stays an outer one, of which only the short list can be broadcast
    fits = (F.lit(100) * F.col("lower") >= F.lit(percent) * F.col("size")) | (F.col("leads") & (F.lit(100) * F.col("size") >= F.lit(percent) * F.col("upper")))
    shared = near.where(fits).select("element", "gid", "leads", "blocks").union(frequent.select("element", "gid", "leads", "blocks"))
    met = shared.join(shuffled(classes.select("gid", "rep", "n_shingles", "cells")), "gid")
    mine = F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int")
    others = F.when(F.col("blocks").isNull(), F.array(F.lit(None).cast("int"))).otherwise(F.sequence(F.lit(0), F.col("blocks") - 1))
    met = met.withColumn("mine", mine).withColumn("other", F.explode(others))
    slot = F.when(F.col("blocks").isNull(), F.col("element")).otherwise(F.xxhash64("element", F.least("mine", "other"), F.greatest("mine", "other")))
    side = F.when(F.col("mine") != F.col("other"), F.col("mine")).otherwise(-1)
    met = met.select(slot.alias("slot"), side.alias("side"), "n_shingles", "rep", "leads", "cells")
    spread = met.repartition(partitions(groups.sparkSession), "slot").sortWithinPartitions("slot", "n_shingles", "rep")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, sizes, reps, leading, sides = None, np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, bool), np.zeros(0, np.int32)
        cells = np.zeros((0, CELLS), np.uint32)
        for b in slices(batches, "cells", 1 << 20):
            slot, size, rep, lead, side = (b.column(c).to_numpy(zero_copy_only=False) for c in ("slot", "n_shingles", "rep", "leads", "side"))
            own = np.frombuffer(b"".join(b.column("cells").to_pylist()), np.uint32).reshape(-1, CELLS)
            keep = len(sizes) if len(slot) and slot[0] == at else 0
            sizes, reps, leading, sides = np.r_[sizes[:keep], size], np.r_[reps[:keep], rep], np.r_[leading[:keep], lead.astype(bool)], np.r_[sides[:keep], side]
            cells = np.concatenate([cells[:keep], own])
            marks = np.r_[np.full(keep, slot[0]), slot]
            starts = np.searchsorted(np.flatnonzero(np.r_[True, marks[1:] != marks[:-1]]), np.arange(len(marks)), side="right") - 1
            first = np.flatnonzero(np.r_[True, marks[1:] != marks[:-1]])[starts]
            edges: list[tuple[int, int]] = []
            for i in range(keep, len(marks)):
                lo = int(first[i])
                lo += int(np.searchsorted(sizes[lo:i], -(-percent * int(sizes[i]) // 100)))
                if lo == i:
                    continue
                may = leading[lo:i] if sides[i] < 0 else leading[lo:i] & (sides[lo:i] != sides[i])
                before = lo + np.flatnonzero(may)
                bound = np.minimum(cells[before], cells[i]).sum(axis=1, dtype=np.int64)
                edges += [(j, int(reps[i])) for j in reps[before[100 * bound >= percent * (sizes[before] + sizes[i] - bound)]].tolist()]
                if len(edges) > 200_000:
                    edges = local_forest(edges)
            # carry over what the rest of the last slot may still meet
            lo = int(first[-1])
            lo += int(np.searchsorted(sizes[lo:], -(-percent * int(sizes[-1]) // 100)))
            at, sizes, reps, leading, sides, cells = slot[-1], sizes[lo:], reps[lo:], leading[lo:], sides[lo:], cells[lo:]
            pairs = local_forest(edges)
            if pairs:
                x, y = zip(*pairs, strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()), pa.array(y, pa.int64())], ["a", "b"])

    inside = classes.where("gid <> rep").select(F.col("gid").alias("a"), F.col("rep").alias("b"))
    return connected_components(spread.mapInArrow(lean(run), "a long, b long").union(inside))


def refined(members: DataFrame, percent: int, block: int = 600, block_cells: int = 2_000_000) -> DataFrame:
    """Members again with finer components: inside a component, in blocks of bounded size, pairs whose fine counts exclude the similarity part. Bounds are from above, so no link is lost."""
    sums = members.groupBy("component").agg(F.count("*").alias("k"), F.sum(F.length("sketch") / 2).alias("s")).where("k > 1")
    blocks = sums.select("component", F.greatest(F.ceil(F.col("k") / block), F.ceil(F.col("s") / block_cells)).cast("int").alias("blocks"))
    placed = members.join(shuffled(blocks), "component").withColumn("mine", F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int"))
    met = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    met = met.select("component", F.least("mine", "other").alias("x"), F.greatest("mine", "other").alias("y"), "rep", "n_shingles", "sketch")

    def links(held: list[tuple[int, int, np.ndarray]]) -> list[tuple[int, int]]:
        edges: list[tuple[int, int]] = []
        for width in sorted({len(h[2]) for h in held}):
            near = [h for h in held if width <= len(h[2])]
            folded = np.stack([h[2].reshape(-1, width).sum(axis=0, dtype=np.uint16) for h in near])
            ids, sizes = np.array([h[0] for h in near], np.int64), np.array([h[1] for h in near], np.int64)
            for i in np.flatnonzero([len(h[2]) == width for h in near]).tolist():
                fits = np.flatnonzero((100 * np.minimum(sizes, sizes[i]) >= percent * np.maximum(sizes, sizes[i])) & (ids != ids[i]))
                if not len(fits):
                    continue
                most = np.minimum(folded[fits], folded[i]).sum(axis=1, dtype=np.int64)
                edges += [(int(ids[i]), j) for j in ids[fits[100 * most >= percent * (sizes[fits] + sizes[i] - most)]].tolist()]
            edges = local_forest(edges)
        return edges

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held = None, []

        def done() -> pa.RecordBatch:
            a, b = zip(*found, strict=True)
            return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

        for b in slices(batches, "sketch"):
            for c, x, y, rep, size, raw in zip(*[b.column(i).to_pylist() for i in range(6)], strict=True):
                if key != (c, x, y):
                    if len(held) > 1 and (found := links(held)):
                        yield done()
                    key, held = (c, x, y), []
                held.append((rep, size, np.frombuffer(raw, np.uint16)))
        if len(held) > 1 and (found := links(held)):
            yield done()

    keys = ("component", "x", "y")
    edges = met.repartition(partitions(members.sparkSession), *keys).sortWithinPartitions(*keys).mapInArrow(lean(run), "a long, b long")
    finer = connected_components(edges).withColumnRenamed("node", "rep")
    return members.select("rep", "copies", "n_shingles").join(shuffled(finer), "rep")


def differences(members: DataFrame, docs: DataFrame, n: int, rows_a_cut: int = 200) -> DataFrame:
    """component, rep, copies, size, delta: of each member's set only what it does not share with the set of its component's first member. The symmetric
    difference of two sets is that of their deltas, so links are exact, and near copies shrink to their edits. Components are dealt in cuts, each led by the first text."""
    counts = members.groupBy("component").agg(F.count("*").alias("k")).where("k > 1").select("component", F.ceil(F.col("k") / rows_a_cut).cast("int").alias("cuts"))
    own = members.join(shuffled(counts), "component").select("component", F.pmod(F.xxhash64("rep"), F.col("cuts")).cast("int").alias("cut"), F.lit(True).alias("member"), "rep", "copies")
    lead = counts.select("component", F.explode(F.sequence(F.lit(0), F.col("cuts") - 1)).alias("cut"), F.lit(False).alias("member"), F.col("component").alias("rep"), F.lit(0).cast("long").alias("copies"))
    inside = maybe_in(members.join(shuffled(counts), "component", "left_semi"), "rep")
    texts = shuffled(own.union(lead)).join(docs.where(inside("doc_id")).select(F.col("doc_id").alias("rep"), "text"), "rep").select("component", "cut", "member", "rep", "copies", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first = np.zeros(0, np.uint64)
        for b in slices(batches):
            out: list[tuple] = []
            for c, member, rep, copies, t in zip(*[b.column(x).to_pylist() for x in ("component", "member", "rep", "copies", "text")], strict=True):
                s = shingle_set(word_hashes(t), n)[0]
                if member:
                    out.append((c, rep, copies, len(s), np.setxor1d(s, first, assume_unique=True).tobytes()))
                else:  # a new cut
                    first = s
            if out:
                cols = [pa.array(v, t) for v, t in zip(zip(*out, strict=True), (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary()), strict=True)]
                yield pa.RecordBatch.from_arrays(cols, ["component", "rep", "copies", "size", "delta"])

    dealt = texts.repartition(partitions(docs.sparkSession), "component", "cut").sortWithinPartitions("component", "cut", "member", "rep")
    return dealt.mapInArrow(lean(run), "component long, rep long, copies long, size long, delta binary")


def _verify(keys: tuple[int, int], ids: np.ndarray, copies: np.ndarray, side: np.ndarray, sizes: np.ndarray, deltas: list[np.ndarray], percent: int) -> tuple[list[tuple[int, int]], np.ndarray]:
    """All true links of one block (or between two): a spanning forest of them, and for each member the number of linked documents."""
    k = len(ids)
    apart = np.array([len(d) for d in deltas], np.int64)
    owner = np.repeat(np.arange(k), apart)
    _, inverse, count = np.unique(np.concatenate(deltas), return_inverse=True, return_counts=True)
    shared = count[inverse] > 1
    owner, column = owner[shared], np.unique(inverse[shared], return_inverse=True)[1] if shared.any() else np.zeros(0, np.int64)
    width = int(column.max()) + 1 if len(column) else 0
    common = np.zeros((k, k), np.float32)
    step = max(1, min(8192, (1 << 22) // max(k, 1)))
    order = np.argsort(column, kind="stable")
    owner, column = owner[order], column[order]
    for at in range(0, width, step):
        a, z = np.searchsorted(column, [at, at + step])
        m = np.zeros((k, min(step, width - at)), np.float32)
        m[owner[a:z], column[a:z] - at] = 1
        common += m @ m.T
    both = sizes[:, None] + sizes[None, :]
    inter = (both - (apart[:, None] + apart[None, :]) + 2 * common.astype(np.int64)) // 2
    linked = 100 * inter >= percent * (both - inter)
    np.fill_diagonal(linked, False)
    if keys[0] != keys[1]:
        linked &= side[:, None] != side[None, :]
    left, right = np.nonzero(np.triu(linked))
    return local_forest(zip(ids[left].tolist(), ids[right].tolist(), strict=True)), linked @ copies


def verified(members: DataFrame, docs: DataFrame, n: int, percent: int, block: int = 800, block_shingles: int = 500_000) -> DataFrame:
    """kind 0: a true link (a, b) of a spanning forest; kind 1: representative a has b linked documents. members: rep, copies, n_shingles, component."""
    deltas = materialize(differences(members, docs, n), "deltas")
    sums = deltas.groupBy("component").agg(F.count("*").alias("k"), F.sum(F.length("delta") / 8).alias("s"))
    blocks = sums.select("component", F.greatest(F.ceil(F.col("k") / block), F.ceil(F.col("s") / block_shingles)).cast("int").alias("blocks"))
    placed = deltas.join(shuffled(blocks), "component").withColumn("mine", F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int"))
    met = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    met = met.select("component", F.least("mine", "other").alias("x"), F.greatest("mine", "other").alias("y"), "mine", "rep", "copies", "size", "delta")

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held = None, []

        def done() -> pa.RecordBatch:
            side, ids, copies, sizes = (np.array([h[i] for h in held], np.int64) for i in range(4))
            pairs, degree = _verify(key[1:], ids, copies, side, sizes, [np.frombuffer(h[4], np.uint64) for h in held], percent)
            some = degree > 0
            rows = [(0, a, b) for a, b in pairs] + list(zip([1] * int(some.sum()), ids[some].tolist(), degree[some].tolist(), strict=True))
            cols = zip(*rows, strict=True) if rows else ((), (), ())
            return pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(cols, (pa.int32(), pa.int64(), pa.int64()), strict=True)], ["kind", "a", "b"])

        for b in slices(batches, "delta"):
            for c, x, y, *rest in zip(*[b.column(i).to_pylist() for i in range(8)], strict=True):
                if key != (c, x, y):
                    if len(held) > 1:
                        yield done()
                    key, held = (c, x, y), []
                held.append(rest)
        if len(held) > 1:
            yield done()

    keys = ("component", "x", "y")
    return met.repartition(partitions(docs.sparkSession), *keys).sortWithinPartitions(*keys).mapInArrow(lean(verify), "kind int, a long, b long")


def _repeats(docs: DataFrame) -> bool:
    return docs.select("doc_id").where("doc_id is not null").groupBy("doc_id").count().where("count > 1").limit(1).count() > 0


def join_documents(docs: DataFrame, n: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id, n_links: one row per document. Links hold where 100 * intersection >= percent * union."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    if _repeats(docs):
        docs = docs.where("doc_id is not null").groupBy("doc_id").agg(F.min("text").alias("text")).union(docs.where("doc_id is null"))
    rows = materialize(prefixes(docs, n, percent), "prefixes")
    classes = rows.where("n_shingles > 0 and doc_id is not null").groupBy("digest").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies"), F.first("n_shingles").alias("n_shingles"), F.first("prefix").alias("prefix"), F.first("cells").alias("cells"), F.first("sketch").alias("sketch"))
    classes = classes.withColumn("prefix_key", F.xxhash64("prefix", "n_shingles"))
    classes = materialize(classes, "classes")
    groups = classes.groupBy("prefix_key").agg(F.min("rep").alias("gid"), F.first("n_shingles").alias("n_shingles"), F.first("prefix").alias("prefix"))
    placed = classes.drop("sketch").join(shuffled(groups.select("prefix_key", "gid")), "prefix_key")
    components = candidate_components(groups, placed, percent)
    members = classes.select("rep", "copies", "n_shingles", "sketch").join(shuffled(components.withColumnRenamed("node", "rep")), "rep")
    members = materialize(refined(materialize(members, "coarse"), percent), "members")
    found = materialize(verified(members, docs.where("doc_id is not null"), n, percent), "links")
    linked = connected_components(found.where("kind = 0").select("a", "b"))
    degree = found.where("kind = 1").groupBy(F.col("a").alias("rep")).agg(F.sum("b").alias("others"))
    final = classes.select("digest", "rep", "copies").join(shuffled(linked.withColumnRenamed("node", "rep")), "rep", "left").join(shuffled(degree), "rep", "left")
    final = final.select("digest", F.coalesce("component", "rep").alias("component_id"), (F.coalesce("others", F.lit(0)) + F.col("copies") - 1).alias("n_links"))
    out = rows.select("doc_id", "n_shingles", "digest").join(shuffled(final), "digest", "left")
    named = F.col("doc_id").isNotNull()
    return out.select("doc_id", "n_shingles", F.when(named, F.coalesce("component_id", "doc_id")).alias("component_id"), F.when(named, F.coalesce("n_links", F.lit(0))).otherwise(0).cast("long").alias("n_links"))


def op4_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return join_documents(documents(spark, sf_dir), 3, 90)


def keep_one_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component the document with the smallest id stays; five words, similarity 0.8 or more. Where ids repeat or are null, a document is an id with a text: rows of one id and
    different texts are judged apart (by a 64-bit hash of both), equal rows become one."""
    columns = docs.columns
    if not docs.where("doc_id is null").limit(1).count() and not _repeats(docs):
        gone = join_documents(docs, 5, 80).where("component_id <> doc_id").select("doc_id")
        return docs.join(gone, "doc_id", "left_anti").select(*columns)
    key = F.xxhash64(F.coalesce(F.col("doc_id").cast("string"), F.lit("null")), F.coalesce("text", F.lit("")), F.col("text").isNull())
    keys = materialize(docs.select(F.col("doc_id").cast("long").alias("id"), key.alias("doc_id"), "text").dropDuplicates(["doc_id"]), "keys")
    judged = join_documents(keys.select("doc_id", "text"), 5, 80).select("doc_id", "component_id").join(keys.select("id", "doc_id"), "doc_id")
    first = judged.groupBy("component_id").agg(F.min(F.struct(F.col("id").isNull().alias("nameless"), "id", "doc_id")).alias("first")).select(F.col("first.doc_id").alias("__key"))
    # other columns in a struct: none of them can clash
    rows = docs.select(key.alias("__key"), F.struct(*columns).alias("__row")).join(first, "__key", "left_semi")
    return rows.dropDuplicates(["__key"]).select(*[F.col("__row").getField(c).alias(c) for c in columns])
