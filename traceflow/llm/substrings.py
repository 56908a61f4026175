"""Removal of repeated byte strings across documents, by rounds of naming at growing lengths.

The plain form of prefix doubling sorts every position of the corpus by the pair (rank at p, rank at p + h) in each round. Two changes let the same
idea hold for executors of a few GB and at 100 TB. First, ranks are fixed names (hashes of the h bytes at a position): equal strings have equal names, a name of any
length is made where the text is, and the shuffle only has to find which names repeat. Second, a round keeps only positions that may still repeat, and
in the first round one position stands for its neighbours: of the 16-byte names inside a window of `length` bytes the smallest one is the window's
anchor, so equal windows have equal anchors at equal places, and every window belongs to exactly one anchor.

Round 1 names, for each anchor, the windows it owns on either side of its middle by 33 bytes that all of them contain, and by their whole context. Positions whose short
name is unique across documents stop there. Equal whole contexts are settled at once: all but the first document's windows are covered. Round 2 names the
windows one by one where one short name has several contexts, and finds the first document of each. Within every batch the same reduction runs before
the shuffle, so a passage in a third of all documents costs a reducer one row per batch, not one per copy.

A null text is an empty one; a text shorter than `length` bytes loses nothing; documents that share an id are not earlier than each other, and each loses its own repeats
only; a document with a null id is not earlier or later than any, so it loses nothing and takes nothing. Rows that repeat an id are told apart by a 64-bit hash of their text.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from traceflow.llm.common import documents, lean, materialize, maybe_in, mix, partitions, slices

GRAM = 16
PIECE, BATCH = 1 << 19, 4 << 20  # bytes named at once, and bytes whose rows are reduced before the shuffle
C1, C2, C3 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0x165667B19E3779F9)


def words8(buf: np.ndarray) -> np.ndarray:
    """The eight bytes from each position on, as one integer."""
    return np.ndarray((max(0, len(buf) - 7),), "<u8", buf, strides=(1,))


def names(x8: np.ndarray, at: np.ndarray, length: int) -> np.ndarray:
    """Name of the `length` bytes at each position; length is at least 8."""
    out = np.full(len(at), np.uint64(length))
    for k in [*range(0, length - 7, 8), *([length - 8] if length % 8 else [])]:
        out = mix(out * C2 + x8[at + k] * C1)
    return out


def second_names(x8: np.ndarray, at: np.ndarray, length: int) -> np.ndarray:
    """Another name of the same bytes, that does not follow from the first."""
    out = np.full(len(at), C1 ^ np.uint64(length))
    for k in [*range(0, length - 7, 8), *([length - 8] if length % 8 else [])]:
        out = mix(out * C3 + x8[at + k] * C2)
    return out


def running_min(v: np.ndarray, w: int) -> np.ndarray:
    """Minimum of each w neighbours."""
    step, out = 1, v
    while 2 * step <= w:
        out = np.minimum(out[: len(out) - step], out[step:])
        step *= 2
    if step < w:
        out = np.minimum(out[: len(out) - (w - step)], out[w - step :])
    return out


def anchored(raw: list[bytes], length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """For texts laid end to end: doc index, first and last window start, place of the anchor of every run of windows with one anchor."""
    buf = np.frombuffer(b"".join(raw) + bytes(8), np.uint8)
    sizes = np.array([len(r) for r in raw], np.int64)
    start = np.cumsum(sizes) - sizes
    w = length - GRAM + 1
    x8 = words8(buf)
    n = int(sizes.sum())
    if n < length:
        z = np.zeros(0, np.int64)
        return z, z, z, z
    m = n - GRAM + 1
    h = (x8[:m] * C1) ^ ((x8[8 : m + 8] + C3) * C2)
    h = (h ^ (h >> np.uint64(31))) * C3
    bits = np.uint64(max(1, int(m).bit_length()))
    least = running_min((h >> bits << bits) | np.arange(m, dtype=np.uint64), w)
    place = (least & np.uint64((1 << int(bits)) - 1)).astype(np.int64)
    ok = np.zeros(len(place), bool)
    for a, s in zip(start.tolist(), sizes.tolist(), strict=True):
        if s >= length:
            ok[a : a + s - length + 1] = True
    at = np.flatnonzero(ok)
    if not len(at):
        z = np.zeros(0, np.int64)
        return z, z, z, z
    p = place[at]
    # a run ends where the anchor or the side of its middle changes, or windows are left out between
    side = p - at >= GRAM + 1
    first = np.r_[True, (p[1:] != p[:-1]) | (side[1:] != side[:-1]) | (at[1:] != at[:-1] + 1)]
    lo = at[first]
    hi = at[np.r_[first[1:], True]]
    doc = np.searchsorted(start, lo, side="right") - 1
    return doc, lo, hi, p[first]


def split_long(ids: list, texts: list, length: int, most: int = PIECE) -> Iterator[tuple[list, list[bytes], list[int]]]:
    """Pieces of at most `most` bytes that overlap by length - 1: every window lies in exactly one as a start."""
    out_ids, out_raw, out_at, held = [], [], [], 0
    for i, t in zip(ids, texts, strict=True):
        raw = (t or "").encode("utf-8", "surrogatepass")
        for at in range(0, max(1, len(raw) - length + 1), most):
            piece = raw[at : at + most + length - 1]
            if held and held + len(piece) > most:
                yield out_ids, out_raw, out_at
                out_ids, out_raw, out_at, held = [], [], [], 0
            out_ids.append(i)
            out_raw.append(piece)
            out_at.append(at)
            held += len(piece)
    if out_ids:
        yield out_ids, out_raw, out_at


# -- rows: 48 bits of key, context u64, doc i64, hash of the text i64 (0 where ids do not repeat), start u32, length u8; stored by columns so that zero bytes compress ----------
def pack(key: np.ndarray, ctx: np.ndarray, doc: np.ndarray, row: np.ndarray, lo: np.ndarray, more: np.ndarray) -> bytes:
    planes = lambda v: v.view(np.uint8).reshape(len(v), -1).T
    steps = [planes(np.diff(v, prepend=np.int64(0))).tobytes() for v in (doc, row)]
    return len(key).to_bytes(4, "little") + planes(key)[:6].tobytes() + planes(ctx).tobytes() + b"".join(steps) + planes(lo.astype("<u4")).tobytes() + more.astype(np.uint8).tobytes()


def unpack(raw: bytes) -> tuple[np.ndarray, ...]:
    n, at = int.from_bytes(raw[:4], "little"), 4

    def take(width: int, kind: str, full: int) -> np.ndarray:
        nonlocal at
        out = np.zeros((full, n), np.uint8)
        out[:width] = np.frombuffer(raw, np.uint8, width * n, at).reshape(width, n)
        at += width * n
        return np.ascontiguousarray(out.T).view(kind).ravel()

    key, ctx = take(6, "<u8", 8), take(8, "<u8", 8)
    return key, ctx, np.cumsum(take(8, "<i8", 8)), np.cumsum(take(8, "<i8", 8)), take(4, "<u4", 4).astype(np.int64), take(1, "u1", 1).astype(np.int64)


def first_documents(name: np.ndarray, doc: np.ndarray, ctx: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """For each row the smallest doc of its name; and the order that sorts by name and doc. With ctx, rows are of one name only if that is equal too."""
    order = np.lexsort((doc, name))
    head = np.r_[True, name[order][1:] != name[order][:-1]] if len(order) else np.zeros(0, bool)
    if ctx is not None and len(order):
        other = np.r_[True, ctx[order][1:] != ctx[order][:-1]]
        if (other & ~head).any():  # two names of one value: rare, so only then sorted by both
            order = np.lexsort((doc, ctx, name))
            head = np.r_[True, (name[order][1:] != name[order][:-1]) | (ctx[order][1:] != ctx[order][:-1])]
    least = np.empty(len(doc), np.int64)
    least[order] = doc[order][np.maximum.accumulate(np.where(head, np.arange(len(order)), 0))] if len(order) else doc
    return least, order


def merged(doc: np.ndarray, row: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> list[tuple[int, int, bytes]]:
    """Per document (id and hash) the union of the half-open intervals, as pairs of 64-bit numbers."""
    if not len(doc):
        return []
    order = np.lexsort((lo, row, doc)) if row.any() else np.lexsort((lo, doc))
    doc, row, lo, hi = doc[order], row[order], lo[order], hi[order]
    out, cuts = [], np.flatnonzero(np.r_[True, (doc[1:] != doc[:-1]) | (row[1:] != row[:-1])])
    for a, z in zip(cuts.tolist(), [*cuts[1:].tolist(), len(doc)], strict=True):
        top = np.maximum.accumulate(hi[a:z])
        new = np.r_[True, lo[a + 1 : z] > top[:-1]]
        ends = top[np.r_[new[1:], True]]
        out.append((int(doc[a]), int(row[a]), np.stack([lo[a:z][new], ends], axis=1).astype("<i8").tobytes()))
    return out


ROWS = "part int, kind int, doc_id long, row_hash long, blob binary"
NAMES = ["part", "kind", "doc_id", "row_hash", "blob"]
TYPES = (pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.binary())
ANCHORS, COVERED, OPEN = 0, 1, 2


def table(rows: list[tuple]) -> Iterator[pa.RecordBatch]:
    for at in range(0, len(rows), 4096):
        yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(zip(*rows[at : at + 4096], strict=True), TYPES, strict=True)], NAMES)


def part_of(doc: int, parts: int) -> int:
    return (doc * 0x9E3779B1 & 0xFFFFFFFF) % parts


def by_parts(key: np.ndarray, parts: int, *cols: np.ndarray) -> Iterator[tuple[int, list[np.ndarray]]]:
    part = ((key & np.uint64(0xFFFFFF)) % np.uint64(parts)).astype(np.int64)
    order = np.argsort(part, kind="stable")
    bounds = np.searchsorted(part[order], np.arange(parts + 1))
    for p in range(parts):
        if bounds[p] < bounds[p + 1]:
            at = order[bounds[p] : bounds[p + 1]]
            yield p, [c[at] for c in cols]


def reduced(parts: int, length: int, key: np.ndarray, ctx: np.ndarray, doc: np.ndarray, row: np.ndarray, lo: np.ndarray, more: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Rows of one batch before the shuffle: windows that an earlier document of the batch has are covered, the others go to the partition of their name."""
    least, _ = first_documents(key ^ mix(ctx), doc, ctx)
    settled = doc > least
    rows = [(part_of(d, parts), COVERED, d, r, x) for d, r, x in merged(doc[settled], row[settled], lo[settled], lo[settled] + more[settled] + length)]
    live = ~settled
    for part, cols in by_parts(key[live], parts, *(c[live] for c in (key, ctx, doc, row, lo, more))):
        rows.append((part, ANCHORS, None, None, pack(*cols)))
    yield from table(rows)


def survey(parts: int, length: int):
    """Round 1, where the text is: anchors to the partition of their name; windows settled inside the batch to their document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []
        size = 0
        for b in slices(batches, max_bytes=1 << 20):
            keys = list(zip(b.column("doc_id").to_pylist(), b.column("row_hash").to_pylist(), strict=True))
            for ids, raw, base in split_long(keys, b.column("text").to_pylist(), length):
                which, lo, hi, p = anchored(raw, length)
                size += sum(map(len, raw))
                if len(which):
                    x8 = words8(np.frombuffer(b"".join(raw) + bytes(64), np.uint8))
                    doc, row = (np.array(c, np.int64)[which] for c in zip(*ids, strict=True))
                    left = p - lo >= GRAM + 1
                    key = names(x8, np.where(left, p - GRAM - 1, p), 2 * GRAM + 1)
                    # the whole context: the bytes all owned windows span, named by two overlapping windows and the distance between them
                    ctx = mix(names(x8, lo, length) * C1 + names(x8, hi, length) * C2 + (hi - lo).astype(np.uint64) * C3 + (p - lo).astype(np.uint64))
                    off = np.array([len(r) for r in raw], np.int64)
                    off = (np.cumsum(off) - off - np.array(base, np.int64))[which]
                    held.append((key, ctx, doc, row, lo - off, hi - lo))
                if size >= BATCH and held:
                    yield from reduced(parts, length, *(np.concatenate(c) for c in zip(*held, strict=True)))
                    held, size = [], 0
        if held:
            yield from reduced(parts, length, *(np.concatenate(c) for c in zip(*held, strict=True)))

    return run


def settle(parts: int, length: int, last: bool):
    """Where rows of one name meet, by key and context together. last: both name the window itself, so nothing stays open."""

    def finish(blobs: list[bytes]) -> Iterator[pa.RecordBatch]:
        key, ctx, doc, row, lo, more = (np.concatenate(c) for c in zip(*map(unpack, blobs), strict=True))
        whole = key ^ mix(ctx)
        least, _ = first_documents(whole, doc, ctx)
        settled = doc > least
        rows = [(0, COVERED, d, r, x) for d, r, x in merged(doc[settled], row[settled], lo[settled], lo[settled] + more[settled] + length)]
        if not last:
            low, order = first_documents(key, doc)
            k, w, d = key[order], whole[order], doc[order]
            head = np.r_[True, k[1:] != k[:-1]]
            group = np.cumsum(head) - 1
            many = lambda v: np.maximum.reduceat(v, np.flatnonzero(head)) != np.minimum.reduceat(v, np.flatnonzero(head))
            still = np.empty(len(key), bool)
            still[order] = (many(w) & many(d))[group]
            still &= ~settled
            rows += [(0, OPEN, i, r, x) for i, r, x in merged(doc[still], row[still], lo[still], lo[still] + more[still] + 1)]
        yield from table(rows)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, blobs = None, []
        for b in batches:
            done = b.filter(pa.array(b.column("kind").to_numpy(zero_copy_only=False) != ANCHORS))
            if done.num_rows:
                yield done.select(NAMES)
            for p, kind, blob in zip(*[b.column(c).to_pylist() for c in ("part", "kind", "blob")], strict=True):
                if kind != ANCHORS:
                    continue
                if p != part and blobs:
                    yield from finish(blobs)
                    blobs = []
                part = p
                blobs.append(blob)
        if blobs:
            yield from finish(blobs)

    return run


def windows(parts: int, length: int):
    """Round 2, where the text is: two names for each window that is still open."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []
        size = 0
        for b in slices(batches):
            for doc, row, text, blobs in zip(*[b.column(c).to_pylist() for c in ("doc_id", "row_hash", "text", "blobs")], strict=True):
                raw = np.frombuffer(text.encode("utf-8", "surrogatepass") + bytes(64), np.uint8)
                at = np.concatenate([np.arange(a, z) for a, z in _spans(blobs)])
                x8 = words8(raw)
                held.append((names(x8, at, length), second_names(x8, at, length), np.full(len(at), doc, np.int64), np.full(len(at), row, np.int64), at, np.zeros(len(at), np.int64)))
                size += len(at)
                if size > 500_000:
                    yield from reduced(parts, length, *(np.concatenate(c) for c in zip(*held, strict=True)))
                    held, size = [], 0
        if held:
            yield from reduced(parts, length, *(np.concatenate(c) for c in zip(*held, strict=True)))

    return run


def _spans(blobs: list[bytes]) -> list[list[int]]:
    """The union of one document's intervals."""
    s = np.frombuffer(b"".join(blobs), "<i8").reshape(-1, 2)
    zero = np.zeros(len(s), np.int64)
    return np.frombuffer(merged(zero, zero, s[:, 0], s[:, 1])[0][2], "<i8").reshape(-1, 2).tolist()


def _keyed(docs: DataFrame, part_bytes: int = 32 << 20) -> tuple[DataFrame, int]:
    """docs with row_hash, which tells rows of one id apart (0 where no id repeats), and a number of parts such that one part gets the rows of some 32 MB of text."""
    sizes = docs.groupBy("doc_id").agg(F.count("*").alias("n"), F.sum(F.octet_length("text")).alias("s")).where("doc_id is not null")
    most, total = sizes.agg(F.max("n"), F.sum("s")).first()
    parts = max(64, 4 * partitions(docs.sparkSession), (total or 0) // part_bytes)
    return docs.withColumn("row_hash", F.xxhash64("text") if (most or 0) > 1 else F.lit(0).cast("long")), parts


def covered_spans(docs: DataFrame, parts: int, length: int = 50) -> DataFrame:
    """doc_id, row_hash, blobs: the intervals of bytes covered by a string of `length` bytes that also starts in a document with a smaller id. docs (doc_id, row_hash, text)."""
    docs = docs.where("text is not null and doc_id is not null")
    first = docs.mapInArrow(lean(survey(parts, length)), ROWS).repartition(parts, "part").sortWithinPartitions("part")
    first = materialize(first.mapInArrow(lean(settle(parts, length, False)), ROWS), "round1")
    opened = first.where(F.col("kind") == OPEN)
    inside = maybe_in(opened.select("doc_id").distinct(), "doc_id")
    todo = docs.where(inside("doc_id")).join(opened.groupBy("doc_id", "row_hash").agg(F.collect_list("blob").alias("blobs")), ["doc_id", "row_hash"])
    todo = todo.dropDuplicates(["doc_id", "row_hash"]).select("doc_id", "row_hash", "text", "blobs")
    second = todo.mapInArrow(lean(windows(parts, length)), ROWS).repartition(parts, "part").sortWithinPartitions("part").mapInArrow(lean(settle(parts, length, True)), ROWS)
    spans = first.where(F.col("kind") == COVERED).unionByName(second)
    return spans.groupBy("doc_id", "row_hash").agg(F.collect_list("blob").alias("blobs"))


def _kept(raw: bytes, blobs: list[bytes] | None) -> tuple[bytes, list[list[int]]]:
    if not blobs:
        return raw, []
    spans = _spans(blobs)
    out, at = [], 0
    for a, z in spans:
        out.append(raw[at:a])
        at = z
    return b"".join([*out, raw[at:]]), spans


def digests(docs: DataFrame, length: int = 50) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 for every document."""
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"
    docs, parts = _keyed(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            rows = []
            for doc, text, blobs in zip(*[b.column(c).to_pylist() for c in ("doc_id", "text", "blobs")], strict=True):
                raw = (text or "").encode("utf-8", "surrogatepass")
                kept, spans = _kept(raw, blobs)
                rows.append((doc, len(raw), len(raw) - len(kept), len(spans), hashlib.sha256(kept).hexdigest()))
            cols = zip(*rows, strict=True)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, [pa.int64()] * 4 + [pa.string()], strict=True)], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    return docs.join(covered_spans(docs, parts, length), ["doc_id", "row_hash"], "left").select("doc_id", "text", "blobs").mapInArrow(lean(run), schema)


def remove_repeats(docs: DataFrame, length: int = 50) -> DataFrame:
    """The documents with their repeated bytes taken out; characters that lose part of their bytes go with them. Other columns, whatever their names, stay as they are."""
    schema, columns = docs.schema, docs.columns
    keyed, parts = _keyed(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.struct(*[c for c in columns if c != "text"]).alias("others")))
    joined = keyed.join(covered_spans(keyed.select("doc_id", "row_hash", "text"), parts, length), ["doc_id", "row_hash"], "left").select("text", "blobs", "others")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            text = []
            for t, blobs in zip(*[b.column(c).to_pylist() for c in ("text", "blobs")], strict=True):
                text.append(_kept(t.encode("utf-8", "surrogatepass"), blobs)[0].decode("utf-8", "ignore") if t is not None and blobs else t)
            others = iter(b.column("others").flatten())
            yield pa.RecordBatch.from_arrays([pa.array(text, b.column("text").type) if c == "text" else next(others) for c in columns], columns)

    return joined.mapInArrow(lean(run), schema)


def op6_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(documents(spark, sf_dir))


def remove_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return remove_repeats(docs)
