"""Byte records: fixed size, length-prefixed, and framed by a marker with noise between, parsed in parallel."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Layout of a 64-byte event record: big-endian time, id, circuit, type, value; the rest is padding.
EVENT = np.dtype([("t", ">i8"), ("pos", ">i8"), ("vci", ">i4"), ("kind", "u1"), ("len", ">f8"), ("pad", "V35")])
#: Head of a record of variable size; what the length field counts beyond it is payload.
HEAD = np.dtype(EVENT.descr[:-1])
#: Sizes that a record behind a marker may have; other lengths are those of false markers.
SIZES = range(HEAD.itemsize, HEAD.itemsize + 1501)
KINDS = ("click", "error", "purchase", "signup", "view")
MARKER = b"\xc5\x5c\xa7\x7a"
SCHEMA = "t long, pos long, vci int, kind int, len double"
WITH_PAYLOAD = SCHEMA + ", payload binary"


def encode_events(rows: list[tuple]) -> bytes:
    """(t, pos, vci, kind, len) rows as fixed records."""
    out = np.zeros(len(rows), EVENT)
    for name, col in zip(("t", "pos", "vci", "kind", "len"), zip(*rows, strict=True), strict=True):
        out[name] = col
    return out.tobytes()


def decode(raw: bytes, layout: np.dtype = EVENT) -> pa.RecordBatch:
    v = np.frombuffer(raw, layout)
    cols = [np.ascontiguousarray(v[n]).astype(t) for n, t in (("t", "i8"), ("pos", "i8"), ("vci", "i4"), ("kind", "i4"), ("len", "f8"))]
    return pa.RecordBatch.from_arrays([pa.array(c) for c in cols], ["t", "pos", "vci", "kind", "len"])


def blobs(spark: SparkSession, path: str) -> DataFrame:
    """Files as (name, bytes); a recorded trace is kept in files of bounded size, each a task."""
    return spark.read.format("binaryFile").load(path).select(F.col("path"), "content")


def fixed(df: DataFrame) -> DataFrame:
    """Records of EVENT's size laid end to end in every content."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for raw in b.column("content"):
                data = raw.as_py()
                yield decode(data[: len(data) // EVENT.itemsize * EVENT.itemsize])

    return df.select("content").mapInArrow(run, SCHEMA)


def frames(data: bytes, noise: bool, sizes: range = SIZES) -> Iterator[bytes]:
    """Records behind a two-byte length, which decides; with noise each record starts with the marker, and false markers are passed over when their length is not in
    `sizes` or goes beyond the end. Without noise a record that is cut off by the end is left out, and one shorter than its head is an error."""
    at, n = 0, len(data)
    while at < n:
        if noise:
            at = data.find(MARKER, at)
            if at < 0:
                return
            start = at + len(MARKER)
        else:
            start = at
        if start + 2 > n:
            return
        size = int.from_bytes(data[start : start + 2], "big")
        end = start + 2 + size
        if noise and (size not in sizes or end > n):
            at += 1
            continue
        if size < HEAD.itemsize:
            raise ValueError(f"a record of {size} bytes at {at} is shorter than its head of {HEAD.itemsize}")
        if end > n:
            return
        yield data[start + 2 : end]
        at = end


def varlen(df: DataFrame, noise: bool = False, sizes: range = SIZES) -> DataFrame:
    """Records of any size with their payloads: the bytes after the head."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for raw in b.column("content"):
                got = list(frames(raw.as_py(), noise, sizes))
                if got:
                    heads = decode(b"".join(f[: HEAD.itemsize] for f in got), HEAD)
                    yield heads.append_column("payload", pa.array([f[HEAD.itemsize :] for f in got], pa.binary()))

    return df.select("content").mapInArrow(run, WITH_PAYLOAD)


def framed(df: DataFrame, sizes: range = SIZES) -> DataFrame:
    return varlen(df, True, sizes)


def payload(pos: int) -> bytes:
    """Payload of the fixtures: from 0 to 50 bytes."""
    return (MARKER + bytes([pos % 251]) * 50)[: pos % 51]


def encoded(cells: DataFrame, how: str = "fixed", per_blob: int = 512) -> DataFrame:
    """The cell view as content blobs in one of the layouts, for round trips. Records that are not fixed carry 0 to 50 bytes of payload by their position; some payloads hold
    a marker. Noise is pseudo-random and sometimes holds a false marker."""
    kind = F.create_map(*[F.lit(x) for i, k in enumerate(KINDS) for x in (k, i)])[F.col("vpi")].cast("int")
    rows = cells.select(F.col("__t").alias("t"), F.col("__pos").alias("pos"), F.col("vci").cast("int").alias("vci"), kind.alias("kind"), "len")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rng = np.random.default_rng(42)
        for b in batches:
            got = list(zip(*[c.to_pylist() for c in b.columns], strict=True))
            for at in range(0, len(got), per_blob):
                raw, out = encode_events(got[at : at + per_blob]), []
                for k in range(0, len(raw) if how != "fixed" else 0, EVENT.itemsize):
                    body = raw[k : k + HEAD.itemsize] + payload(got[at + k // EVENT.itemsize][1])
                    record = len(body).to_bytes(2, "big") + body
                    if how == "framed":
                        noise = rng.bytes(int(rng.integers(0, 200)))
                        out.append(noise + (MARKER + b"\0\1" if rng.random() < 0.01 else b"") + MARKER + record)
                    else:
                        out.append(record)
                yield pa.RecordBatch.from_arrays([pa.array([raw if how == "fixed" else b"".join(out)], pa.binary())], ["content"])

    return rows.mapInArrow(run, "content binary")
