"""Token-id files: concatenated ids with Elias-Fano encoded document boundaries.

A file is a Parquet table of segments, so it is written and read by Spark on any file system. One segment holds whole documents in ascending doc_id
order and is one self-contained byte string: a header, the ids as little-endian unsigned 32-bit integers, and two Elias-Fano codes with sampled select directories:
the document boundaries, and the doc_ids less the smallest one. Number i of a code is found from its high bits by select and its low bits by position; no 64-bit table is
kept, and readers get every boundary and doc_id by select. Segment k of range partition p starts at the sum of all ids before it; that sum is over partitions (a list as
long as the number of partitions) and, inside a partition, over its segments.

A null text is an empty one and has the end id alone; a null doc_id stays null and comes first; repeated doc_ids keep one entry each, ordered by text; an empty table
gives no segments.
"""

from __future__ import annotations

import os
import struct
import unicodedata
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from traceflow.llm.bpe import byte_alphabet, chunked, default_path, load_pieces
from traceflow.llm.common import documents, lean, materialize, Memo, partitions, slices, sole

MAGIC = b"TFEF"
SAMPLE = 64


class EliasFano:
    """A rising sequence of n numbers up to `last` in about n * (2 + log2(last / n)) bits."""

    def __init__(self, n: int, last: int, width: int, low: np.ndarray, high: np.ndarray, samples: np.ndarray):
        self.n, self.last, self.width, self.samples = n, last, width, samples
        self.low, self.high = bytes(low), bytes(high)

    @classmethod
    def of(cls, values: np.ndarray) -> EliasFano:
        values = np.asarray(values, np.uint64)
        n, last = len(values), int(values[-1]) if len(values) else 0
        width = max(0, (last // n).bit_length() - 1) if n else 0
        low = values & np.uint64((1 << width) - 1)
        bits = ((low[:, None] >> np.arange(width, dtype=np.uint64)) & np.uint64(1)).astype(np.uint8).ravel()
        ones = (values >> np.uint64(width)).astype(np.int64) + np.arange(n)
        high = np.zeros(int(ones[-1]) + 1 if n else 0, np.uint8)
        high[ones] = 1
        return cls(n, last, width, np.packbits(bits, bitorder="little"), np.packbits(high, bitorder="little"), ones[::SAMPLE].astype(np.uint32))

    def select(self, i: int) -> int:
        """The i-th number: walk from the nearest sampled one bit."""
        at, left = int(self.samples[i // SAMPLE]), i % SAMPLE
        byte = at >> 3
        word = int.from_bytes(self.high[byte : byte + 8], "little") >> (at & 7) << (at & 7)
        while (ones := word.bit_count()) <= left:
            left -= ones
            byte += 8
            word = int.from_bytes(self.high[byte : byte + 8], "little")
        for _ in range(left):
            word &= word - 1
        position = byte * 8 + (word & -word).bit_length() - 1
        k = i * self.width
        low = int.from_bytes(self.low[k >> 3 : (k + self.width + 7) >> 3], "little") >> (k & 7) & ((1 << self.width) - 1)
        return (position - i) << self.width | low

    def dump(self) -> bytes:
        return struct.pack("<QQBQQ", self.n, self.last, self.width, len(self.low), len(self.high)) + self.low + self.high + self.samples.tobytes()

    @classmethod
    def load(cls, raw: bytes) -> EliasFano:
        n, last, width, a, b = struct.unpack_from("<QQBQQ", raw)
        at = struct.calcsize("<QQBQQ")
        return cls(n, last, width, raw[at : at + a], raw[at + a : at + a + b], np.frombuffer(raw, np.uint32, offset=at + a + b))


HEAD = "<QQqQQQ"


def pack_segment(doc_ids: list[int | None], ids: list[bytes]) -> bytes:
    """doc_ids rise, the null ones first."""
    known = [i for i in doc_ids if i is not None]
    least = known[0] if known else 0
    named = EliasFano.of(np.array([i - least for i in known], np.uint64)).dump()
    bounds = EliasFano.of(np.cumsum([len(x) // 4 for x in ids])).dump()
    return MAGIC + struct.pack(HEAD, len(doc_ids), len(doc_ids) - len(known), least, len(named), len(bounds), sum(map(len, ids))) + named + bounds + b"".join(ids)


class Segment:
    def __init__(self, raw: bytes):
        if raw[:4] != MAGIC:
            raise ValueError("not a segment of token ids")
        self.n, self.nameless, self.least, a, b, body = struct.unpack_from(HEAD, raw, 4)
        at = 4 + struct.calcsize(HEAD)
        self.named, self.bounds = EliasFano.load(raw[at : at + a]), EliasFano.load(raw[at + a : at + a + b])
        self.ids = np.frombuffer(raw, "<u4", body // 4, at + a + b)

    def doc_id(self, i: int) -> int | None:
        return None if i < self.nameless else self.least + self.named.select(i - self.nameless)

    def span(self, i: int) -> tuple[int, int]:
        return (self.bounds.select(i - 1) if i else 0), self.bounds.select(i)

    def document(self, i: int) -> np.ndarray:
        a, b = self.span(i)
        return self.ids[a:b]


class LibraryEncoder:
    """Whole texts through the tokenizers library. White space separates tokens in this vocabulary, so a text encodes as its chunks do one by one, and a chunk as its
    words do; what the library gives for the chunks and words met first is remembered within bounds of bytes. The library's model encodes the words; chunks that hold
    specials, or characters that Python may class otherwise than the library, go to the library as they are."""

    def __init__(self, path: str, room: int = 64 << 20):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.lib = Tokenizer.from_file(path)
        self.lib.no_truncation()
        self.lib.no_padding()
        self.model = self.lib.model
        self.chunks, self.words = Memo(room), Memo(room)
        self.cut, self.wide = load_pieces(path), dict(zip(map(chr, range(256)), byte_alphabet(), strict=True))

    def library(self, text: str) -> bytes:
        return np.array(self.lib.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def word(self, word: str) -> bytes:
        symbols = word if word.isascii() else "".join(map(self.wide.__getitem__, word.encode().decode("latin-1")))
        ids = np.array([t.id for t in self.model.tokenize(symbols)], "<u4").tobytes()
        if len(word) <= 64:
            self.words.keep(word, ids, 220 + len(word) + len(ids))
        return ids

    def chunk(self, chunk: str) -> bytes:
        """What a chunk encodes to."""
        plain = chunk.isprintable() and (chunk.isascii() or max(chunk) < "\u0180") and "<|" not in chunk
        if plain:
            known = self.words.get
            words = self.cut.findall(chunk.lower() if chunk.isascii() else unicodedata.normalize("NFC", chunk).lower())
            ids = (known(words[0]) or self.word(words[0])) if len(words) == 1 else b"".join([known(w) or self.word(w) for w in words])
        else:
            ids = self.library(chunk)
        if len(chunk) <= 64:
            self.chunks.keep(chunk, ids, 220 + len(chunk) + len(ids))
        return ids

    def encode_all(self, texts: pa.Array) -> list[bytes]:
        """The ids of each text (null: none) as little-endian unsigned 32-bit integers. A distinct chunk of the batch is looked up once; texts are gathered from the ids of their chunks."""
        ends, codes, distinct = chunked(texts)
        found = [self.chunk(c) if x is None else x for x, c in zip(map(self.chunks.get, distinct), distinct, strict=True)]
        sizes = np.fromiter(map(len, found), np.int64, len(found)) // 4
        first, each = np.cumsum(sizes) - sizes, sizes[codes]
        before = np.r_[0, np.cumsum(each)]
        at = np.repeat(first[codes] - before[:-1], each) + np.arange(before[-1])
        raw = np.frombuffer(b"".join(found), "<u4")[at].tobytes()
        cuts = (4 * before[ends]).tolist()
        return [raw[a:z] for a, z in zip(cuts, cuts[1:], strict=False)]


def load_encoder(path: str) -> LibraryEncoder:
    return sole(("library", path), lambda: LibraryEncoder(path))


SEGMENTS = "part int, seg int, n_docs long, n_ids long, segment binary"


def write_segments(docs: DataFrame, path: str | None = None, end_id: int = 2, segment_ids: int = 1 << 20) -> DataFrame:
    """Encode, append end_id, and write segments in ascending doc_id order; returns the written table."""
    path = path or default_path()
    end = struct.pack("<I", end_id)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, seg = TaskContext.get().partitionId(), 0
        enc, ids, held, count = load_encoder(path), [], [], 0

        def flush() -> pa.RecordBatch:
            row = [[part], [seg], [len(ids)], [count], [pack_segment(ids, held)]]
            return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(row, (pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.binary()), strict=True)], ["part", "seg", "n_docs", "n_ids", "segment"])

        for b in slices(batches):
            for doc_id, got in zip(b.column("doc_id").to_pylist(), enc.encode_all(b.column("text")), strict=True):
                got += end
                ids.append(doc_id)
                held.append(got)
                count += len(got) // 4
                if count >= segment_ids:
                    yield flush()
                    seg, ids, held, count = seg + 1, [], [], 0
        if ids:
            yield flush()

    n = max(1, partitions(docs.sparkSession))
    order = docs.select("doc_id", "text").repartitionByRange(n, "doc_id").sortWithinPartitions("doc_id", "text")
    return materialize(order.mapInArrow(lean(run), SEGMENTS), "tokens")


def segment_starts(segments: DataFrame) -> DataFrame:
    """part, seg, base: the number of ids in all segments before."""
    spark = segments.sparkSession
    heads = segments.select("part", "seg", "n_ids")
    totals = sorted((r["part"], r["n"]) for r in heads.groupBy("part").agg(F.sum("n_ids").alias("n")).collect())  # one row for each partition of the file
    rows, at = [], 0
    for part, n in totals:
        rows.append((part, at))
        at += n
    before = spark.createDataFrame(rows, T.StructType([T.StructField("part", T.IntegerType()), T.StructField("part_base", T.LongType())]))
    w = Window.partitionBy("part").orderBy("seg").rowsBetween(Window.unboundedPreceding, -1)
    inside = heads.withColumn("inside", F.coalesce(F.sum("n_ids").over(w), F.lit(0)))
    return inside.join(F.broadcast(before), "part").select("part", "seg", (F.col("part_base") + F.col("inside")).alias("base"))


def read_documents(segments: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 from a written table, by select on each segment."""
    schema = "doc_id long, start long, n_tokens long, ids_crc32 long"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for base, raw in zip(b.column("base").to_pylist(), b.column("segment"), strict=True):
                s, rows = Segment(raw.as_py()), []
                for i in range(s.n):
                    a, z = s.span(i)
                    rows.append((s.doc_id(i), base + a, z - a, zlib.crc32(s.ids[a:z])))
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], ["doc_id", "start", "n_tokens", "ids_crc32"])

    joined = segments.join(F.broadcast(segment_starts(segments)) if segments.select("part").count() < 50_000 else segment_starts(segments), ["part", "seg"])
    return joined.select("base", "segment").mapInArrow(lean(run), schema)


def op1_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_documents(write_segments(documents(spark, sf_dir)))
