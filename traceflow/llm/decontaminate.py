"""Benchmark decontamination by pigeonhole edit matching.

A test item of m characters may differ from a passage by k = m * percent // 100 edits. Cut into k + 1 pieces, at least one piece stands unchanged in
any such passage, so exact hits of pieces (one Aho-Corasick automaton for all items of a block) find every candidate place; Myers' bit-parallel distance then
decides on the stretch around it. Texts and items are lower-cased and runs of white space count as one space.

Items are broadcast in blocks of some `block_bytes` bytes and a worker holds the automaton of one block at a time; several blocks are met by the same stretch of texts, so the
corpus is read once for any number of items (from 16 blocks on, another worker process in the same task takes the next ones). Null and empty items match nothing; so do items whose
pieces would be shorter than `least` characters, unless the budget is lowered until they are long enough (an item shorter than `least` must occur exactly).
Null texts hold nothing; rows with repeated or null ids each get their own answer. Repeated items are reported with each of their ids.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from traceflow.llm.common import documents, lean, slices, sole


def normal(text: str | None) -> str:
    return " ".join((text or "").lower().split())


def budget(size: int, percent: int = 5, least: int = 12) -> int:
    """Allowed edits: percent of the size, as long as every piece keeps `least` characters."""
    return max(0, min(size * percent // 100, size // least - 1))


def pieces(item: str, k: int) -> list[tuple[int, str]]:
    """k + 1 neighbouring pieces of nearly equal length, with their places."""
    cuts = [i * len(item) // (k + 1) for i in range(k + 2)]
    return [(a, item[a:z]) for a, z in zip(cuts, cuts[1:], strict=False)]


def masks(pattern: str) -> dict[str, int]:
    out: dict[str, int] = {}
    for i, c in enumerate(pattern):
        out[c] = out.get(c, 0) | 1 << i
    return out


def best_match(pattern: str, text: str, table: dict[str, int] | None = None) -> tuple[int, int]:
    """Smallest edit distance of the pattern to any substring of the text, and where the first such substring ends. One word as wide as the pattern holds
    the vertical differences of a column."""
    m = len(pattern)
    if not m:
        return 0, 0
    table = masks(pattern) if table is None else table
    full, top = (1 << m) - 1, 1 << (m - 1)
    plus, minus, score = full, 0, m
    best, end = m, 0
    for j, c in enumerate(text, 1):
        eq = table.get(c, 0)
        vertical = eq | minus
        diagonal = (((eq & plus) + plus) ^ plus) | eq
        up, down = minus | ~(diagonal | plus) & full, plus & diagonal
        if up & top:
            score += 1
        elif down & top:
            score -= 1
        up, down = up << 1 & full, down << 1 & full
        plus, minus = down | ~(vertical | up) & full, up & vertical
        if score < best:
            best, end = score, j
    return best, end


class Matcher:
    def __init__(self, items: list[tuple[int, str]], percent: int):
        self.items = [(i, t, budget(len(t), percent)) for i, t in items]
        self.tables = [masks(t) for _, t, _ in self.items]
        self.machine = ahocorasick.Automaton()
        held: dict[str, list[tuple[int, int]]] = {}
        for n, (_, t, k) in enumerate(self.items):
            for at, piece in pieces(t, k):
                held.setdefault(piece, []).append((n, at))
        for piece, places in held.items():
            self.machine.add_word(piece, (len(piece), places))
        self.machine.make_automaton()

    def find(self, text: str | None) -> list[tuple[int, int]]:
        """(item id, smallest distance) of the items found."""
        body = normal(text)
        found: dict[int, int] = {}
        looked: set[tuple[int, int]] = set()
        for end, (size, places) in self.machine.iter(body):
            for n, at in places:
                _, item, k = self.items[n]
                if found.get(n) == 0:
                    continue
                start = end + 1 - size - at  # where the item would begin without edits
                if (n, start) in looked:
                    continue
                looked.add((n, start))
                if body.startswith(item, max(0, start)) and start >= 0:
                    found[n] = 0
                    continue
                if k:
                    distance, _ = best_match(item, body[max(0, start - k) : start + len(item) + k], self.tables[n])
                    if distance <= k:
                        found[n] = min(distance, found.get(n, distance))
        return sorted((self.items[n][0], d) for n, d in found.items())


def _blocks(benchmark: DataFrame, block_bytes: int) -> Iterator[list[tuple[int, str]]]:
    held, size = [], 0
    for r in benchmark.select("item_id", "text").where(F.col("text").isNotNull()).toLocalIterator():
        text = normal(r["text"])
        if text:
            held.append((r["item_id"], text))
            size += len(text)
            if size >= block_bytes:
                yield held
                held, size = [], 0
    if held:
        yield held


def _passes(docs: DataFrame, benchmark: DataFrame, percent: int, block_bytes: int, most_blocks: int) -> list[tuple[Callable[[list[str | None]], list[list[tuple[int, int]]]], int]]:
    """Functions from texts to their hits, with their number of blocks, each over at most most_blocks blocks of items: a worker holds the items of its function and one automaton at a time."""
    sent = [docs.sparkSession.sparkContext.broadcast(items) for items in _blocks(benchmark, block_bytes)]

    def finder(blocks: list, key: str):
        def find(texts: list[str | None]) -> list[list[tuple[int, int]]]:
            hits: list[list[tuple[int, int]]] = [[] for _ in texts]
            for k, given in enumerate(blocks):
                matcher = sole((key, k), lambda given=given: Matcher(given.value, percent))
                for found, t in zip(hits, texts, strict=True):
                    found += matcher.find(t)
            return hits

        return find

    return [(finder(sent[at : at + most_blocks], uuid.uuid4().hex), len(sent[at : at + most_blocks])) for at in range(0, len(sent), most_blocks)]


def _together(batches: Iterator[pa.RecordBatch], blocks: int) -> Iterator[pa.RecordBatch]:
    """Pieces of a few MB; of some 64 MB where several automata have to be built for each."""
    return slices(batches) if blocks == 1 else slices(batches, max_bytes=64 << 20, max_rows=100_000)


def find_items(docs: DataFrame, benchmark: DataFrame, percent: int = 5, block_bytes: int = 4 << 20, most_blocks: int = 16) -> DataFrame:
    """doc_id, item_ids, distances for every row, empty lists where nothing is found. The corpus is read once, whatever the number of items; rows are never joined by id."""
    empty = [F.array().cast(t).alias(c) for c, t in (("item_ids", "array<long>"), ("distances", "array<int>"))]
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", *empty)
    schema = "doc_id long, text string, item_ids array<long>, distances array<int>"
    for find, n in _passes(docs, benchmark, percent, block_bytes, most_blocks):

        def run(batches: Iterator[pa.RecordBatch], find=find, n=n) -> Iterator[pa.RecordBatch]:
            for b in _together(batches, n):
                hits = find(b.column("text").to_pylist())
                ids = [a + [i for i, _ in h] for a, h in zip(b.column("item_ids").to_pylist(), hits, strict=True)]
                apart = [a + [d for _, d in h] for a, h in zip(b.column("distances").to_pylist(), hits, strict=True)]
                yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("text"), pa.array(ids, pa.list_(pa.int64())), pa.array(apart, pa.list_(pa.int32()))], ["doc_id", "text", "item_ids", "distances"])

        rows = rows.mapInArrow(lean(run), schema)
    return rows.select("doc_id", "item_ids", "distances")


def op9_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_items(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return found.select("doc_id", (F.size("item_ids") > 0).alias("contaminated"), F.size("item_ids").alias("n_items"), "item_ids", "distances")


def filter_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents that hold a benchmark item; the rest keep all their columns."""
    schema = docs.schema
    for find, n in _passes(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), 5, 4 << 20, 16):

        def run(batches: Iterator[pa.RecordBatch], find=find, n=n) -> Iterator[pa.RecordBatch]:
            for b in _together(batches, n):
                yield b.filter(pa.array([not h for h in find(b.column("text").to_pylist())]))

        docs = docs.mapInArrow(lean(run), schema)
    return docs
