"""Language identification by prediction with partial matching.

For each language a variable-order tree of byte contexts (up to four bytes, never across a word's start) holds how often each byte followed. A byte is
coded in its longest known context, or by an escape into the next shorter one; escapes follow method C (as many escape counts as distinct successors). The counts
are frozen after training, so the code length of a byte depends on the byte and at most four bytes before it, and that of a text is a sum over its words.
The language with the shortest code wins.

Training reads at most `sample` documents of each language, those with the smallest hash of the id among documents of at most `sample_bytes` bytes;
everything else reads all texts whole. A text that is null or has no letter gets `und` and score 0; ties go to the language that sorts first. Without
any training row every text with letters gets `und` too.
"""

from __future__ import annotations

import math
import re
import sys
import unicodedata
import uuid
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from traceflow.llm.common import documents, held_out_col, lean, slices, sole

#: Runs of letters: \w less digits, the underscore, and numbers like a superscript two or a circled one.
WORDS = re.compile(r"[^\W\d_" + "".join(c for c in map(chr, range(sys.maxunicode + 1)) if c.isalnum() and not c.isalpha() and unicodedata.category(c) != "Nd") + "]+")
ORDER = 4


ASCII_WORDS = re.compile("[A-Za-z]+")


def words_of(text: str) -> list[str]:
    found: list[str] = []
    for p in text.lower().split():  # white space is no letter; the large class of WORDS is slow and is asked only where other letters and other signs stand together
        if p.isalpha():
            found.append(p)
        else:
            found += (ASCII_WORDS if p.isascii() else WORDS).findall(p)
    return found


class ByteTree:
    """Successor counts of every context of up to ORDER bytes inside words that begin with a space."""

    def __init__(self, counts: Counter[str]):
        self.next: dict[bytes, Counter[int]] = {}
        self.whole: dict[bytes, int] = {}
        for word, n in counts.items():
            raw = b" " + word.encode("utf-8", "surrogatepass") + b" "
            for i in range(1, len(raw)):
                for k in range(min(i, ORDER) + 1):
                    self.next.setdefault(raw[i - k : i], Counter())[raw[i]] += n

    @classmethod
    def frozen(cls, successors: dict[bytes, Counter[int]]) -> ByteTree:
        tree = cls(Counter())
        tree.next = successors
        return tree

    def bits(self, context: bytes, byte: int) -> float:
        """Exact code length of the byte after the context."""
        total = 0.0
        for k in range(len(context) + 1):
            seen = self.next.get(context[k:])
            if seen is None:
                continue
            if (whole := self.whole.get(context[k:])) is None:
                whole = self.whole[context[k:]] = sum(seen.values()) + len(seen)
            if byte in seen:
                return total - math.log2(seen[byte] / whole)
            total -= math.log2(len(seen) / whole)
        return total + 8.0  # unknown everywhere: one of 256


class Scorer:
    """Code lengths of words in all languages at once, with bounded memories."""

    def __init__(self, trees: dict[str, ByteTree], memo: int = 400_000):
        self.langs = sorted(trees)
        self.trees = [trees[k] for k in self.langs]
        self.memo = memo
        self.steps: dict[bytes, np.ndarray] = {}
        self.index: dict[str, int] = {}
        self.rows = np.zeros((1 << 12, len(self.langs)))

    def cost(self, word: str) -> list[float]:
        raw = b" " + word.encode("utf-8", "surrogatepass") + b" "
        total = [0.0] * len(self.trees)
        steps = self.steps
        for i in range(1, len(raw)):
            gram = raw[max(0, i - ORDER) : i + 1]
            if (got := steps.get(gram)) is None:
                got = [t.bits(gram[:-1], gram[-1]) for t in self.trees]
                if len(steps) < self.memo:
                    steps[gram] = got
            total = [a + b for a, b in zip(total, got, strict=True)]
        return total

    def score(self, text: str | None) -> tuple[str, float]:
        if text is None or not self.langs:
            return "und", 0.0
        words = words_of(text)
        if not words:
            return "und", 0.0
        at = list(map(self.index.get, words))
        extra = np.zeros(len(self.langs))
        if None in at:
            for k, i in enumerate(at):
                if i is None:
                    w = words[k]
                    if (i := self.index.get(w)) is None:
                        row = self.cost(w)
                        if len(self.index) < self.memo and len(w) <= 64:
                            i = self.index[w] = len(self.index)
                            if i >= len(self.rows):
                                self.rows = np.concatenate([self.rows, np.zeros_like(self.rows)])
                            self.rows[i] = row
                        else:
                            extra += row
                    at[k] = i
            at = [i for i in at if i is not None]
        bits = self.rows[np.array(at, np.int64)].sum(axis=0) + extra
        best = int(bits.argmin())
        gap = (bits - bits[best]) * (math.log(2) / len(words))
        return self.langs[best], float(1.0 / np.exp(-gap).sum())


def train(docs: DataFrame, sample: int = 200, sample_bytes: int = 32_768) -> dict[str, ByteTree]:
    """Trees from the stated bounded sample of (doc_id, text, lang) rows."""
    rows = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & (F.octet_length("text") <= sample_bytes))
    keys = rows.select("doc_id", "lang", F.xxhash64("doc_id").alias("h"))
    w = Window.partitionBy("lang").orderBy("h", "doc_id")
    chosen = keys.withColumn("r", F.row_number().over(w)).where(F.col("r") <= sample).select("doc_id").distinct()
    counts: dict[str, Counter[str]] = {}
    taken: Counter[str] = Counter()
    for r in rows.select("doc_id", "text", "lang").join(F.broadcast(chosen), "doc_id").toLocalIterator():  # at most `sample` rows a language
        if taken[r["lang"]] < sample:
            taken[r["lang"]] += 1
            counts.setdefault(r["lang"], Counter()).update(words_of(r["text"]))
    return {k: ByteTree(c) for k, c in counts.items()}


def identify(docs: DataFrame, trees: dict[str, ByteTree]) -> DataFrame:
    """doc_id, lang_pred, score for every whole text."""
    model, key = docs.sparkSession.sparkContext.broadcast({k: t.next for k, t in trees.items()}), uuid.uuid4().hex

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = sole(("language", key), lambda: Scorer({k: ByteTree.frozen(n) for k, n in model.value.items()}))
        for b in slices(batches):
            lang, score = zip(*[scorer.score(t) for t in b.column("text").to_pylist()], strict=True)
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), pa.array(lang, pa.string()), pa.array(score, pa.float64())], ["doc_id", "lang_pred", "score"])

    return docs.select("doc_id", "text").mapInArrow(lean(run), "doc_id long, lang_pred string, score double")


def op3_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    trees = train(docs.where(~held_out_col()))
    return identify(docs, trees).select("doc_id", held_out_col().alias("held_out"), "lang_pred", "score")
