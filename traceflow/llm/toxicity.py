"""Toxicity by multiple-instance learning.

A document is a bag of sentences; each sentence has a probability from its words, and the document's probability is the noisy-or of its sentences
(toxic if any sentence is). Only documents carry labels: the weights are fitted by gradient descent on the document likelihood, which shares the
blame among sentences, and the sentence probabilities then locate the offending ones.

Training reads at most `sample` labelled documents of at most `sample_bytes` bytes, those with the smallest hash of the id. Features are words, lower-cased, and the
first five letters of words, kept if their document frequency in the sample differs between the classes. A sentence without any of them adds
nothing, as in training, so length alone makes no text toxic. Null and empty texts score 0; without labels of both classes every score is 0.
"""

from __future__ import annotations

import re
import uuid
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from traceflow.llm.common import documents, held_out_col, lean, Memo, slices, sole

SENTENCE = re.compile(r"[.!?\n]+")
WORDS = re.compile(r"[^\W\d_]+")
STEM = 5


def sentences(text: str) -> list[str]:
    return [s for s in SENTENCE.split(text.lower()) if s.strip()]


def features(sentence: str) -> set[str]:
    words = set(WORDS.findall(sentence))
    return words | {w[:STEM] + "*" for w in words if len(w) > STEM}


class Model:
    def __init__(self, weights: dict[str, float], bias: float):
        self.weights, self.bias = weights, bias
        self.base = float(np.logaddexp(0, bias))
        self.memo = Memo(32 << 20)

    def word(self, w: str) -> float:
        got = self.weights.get(w, 0.0) + (self.weights.get(w[:STEM] + "*", 0.0) if len(w) > STEM else 0.0)
        if len(w) <= 64:
            self.memo.keep(w, got, 180 + len(w))
        return got

    def sentence(self, words: list[str]) -> float:
        """Log-odds of one sentence."""
        memo, total = self.memo, 0.0
        for w in set(words):
            x = memo.get(w)
            if x is None:
                x = self.word(w)
            if x:
                total += x
        return self.bias + total

    def document(self, text: str | None) -> float:
        """Noisy-or of the hazards above that of a sentence without any sign: such sentences add nothing, however many there are."""
        hazard = 0.0
        for s in sentences(text or ""):
            z = self.sentence(WORDS.findall(s))
            if z > self.bias:
                hazard += np.logaddexp(0, z) - self.base
        return float(-np.expm1(-hazard))

    def locate(self, text: str | None, at_least: float = 0.3) -> list[tuple[str, float]]:
        out = []
        for s in sentences(text or ""):
            p = float(1 / (1 + np.exp(-self.sentence(WORDS.findall(s)))))
            if p >= at_least:
                out.append((s.strip(), p))
        return out


def fit(texts: list[tuple[str, int]], most: int = 4000, steps: int = 300, rate: float = 0.1, shrink: float = 2e-4, bias: float = -9.0) -> Model | None:
    """Noisy-or likelihood by gradient descent with momentum scaling; the bias is fixed low, as a sentence without any sign says nothing."""
    pos, neg = Counter(), Counter()
    for text, y in texts:
        if y:
            pos.update(features(text.lower()))
    for text, y in texts:
        if not y:
            neg.update(f for f in features(text.lower()) if f in pos)
    n1 = sum(y for _, y in texts)
    n0 = len(texts) - n1
    if not n1 or not n0:
        return None
    ratio = {f: np.log((c + 0.1) / (n1 + 1)) - np.log((neg[f] + 1) / (n0 + 1)) for f, c in pos.items() if c >= 5}
    kept = sorted((f for f in ratio if ratio[f] > 2.0), key=lambda f: (-ratio[f] * pos[f] ** 0.5, f))[:most]
    index = {f: i for i, f in enumerate(kept)}
    rows, cols, owner, label = [], [], [], []
    n = 0
    for d, (text, y) in enumerate(texts):
        label.append(y)
        for s in sentences(text):
            hit = [index[f] for f in features(s) if f in index]
            if hit:
                rows += [n] * len(hit)
                cols += hit
                owner.append(d)
                n += 1
    if not n:
        return Model({}, bias)
    rows, cols, owner, label = np.array(rows), np.array(cols), np.array(owner), np.array(label, float)
    w = np.full(len(kept), 0.5)
    first, second = np.zeros_like(w), np.zeros_like(w)
    for t in range(1, steps + 1):
        z = np.clip(bias + np.bincount(rows, w[cols], n), -30, 30)
        p = 1 / (1 + np.exp(-z))
        hazard = np.bincount(owner, np.logaddexp(0, z), len(label))
        doc = -np.expm1(-hazard)
        # d(log likelihood)/dz of a sentence: p * (y / P(document) - 1)
        g = p * (label[owner] / np.maximum(doc[owner], 1e-9) - 1)
        g = np.bincount(cols, g[rows], len(w)) / len(label) - shrink * np.sign(w)
        first = 0.9 * first + 0.1 * g
        second = 0.999 * second + 0.001 * g * g
        w = w + rate * (first / (1 - 0.9**t)) / (np.sqrt(second / (1 - 0.999**t)) + 1e-8)
        w = np.clip(w, 0, 20)
    return Model({f: float(w[i]) for f, i in index.items() if w[i] > 0.05}, bias)


def train(docs: DataFrame, labels: DataFrame, sample: int = 6_000, sample_bytes: int = 16_384) -> Model:
    """docs (doc_id, text), labels (doc_id, toxic); both already restricted to rows that may be learned from."""
    keys = labels.where(F.col("toxic").isin(0, 1)).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    keys = keys.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    small = docs.where(F.col("text").isNotNull() & (F.octet_length("text") <= sample_bytes)).select("doc_id", "text")
    texts: list[tuple[str, int]] = []
    for r in small.join(F.broadcast(keys), "doc_id").toLocalIterator():  # at most `sample` documents, but for repeated ids
        if len(texts) < 2 * sample:
            texts.append((r["text"], int(r["toxic"])))
    return fit(texts) or Model({}, -40.0)


def score(docs: DataFrame, model: Model, located: bool = False) -> DataFrame:
    """doc_id, score for every whole text; with located, also the offending sentences."""
    given, key = docs.sparkSession.sparkContext.broadcast((model.weights, model.bias)), uuid.uuid4().hex
    schema = "doc_id long, score double" + (", sentences array<string>" if located else "")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sole(("toxicity", key), lambda: Model(*given.value))
        for b in slices(batches):
            texts = b.column("text").to_pylist()
            cols = [b.column("doc_id").cast(pa.int64()), pa.array([m.document(t) for t in texts], pa.float64())]
            names = ["doc_id", "score"]
            if located:
                cols.append(pa.array([[s for s, _ in m.locate(t)] for t in texts], pa.list_(pa.string())))
                names.append("sentences")
            yield pa.RecordBatch.from_arrays(cols, names)

    return docs.select("doc_id", "text").mapInArrow(lean(run), schema)


def _trained(spark: SparkSession, docs: DataFrame, sf_dir: str) -> Model:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic")
    return train(docs.where(~held_out_col()), labels.where(~held_out_col()))


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    out = score(docs, _trained(spark, docs, sf_dir))
    return out.select("doc_id", held_out_col().alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def filter_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents that score 0.3 or more; the rest keep all their columns."""
    model = _trained(spark, docs, sf_dir)
    given, key, schema = docs.sparkSession.sparkContext.broadcast((model.weights, model.bias)), uuid.uuid4().hex, docs.schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sole(("toxicity", key), lambda: Model(*given.value))
        for b in slices(batches):
            keep = [m.document(t) < 0.3 for t in b.column("text").to_pylist()]
            yield b.filter(pa.array(keep))

    return docs.mapInArrow(lean(run), schema)
