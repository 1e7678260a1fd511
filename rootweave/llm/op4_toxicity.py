"""Toxicity by multiple-instance learning: sentences scored, documents labelled.

A document is a bag of sentences. Each sentence has a logistic score from its
words; the document's score is their noisy-or, 1 - prod(1 - p). The weights are
learnt through the noisy-or from document labels alone, on a bounded sample
(`SAMPLE` labelled documents), reweighted to the labels' own shares. The sentence
scores then say where a document offends (`sentences`).

Null and empty texts have no sentence and score 0. A score depends on the text
alone, so repeats are equal. Without labelled rows of both kinds all scores are
the share of toxic labels (0 when there are none).
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from ..sources.tables import table, workers
from .op9_language import held_out

#: Expected labelled documents of each label to learn from; the longest among them in bytes; words of the model.
SAMPLE, LONGEST, WORDS = 1500, 60_000, 1000
SENTENCE = re.compile(r"[.!?\n]+")
WORD = re.compile(r"[^\W\d_]+")
CUT = 0.3


def bags(text: str | None, known: dict[str, int]) -> list[list[int]]:
    """Known words of each sentence that has any."""
    if not text:
        return []
    out = []
    for s in SENTENCE.split(text.lower()):
        if got := known.keys() & WORD.findall(s):
            out.append([known[w] for w in got])
    return out


class Model:
    """Weights of words, and of a sentence as such."""

    def __init__(self, rows: list[tuple[str, int]], shares: dict[int, float]):
        self.base = shares.get(1, 0.0)
        self.known: dict[str, int] = {}
        self.w, self.bias = np.zeros(0), -30.0
        y = np.array([t for _, t in rows])
        if len(set(y.tolist())) < 2:
            return
        seen = [Counter(), Counter()]
        for text, t in rows:
            seen[t].update(set(WORD.findall(text.lower())))
        n = [(y == 0).sum(), (y == 1).sum()]
        strength = {w: abs(np.log((seen[1][w] + 0.5) / (n[1] + 1)) - np.log((seen[0][w] + 0.5) / (n[0] + 1))) * np.sqrt(seen[0][w] + seen[1][w]) for w in seen[0] | seen[1] if seen[0][w] + seen[1][w] >= 4}
        self.known = {w: i for i, w in enumerate(sorted(sorted(strength), key=strength.get, reverse=True)[:WORDS])}
        each = [bags(text, self.known) for text, _ in rows]
        doc = np.array([d for d, b in enumerate(each) for _ in b], np.int64)
        word = np.array([w for b in each for s in b for w in s], np.int64)
        sent = np.repeat(np.arange(len(doc)), [len(s) for b in each for s in b])
        cost = np.where(y == 1, shares[1] / n[1], shares[0] / n[0]) * len(y)
        self.learn(doc, sent, word, y, cost / cost.mean())

    def learn(self, doc, sent, word, y, cost, steps: int = 250, rate: float = 0.15, decay: float = 2e-4) -> None:
        k, docs, n = len(self.known), len(y), len(doc)
        w, m, v = np.zeros(k + 1), np.zeros(k + 1), np.zeros(k + 1)
        w[k] = -5.0
        for step in range(1, steps + 1):
            z = np.bincount(sent, w[word], minlength=n) + w[k]
            p = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
            none = np.bincount(doc, np.log1p(-np.minimum(p, 1 - 1e-9)), minlength=docs)
            bag = np.clip(-np.expm1(none), 1e-6, 1 - 1e-6)
            # d loss / d z of a sentence: of the noisy-or, (1 - bag) * p by the bag's own derivative
            push = np.where(y == 1, -(1 - bag) / bag, 1.0) * cost
            g_z = push[doc] * p
            g = np.append(np.bincount(word, g_z[sent], minlength=k), g_z.sum()) / docs
            g[:k] += decay * w[:k]
            m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
            w -= rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
        self.w, self.bias = w[:k], float(w[k])

    def sentence(self, words: list[int]) -> float:
        return float(1 / (1 + np.exp(-min(max(self.w[words].sum() + self.bias, -30), 30))))

    def judge(self, text: str | None, spans: bool) -> tuple[float, list[dict]]:
        """The text's score, and start, end (in characters) and score of each sentence at or above CUT."""
        if not self.known:
            return self.base, []
        none, out, at = 1.0, [], 0
        text = text or ""
        low = text.lower()
        same = len(low) == len(text)  # a few letters have a lower-case form of two characters
        for s in SENTENCE.split(low if same else text):
            start = at
            at += len(s)
            if got := self.known.keys() & WORD.findall(s if same else s.lower()):
                p = self.sentence(sorted(self.known[w] for w in got))
                none *= 1 - p
                if spans and p >= CUT:
                    out.append({"start": start, "end": at, "score": p})
            at = end.end() if (end := SENTENCE.match(text, at)) else at
        return min(1.0, max(0.0, 1 - none)), out


def fit(docs: DataFrame, labels: DataFrame, *, key: str = "doc_id", text: str = "text", label: str = "toxic") -> Model:
    """Learn from labelled documents that aren't held out, chosen by a hash of the key."""
    known = labels.filter(F.col(label).isin(0, 1) & F.col(key).isNotNull() & ~held_out(F.col(key))).groupBy(key).agg(F.max(label).cast("int").alias("__y"))
    counts = {r[0]: r[1] for r in known.groupBy("__y").count().collect()}
    total = sum(counts.values())
    draw = F.pmod(F.xxhash64(F.col(key), F.lit(4)), F.lit(1 << 30))
    chosen = F.lit(False)
    for y, n in counts.items():
        chosen = chosen | ((F.col("__y") == y) & (draw < int((1 << 30) * min(1.0, SAMPLE / n))))
    picked = known.filter(chosen)
    rows = docs.select(key, text).filter(F.col(text).isNotNull() & (F.octet_length(text) <= LONGEST)).join(F.broadcast(picked), key).collect() if total else []
    rows = sorted((str(r[key]), r[text], r["__y"]) for r in rows)
    return Model([(t, y) for _, t, y in rows], {y: n / total for y, n in counts.items()})


def scorer(model: Model, spans: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [model.judge(t.as_py(), spans) for t in batch.column(batch.num_columns - 1)]
            cols = [*batch.columns[:-1], pa.array([p for p, _ in got], pa.float64())]
            names = [*batch.schema.names[:-1], "score"]
            if spans:
                cols.append(pa.array([found for _, found in got], pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("score", pa.float64())]))))
                names.append("offending")
            yield pa.RecordBatch.from_arrays(cols, names)

    return run


def score(docs: DataFrame, model: Model, *, key: str = "doc_id", text: str = "text", spans: bool = True) -> DataFrame:
    """Score of every whole text and, with spans, its offending sentences."""
    workers(docs.sparkSession)
    rows = docs.select(F.col(key).alias("__key"), F.col(text).alias("__text"))
    out = f"__key {rows.schema[0].dataType.simpleString()}, score double" + ", offending array<struct<start: bigint, end: bigint, score: double>>" * spans
    return rows.mapInArrow(scorer(model, spans), out).withColumnRenamed("__key", key)


def op4_noisy_or_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    got = score(docs, fit(docs, labels))
    return got.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= CUT).cast("int").alias("predicted"), "offending")


QUERIES = {"op4_noisy_or_toxicity": op4_noisy_or_toxicity}
ORACLES: dict[str, str] = {}
