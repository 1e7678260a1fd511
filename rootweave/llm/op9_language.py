"""Language identification: the family first, then the languages within it.

Linear support vector machines, one for each pair, over hashed byte n-grams of
the whole text. The first tier separates families, the second the languages of
the family it chose. Fitted on a bounded sample of labelled rows (`PER_LANGUAGE`).

A null text, or one without letters, is `und` with score 0. Rows with a null id
are never held out. With no labelled rows every text is `und`. Repeated rows get
equal answers; ties go to the first class in alphabetical order.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from ..sources.tables import table, workers
from .textblocks import pieces

#: Expected labelled rows of each language to learn from, and the longest text among them in bytes.
PER_LANGUAGE, LONGEST = 400, 100_000
#: Features: counts of byte 1- to 3-grams, hashed to so many places.
PLACES = 1 << 13
FAMILIES = {
    **dict.fromkeys("en de nl af da sv no nb nn is lb fy yi".split(), "germanic"),
    **dict.fromkeys("fr es it pt ca gl ro oc la".split(), "romance"),
    **dict.fromkeys("ru uk be pl cs sk sl hr sr bs bg mk".split(), "slavic"),
    **dict.fromkeys("hi ur bn mr gu pa ne fa ps ku".split(), "indo-iranian"),
    **dict.fromkeys("fi et hu".split(), "uralic"),
    **dict.fromkeys("tr az kk uz ky tk".split(), "turkic"),
}
LETTER = regex.compile(r"\p{L}")
_FOLD = np.arange(256, dtype=np.uint32)
_FOLD[[*range(0x61), *range(0x7B, 0x80)]] = 0x20


def held_out(key: Column) -> Column:
    return F.coalesce(F.crc32(key.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def profile(text: str) -> np.ndarray:
    """Unit vector of the text's hashed byte n-grams; digits and punctuation count as spaces."""
    b = _FOLD[np.frombuffer(f" {text.lower()} ".encode(), np.uint8)]
    two = b[:-1] * np.uint32(0x9E3779B1) + b[1:] * np.uint32(0x85EBCA77)
    three = (two[:-1] ^ (b[2:] * np.uint32(0xC2B2AE3D))) * np.uint32(0x27D4EB2F)
    at = np.concatenate([b, (two * np.uint32(0x165667B1)) >> np.uint32(19), three >> np.uint32(19)])
    x = np.sqrt(np.bincount(at, minlength=PLACES).astype(np.float32))
    return x / max(float(np.linalg.norm(x)), 1e-9)


def svm(x: np.ndarray, y: np.ndarray, c: float = 4.0, rounds: int = 12) -> np.ndarray:
    """Linear SVM by dual coordinate descent; y is +1 or -1. The last weight is the bias."""
    x = np.concatenate([x, np.ones((len(x), 1), np.float32)], axis=1)
    w, a, q = np.zeros(x.shape[1], np.float32), np.zeros(len(x), np.float32), (x * x).sum(axis=1)
    each = c * len(y) / (2 * np.where(y > 0, (y > 0).sum(), (y < 0).sum()))
    order = np.random.default_rng(7)
    for _ in range(rounds):
        for i in order.permutation(len(x)):
            new = min(max(a[i] - (y[i] * float(x[i] @ w) - 1) / q[i], 0.0), each[i])
            if new != a[i]:
                w += (new - a[i]) * y[i] * x[i]
                a[i] = new
    return w


class Tier:
    """One-versus-one machines between some classes."""

    def __init__(self, x: np.ndarray, names: list[str]):
        self.names = sorted(set(names))
        own = np.array([self.names.index(n) for n in names])
        self.pairs = [(i, j) for i in range(len(self.names)) for j in range(i + 1, len(self.names))]
        self.w = np.zeros((len(self.pairs), PLACES + 1), np.float32)
        for k, (i, j) in enumerate(self.pairs):
            rows = (own == i) | (own == j)
            self.w[k] = svm(x[rows], np.where(own[rows] == i, 1.0, -1.0))

    def choose(self, x: np.ndarray) -> tuple[str, float]:
        """The class that wins most pairs, by summed margins among equals; and a score of its closest pair."""
        if not self.pairs:
            return self.names[0], 1.0
        margin = self.w[:, :-1] @ x + self.w[:, -1]
        wins, sums = np.zeros(len(self.names)), np.zeros(len(self.names))
        for (i, j), m in zip(self.pairs, margin, strict=True):
            wins[i if m >= 0 else j] += 1
            sums[i] += m
            sums[j] -= m
        best = max(range(len(self.names)), key=lambda k: (wins[k], sums[k], -k))
        least = min(m if i == best else -m for (i, j), m in zip(self.pairs, margin, strict=True) if best in (i, j))
        return self.names[best], float(1 / (1 + np.exp(-2.0 * least)))


class Model:
    def __init__(self, rows: list[tuple[str, str]], families: dict[str, str]):
        x = np.stack([profile(t) for t, _ in rows])
        kin = [families.get(lang, lang) for _, lang in rows]
        self.family = Tier(x, kin)
        self.within = {}
        for f in self.family.names:
            at = [i for i, k in enumerate(kin) if k == f]
            self.within[f] = Tier(x[at], [rows[i][1] for i in at])

    def predict(self, text: str | None) -> tuple[str, float]:
        if not text or not LETTER.search(text):
            return "und", 0.0
        x = profile(text)
        family, sure = self.family.choose(x)
        lang, then = self.within[family].choose(x)
        return lang, min(sure, then)


def sample(docs: DataFrame, key: str, text: str, lang: str) -> list[tuple[str, str]]:
    """Labelled texts that aren't held out, about PER_LANGUAGE of each language, chosen by a hash of the key."""
    known = docs.filter(F.col(lang).isNotNull() & F.col(text).isNotNull() & ~held_out(F.col(key)))
    counts = {r[0]: r[1] for r in known.groupBy(lang).count().collect()}
    if not counts:
        return []
    draw = F.pmod(F.xxhash64(F.col(key), F.lit(9)), F.lit(1 << 30))
    chosen = F.lit(False)
    for name, n in sorted(counts.items()):
        chosen = chosen | ((F.col(lang) == name) & (draw < int((1 << 30) * min(1.0, PER_LANGUAGE / n))))
    rows = known.filter(chosen & (F.octet_length(text) <= LONGEST)).select(key, text, lang).collect()
    rows = sorted(((str(r[0]), r[1], r[2]) for r in rows if LETTER.search(r[1])), key=lambda r: (r[0], r[2], r[1]))
    return [(t, name) for _, t, name in rows]


def fit(docs: DataFrame, *, key: str = "doc_id", text: str = "text", lang: str = "lang", families: dict[str, str] | None = None) -> Model | None:
    rows = sample(docs, key, text, lang)
    return Model(rows, families or FAMILIES) if rows else None


def scorer(model: Model | None, text: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches, text, 16 << 20):
            at = batch.schema.get_field_index(text)
            got = [model.predict(t.as_py()) if model else ("und", 0.0) for t in batch.column(at)]
            cols = [c for i, c in enumerate(batch.columns) if i != at]
            names = [n for i, n in enumerate(batch.schema.names) if i != at]
            yield pa.RecordBatch.from_arrays([*cols, pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64())], [*names, "lang_pred", "score"])

    return run


def predict(docs: DataFrame, model: Model | None, *, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The language of every whole text, beside the columns to keep (the text itself may be among them)."""
    workers(docs.sparkSession)
    rows = docs.select(*[F.col(c).alias(f"__{i}") for i, c in enumerate(keep)], F.col(text).alias("__text"))
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields[:-1])
    out = rows.mapInArrow(scorer(model, "__text"), f"{fields}, lang_pred string, score double")
    return out.select(*[F.col(f"__{i}").alias(c) for i, c in enumerate(keep)], "lang_pred", "score")


def op9_language_families(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    got = predict(docs, fit(docs))
    return got.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")


QUERIES = {"op9_language_families": op9_language_families}
ORACLES: dict[str, str] = {}
