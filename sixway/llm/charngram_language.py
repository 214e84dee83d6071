"""Language identification: sparse multinomial logistic regression on TF-IDF character n-grams.

* Document frequencies of hashed character n-grams are counted over every training document.
* A bounded sample of training documents (``Language.sample``, chosen by hash) is fitted with
  the follow-the-regularised-leader rule for proximal updates, with L1 and L2 penalties, so
  weights that don't earn their keep are exactly zero.
* A second, disjoint sample of at most ``Language.sample`` documents sets the temperature that
  makes the probabilities honest.
* Prediction reads nothing but the text, the whole of it.

:func:`reject_unknown` tells texts of no learned language by their probability, which has to
lie ``Language.least`` of the way from chance to certainty. It is taken at a temperature of at
least 1: a calibration sample without errors asks for the lowest temperature there is, at which
noise would be certain too. Where only one language is learned, nothing can be told apart and
only texts without a letter go; very short noise can pass for a short text.

Defined results: a null text, or one without a letter, is ``und`` with score 0; with no training
rows at all every text is ``und``; ties go to the smaller language name; repeated rows get equal
results; columns of other names are ignored.
"""

from __future__ import annotations

import unicodedata
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMA = "doc_id long, lang_pred string, score double"


@dataclass(frozen=True)
class Language:
    """``sample`` bounds the rows that are brought together for fitting.

    ``least`` is the threshold for a language that can be told: 0 is chance, 1 certainty.
    """

    orders: tuple[int, ...] = (1, 2, 3)
    bits: int = 15
    sample: int = 3000
    epochs: int = 2
    alpha: float = 0.5
    beta: float = 1.0
    l1: float = 0.02
    l2: float = 0.5
    seed: int = 5
    least: float = 0.15


@dataclass
class Model:
    labels: list[str]
    idf: np.ndarray
    weights: np.ndarray
    temperature: float
    how: Language = field(default_factory=Language)

    @property
    def least(self) -> float:
        """The probability from which on a language can be told."""
        chance = 1 / max(1, len(self.labels))
        return chance + self.how.least * (1 - chance)

    @property
    def sparsity(self) -> float:
        """Share of weights that are exactly zero."""
        return float((self.weights == 0).mean()) if self.weights.size else 1.0


def code_points(text: str) -> np.ndarray:
    """Lower-case code points with runs of white space and ASCII digits and marks made one blank."""
    x = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    keep = (x > 127) | ((x >= 97) & (x <= 122))
    x = np.where(keep, x, 32).astype(np.uint32)
    if len(x):
        double = np.zeros(len(x), bool)
        double[1:] = (x[1:] == 32) & (x[:-1] == 32)
        x = x[~double]
    return np.concatenate(([32], x, [32])).astype(np.uint32)


def has_letter(text: str) -> bool:
    """Whether any character of the text is a letter."""
    return any(c.isalpha() or unicodedata.category(c)[0] == "L" for c in text) if not text[:64].strip().isalpha() else True


def counts(text: str, how: Language) -> tuple[np.ndarray, np.ndarray]:
    """Non-zero hashed n-gram buckets of a whole text and their counts."""
    x = code_points(text)
    total = np.zeros(1 << how.bits, np.int64)
    rolled = np.zeros(len(x), np.uint32)
    mask = np.uint32((1 << how.bits) - 1)
    for n in range(1, max(how.orders) + 1):
        if len(x) < n:
            break
        rolled = (rolled[: len(x) - n + 1] * np.uint32(0x01000193)) ^ (x[n - 1 :] + np.uint32(n * 0x9E3779B1 & 0xFFFFFFFF))
        if n in how.orders:
            h = rolled * np.uint32(0x85EBCA6B)
            total += np.bincount((h >> np.uint32(32 - how.bits)) & mask, minlength=1 << how.bits)
    at = np.flatnonzero(total)
    return at, total[at]


def weigh(at: np.ndarray, n: np.ndarray, idf: np.ndarray) -> np.ndarray:
    """Unit-length TF-IDF values of one document."""
    v = (1 + np.log(n)) * idf[at]
    return v / (np.linalg.norm(v) or 1.0)


def document_frequencies(docs: DataFrame, how: Language) -> tuple[np.ndarray, int]:
    """Documents that hold each n-gram bucket, over all of ``docs``; the buckets are bounded by ``bits``."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        total, rows = np.zeros(1 << how.bits, np.int64), 0
        for pdf in batches:
            for text in pdf["text"]:
                rows += 1
                total[counts(text or "", how)[0]] += 1
        at = np.flatnonzero(total)
        yield pd.DataFrame({"bucket": np.append(at, -1), "n": np.append(total[at], rows)})

    found = docs.select("text").mapInPandas(run, "bucket long, n long").groupBy("bucket").agg(F.sum("n").alias("n")).toPandas()
    df = np.zeros(1 << how.bits)
    inside = found[found.bucket >= 0]
    df[inside.bucket.to_numpy()] = inside.n
    rows = found[found.bucket < 0].n
    return df, int(rows.iloc[0]) if len(rows) else 0


def follow_leader(rows: list[tuple[np.ndarray, np.ndarray, int]], size: int, classes: int, how: Language) -> np.ndarray:
    """Weights after ``epochs`` passes of proximal follow-the-regularised-leader updates."""
    z, g2 = np.zeros((size, classes)), np.zeros((size, classes))
    rng = np.random.Generator(np.random.PCG64(how.seed))

    def solve(at) -> np.ndarray:
        shrunk = np.sign(z[at]) * how.l1 - z[at]
        return np.where(np.abs(z[at]) <= how.l1, 0.0, shrunk / ((how.beta + np.sqrt(g2[at])) / how.alpha + how.l2))

    for _ in range(how.epochs):
        for k in rng.permutation(len(rows)):
            at, v, y = rows[k]
            w = solve(at)
            s = v @ w
            p = np.exp(s - s.max())
            p /= p.sum()
            p[y] -= 1.0
            g = v[:, None] * p[None, :]
            moved = np.sqrt(g2[at] + g * g) - np.sqrt(g2[at])
            z[at] += g - moved / how.alpha * w
            g2[at] += g * g
    return solve(slice(None))


def fit_temperature(scores: np.ndarray, y: np.ndarray) -> float:
    """Temperature of the smallest negative log-likelihood, by golden section on its logarithm."""
    if not len(y):
        return 1.0

    def loss(t: float) -> float:
        s = scores / np.exp(t)
        top = s.max(axis=1)
        return float((top + np.log(np.exp(s - top[:, None]).sum(axis=1)) - s[np.arange(len(y)), y]).mean())

    low, high, ratio = np.log(0.02), np.log(20.0), (np.sqrt(5) - 1) / 2
    for _ in range(40):
        a, b = high - ratio * (high - low), low + ratio * (high - low)
        if loss(a) <= loss(b):
            high = b
        else:
            low = a
    return float(np.exp((low + high) / 2))


def train(docs: DataFrame, how: Language = Language()) -> Model:
    """Fit on the rows of ``docs`` (doc_id, text, lang) whose text and language are not null."""
    spark: SparkSession = docs.sparkSession
    rows = docs.select(F.col("doc_id").cast("long"), "text", "lang").filter("text is not null and lang is not null")
    per = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    labels = sorted(per)
    df, total = document_frequencies(rows, how)
    idf = np.log((1 + total) / (1 + df)) + 1.0
    if not labels:
        return Model([], idf, np.zeros((1 << how.bits, 0)), 1.0, how)
    share = max(1, how.sample // len(labels))
    # the same number of rows of every language; a hash decides which, so any split of the input gives the same
    cut = spark.createDataFrame([(k, min(1.0, 2.0 * share / n)) for k, n in per.items()], "lang string, share double")
    u = (F.pmod(F.xxhash64("doc_id", F.lit(how.seed)), F.lit(1 << 30)) / float(1 << 30)).alias("u")
    picked = rows.join(F.broadcast(cut), "lang").select("doc_id", "text", "lang", "share", u).filter("u < share")

    def features(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            got = [counts(t, how) for t in pdf["text"]]
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "lang": pdf["lang"], "u": pdf["u"] / pdf["share"], "at": [a.astype(np.int32).tobytes() for a, _ in got], "n": [n.astype(np.int32).tobytes() for _, n in got]})

    sample = picked.mapInPandas(features, "doc_id long, lang string, u double, at binary, n binary").toPandas().sort_values(["u", "doc_id"], kind="stable")
    index = {k: i for i, k in enumerate(labels)}
    fit, held = [], []
    seen: dict[str, int] = {}
    for r in sample.itertuples():
        at, n = np.frombuffer(r.at, np.int32), np.frombuffer(r.n, np.int32)
        row = (at, weigh(at, n, idf), index[r.lang])
        k = seen[r.lang] = seen.get(r.lang, 0) + 1
        (held if k % 3 == 0 else fit).append(row)
    w = follow_leader(fit, 1 << how.bits, len(labels), how)
    scores = np.array([v @ w[at] for at, v, _ in held]).reshape(len(held), len(labels))
    return Model(labels, idf, w, fit_temperature(scores, np.array([y for _, _, y in held], int)), how)


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, lang_pred and score (calibrated probability) for every row of ``docs``."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # bounded by buckets x languages

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in batches:
            names, scores = [], []
            for item in batch.column(1):
                text = item.as_py()
                if not text or not m.labels or not has_letter(text):
                    names.append("und")
                    scores.append(0.0)
                    continue
                at, n = counts(text, m.how)
                s = weigh(at, n, m.idf) @ m.weights[at] / m.temperature
                p = np.exp(s - s.max())
                best = int(s.argmax())
                names.append(m.labels[best])
                scores.append(float(p[best] / p.sum()))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(names, pa.string()), pa.array(scores, pa.float64())], names=["doc_id", "lang_pred", "score"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, SCHEMA)


def reject_unknown(docs: DataFrame, model: Model, least: float | None = None) -> DataFrame:
    """Rows of ``docs`` with all their columns, without those whose language can't be told.

    A row goes if its prediction is ``und`` or its probability, at a temperature of at least 1,
    is below ``least`` (the model's own threshold where none is given).
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)
    least = model.least if least is None else least

    @F.pandas_udf("boolean")
    def known(texts: pd.Series) -> pd.Series:
        m = shared.value
        out = []
        for text in texts:
            if not text or not m.labels or not has_letter(text):
                out.append(False)
                continue
            at, n = counts(text, m.how)
            s = weigh(at, n, m.idf) @ m.weights[at] / max(1.0, m.temperature)
            out.append(float(1 / np.exp(s - s.max()).sum()) >= least)
        return pd.Series(out, dtype=bool)

    return docs.filter(known("text"))
