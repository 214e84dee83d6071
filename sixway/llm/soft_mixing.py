"""Mixing sources to target weights with soft domain membership.

A classifier fitted on a labelled table gives every document a posterior over domains.
Nonnegative document rates are then fitted so that the expected tokens of each domain,
the sum of rate * tokens * posterior, come to the targets: least squares by projected
gradient. A document's rate follows from the steps alone, so no state is kept for each
document between rounds.

With the residual of each domain weighed by its present tokens and steps measured by a
document's tokens, the curvature is at most one, so a step of one always descends. Where
posteriors overlap such steps are slow, so every round tries longer ones and steps scaled
by the moments of the posteriors beside it, all in one pass over the documents, and takes
the best. Rounds go on until every domain is within ``Mix.tolerance`` of its present tokens
of the target, or until a plain step would move less than that share of all tokens: then the
targets are out of reach or at the edge of what the posteriors allow, a warning says that they
are not met, and the totals reached are given with the result.

Defined results: a null or empty text has no tokens, equal posteriors and rate 1; without
labelled rows all posteriors are equal; a domain without tokens can't be reached and its
target is left out; equal texts get equal rates; repeated rows count as often as they
come; other columns are carried along by ``mixed``.
"""

from __future__ import annotations

import logging
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import drop, stage
from .textbytes import sliced_words

DOMAINS = ("high", "low", "toxic")


@dataclass(frozen=True)
class Mix:
    """``sample`` bounds the labelled documents that the classifier is fitted on."""

    sample: int = 4000
    bits: int = 16
    epochs: int = 6
    rate: float = 0.5
    l2: float = 1e-6
    tolerance: float = 1e-4
    seed: int = 7


@dataclass
class Fit:
    """Steps of all rounds, expected tokens of each domain before and after them, and the targets.

    ``reached`` is false where the targets are not met within the tolerance.
    """

    steps: list[list[float]]
    present: dict[str, float]
    totals: dict[str, float]
    targets: dict[str, float]
    reached: bool

    def __str__(self) -> str:
        return ", ".join(f"{d}: {self.totals[d]:.6g} of {self.targets[d]:.6g} tokens" for d in DOMAINS)


def domain_of() -> Column:
    """Domain of a labelled row (quality, toxic)."""
    return F.when(F.col("toxic") == 1, 2).when(F.col("quality") == 1, 0).otherwise(1)


_LOG = logging.getLogger(__name__)


def _features(words, d: int, bits: int) -> np.ndarray:
    return (words.hash[words.first[d] : words.first[d + 1]] >> np.uint64(64 - bits)).astype(np.int32)


def train(docs: DataFrame, labels: DataFrame, how: Mix = Mix()) -> np.ndarray:
    """Weights (word buckets + 1 bias, domains) of a multinomial logistic regression on words."""
    known = labels.filter("doc_id is not null and quality is not null and toxic is not null")
    n = known.count()
    size = 1 << how.bits
    if not n:
        return np.zeros((size + 1, len(DOMAINS)))
    cut = min(1.0, how.sample / n)
    some = known.filter(F.pmod(F.xxhash64("doc_id", F.lit(how.seed)), F.lit(1 << 30)) < int(cut * (1 << 30))).select("doc_id", domain_of().alias("domain")).dropDuplicates(["doc_id"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for first, words in sliced_words(batch.column(1), fold_case=True):
                packed = [_features(words, d, how.bits).tobytes() for d in range(len(words.count))]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(first, len(packed)), batch.column(2).slice(first, len(packed)), pa.array(packed, pa.binary())], names=["doc_id", "domain", "at"])

    # at most about ``sample`` ids are broadcast, whatever the table's size
    picked = docs.select("doc_id", "text").join(F.broadcast(some), "doc_id").select("doc_id", "text", "domain").mapInArrow(run, "doc_id long, domain int, at binary")
    rows = sorted((r["doc_id"], r["domain"], bytes(r["at"])) for r in picked.collect())
    w = np.zeros((size + 1, len(DOMAINS)))
    g2 = np.full(w.shape, 1e-8)
    rng = np.random.Generator(np.random.PCG64(how.seed))
    data = [(np.unique(np.frombuffer(a, np.int32)), y) for _, y, a in rows]
    for _ in range(how.epochs):
        for k in rng.permutation(len(data)):
            at, y = data[k]
            s = w[at].sum(axis=0) + w[size]
            p = np.exp(s - s.max())
            p /= p.sum()
            p[y] -= 1.0
            for i in (at, size):
                g = p + how.l2 * w[i]
                g2[i] += g * g
                w[i] -= how.rate * g / np.sqrt(g2[i] + 1.0)
    return w


def _posteriors(words, w: np.ndarray, bits: int) -> np.ndarray:
    """One row of posteriors for each document of ``words``; equal ones without a word."""
    size = 1 << bits
    out = np.full((len(words.count), w.shape[1]), 1.0 / w.shape[1])
    for d in range(len(out)):
        if words.count[d]:
            s = w[np.unique(_features(words, d, bits))].sum(axis=0, dtype=np.float64) + w[size]
            p = np.exp(s - s.max())
            out[d] = p / p.sum()
    return out


def posteriors(docs: DataFrame, weights: np.ndarray, how: Mix = Mix()) -> DataFrame:
    """doc_id, n_tokens and p (array<double>, one for each domain) for every row of ``docs``."""
    shared = docs.sparkSession.sparkContext.broadcast(weights.astype(np.float32))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = shared.value
        for batch in batches:
            for first, words in sliced_words(batch.column(1), fold_case=True):
                out = _posteriors(words, w, how.bits)
                n = len(out)
                values = pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * w.shape[1]), pa.array(out.ravel()))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(first, n), pa.array(words.count), values], names=["doc_id", "n_tokens", "p"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, n_tokens long, p array<double>")


def rate_of(p: Column, steps: list[list[float]]) -> Column:
    """A document's rate after the given steps, from rate 1."""
    if not steps:
        return F.lit(1.0)
    flat = F.split(F.lit(";".join(",".join(repr(x) for x in s) for s in steps)), ";")
    each = F.transform(flat, lambda s: F.split(s, ",").cast("array<double>"))
    return F.aggregate(each, F.lit(1.0), lambda r, g: F.greatest(F.lit(0.0), r - F.aggregate(F.zip_with(p, g, lambda a, b: a * b), F.lit(0.0), lambda s, x: s + x)))


def rates(p: np.ndarray, steps: list[list[float]] | np.ndarray) -> np.ndarray:
    """Rates of documents (rows of posteriors) after the given steps, from rate 1."""
    r = np.ones(len(p))
    for g in steps:
        r = np.maximum(0.0, r - p @ np.asarray(g))
    return r


def _tried(table: DataFrame, steps: list[list[float]], further: list[list[float]]) -> list[tuple[np.ndarray, np.ndarray, float]]:
    """Tokens of each domain, moments of the posteriors and tokens moved after each of the further steps."""
    k = len(DOMAINS)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((len(further), k + k * k + 1))
        for batch in batches:
            n = batch.column(0).to_numpy(zero_copy_only=False).astype(float)
            p = batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(-1, k)
            old = rates(p, steps)
            for c, g in enumerate(further):
                r = np.maximum(0.0, old - p @ np.asarray(g))
                left = p * (n * (r > 0))[:, None]
                total[c] += np.concatenate(((n * r) @ p, (left.T @ p).ravel(), [n @ np.abs(r - old)]))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(further), dtype=np.int32)), *(pa.array(x) for x in total.T)], names=["c", *(f"x{i}" for i in range(total.shape[1]))])

    width = k + k * k + 1
    sums = table.select("n_tokens", "p").mapInArrow(run, "c int, " + ", ".join(f"x{i} double" for i in range(width))).groupBy("c").agg(*(F.sum(f"x{i}").alias(f"x{i}") for i in range(width)))
    got = {r["c"]: np.array(r[1:], float) for r in sums.collect()}
    return [(x[:k], x[k:-1].reshape(k, k), float(x[-1])) for x in (got.get(c, np.zeros(width)) for c in range(len(further)))]


def fit_rates(table: DataFrame, weights: dict[str, float], how: Mix = Mix(), relative: bool = False) -> Fit:
    """Steps from rate 1 to the least-squares rates, run until they meet ``how.tolerance``.

    ``table`` has n_tokens and p; ``weights`` are the wanted shares of all tokens, or with
    ``relative`` factors on the present shares (1 where none is given).
    """
    [(now, moments, _)] = _tried(table, [], [[0.0] * len(DOMAINS)])
    present = now
    share = np.array([weights.get(d, float(relative)) for d in DOMAINS]) * (present if relative else present > 0)
    target = share / (share.sum() or 1.0) * present.sum()
    weight = np.where(present > 0, 1 / np.maximum(present, 1e-9), 0.0)
    steps: list[list[float]] = []
    while True:
        error = (now - target) * weight
        reached = bool(np.abs(error).max() < how.tolerance)
        if reached:
            break
        root = np.sqrt(weight)
        scaled = np.linalg.lstsq(root[:, None] * moments, root * (now - target), rcond=1e-12)[0]
        further = [*((error * x).tolist() for x in (1, 4, 16, 64)), *((scaled * x).tolist() for x in (1, 0.5, 0.25, 0.125, 2, 4))]
        tried = _tried(table, steps, further)
        if tried[0][2] < how.tolerance * present.sum():
            break
        loss = [float((weight * (m - target) ** 2).sum()) for m, _, _ in tried]
        best = int(np.argmin(loss))
        if loss[best] >= float((weight * (now - target) ** 2).sum()):
            break  # as near as floating-point numbers get
        steps.append(further[best])
        now, moments, _ = tried[best]
    named = [dict(zip(DOMAINS, x.tolist())) for x in (present, now, target)]
    fit = Fit(steps, *named, reached)
    (_LOG.info if reached else _LOG.warning)("mixing targets %s after %d rounds (%s)", "met" if reached else "not met", len(steps), fit)
    return fit


def document_rates(docs: DataFrame, labels: DataFrame, weights: dict[str, float], how: Mix = Mix(), relative: bool = False) -> DataFrame:
    """doc_id, n_tokens, one posterior for each domain, rate and copies for every row of ``docs``.

    ``copies`` rounds the rate up or down by a hash of the id, so totals hold in expectation.
    The totals reached and the targets are the result's attribute ``fit``.
    """
    spark = docs.sparkSession
    table = stage(spark, posteriors(docs, train(docs, labels, how), how), "posteriors")
    fit = fit_rates(table, weights, how, relative)
    out = table.select("doc_id", "n_tokens", *(F.col("p")[i].alias(f"p_{d}") for i, d in enumerate(DOMAINS)), rate_of(F.col("p"), fit.steps).alias("rate")).withColumn("copies", copies(F.col("rate"), F.col("doc_id")))
    out.fit = fit
    return out


def copies(rate: Column, doc_id: Column) -> Column:
    """Rate rounded to a whole number of copies by the document's own draw."""
    return F.floor(rate + F.pmod(F.xxhash64(doc_id, F.lit("copies")), F.lit(1 << 30)) / float(1 << 30)).cast("long")


def _judged(docs: DataFrame, labels: DataFrame, weights: dict[str, float], how: Mix, relative: bool, verdict, kind: str) -> Column:
    """A column over ``docs``: ``verdict`` of each row's posteriors and fitted rate, from its own text."""
    spark = docs.sparkSession
    w = train(docs, labels, how)
    table = stage(spark, posteriors(docs, w, how), "posteriors")
    fit = fit_rates(table, weights, how, relative)
    drop(spark, table)
    shared = spark.sparkContext.broadcast((w.astype(np.float32), fit.steps))

    @F.arrow_udf(kind)
    def judged(texts: pa.Array) -> pa.Array:
        w, steps = shared.value
        out = [verdict(np.zeros((0, len(DOMAINS))), np.zeros(0))]
        for _, words in sliced_words(texts, fold_case=True):
            p = _posteriors(words, w, how.bits)
            out.append(verdict(p, rates(p, steps)))
        return pa.array(np.concatenate(out))

    return judged("text")


def mixed(docs: DataFrame, labels: DataFrame, weights: dict[str, float], most: int | None = None, how: Mix = Mix(), relative: bool = False) -> DataFrame:
    """Rows of ``docs`` with all their columns, each as often as its copies say, at most ``most`` times.

    The rate comes from the row's own text, so rows without an id take part, and no column
    is added whose name could clash.
    """
    rate = _judged(docs, labels, weights, how, relative, lambda p, r: r, "double")
    found = docs.select(F.struct(*(docs[c] for c in docs.columns)).alias("row"), rate.alias("rate"))
    n = copies(F.col("rate"), F.col("row.doc_id"))
    n = n if most is None else F.least(n, F.lit(most).cast("long"))
    return found.select("row", n.alias("n")).filter("n > 0").select("row", F.explode(F.sequence(F.lit(1), F.col("n").cast("int")))).select(*(F.col("row")[c].alias(c) for c in docs.columns))


def mixed_out(docs: DataFrame, labels: DataFrame, weights: dict[str, float], how: Mix = Mix()) -> DataFrame:
    """Rows of ``docs`` with all their columns, without documents of the domains whose factor is 0.

    A row goes only if such a domain leads all others in its posteriors and its fitted rate
    is below one half. Nothing is drawn, so no other row is lost whatever its rate. The
    verdict comes from the row's own text: rows without an id, or with the same id and
    different texts, are judged like all others.
    """
    out = np.array([weights.get(d, 1.0) == 0 for d in DOMAINS])

    def stays(p: np.ndarray, rate: np.ndarray) -> np.ndarray:
        leads = p[:, out].max(axis=1, initial=-1.0) > p[:, ~out].max(axis=1, initial=-1.0)
        return ~(leads & (rate < 0.5))

    return docs.filter(_judged(docs, labels, weights, how, True, stays, "boolean"))
