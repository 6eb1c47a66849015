"""Quality by positive-unlabelled learning: the non-negative unbiased risk of a logistic model.

Trusted positives are the labelled documents of high quality, the unlabelled ones a sample of all
documents; labels of low quality serve only to estimate the class prior, as the share of high
quality among the labelled rows. A text becomes a few measures of its form (shares of letters,
capitals, digits, signs, repeated words and lines, lengths, entropy); each is cut into bins at its
quantiles over the sample, and the logistic model is additive over bins. Training minimises
prior * risk(positives as 1) + max(0, risk(unlabelled as 0) - prior * risk(positives as 0)) with a
ridge penalty; where the bracket is negative, a step undoes it instead.

Learning sees rows whose crc32(doc_id) mod 4 is not 2, about `sample` positives and `sample`
unlabelled rows at most, by a hash of the id; the driver holds their measures, not their texts.

Defined results: a null or empty text gets the score that the measures of an empty text give.
Without positives or without documents to learn from, every score is the prior (0 if unknown).
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from orgspan.llm.common import body_of, bounded_rows, read
from orgspan.llm.toxicity import held_out, training_rows

MEASURES = 18
_SMALL, _CAPITAL, _DIGIT, _BLANK, _HIGH = (np.array([test(c) for c in range(256)]) for test in (lambda c: 97 <= c <= 122, lambda c: 65 <= c <= 90, lambda c: 48 <= c <= 57, lambda c: c in b" \t\n\x0b\x0c\r", lambda c: c >= 128))
_SIGN = ~(_SMALL | _CAPITAL | _DIGIT | _BLANK | _HIGH)


def measures(body: bytes) -> list[float]:
    seen = np.bincount(np.frombuffer(body, np.uint8), minlength=256)
    n = max(1, len(body))
    words, lines = body.split(), [x for x in body.split(b"\n") if x.strip()]
    w, k = max(1, len(words)), max(1, len(lines))
    letters = max(1, int(seen[_SMALL].sum() + seen[_CAPITAL].sum() + seen[_HIGH].sum()))
    share = seen[seen > 0] / n
    ends = sum(x.rstrip()[-1:] in b".!?" for x in lines)
    return [
        np.log1p(len(body)),
        np.log1p(len(words)),
        seen[_CAPITAL].sum() / letters,
        seen[_DIGIT].sum() / n,
        seen[_SIGN].sum() / n,
        (seen[_SIGN].sum() - seen[44] - seen[46]) / n,
        seen[_HIGH].sum() / n,
        seen[33] / w,
        seen[124] / w,
        len(body) / w,
        len(set(words)) / w,
        sum(map(bytes.__eq__, words, words[1:])) / w,
        len(set(lines)) / k,
        np.log1p(len(body) / k),
        sum(len(x) for x in set(lines)) / max(1, sum(map(len, lines))),
        ends / k,
        float(-(share * np.log2(share)).sum()),
        seen[46] / w,
    ]


def measured(rows: DataFrame) -> DataFrame:
    """(m, y) of (body, y)."""
    schema = pa.schema([("m", pa.list_(pa.float64())), ("y", pa.int32())])

    def emit(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.record_batch([pa.array([measures(b) for b in batch.column("body").to_pylist()], pa.list_(pa.float64())), batch.column("y")], schema=schema)

    return rows.mapInArrow(emit, "m array<double>, y int")


@dataclass
class Scorer:
    prior: float
    edges: list[np.ndarray] | None = None
    weights: np.ndarray | None = None
    base: float = 0.0

    def binned(self, rows: np.ndarray) -> np.ndarray:
        """For each row and measure the place of its weight."""
        starts = np.cumsum([0] + [len(e) + 1 for e in self.edges[:-1]])
        return np.stack([np.searchsorted(e, rows[:, k], side="right") + starts[k] for k, e in enumerate(self.edges)], 1)

    def score(self, rows: np.ndarray) -> np.ndarray:
        if self.weights is None:
            return np.full(len(rows), self.prior)
        return 1 / (1 + np.exp(-np.clip(self.weights[self.binned(rows)].sum(1) + self.base, -500, 500)))


def fit(positives: np.ndarray, unlabelled: np.ndarray, prior: float, bins: int = 24, ridge: float = 2e-4, steps: int = 1500, rate: float = 0.03) -> Scorer:
    """Adam on the non-negative risk; one-hot bins of the measures."""
    cuts = np.linspace(0, 1, bins + 1)[1:-1]
    edges = [np.unique(np.quantile(unlabelled[:, k], cuts, method="higher")) for k in range(unlabelled.shape[1])]
    model = Scorer(prior, edges, np.zeros(sum(len(e) + 1 for e in edges)), float(np.log(prior / (1 - prior))))
    p, u = model.binned(positives), model.binned(unlabelled)
    size = len(model.weights)
    theta = np.r_[model.weights, model.base]
    first, second = np.zeros_like(theta), np.zeros_like(theta)

    def gradient(places: np.ndarray, slope: np.ndarray) -> np.ndarray:
        w = np.bincount(places.ravel(), np.repeat(slope, places.shape[1]), size)
        return np.r_[w, slope.sum()]

    for step in range(1, steps + 1):
        zp, zu = theta[p].sum(1) + theta[-1], theta[u].sum(1) + theta[-1]
        sp, su = 1 / (1 + np.exp(-zp)), 1 / (1 + np.exp(-zu))
        negative = np.logaddexp(0, zu).mean() - prior * np.logaddexp(0, zp).mean()
        g_negative = gradient(u, su / len(u)) - prior * gradient(p, sp / len(p))
        g = -g_negative if negative < 0 else prior * gradient(p, (sp - 1) / len(p)) + g_negative
        g[:-1] += 2 * ridge * theta[:-1]
        first, second = 0.9 * first + 0.1 * g, 0.999 * second + 0.001 * g * g
        theta = theta - rate * (first / (1 - 0.9**step)) / (np.sqrt(second / (1 - 0.999**step)) + 1e-8)
    model.weights, model.base = theta[:-1], float(theta[-1])
    return model


def learn(docs: DataFrame, labels: DataFrame, sample: int = 20_000, id_col: str = "doc_id", text_col: str = "text", label: str = "quality") -> Scorer:
    seen = docs.where(~held_out(4, 2, id_col))
    y = labels.where(~held_out(4, 2, id_col) & F.col(label).isNotNull())
    share = y.agg(F.avg((F.col(label) > 0).cast("double")).alias("prior")).first().prior
    prior = 0.0 if share is None else min(max(share, 0.01), 0.99)
    trusted = measured(training_rows(docs, y.where(F.col(label) > 0), label, sample, id_col, text_col))
    # by a hash of id and text, each pair once, so that neither null ids nor repeats can outgrow the sample
    free = seen.select(F.xxhash64(id_col, text_col, F.lit(10)).alias("h"), body_of(text_col).alias("body"))
    free = free.where(F.pmod("h", F.lit(1_000_000)) < 1_000_000 * min(1.0, sample / max(1, seen.count())))
    free = measured(free.groupBy("h").agg(F.first("body").alias("body")).select("body", F.lit(0).alias("y")))
    positives, unlabelled = (bounded_rows(rows.select("m"), 4 * sample + 1000, "training rows") for rows in (trusted, free))
    if not positives or not unlabelled:
        return Scorer(prior)
    return fit(*(np.array([r.m for r in rows]) for rows in (positives, unlabelled)), prior)


def with_quality(docs: DataFrame, model: Scorer, text_col: str = "text", out: str = "_quality") -> DataFrame:
    def rate(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for bodies in batches:
            rows = np.array([measures(b) for b in bodies.to_pylist()]).reshape(-1, MEASURES)
            yield pa.array(model.score(rows), pa.float64())

    return docs.withColumn(out, F.arrow_udf(rate, "double").asNondeterministic()(body_of(text_col)))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    found = with_quality(docs, learn(docs, read(spark, sf_dir, "labels")))
    return found.select("doc_id", held_out(4, 2).alias("held_out"), F.col("_quality").alias("score"), (F.col("_quality") >= 0.7).cast("int").alias("predicted"))


NAME = "op10_quality"
SQL = None
