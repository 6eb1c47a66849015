"""Cross-validated CRF systems: each fold is trained and decoded by one task, so folds of one annotated sample run side by side.

The annotated sample is bounded (documents a human can mark), so a fold's rows fit one task. A corpus is
decoded by `extract`, a map over its sentences with the broadcast weights.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orgspan.crf import core
from orgspan.crf.features import BASE, FeatureSpec, build, hashed

PREDICTED = "doc_id long, sent_no int, fold int, labels array<int>"


def labels_of(gold: DataFrame) -> DataFrame:
    """gold (tokens, m_start, m_len) with labels: 1 for each token of the mention."""
    inside = F.transform("tokens", lambda t, i: ((i >= F.col("m_start")) & (i < F.col("m_start") + F.col("m_len"))).cast("int"))
    return gold.withColumn("labels", inside)


def spans(labels: Column) -> Column:
    """(start, len) structs of the runs of 1 in labels; adjacent mentions become one."""
    padded = lambda i: F.coalesce(F.get(labels, i), F.lit(0))
    places = F.when(F.size(labels) > 0, F.sequence(F.lit(0), F.size(labels) - 1)).otherwise(F.array().cast("array<int>"))
    starts = F.filter(places, lambda i: (padded(i) == 1) & ((i == 0) | (padded(i - 1) == 0)))
    ends = F.filter(places, lambda i: (padded(i) == 1) & (padded(i + 1) == 0))
    return F.zip_with(starts, ends, lambda s, e: F.struct(s.alias("start"), (e - s + 1).alias("len")))


def mentions(predicted: DataFrame) -> DataFrame:
    return predicted.select("doc_id", "sent_no", F.inline(spans(F.col("labels"))))


def cross_validated(sentences: DataFrame, folds: DataFrame, k: int = 10, spec: FeatureSpec = BASE, bits: int = 22, l2: float = 1.0, most: int = 60) -> DataFrame:
    """(doc_id, sent_no, fold, labels): every sentence labelled by the model trained on the other folds.

    sentences: (doc_id, sent_no, tokens, labels, and in_list where the spec marks lists); folds: (doc_id, fold 1..k).
    """
    rows = hashed(build(sentences, spec), bits).join(folds, "doc_id").select("doc_id", "sent_no", "fold", "ids", "labels")
    dealt = rows.withColumn("test", F.explode(F.sequence(F.lit(1), F.lit(k))))

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by([("doc_id", "ascending"), ("sent_no", "ascending")])
        fold, test = table.column("fold").to_numpy(), table.column("test")[0].as_py()
        learnt, asked = table.filter(pa.array(fold != test)), table.filter(pa.array(fold == test))
        if not asked.num_rows:
            return pa.table([pa.array([], t) for t in (pa.int64(), pa.int32(), pa.int32(), pa.list_(pa.int32()))], names=["doc_id", "sent_no", "fold", "labels"])
        w, trans = core.fit(core.Batch(learnt.column("ids").to_pylist(), learnt.column("labels").to_pylist()), 1 << bits, l2, most)
        batch = core.Batch(asked.column("ids").to_pylist())
        out: list[list[int]] = [[] for _ in range(asked.num_rows)]
        for at, path in zip(batch.order, core.viterbi(batch, w, trans), strict=True):
            out[at] = path
        return pa.table([asked.column("doc_id"), asked.column("sent_no"), asked.column("fold"), pa.array(out, pa.list_(pa.int32()))], names=["doc_id", "sent_no", "fold", "labels"])

    return dealt.groupBy("test").applyInArrow(run, PREDICTED)


def sample(sentences: DataFrame, most: int) -> DataFrame:
    """All sentences where they are at most `most`; else those of whole documents drawn by hash, the least hashes first, at most `most` in all."""
    total = sentences.count()
    if total <= most:
        return sentences
    sizes = sentences.groupBy("doc_id").agg(F.count("*").alias("n")).withColumn("h", F.xxhash64("doc_id", F.lit(11)))
    # a document has a sentence at least, so no more than `most` of them can be drawn
    drawn, left = [], most
    for r in sizes.orderBy("h", "doc_id").limit(most).toLocalIterator():
        if r.n > left:
            break
        drawn.append((r.doc_id,))
        left -= r.n
    if not drawn:  # the first document alone is over the bound
        first = sizes.orderBy("h", "doc_id").limit(1)
        return sentences.join(F.broadcast(first.select("doc_id")), "doc_id", "left_semi").orderBy("sent_no").limit(most)
    return sentences.join(F.broadcast(sentences.sparkSession.createDataFrame(drawn, "doc_id long")), "doc_id", "left_semi")


def train(sentences: DataFrame, spec: FeatureSpec = BASE, bits: int = 22, l2: float = 1.0, most: int = 60, max_sentences: int = 200_000) -> tuple[np.ndarray, np.ndarray]:
    """The model of one annotated sample; of more than max_sentences sentences, documents are drawn by hash."""
    rows = hashed(build(sample(sentences, max_sentences), spec), bits).select("doc_id", "sent_no", "ids", "labels").collect()
    rows.sort(key=lambda r: (r.doc_id, r.sent_no))
    return core.fit(core.Batch([r.ids for r in rows], [r.labels for r in rows]), 1 << bits, l2, most)


def extract(sentences: DataFrame, model: tuple[np.ndarray, np.ndarray], spec: FeatureSpec = BASE, bits: int = 22) -> DataFrame:
    """(doc_id, sent_no, start, len, confidence): mentions of a corpus; one map pass, weights by broadcast (2^bits rows)."""
    held = sentences.sparkSession.sparkContext.broadcast(model)
    schema = pa.schema([("doc_id", pa.int64()), ("sent_no", pa.int32()), ("start", pa.int32()), ("len", pa.int32()), ("confidence", pa.float64())])

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w, trans = held.value
        for rows in batches:
            batch = core.Batch([ids or [] for ids in rows.column("ids").to_pylist()])
            docs, sents, out = rows.column("doc_id").to_pylist(), rows.column("sent_no").to_pylist(), []
            for at, path, chance in zip(batch.order, core.viterbi(batch, w, trans), core.marginals(batch, w, trans), strict=True):
                out += [{"doc_id": docs[at], "sent_no": sents[at], "start": s, "len": e - s, "confidence": min(chance[s:e])} for s, e in runs(path)]
            yield pa.RecordBatch.from_pylist(out, schema)

    ids = hashed(build(sentences, spec), bits).select(F.col("doc_id").cast("long"), "sent_no", "ids")
    return ids.mapInArrow(decode, "doc_id long, sent_no int, start int, len int, confidence double")


def runs(path: list[int]) -> Iterator[tuple[int, int]]:
    """(start, end) of each run of 1."""
    edges = np.flatnonzero(np.diff(np.r_[0, path, 0])).tolist()
    return zip(edges[::2], edges[1::2], strict=True)
