"""Many cross-validated systems over one annotated sample, in one job: a task a fold and `together` systems.

The sample is bounded (`max_sentences`; beyond it, whole documents are drawn by hash, as `systems.sample` says),
so its features are worked out once, by column expressions, and broadcast as flat arrays; a task takes a system's
list marks and a fold's index. Features that a word alone decides are kept once a distinct word.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orgspan.crf import core, features, systems
from orgspan.text.tokens import shape

FOUND = "source string, variant string, fold int, doc_id long, sent_no int, start int, len int"


def _lists(column: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Flat values and lengths of a column of lists."""
    held = column.combine_chunks()
    return held.flatten().to_numpy(zero_copy_only=False), held.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)


def _frequent(ids: np.ndarray, counts: np.ndarray, keep: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ids and counts a row, without the ids that are not kept."""
    kept = keep[ids]
    return ids[kept], np.bincount(np.repeat(np.arange(len(counts)), counts)[kept], minlength=len(counts))


def cross_validated(sentences: DataFrame, folds: DataFrame, marks: DataFrame, jobs: list[tuple[str, str]], spec: features.FeatureSpec = features.BASE, bits: int = 22, l2: float = 1.0, most: int = 25, most_more: int = 8, together: int = 7, min_count: int = 3, max_sentences: int = 25_000) -> DataFrame:
    """Rows of FOUND: each system's mentions in every fold, by the model trained on the other folds.

    sentences: (doc_id, sent_no, tokens, labels); folds: (doc_id, fold); marks: (source, variant, doc_id, sent_no, start, len)
    are the mentions that a system's list marks; a job without any is the system without a list. Features that fewer than
    `min_count` tokens of the sample hold have no weight; a training ends after `most` steps (`most_more` from the system without a list).
    """
    spark = sentences.sparkSession
    sample = systems.sample(sentences.join(folds, "doc_id"), max_sentences).select("doc_id", "sent_no", "fold", "tokens", "labels").orderBy("doc_id", "sent_no").persist()
    shapes = sample.withColumn("shapes", F.transform("tokens", shape))
    near = shapes.select("doc_id", "sent_no", "fold", "tokens", "labels", F.transform(features.near(F.col("tokens"), F.col("shapes"), spec), lambda fs: F.transform(fs, lambda f: features.id_of(f, bits))).alias("near"))
    rows = near.orderBy("doc_id", "sent_no").toArrow()  # at most max_sentences
    words = sample.select(F.explode("tokens").alias("word")).distinct()
    table = words.select("word", F.transform(features.own(F.col("word"), spec), lambda f: features.id_of(f, bits)).alias("ids")).orderBy("word").toArrow()
    place = {w: k for k, w in enumerate(table.column("word").to_pylist())}
    inner = rows.column("near").combine_chunks()
    near_ids, near_counts = inner.flatten().flatten().to_numpy(zero_copy_only=False), inner.flatten().value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
    tokens, lengths = _lists(rows.column("tokens"))
    labels, _ = _lists(rows.column("labels"))
    doc, sent, fold = (rows.column(c).to_numpy() for c in ("doc_id", "sent_no", "fold"))
    starts = np.cumsum(lengths) - lengths
    where = {key: k for k, key in enumerate(zip(doc.tolist(), sent.tolist(), strict=True))}
    flags: dict[tuple[str, str], np.ndarray] = {}
    wanted = spark.createDataFrame(jobs, "source string, variant string")
    for r in marks.join(F.broadcast(wanted), ["source", "variant"]).join(F.broadcast(sample.select("doc_id", "sent_no")), ["doc_id", "sent_no"]).toLocalIterator():  # mentions of the bounded sample
        own = flags.setdefault((r.source, r.variant), np.zeros(len(tokens), bool))
        at = starts[where[r.doc_id, r.sent_no]] + r.start
        own[at : at + r.len] = True
    words_of = np.array([place[t] for t in tokens], np.int64)
    own_ids, own_counts = _lists(table.column("ids"))
    seen = np.bincount(near_ids, minlength=1 << bits) + np.bincount(own_ids, np.repeat(np.bincount(words_of, minlength=len(own_counts)), own_counts), 1 << bits)
    (near_ids, near_counts), own = _frequent(near_ids, near_counts, seen >= min_count), _frequent(own_ids, own_counts, seen >= min_count)
    held = spark.sparkContext.broadcast((lengths, starts, (near_ids, near_counts), words_of, own, labels.astype(np.int64), doc, sent, fold, {k: np.flatnonzero(v) for k, v in flags.items()}))
    mark_id = spark.range(1).select(features.id_of(F.lit("list[0]=1"), bits)).first()[0]

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lengths, starts, near, word, own, labels, doc, sent, fold, flags = held.value
        for batch in batches:
            for test, chosen in zip(batch.column("fold").to_pylist(), batch.column("systems").to_pylist(), strict=True):
                asked, out = np.flatnonzero(fold == test), []

                def part(rows: np.ndarray, flag: np.ndarray, near=near) -> core.SharedBatch:
                    sizes = lengths[rows]
                    token = np.repeat(starts[rows] - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())
                    marked = np.zeros(len(word), bool)
                    marked[flag] = True
                    begin, kept, own_marks = np.cumsum(near[1]) - near[1], near[1][token], marked[token]
                    flat = near[0][np.repeat(begin[token] - (np.cumsum(kept) - kept), kept) + np.arange(kept.sum())]
                    flat = np.insert(flat, np.cumsum(kept)[own_marks], mark_id)
                    return core.SharedBatch(sizes, (flat, kept + own_marks), word[token], own, labels[token])

                learnt, none, base = np.flatnonzero(fold != test), np.empty(0, np.int64), None
                for system in chosen if len(learnt) and len(asked) else ():
                    flag = flags.get((system["source"], system["variant"]), none)
                    if base is None:
                        base = core.fit(part(learnt, none), 1 << bits, l2, most)
                    # the loss is convex: the systems differ by one feature, so the search starts from the one without a list
                    w, trans = core.fit(part(learnt, flag), 1 << bits, l2, most_more, start=base) if len(flag) else base
                    batch_ = part(asked, flag)
                    for k, path in zip(batch_.order, core.viterbi(batch_, w, trans), strict=True):
                        out += [(system["source"], system["variant"], test, int(doc[asked[k]]), int(sent[asked[k]]), a, b - a) for a, b in systems.runs(path)]
                kinds = [pa.string(), pa.string(), pa.int32(), pa.int64(), pa.int32(), pa.int32(), pa.int32()]
                yield pa.record_batch([pa.array([r[k] for r in out], t) for k, t in enumerate(kinds)], names=["source", "variant", "fold", "doc_id", "sent_no", "start", "len"])

    groups = [jobs[k : k + together] for k in range(0, len(jobs), together)]
    numbers = [(k, int(f), [{"source": s, "variant": v} for s, v in g]) for k, (g, f) in enumerate((g, f) for g in groups for f in sorted(set(fold.tolist())))]
    tasks = spark.createDataFrame(numbers, "k int, fold int, systems array<struct<source: string, variant: string>>").repartitionByRange(max(1, len(numbers)), "k").drop("k")
    return tasks.mapInArrow(run, FOUND)
