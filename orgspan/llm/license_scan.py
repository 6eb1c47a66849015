"""License scan: an exact set-similarity join of text blocks with license templates.

Template words are ordered by their frequency in the whole corpus, rarest first (ties by the word).
A template of n words asks a block for need = ceil(threshold * n) of them, so a block must hold one of the
template's n - need + 1 rarest words (prefix filter), have `need` words of templates (length
filter), and have enough left after the first word they share, on both sides (positional filter).
What remains is verified on full sets. Blocks are lines; containment is the share of the
template's words that the block holds. A phrase is a template whose blocks are all runs of as many
consecutive words, with threshold 1: places of its rarest word are its prefix, and the words around
confirm, in order. Runs may cross lines.

A notice may be wrapped over lines, so runs of words across lines are blocks too, as long as a template of
n words may be with so many others between that it still makes up the threshold's share: ceil(n / threshold).
Of every document the most of a template's words that one such run holds is found by one pass over the
places of its words. (`windows=False` leaves lines as the only blocks.)

The templates are a parameter of bounded size and are all that is broadcast, beside the counts of
their words. Documents are neither shuffled nor exploded.

Defined results: null and empty texts have no words, no labels and score 0. The score is the highest
containment of a template that reached the threshold, 1 for a phrase, else 0. Rows of equal id are
judged one by one. Without documents there are no rows.
"""

from __future__ import annotations

from collections import Counter, defaultdict
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from orgspan.llm.common import WORD_BYTES, arrow_schema, body_of, read

# The contract's phrases, and short public notices as templates.
PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}
TEMPLATES = {
    "licensed under the apache license version 2 0": "apache-2",
    "released under the mit license": "mit",
    "permission is hereby granted free of charge to any person obtaining a copy of this software": "mit",
    "redistribution and use in source and binary forms with or without modification are permitted": "bsd",
    "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license": "gpl",
    "this source code form is subject to the terms of the mozilla public license": "mpl-2",
    "creative commons attribution noncommercial license": "cc-by-nc",
    "licensed under the gnu general public license": "gpl",
    "all rights reserved": "proprietary",
}
FOUND = "struct<words: bigint, places: bigint, first: bigint, last: bigint, base: string, labels: string, score: double>"


def lines_of_words(body: bytes) -> list[list[bytes]]:
    return [line.translate(WORD_BYTES).split() for line in body.split(b"\n")]


def word_counts(docs: DataFrame, words: set[bytes], text_col: str) -> dict[bytes, int]:
    """Occurrences in all documents, of the given words only."""
    schema = arrow_schema("word binary, n long")

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()
        for batch in batches:
            for body in batch.column("body").to_pylist():
                seen.update(w for w in body.translate(WORD_BYTES).split() if w in words)
        yield pa.record_batch([pa.array(list(seen), pa.binary()), pa.array(list(seen.values()), pa.int64())], schema=schema)

    rows = docs.select(body_of(text_col).alias("body")).mapInArrow(count, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n"))
    return {bytes(r.word): r.n for r in rows.collect()}  # at most one row a template word


class Joiner:
    def __init__(self, phrases: dict[str, str], templates: dict[str, str], counts: dict[bytes, int], percent: int, windows: bool = False):
        split = lambda s: s.lower().encode().translate(WORD_BYTES).split()
        rank = lambda w: (counts.get(w, 0), w)
        self.rank, self.phrases, self.prefixes, self.percent = rank, defaultdict(list), defaultdict(list), percent
        for text, label in phrases.items():
            words = split(text)
            pivot = min(range(len(words)), key=lambda k: rank(words[k]))
            self.phrases[words[pivot]].append((words, pivot, label))
        self.windows: list[tuple[int, int, int, str]] = []  # distinct words, words asked for, length of a run, label
        self.templates_of: dict[bytes, list[int]] = defaultdict(list)
        self.vocabulary: set[bytes] = set()
        for text, label in templates.items():
            ordered = sorted(set(split(text)), key=rank)
            self.vocabulary |= set(ordered)
            need = -(-percent * len(ordered) // 100)
            if windows:
                for word in ordered:
                    self.templates_of[word].append(len(self.windows))
                self.windows.append((len(ordered), need, -(-100 * len(split(text)) // percent), label))
            for at, word in enumerate(ordered[: len(ordered) - need + 1]):
                self.prefixes[word].append((at, ordered, need, label))

    def blocks(self, words: list[bytes]) -> Iterator[tuple[str, float]]:
        """(label, containment) of every template that the block holds enough of."""
        held = set(words) & self.vocabulary
        starts = [w for w in held if w in self.prefixes]
        if not starts:
            return
        ordered, done = sorted(held, key=self.rank), set()
        place = {w: k for k, w in enumerate(ordered)}
        for word in sorted(starts, key=self.rank):
            for at, template, need, label in self.prefixes[word]:
                key = id(template)
                if key in done or len(held) < need:
                    continue
                done.add(key)  # the first shared word decides: both sides must have enough from here on
                if min(len(template) - at, len(ordered) - place[word]) < need:
                    continue
                both = sum(w in held for w in template)
                if both >= need:
                    yield label, both / len(template)

    def runs(self, words: list[bytes]) -> Iterator[tuple[str, float]]:
        """(label, containment) of every template of which some run of words holds enough, by its best run."""
        places: dict[int, list[int]] = defaultdict(list)
        for at, word in enumerate(words):
            for k in self.templates_of.get(word, ()):
                places[k].append(at)
        for k, where in places.items():
            size, need, width, label = self.windows[k]
            held: Counter = Counter()
            best = first = 0
            for at in where if len(where) >= need else ():
                held[words[at]] += 1
                while where[first] <= at - width:
                    gone = words[where[first]]
                    held[gone] -= 1
                    if not held[gone]:
                        del held[gone]
                    first += 1
                best = max(best, len(held))
            if best >= need:
                yield label, best / size

    def __call__(self, body: bytes) -> tuple:
        lines = lines_of_words(body)
        words = [w for line in lines for w in line]
        places, base, labels, score = [], set(), set(), 0.0
        for at, word in enumerate(words):
            if word in self.phrases:
                for phrase, pivot, label in self.phrases[word]:
                    if at >= pivot and words[at - pivot : at - pivot + len(phrase)] == phrase:
                        places.append(at - pivot)
                        base.add(label)
                        score = 1.0
        for line in lines:
            for label, share in self.blocks(line):
                labels.add(label)
                score = max(score, share)
        for label, share in self.runs(words) if self.windows else ():
            labels.add(label)
            score = max(score, share)
        return len(words), len(places), min(places, default=None), max(places, default=None), ",".join(sorted(base)), ",".join(sorted(base | labels)), score


def with_licenses(docs: DataFrame, phrases: dict[str, str] = PHRASES, templates: dict[str, str] = TEMPLATES, percent: int = 80, text_col: str = "text", out: str = "_license", windows: bool = True) -> DataFrame:
    """docs with a column `out`: words, phrase places, first and last place, base labels, all labels, score."""
    vocabulary = {w for text in [*phrases, *templates] for w in text.lower().encode().translate(WORD_BYTES).split()}
    counts = word_counts(docs, vocabulary, text_col)
    kind = pa.struct([("words", pa.int64()), ("places", pa.int64()), ("first", pa.int64()), ("last", pa.int64()), ("base", pa.string()), ("labels", pa.string()), ("score", pa.float64())])

    def scan(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        join = Joiner(phrases, templates, counts, percent, windows)
        for bodies in batches:
            rows = [join(b) for b in bodies.to_pylist()]
            yield pa.StructArray.from_arrays([pa.array([r[k] for r in rows], f.type) for k, f in enumerate(kind)], fields=list(kind))

    return docs.withColumn(out, F.arrow_udf(scan, FOUND).asNondeterministic()(body_of(text_col)))


def _columns(found: DataFrame) -> DataFrame:
    names = {"words": "n_words", "places": "n_base", "first": "first_word", "last": "last_word", "base": "base_labels", "labels": "labels", "score": "score"}
    return found.select("doc_id", *[F.col(f"_license.{a}").alias(b) for a, b in names.items()])


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _columns(with_licenses(read(spark, sf_dir, "documents").select("doc_id", "text")))


def _values(pairs: dict[str, str]) -> str:
    return ", ".join(f"('{text}', '{label}')" for text, label in pairs.items())


NAME = "op4_license_scan"
SQL = rf"""
with d as (select row_number() over () as r, doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as t from documents),
w as (select r, doc_id, t, regexp_extract_all(t, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as ws from d),
ph as (select string_split(p, ' ') as pw, label from (values {_values(PHRASES)}) v(p, label)),
hit as (select r, q, label from (select r, ws, unnest(range(1, len(ws) + 1)) as q from w) x join ph on x.ws[q] = pw[1] and x.ws[q : q + len(pw) - 1] = pw),
base as (select r, count(*) as n, min(q) - 1 as lo, max(q) - 1 as hi from hit group by r),
tp as (select row_number() over () as tid, list_distinct(string_split(p, ' ')) as tw, len(string_split(p, ' ')) as tn, label from (values {_values(TEMPLATES)}) v(p, label)),
ln as (select r, list_distinct(regexp_extract_all(unnest(string_split(t, chr(10))), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')) as lw from d),
tw as (select tid, len(tw) as k, label, cast(ceil(tn / 0.8) as bigint) as width, unnest(tw) as word from tp),
oc as (select r, tid, k, label, width, word, q from (select r, unnest(ws) as word, unnest(range(1, len(ws) + 1)) as q from w) join tw using (word)),
runs as (select a.r, a.tid, a.label, a.k, a.q, count(distinct b.word) as held from oc a join oc b on a.r = b.r and a.tid = b.tid and b.q between a.q and a.q + a.width - 1 group by all),
near as (select r, label, len(list_intersect(lw, tw)) / len(tw) as c from ln join tp on 100 * len(list_intersect(lw, tw)) >= 80 * len(tw)
         union all select r, label, held / k from runs where 100 * held >= 80 * k),
lab as (select r, string_agg(distinct label, ',' order by label) filter (where b) as bl, string_agg(distinct label, ',' order by label) as al, max(c) as s from (select r, label, 1.0 as c, true as b from hit union all select r, label, c, false from near) group by r)
select doc_id, cast(len(ws) as bigint) as n_words, coalesce(n, 0) as n_base, lo as first_word, hi as last_word, coalesce(bl, '') as base_labels, coalesce(al, '') as labels, cast(coalesce(s, 0) as double) as score
from w left join base using (r) left join lab using (r)
"""
