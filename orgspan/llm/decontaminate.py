"""Benchmark decontamination by multi-pattern search with block shifts (Wu-Manber), over words.

The symbols are words: a text is a row of words, and a pattern is one window of a benchmark item.
For patterns of m words, every pair of neighbouring words of every pattern has a shift, the least
distance to a pattern's end; a pair that no pattern holds shifts by m - 1 words. A shift of zero
means that some pattern ends in this pair: the pair selects the bucket of those patterns, the first
word of each filters the bucket, and a direct comparison of all words confirms. Patterns are searched
by length, so a short item cannot shrink the shifts of the 13-word windows.

Only benchmark windows are broadcast, in blocks of at most `block_bytes` of benchmark text: a
larger benchmark becomes more passes in the same stage, not a larger broadcast. Documents are
neither shuffled nor exploded.

Defined results: a null text, or one without words, has no words, no hits and no items. A null item
text has no windows. A null item id marks words but is not listed. Rows of equal doc_id are judged
one by one; equal item ids are one item. With an empty benchmark nothing is hit.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from orgspan.llm.common import WORD_BYTES, body_of, free_name, read

HITS = "struct<words: bigint, hit: bigint, spans: array<int>, items: array<string>>"


def words_of(body: bytes) -> list[bytes]:
    return body.translate(WORD_BYTES).split()


class ShiftSearch:
    """Occurrences of patterns of one length in a list of words."""

    def __init__(self, patterns: list[tuple[bytes, ...]]):
        self.m = len(patterns[0])
        self.block = min(2, self.m)
        self.far = self.m - self.block + 1
        self.shift: dict[tuple[bytes, ...], int] = {}
        self.buckets: dict[tuple[bytes, ...], list[tuple[bytes, int]]] = defaultdict(list)
        self.patterns = patterns
        for k, pattern in enumerate(patterns):
            for end in range(self.block, self.m + 1):
                pair = pattern[end - self.block : end]
                self.shift[pair] = min(self.shift.get(pair, self.far), self.m - end)
            self.buckets[pattern[self.m - self.block :]].append((pattern[0], k))

    def __call__(self, words: list[bytes]) -> Iterator[tuple[int, int]]:
        """(first word's place, pattern), from left to right."""
        m, far, shift, n = self.m, self.far, self.shift, len(words)
        wide, end = self.block == 2, self.m
        while end <= n:
            block = (words[end - 2], words[end - 1]) if wide else (words[end - 1],)
            by = shift.get(block, far)
            if by:
                end += by
                continue
            first = words[end - m]
            for head, k in self.buckets[block]:
                if head == first and tuple(words[end - m : end]) == self.patterns[k]:
                    yield end - m, k
            end += 1


class Windows:
    """All windows of some benchmark items, searched by length."""

    def __init__(self, items: list[tuple[str | None, bytes]], window: int):
        owners: dict[tuple[bytes, ...], set] = defaultdict(set)
        for item, body in items:
            words = tuple(words_of(body))
            for at in range(max(1, len(words) - window + 1) if words else 0):
                owners[words[at : at + window]].add(item)
        by_length = defaultdict(list)
        for pattern in owners:
            by_length[len(pattern)].append(pattern)
        self.searches = [(ShiftSearch(p), [owners[x] - {None} for x in p]) for p in by_length.values()]

    def mark(self, words: list[bytes], marks: np.ndarray, items: set) -> None:
        for search, owners in self.searches:
            for at, k in search(words):
                marks[at : at + search.m] = 1
                items |= owners[k]


def spans_of(marks: np.ndarray) -> list[int]:
    """Begin and end of each run of ones, one after the other."""
    return np.flatnonzero(np.diff(np.r_[0, marks, 0])).tolist()


def with_hits(docs: DataFrame, benchmark: DataFrame, window: int = 13, block_bytes: int = 16_000_000, text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", out: str = "_hits") -> DataFrame:
    """docs with a column `out`: the text's words, how many of them are hit, the hit runs of words, the items."""
    spark = docs.sparkSession
    bench = benchmark.select(F.col(item_col).cast("string").alias("item"), body_of(item_text_col).alias("body"))
    size = bench.agg(F.sum(F.length("body")).alias("n")).first().n or 0
    blocks = max(1, -(-size // block_bytes))
    bench = bench.withColumn("block", F.pmod(F.xxhash64("item", "body"), F.lit(blocks)))
    found = F.lit(None).cast(HITS)
    for block in range(blocks):
        held = spark.sparkContext.broadcast([(r.item, bytes(r.body)) for r in bench.where(F.col("block") == block).select("item", "body").collect()])
        found = _marker(held, window)(body_of(text_col), found)
    return docs.withColumn(out, found)


def _marker(held, window: int):
    kind = pa.struct([("words", pa.int64()), ("hit", pa.int64()), ("spans", pa.list_(pa.int32())), ("items", pa.list_(pa.string()))])

    def mark(batches: Iterator[tuple[pa.Array, pa.Array]]) -> Iterator[pa.Array]:
        windows = Windows(held.value, window)
        for bodies, before in batches:
            out = []
            for body, old in zip(bodies.to_pylist(), before.to_pylist(), strict=True):
                words, items = words_of(body), set(old["items"] if old else ())
                marks = np.zeros(len(words), np.int8)
                for a, b in zip(old["spans"][::2], old["spans"][1::2], strict=True) if old else ():
                    marks[a:b] = 1
                windows.mark(words, marks, items)
                hit = int(marks.sum())
                out.append((len(words), hit, spans_of(marks) if hit else [], sorted(items)))
            yield pa.StructArray.from_arrays([pa.array(column, f.type) for column, f in zip(zip(*out, strict=True), kind, strict=True)] if out else [pa.array([], f.type) for f in kind], fields=list(kind))

    return F.arrow_udf(mark, HITS).asNondeterministic()


def is_contaminated(hits: str = "_hits", share: int = 20):
    """At least one word in `share` is hit."""
    return (F.col(f"{hits}.hit") > 0) & (F.col(f"{hits}.hit") * share >= F.col(f"{hits}.words"))


def clean(docs: DataFrame, benchmark: DataFrame, window: int = 13, share: int = 20, text_col: str = "text") -> DataFrame:
    """The rows of docs that are not contaminated, as they are."""
    out = free_name(docs, "_hits")
    return with_hits(docs, benchmark, window, text_col=text_col, out=out).where(~is_contaminated(out, share)).drop(out)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = with_hits(read(spark, sf_dir, "documents").select("doc_id", "text"), read(spark, sf_dir, "benchmark"))
    return found.select(
        "doc_id",
        F.col("_hits.words").alias("n_words"),
        F.col("_hits.hit").alias("n_hit"),
        F.size("_hits.items").cast("long").alias("n_items"),
        F.sha2(F.array_join("_hits.items", ",").cast("binary"), 256).alias("items_sha256"),
        is_contaminated().alias("contaminated"),
    )


NAME = "op2_decontaminate"
SQL = r"""
with d as (select row_number() over () as r, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as w from documents),
b as (select item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as w from benchmark),
bw as (select distinct item_id, least(len(w), 13) as m, array_to_string(w[q : q + 12], ' ') as win from (select item_id, w, unnest(range(1, greatest(len(w) - 12, 1) + 1)) as q from b where len(w) > 0)),
dp as (select r, w, unnest(range(1, len(w) + 1)) as q from d),
found as (select r, q, m, item_id from (select dp.r, dp.q, l.m, array_to_string(dp.w[dp.q : dp.q + l.m - 1], ' ') as win from dp, (select distinct m from bw) l where dp.q + l.m - 1 <= len(dp.w)) join bw using (m, win)),
hit as (select r, count(distinct p) as n_hit from (select r, unnest(range(q, q + m)) as p from found) group by r),
its as (select r, count(*) as n_items, string_agg(i, ',' order by i) as s from (select distinct r, cast(item_id as varchar) as i from found where item_id is not null) group by r)
select doc_id, cast(len(w) as bigint) as n_words, coalesce(n_hit, 0) as n_hit, coalesce(n_items, 0) as n_items, sha256(coalesce(s, '')) as items_sha256,
       coalesce(n_hit, 0) > 0 and 20 * coalesce(n_hit, 0) >= len(w) as contaminated
from d left join hit using (r) left join its using (r)
"""
