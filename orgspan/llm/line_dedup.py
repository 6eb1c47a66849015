"""Line dedup: range-partitioned line hashes, read in order, answered with keep bitmaps.

Every line of every document becomes (128-bit hash of its key, document, position). The rows are
dealt out by ranges of (hash, document, position) and sorted inside each range by hash, then
document from the largest down, then position. A key that a third of all lines share thus spreads
over many ranges. One pass over each range streams the runs: the first document of a run keeps its
lines, and later documents lose theirs once the run has enough documents. Only the first and last
run of a range can go on in a neighbouring range; one row a range describes them (so the driver
sees as many rows as there are ranges, never lines), and that is all that ranges tell each other.
The answer is not text but one zlib-compressed bit array a document, joined to the texts at the end.

Defined results: a null or empty text is one empty line. Null ids count as one document, smaller
than any other. Rows of equal id are one document when documents are counted; each row keeps its
own bitmap, told apart by a hash of its text, so exact repeats of a row get equal results. An empty
table gives an empty result. Lines shorter than `min_chars` code points never go.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from orgspan.llm.common import BLANKS, LOWER_BYTES, arrow_schema, body_of, cut, id_of, ints, packed, quoted, read, shuffle_partitions, unpacked

KEYS = "h1 long, h2 long, id long, version long, pos int, n int"
EDGES = "part int, runs int, f1 long, f2 long, f_docs int, f_first long, f_last long, l1 long, l2 long, l_docs int, l_first long, l_last long"
DROPS = "id long, version long, pos int, n int"


def line_key(line: bytes) -> bytes:
    return line.strip(BLANKS).translate(LOWER_BYTES)


def long_enough(key: bytes, min_chars: int) -> bool:
    return len(key) >= min_chars and (len(key) >= 4 * min_chars or sum((b & 0xC0) != 0x80 for b in key) >= min_chars)


def keyed_lines(docs: DataFrame, min_chars: int, id_col: str, text_col: str) -> DataFrame:
    schema = arrow_schema(KEYS)

    def emit(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            hashes, places = [], []
            for who, (body, version) in enumerate(zip(batch.column("body").to_pylist(), ints(batch, "version"), strict=True)):
                lines = body.split(b"\n")
                for pos, line in enumerate(lines):
                    key = line_key(line)
                    if long_enough(key, min_chars):
                        hashes.append(xxhash.xxh3_128_digest(key))
                        places.append((who, version, pos, len(lines)))
            if hashes:
                h = np.frombuffer(b"".join(hashes), "<i8").reshape(-1, 2)
                p = np.array(places, dtype=np.int64)
                yield pa.record_batch([h[:, 0].copy(), h[:, 1].copy(), ints(batch, "id")[p[:, 0]], p[:, 1].copy(), p[:, 2].astype(np.int32), p[:, 3].astype(np.int32)], schema=schema)

    source = docs.select(id_of(id_col).alias("id"), body_of(text_col).alias("body")).withColumn("version", F.xxhash64("body"))
    return source.mapInArrow(emit, KEYS)


class Runs:
    """Runs of equal keys in rows that come sorted, a batch at a time, with what came before in other ranges."""

    def __init__(self, before: tuple | None, after: tuple | None, min_docs: int):
        #: (key, documents so far, last document) of a run that goes on; (key, documents, first document) of what follows.
        self.before, self.after, self.min_docs, self.held = before, after, min_docs, None

    def feed(self, rows: np.ndarray, last: bool) -> np.ndarray:
        """rows: columns h1, h2, id, version, pos, n. Returns the rows that go."""
        if self.held is not None:
            rows = np.concatenate([self.held, rows])
            self.held = None
        if not len(rows):
            return rows
        h1, h2, ids = rows[:, 0], rows[:, 1], rows[:, 2]
        run_starts = np.r_[True, (h1[1:] != h1[:-1]) | (h2[1:] != h2[:-1])]
        doc_starts = run_starts | np.r_[True, ids[1:] != ids[:-1]]
        run, docs, at = np.cumsum(run_starts) - 1, np.cumsum(doc_starts), np.flatnonzero(run_starts)
        rank = docs - docs[at][run]
        total = np.diff(np.r_[docs[at] - 1, docs[-1]])
        if self.before and self.before[0] == (h1[0], h2[0]):
            base = self.before[1] - int(ids[0] == self.before[2])
            rank[: at[1] if len(at) > 1 else None] += base
            total[0] += base
        key = (h1[-1], h2[-1])
        if last:
            if self.after and self.after[0] == key:
                total[-1] += self.after[1] - int(ids[-1] == self.after[2])
            return rows[(rank > 0) & (total[run] >= self.min_docs)]
        if total[-1] < self.min_docs:  # too early to tell: fewer than min_docs documents' lines are held back
            self.held, keep = rows[at[-1] :], run < run[-1]
            if len(at) > 1:
                self.before = None
        else:
            keep = np.ones(len(rows), bool)
            self.before = (key, int(total[-1]), ids[-1])
        return rows[keep & (rank > 0) & (total[run] >= self.min_docs)]


def _matrix(batch: pa.RecordBatch) -> np.ndarray:
    return np.stack([ints(batch, c).astype(np.int64) for c in ("h1", "h2", "id", "version", "pos", "n")], axis=1)


def edge_runs(ranges: DataFrame) -> DataFrame:
    """One row a range: its number of runs (2 stands for more), first run and last run."""
    schema = arrow_schema(EDGES)

    def emit(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, runs, first, last = None, 0, None, None  # a run: [key, documents, first document, last document]
        for batch in batches:
            if not batch.num_rows:
                continue
            part, rows = int(ints(batch, "part")[0]), _matrix(batch)
            starts = np.flatnonzero(np.r_[True, (rows[1:, 0] != rows[:-1, 0]) | (rows[1:, 1] != rows[:-1, 1])])
            for k in sorted({0, len(starts) - 1}):
                lo, hi = starts[k], starts[k + 1] if k + 1 < len(starts) else len(rows)
                ids = rows[lo:hi, 2]
                key, docs = (rows[lo, 0], rows[lo, 1]), 1 + int((ids[1:] != ids[:-1]).sum())
                if last and last[0] == key:
                    last[1] += docs - int(last[3] == ids[0])
                    last[3] = ids[-1]
                else:
                    last, runs = [key, docs, ids[0], ids[-1]], runs + 1
                first = first or last
            runs += max(0, len(starts) - 2)
        if first:
            values = [part, min(runs, 2), *first[0], *first[1:], *last[0], *last[1:]]
            yield pa.record_batch([pa.array([int(v)], t) for v, t in zip(values, schema.types, strict=True)], schema=schema)

    return ranges.mapInArrow(emit, EDGES)


def stitches(edges: list) -> dict[int, tuple]:
    """Of each range, what its first run had in ranges before and what its last run has in ranges after."""
    edges = sorted(edges, key=lambda e: e.part)
    before, after, so_far = {}, {}, None
    for e in edges:
        key = (e.f1, e.f2)
        before[e.part] = joined = so_far if so_far and so_far[0] == key else None
        if e.runs == 1 and joined:
            so_far = (key, joined[1] + e.f_docs - int(e.f_first == joined[2]), e.f_last)
        else:
            so_far = ((e.l1, e.l2), e.l_docs, e.l_last)
    so_far = None
    for e in reversed(edges):
        key = (e.l1, e.l2)
        after[e.part] = joined = so_far if so_far and so_far[0] == key else None
        if e.runs == 1 and joined:
            so_far = (key, joined[1] + e.l_docs - int(e.l_last == joined[2]), e.l_first)
        else:
            so_far = ((e.f1, e.f2), e.f_docs, e.f_first)
    return {e.part: (before[e.part], after[e.part]) for e in edges if before[e.part] or after[e.part]}


def keep_bitmaps(docs: DataFrame, min_chars: int = 20, min_docs: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, version, keep): of each document that loses lines, the zlib-compressed bits of its kept lines.

    id is the document's id with the smallest long for null, version is xxhash64 of its text's bytes.
    """
    spark = docs.sparkSession
    order = (F.col("h1"), F.col("h2"), F.col("id").desc(), F.col("version"), F.col("pos"))
    ranges = keyed_lines(docs, min_chars, id_col, text_col).repartitionByRange(shuffle_partitions(spark), *order).sortWithinPartitions(*order)
    ranges = cut(ranges.withColumn("part", F.spark_partition_id()))
    stitch = stitches(edge_runs(ranges).collect())  # a row a range
    schema = arrow_schema(DROPS)

    def emit(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        runs = None
        for batch in batches:
            if batch.num_rows:
                runs = runs or Runs(*stitch.get(int(ints(batch, "part")[0]), (None, None)), min_docs)
                yield table(runs.feed(_matrix(batch), False))
        if runs:
            yield table(runs.feed(np.empty((0, 6), np.int64), True))

    def table(rows: np.ndarray) -> pa.RecordBatch:
        return pa.record_batch([rows[:, 2].copy(), rows[:, 3].copy(), rows[:, 4].astype(np.int32), rows[:, 5].astype(np.int32)], schema=schema)

    def squeeze(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            bits = []
            for gone, n in zip(batch.column("gone").to_pylist(), batch.column("n").to_pylist(), strict=True):
                keep = np.ones(n, np.uint8)
                keep[gone] = 0
                bits.append(zlib.compress(np.packbits(keep).tobytes()))
            yield pa.record_batch([batch.column("id"), batch.column("version"), pa.array(bits, pa.binary())], names=["id", "version", "keep"])

    dropped = ranges.mapInArrow(emit, DROPS).groupBy("id", "version").agg(F.collect_set("pos").alias("gone"), F.first("n").alias("n"))  # a document's own lines
    return dropped.mapInArrow(squeeze, "id long, version long, keep binary")


def dedup_lines(docs: DataFrame, min_chars: int = 20, min_docs: int = 3, id_col: str = "doc_id", text_col: str = "text", lines_out: str = "_lines", dropped_out: str = "_dropped") -> DataFrame:
    """docs with the text replaced by its kept lines, and _lines (before) and _dropped; a null text that is whole stays null."""
    bitmaps = keep_bitmaps(docs, min_chars, min_docs, id_col, text_col)
    whole = docs.select(packed(docs).alias("row"), id_of(id_col).alias("id"), F.xxhash64(body_of(text_col)).alias("version"))
    joined = whole.join(bitmaps, ["id", "version"], "left")
    kind = pa.struct([("text", pa.binary()), ("dropped", pa.int64())])

    @F.arrow_udf("struct<text: binary, dropped: bigint>")
    def kept(bodies: pa.Array, bits: pa.Array) -> pa.Array:
        out = []
        for text, keep in zip(bodies.to_pylist(), bits.to_pylist(), strict=True):
            if keep is None:
                out.append((None, 0))
                continue
            lines = text.split(b"\n")
            left = np.unpackbits(np.frombuffer(zlib.decompress(keep), np.uint8))[: len(lines)]
            out.append((b"\n".join(line for line, k in zip(lines, left, strict=True) if k), len(lines) - int(left.sum())))
        return pa.StructArray.from_arrays([pa.array([r[k] for r in out], f.type) for k, f in enumerate(kind)], fields=list(kind))

    text = F.col(f"row.{quoted(text_col)}")
    # only texts that lose lines travel to Python
    judged = joined.select("row", "keep", kept(F.when(F.col("keep").isNotNull(), F.coalesce(text.cast("binary"), F.lit(bytearray()))), F.col("keep")).alias("kept"))
    left = F.when(F.col("keep").isNull(), text).otherwise(F.col("kept.text").cast("string"))
    lines = F.size(F.split(F.coalesce(text, F.lit("")), "\n", -1)).cast("long")
    extra = {lines_out: lines, dropped_out: F.col("kept.dropped")}
    columns = unpacked(docs, "row", **{text_col: left})
    return judged.select(*[c for c, name in zip(columns, docs.columns, strict=True) if name not in extra], *[c.alias(name) for name, c in extra.items()])


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = dedup_lines(read(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", F.col("_lines").alias("n_lines"), F.col("_dropped").alias("n_dropped"), F.sha2(body_of("text"), 256).alias("kept_sha256"))


NAME = "op1_line_dedup"
SQL = r"""
with docs as (select row_number() over () as r, doc_id, string_split(coalesce(text, ''), chr(10)) as ls from documents),
raw as (select r, doc_id, unnest(ls) as line, generate_subscripts(ls, 1) as pos from docs),
lines as (select r, doc_id, pos, line, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as key from raw),
dup as (select key, max(doc_id) as keeper from lines where length(key) >= 20 group by key having count(distinct doc_id) >= 3),
judged as (select l.*, d.key is not null and l.doc_id <> d.keeper as gone from lines l left join dup d on l.key = d.key and length(l.key) >= 20)
select doc_id, count(*) as n_lines, cast(sum(case when gone then 1 else 0 end) as bigint) as n_dropped,
       sha256(coalesce(string_agg(line, chr(10) order by pos) filter (where not gone), '')) as kept_sha256
from judged group by r, doc_id
"""
