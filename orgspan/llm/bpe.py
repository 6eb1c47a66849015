"""Byte-level BPE: every distinct pre-token of the corpus is encoded once, and ids are joined back by position.

Documents go into chunks of about `chunk_bytes` of text (a longer document is a chunk of its own). A
chunk is one row that holds, document by document, one code a pre-token in order of position. Chunks
are written once, in buckets, and never shuffled.

* Pre-tokens that are frequent in a sample of `sample` documents, `most_hot` at most, are encoded
  first and broadcast: their codes mean the same in every chunk, and they enter no shuffle. Which
  words these are changes no result, only how many rows are shuffled.
* All others are numbered within their chunk. A chunk sends each of them once to the global shuffle
  by word, packed with the others of the same hash range; there every distinct word is encoded once
  by the merge loop, and its ids go back to the chunks that asked.
* A chunk and its answers meet by bucket, and its documents are put together by position.

Decoding looks ids up in the table of token bytes, whose size is that of the vocabulary file.

Defined results: null and empty texts have no tokens and decode to nothing. Rows of equal id stay
separate rows. A text that is not valid UTF-8 is encoded with replacement characters. An empty table
gives an empty result; a pre-token with a byte that the vocabulary lacks is an error.
"""

from __future__ import annotations

import base64
import heapq
import re
import uuid
from collections import Counter
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from orgspan.llm.common import arrow_schema, body_of, bucketed, id_back, ids_and_bodies, read, rows_of, shuffle_partitions

CODED = "chunk long, ids binary, counts binary, codes binary, words binary, sizes binary"
ASKED = "bucket int, chunk long, codes binary, words binary, sizes binary"
ANSWERED = "chunk long, codes binary, ids binary, sizes binary"
SLICE = 1 << 20
_NEVER = 1 << 40


@lru_cache(maxsize=2)
def ranks_of(path: str) -> dict[bytes, int]:
    with open(path, "rb") as lines:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, filter(bytes.strip, lines))}


@lru_cache(maxsize=2)
def splitter(pattern: str):
    """The function that cuts a text into pre-tokens; where the plain expression engine can read the pattern's ASCII form, it takes the ASCII texts, being faster."""
    import regex

    general, plain = regex.compile(pattern).findall, ascii_form(pattern)
    if plain is None:
        return general
    quick = re.compile(plain, re.ASCII).findall
    return lambda text: quick(text) if text.isascii() else general(text)


def ascii_form(pattern: str) -> str | None:
    """The pattern as it acts on ASCII texts, with letter and number classes spelled out; None where it uses anything else beyond plain expressions."""
    if re.search(r"\\p\{(?![LN]\})|\\[PXhGKR]|\(\?(?![!=:])|[+*?]\+|&&|\[\[", pattern):
        return None
    spelled, inside = {"L": "A-Za-z", "N": "0-9"}, False
    out = []
    for piece in re.findall(r"\\p\{[LN]\}|\\.|.", pattern, re.DOTALL):
        if piece.startswith("\\p"):
            piece = spelled[piece[3]] if inside else f"[{spelled[piece[3]]}]"
        inside = piece == "[" or inside and piece != "]"
        out.append(piece)
    return "".join(out)


def merged(word: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Token ids of one pre-token: of neighbouring parts, the pair of least rank is joined, the leftmost first, until no pair has a rank."""
    if word in ranks:
        return [ranks[word]]
    if len(word) > 60:
        return _merged_long(word, ranks)
    parts, get = [word[k : k + 1] for k in range(len(word))], ranks.get
    pairs = [get(a + b, _NEVER) for a, b in zip(parts, parts[1:])]
    while pairs and (best := min(pairs)) != _NEVER:
        k = pairs.index(best)
        parts[k : k + 2] = [whole := parts[k] + parts[k + 1]]
        del pairs[k]
        if k:
            pairs[k - 1] = get(parts[k - 1] + whole, _NEVER)
        if k < len(pairs):
            pairs[k] = get(whole + parts[k + 1], _NEVER)
    return [ranks[p] for p in parts]


def _merged_long(word: bytes, ranks: dict[bytes, int]) -> list[int]:
    """The same by a heap of pairs, for words of any length."""
    n = len(word)
    end, before = list(range(1, n + 1)), list(range(-1, n - 1))  # by begin of a part
    alive = bytearray(b"\1" * n)
    heap: list[tuple[int, int, int]] = []

    def offer(a: int) -> None:
        b = end[a]
        if b < n and (rank := ranks.get(word[a : end[b]])) is not None:
            heapq.heappush(heap, (rank, a, end[b]))

    for k in range(n):
        offer(k)
    while heap:
        _, a, stop = heapq.heappop(heap)
        b = end[a] if alive[a] else n
        if b >= n or end[b] != stop:
            continue  # one of its parts has been joined since
        alive[b] = 0
        end[a] = stop
        if stop < n:
            before[stop] = a
        offer(a)
        if before[a] >= 0:
            offer(before[a])
    return [ranks[word[k : end[k]]] for k in range(n) if alive[k]]


class Vocabulary:
    """Ranks and pattern as every executor gets them: a broadcast of the file's contents."""

    def __init__(self, spark: SparkSession, path: str | None = None, pattern: str | None = None):
        if path is None or pattern is None:
            from orgspan import _tokenizer_assets

            path, pattern = path or _tokenizer_assets.path("byte_bpe_50k.tiktoken"), pattern or _tokenizer_assets.PATTERN
        self.pattern, self.ranks = pattern, spark.sparkContext.broadcast(ranks_of(path))


def squeezed(numbers: np.ndarray) -> bytes:
    """Integers, compressed byte plane by byte plane."""
    planes = np.ascontiguousarray(numbers.view(np.uint8).reshape(-1, numbers.itemsize).T)
    return zstandard.ZstdCompressor(level=3).compress(planes.tobytes())


def unsqueezed(blob: bytes, kind) -> np.ndarray:
    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(blob), np.uint8)
    return np.ascontiguousarray(planes.reshape(np.dtype(kind).itemsize, -1).T).view(kind).ravel()


def packed_words(words: list[bytes]) -> tuple[bytes, bytes]:
    return zstandard.ZstdCompressor(level=3).compress(b"".join(words)), squeezed(np.array([len(w) for w in words], np.uint32))


def unpacked_words(words: bytes, sizes: bytes) -> list[bytes]:
    whole, ends = zstandard.ZstdDecompressor().decompress(words), np.cumsum(unsqueezed(sizes, np.uint32), dtype=np.int64).tolist()
    return [whole[a:b] for a, b in zip([0, *ends], ends)]


def frequent_words(docs: DataFrame, vocabulary: Vocabulary, sample: int, most: int, text_col: str = "text") -> tuple[str, list[bytes], list[bytes]]:
    """A name, the words most frequent in about `sample` different texts (picked by a hash), and their ids; at most `most`."""
    pattern, ranks = vocabulary.pattern, vocabulary.ranks
    hashed = docs.select(F.xxhash64(body_of(text_col)).alias("h"), body_of(text_col).alias("body"))
    rate = min(1.0, sample / max(1, docs.count()))
    picked = hashed.where(F.pmod("h", F.lit(1 << 30)) < int(rate * (1 << 30))).groupBy("h").agg(F.first("body").alias("body"))
    schema = arrow_schema("word binary, n long")

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find, seen = splitter(pattern), Counter()
        for batch in batches:
            for (body,) in rows_of(batch, "body"):
                seen.update(find(body.decode("utf-8", "replace")))
            if len(seen) > 1_000_000:
                yield _counts(seen, schema)
                seen = Counter()
        yield _counts(seen, schema)

    def encode(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            words = batch.column("word")
            yield pa.record_batch([words, pa.array([np.array(merged(w, ranks.value), "<u4").tobytes() for w in words.to_pylist()], pa.binary())], names=["word", "ids"])

    top = picked.select("body").mapInArrow(count, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n")).where("n > 1").orderBy(F.col("n").desc(), "word").limit(most)
    table = top.select("word").mapInArrow(encode, "word binary, ids binary").toArrow()  # at most `most` rows
    return uuid.uuid4().hex, table.column("word").to_pylist(), table.column("ids").to_pylist()


def _counts(seen: Counter, schema: pa.Schema) -> pa.RecordBatch:
    return pa.record_batch([pa.array([w.encode() for w in seen], pa.binary()), pa.array(list(seen.values()), pa.int64())], schema=schema)


def coded(docs: DataFrame, pattern: str, hot, chunk_bytes: int, id_col: str, text_col: str) -> DataFrame:
    """A row a chunk: its documents' ids, how many pre-tokens each has, the codes of these, and the words of the codes that are not hot."""
    schema = arrow_schema(CODED)

    def emit(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find, known = splitter(pattern), _codes_of(*hot.value[:2])
        part, number, ids, codes, size, own = 0, 0, [], [], 0, Codes(known)
        for batch in batches:
            for part, row, body in rows_of(batch, "part", "id", "body"):
                words = find(body.decode("utf-8", "replace"))
                ids.append(row)
                codes.append(np.fromiter(map(own.__getitem__, words), np.uint32, len(words)))
                size += len(body)
                if size >= chunk_bytes:
                    yield chunk((part << 33) + number, ids, codes, own.fresh)
                    number, ids, codes, size, own = number + 1, [], [], 0, Codes(known)
        if ids:
            yield chunk((part << 33) + number, ids, codes, own.fresh)

    def chunk(name: int, ids: list, codes: list, own: list) -> pa.RecordBatch:
        words, sizes = packed_words([w.encode() for w in own])
        values = name, np.array(ids, np.int64).tobytes(), np.array([len(c) for c in codes], np.int64).tobytes(), squeezed(np.concatenate(codes)), words, sizes
        return pa.record_batch([pa.array([v], t) for v, t in zip(values, schema.types, strict=True)], schema=schema)

    return ids_and_bodies(docs, id_col, text_col).withColumn("part", F.spark_partition_id()).mapInArrow(emit, CODED)


class Codes(dict):
    """Codes of words; a word not seen before gets the next one."""

    def __init__(self, known: dict[str, int]):
        super().__init__(known)
        self.fresh: list[str] = []

    def __missing__(self, word: str) -> int:
        self.fresh.append(word)
        self[word] = code = len(self)
        return code


_CODES: dict[str, dict[str, int]] = {}


def _codes_of(name: str, words: list[bytes]) -> dict[str, int]:
    """Codes of the hot words, worked out once a process."""
    if name not in _CODES:
        _CODES.clear()
        _CODES[name] = {w.decode(): k for k, w in enumerate(words)}
    return _CODES[name]


def encode(docs: DataFrame, vocabulary: Vocabulary, chunk_bytes: int = 4_000_000, sample: int = 5000, most_hot: int = 100_000, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, ids, bytes): each document's token ids as little-endian unsigned 32-bit integers, and the bytes they decode to."""
    spark, ranks = docs.sparkSession, vocabulary.ranks
    hot = spark.sparkContext.broadcast(frequent_words(docs, vocabulary, sample, most_hot, text_col))
    table = bucketed(coded(docs, vocabulary.pattern, hot, chunk_bytes, id_col, text_col), "chunk")
    asked, answered, result, ranges = arrow_schema(ASKED), arrow_schema(ANSWERED), arrow_schema("id long, ids binary, bytes binary"), shuffle_partitions(spark)

    def ask(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for name, blob, sizes in zip(*(batch.column(c).to_pylist() for c in ("chunk", "words", "sizes")), strict=True):
                words = unpacked_words(blob, sizes)
                if not words:
                    continue
                bucket = np.array([xxhash.xxh3_64_intdigest(w) % ranges for w in words], np.int64)
                order = np.argsort(bucket, kind="stable")
                groups = np.split(order, np.flatnonzero(np.diff(bucket[order])) + 1)
                packs = [packed_words([words[k] for k in g.tolist()]) for g in groups]
                columns = [bucket[[g[0] for g in groups]], [name] * len(groups), [squeezed(g.astype(np.uint32)) for g in groups], [p[0] for p in packs], [p[1] for p in packs]]
                yield pa.record_batch([pa.array(c, t) for c, t in zip(columns, asked.types, strict=True)], schema=asked)

    def answer(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[bytes, bytes] = {}  # the distinct words of this task's hash ranges
        for batch in batches:
            packs = []
            for blob, sizes in zip(batch.column("words").to_pylist(), batch.column("sizes").to_pylist(), strict=True):
                found = []
                for word in unpacked_words(blob, sizes):
                    ids = known.get(word)
                    if ids is None:
                        ids = known[word] = np.array(merged(word, ranks.value), "<u4").tobytes()
                    found.append(ids)
                packs.append(packed_words(found))
            yield pa.record_batch([batch.column("chunk"), batch.column("codes"), pa.array([p[0] for p in packs], pa.binary()), pa.array([p[1] for p in packs], pa.binary())], schema=answered)

    questions = table.select("chunk", "words", "sizes").mapInArrow(ask, ASKED)
    answers = questions.repartition(ranges, "bucket").mapInArrow(answer, ANSWERED)

    def assemble(left: pa.Table, right: pa.Table) -> pa.Table:
        common = hot.value[2]
        found: dict[int, bytes] = {}
        for codes, blob, sizes in zip(*(right.column(c).to_pylist() for c in ("codes", "ids", "sizes")), strict=True):
            found.update(zip(unsqueezed(codes, np.uint32).tolist(), unpacked_words(blob, sizes), strict=True))
        table = common + [found[k] for k in range(len(found))]
        rows, out, tokens = [], [], token_bytes(ranks.value)
        for ids, counts, blob in zip(*(left.column(c).to_pylist() for c in ("ids", "counts", "codes")), strict=True):
            codes, at = unsqueezed(blob, np.uint32), 0
            for row, n in zip(np.frombuffer(ids, np.int64).tolist(), np.frombuffer(counts, np.int64).tolist(), strict=True):
                out.append(_looked_up(table, codes[at : at + n]))
                rows.append(row)
                at += n
        back = [_looked_up(tokens, np.frombuffer(ids, "<u4")) for ids in out]
        return pa.table([pa.array(rows, pa.int64()), pa.array(out, pa.binary()), pa.array(back, pa.binary())], schema=result)

    return table.select("chunk", "ids", "counts", "codes").groupBy("chunk").cogroup(answers.groupBy("chunk")).applyInArrow(assemble, "id long, ids binary, bytes binary")


def _looked_up(table: list[bytes], places: np.ndarray) -> bytes:
    """The entries at the places, one after the other; long rows a slice at a time."""
    return b"".join(b"".join(map(table.__getitem__, places[k : k + SLICE].tolist())) for k in range(0, len(places), SLICE))


def token_bytes(ranks: dict[bytes, int]) -> list[bytes]:
    """The table of token bytes, by id."""
    table = [b""] * (max(ranks.values(), default=-1) + 1)
    for token, rank in ranks.items():
        table[rank] = token
    return table


def decoded(vocabulary: Vocabulary, ids):
    """The bytes that a column of token ids stands for, by the table of token bytes."""
    ranks = vocabulary.ranks

    def decode(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        table = token_bytes(ranks.value)
        for batch in batches:
            yield pa.array([None if row is None else _looked_up(table, np.frombuffer(row, "<u4")) for row in batch.to_pylist()], pa.binary())

    return F.arrow_udf(decode, "binary").asNondeterministic()(ids)


def round_trip(docs: DataFrame, vocabulary: Vocabulary, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_tokens, ids (binary), bytes (binary)."""
    out = encode(docs, vocabulary, id_col=id_col, text_col=text_col)
    return out.select(id_back(F.col("id")).alias("doc_id"), (F.length("ids") / 4).cast("long").alias("n_tokens"), "ids", "bytes")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = round_trip(read(spark, sf_dir, "documents").select("doc_id", "text"), Vocabulary(spark))
    return out.select("doc_id", "n_tokens", F.sha2("ids", 256).alias("ids_sha256"), F.sha2("bytes", 256).alias("decoded_sha256"))


NAME = "op5_bpe"
SQL = None
