"""Exact substring dedup over documents by prefix-free parsing.

Triggers of a rolling hash cut each document into phrases, so equal passages parse into equal phrases.
The dictionary holds each distinct phrase once, with the `length - 1` bytes that the parse puts after
it: such an entry determines every string of `length` bytes that starts in it, so the order of corpus
suffixes by their first `length` bytes can be read off the entries alone. Strings are removed where a
smaller document starts the same string:

1. Dictionary. Every chunk of documents sends its distinct entries (128-bit names) with their
   smallest document to the range of their name, and gets back who is smaller. All strings of an
   entry that a smaller document holds go at once; only first occurrences stay open. A corpus that
   repeats itself shrinks here to its distinct entries. The runs that went are noted for the chunk, so
   that no later step parses or names entries again.
2. Anchors. Open strings of different entries can be equal where a copied passage begins, ends or
   was edited. Each has an anchor, the place of its least hash of `gram` bytes, and equal strings have
   equal anchors. Chunks send the hashes of their anchors and get back which ones other documents
   hold as well; nothing else can be shared.
3. Corpus order. Only the open bytes around shared anchors are sent, grouped by anchor. A task puts
   the suffixes of its pieces into the order of their first `length` bytes, by a suffix array built with
   prefix doubling over the bytes themselves, for suffixes that begin an open string; runs of equal rank
   are equal strings, and the smallest document of each run keeps its own. Anchors that only one document
   holds after all are left out.

Documents are written once, in buckets by chunk, and every answer comes back to its chunk's bucket:
texts are never shuffled. An anchor is in a row at most once a chunk and distinct piece; one that
over `most_pieces` documents hold is split, each of its strings being grouped by its own hash. A chunk's
texts lie one after the other and are hashed a block at a time, whatever their lengths.

Defined results: a null or empty text has no bytes. Rows of equal id are one document: they remove
nothing from one another. Null ids count as the smallest. Texts shorter than `length` lose nothing.
An empty table gives an empty result.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from orgspan.llm.common import arrow_schema, bucketed, id_back, id_of, packed, quoted, read, shuffle_partitions, stored, unpacked
from orgspan.llm.near_dedup import mix

ASKED = "bucket int, chunk long, blob binary"
ANSWERED = "chunk long, kind int, bucket int, blob binary"
PIECES = "key long, chunk long, id long, places binary, piece binary"
_TABLE = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
_BASE = 0xD6E8FEB86659FD93
_BLOCK = 1 << 20  # places in a block and a segment have 21 bits
STEP = 1 << 16  # strings whose hashes are worked out at a time: they stay in a processor's cache
HELD_BYTES = 8_000_000  # of pieces that a chunk looks through for equal ones at a time
#: Bytes of text a range of entries or of anchors stands for, about: what a task holds of one does not grow with the corpus.
RANGE_BYTES = 16_000_000
#: Rows of a chunk, by the most bytes of a text: a chunk has about 64 MB at most, or is one text.
CHUNK_ROWS = {16 << 10: 4096, 256 << 10: 256, 4 << 20: 16}


@lru_cache(maxsize=4)
def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[0] = 1
    return np.cumprod(out)


def rolling(body: np.ndarray, size: int) -> np.ndarray:
    """A 64-bit hash of every run of `size` bytes, equal for equal bytes wherever they stand."""
    n = len(body) - size + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    up, down = _powers(_BASE, _BLOCK + size), _powers(pow(_BASE, -1, 2**64), _BLOCK + size)
    out = []
    for at in range(0, n, _BLOCK):
        block = _TABLE[body[at : min(at + _BLOCK + size - 1, len(body))]]
        sums = np.empty(len(block) + 1, np.uint64)
        sums[0] = 0
        np.cumsum(block * up[: len(block)], out=sums[1:])
        out.append(mix((sums[size:] - sums[:-size]) * down[: len(block) - size + 1]))
    return out[0] if len(out) == 1 else np.concatenate(out)


def least_places(hashes: np.ndarray, width: int) -> np.ndarray:
    """Of every `width` neighbours the place of the least (by the bits that places leave free), the leftmost of equal ones, by doubling."""
    mask = np.uint64((1 << 21) - 1)
    values, done = (hashes & ~mask) | np.arange(len(hashes), dtype=np.uint64), 1
    while done < width:
        step = min(done, width - done)
        values = np.minimum(values[:-step], values[step:])
        done += step
    return (values & mask).astype(np.int32)


def within(begins: np.ndarray, ends: np.ndarray, n: int) -> np.ndarray:
    """Marks of the n places that lie in one of the runs, which are in order and do not meet."""
    edges = np.empty(2 * len(begins) + 2, np.int64)
    edges[0], edges[1:-1:2], edges[2:-1:2], edges[-1] = 0, begins, ends, n
    marks = np.zeros(len(edges) - 1, bool)
    marks[1::2] = True
    return np.repeat(marks, np.diff(edges))


def slices(data: np.ndarray, begins: np.ndarray, sizes: np.ndarray) -> pa.Array:
    """The runs of bytes that begin there."""
    offsets = np.zeros(len(sizes) + 1, np.int64)
    np.cumsum(sizes, out=offsets[1:])
    taken = data[np.repeat(begins - offsets[:-1], sizes) + np.arange(offsets[-1])]
    return pa.Array.from_buffers(pa.binary(), len(sizes), [None, pa.py_buffer(offsets.astype(np.int32)), pa.py_buffer(taken)])


def bytes_of(values: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a binary array without nulls, one value after the other, and where each begins and the last ends."""
    kind = np.int64 if pa.types.is_large_binary(values.type) else np.int32
    offsets = np.frombuffer(values.buffers()[1], kind)[values.offset : values.offset + len(values) + 1].astype(np.int64) if len(values) else np.zeros(1, np.int64)
    data = np.frombuffer(values.buffers()[2] or b"", np.uint8)[offsets[0] : offsets[-1]]
    return data, offsets - offsets[0]


def squeeze(*arrays: np.ndarray) -> bytes:
    """Arrays of one length, compressed byte plane by byte plane, one after the other."""
    planes = [np.ascontiguousarray(a.view(np.uint8).reshape(-1, a.itemsize).T).tobytes() for a in arrays]
    return zstandard.ZstdCompressor(level=3).compress(b"".join(planes))


def spread(blob: bytes, *kinds) -> list[np.ndarray]:
    raw = np.frombuffer(zstandard.ZstdDecompressor().decompress(blob), np.uint8)
    sizes = [np.dtype(k).itemsize for k in kinds]
    n, out, at = len(raw) // sum(sizes), [], 0
    for kind, size in zip(kinds, sizes, strict=True):
        out.append(np.ascontiguousarray(raw[at : at + size * n].reshape(size, n).T).view(kind).ravel())
        at += size * n
    return out


def buckets_of(hashes: np.ndarray, ranges: int) -> np.ndarray:
    """The range of each hash; ranges are in the order of hashes."""
    return ((hashes >> np.uint64(32)) * np.uint64(ranges) >> np.uint64(32)).astype(np.int64)


def by_bucket(chunk: int, buckets: np.ndarray, *arrays: np.ndarray) -> pa.Table:
    """Rows of ASKED: arrays cut where the bucket changes."""
    cuts = np.flatnonzero(np.diff(buckets)) + 1
    begins, ends = np.r_[0, cuts], np.r_[cuts, len(buckets)]
    if not len(buckets):
        begins = ends = np.empty(0, np.int64)
    blobs = [squeeze(*(a[lo:hi] for a in arrays)) for lo, hi in zip(begins.tolist(), ends.tolist(), strict=True)]
    columns = buckets[begins] if len(begins) else [], [chunk] * len(blobs), blobs
    return pa.table([pa.array(c, t) for c, t in zip(columns, arrow_schema(ASKED).types, strict=True)], schema=arrow_schema(ASKED))


class Chunk:
    """One chunk's texts, one after the other, its distinct dictionary entries, and what is known of them so far.

    `segments` has a row (text, begin, end) for every `segment` strings of a text; a string is named by the place in all
    of the chunk's bytes where it begins.
    """

    def __init__(self, texts: pa.Table, length: int, gram: int, every: int, ranges: int, segment: int = _BLOCK):
        self.length, self.gram, self.every, self.ranges = length, gram, every, ranges
        self.name = texts.column("chunk")[0].as_py()
        order, bodies = np.argsort(texts.column("at").to_numpy()), texts.column("body").combine_chunks()
        self.ids = texts.column("id").to_numpy()[order]
        self.body, self.offsets = bytes_of(bodies if (order == np.arange(len(order))).all() else bodies.take(pa.array(order)))
        strings = np.maximum(np.diff(self.offsets) - length + 1, 0)
        count = -(-strings // segment)
        text = np.repeat(np.arange(len(strings)), count)
        at = segment * (np.arange(len(text)) - np.repeat(np.cumsum(count) - count, count))
        self.segments = np.column_stack([text, self.offsets[text] + at, self.offsets[text] + np.minimum(at + segment, strings[text])])
        held = np.flatnonzero(strings)
        self.strings = within(self.offsets[held], self.offsets[held] + strings[held], len(self.body))

    def text_of(self, places: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.offsets[:-1], places, "right") - 1

    def phrases(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Segments, begins of phrases, and of what comes after each; only phrases in which strings of `length` bytes start."""
        found = [self.segments[:, 1]]
        for lo in range(0, len(self.body), STEP):
            hits = np.flatnonzero(rolling(self.body[lo : lo + STEP + 11], 12) < np.uint64(2**64 // self.every)) + lo
            found.append(hits[self.strings[hits]])
        begins = np.unique(np.concatenate(found))
        number = np.searchsorted(self.segments[:, 1], begins, "right") - 1
        return number, begins, np.minimum(np.append(begins[1:], len(self.body)), self.segments[number, 2])

    def entries(self) -> tuple[np.ndarray, ...]:
        """Names of the distinct entries, in their order, and the smallest document of each; begin, end, document and entry of each phrase."""
        number, starts, stops = self.phrases()
        view, last = memoryview(self.body), self.length - 1
        digests = bytearray()
        for k in range(0, len(starts), STEP):
            digests += b"".join([xxhash.xxh3_128_digest(view[i:j]) for i, j in zip(starts[k : k + STEP].tolist(), (stops[k : k + STEP] + last).tolist(), strict=True)])
        h = np.frombuffer(digests, np.uint64).reshape(-1, 2)
        owner = self.ids[self.segments[number, 0]]
        by = np.argsort(h[:, 0], kind="stable")  # an entry is here twice if another one has the same first half: that costs a row only
        fresh = np.ones(len(by), bool)
        fresh[1:] = (h[by[1:]] != h[by[:-1]]).any(1)
        entry = np.empty(len(by), np.int64)
        entry[by] = np.cumsum(fresh) - 1
        first = np.flatnonzero(fresh)
        return h[by[first]], np.minimum.reduceat(owner[by], first) if len(first) else owner, starts, stops, owner, entry

    def asked(self) -> pa.Table:
        """The distinct entries by range, with their smallest document."""
        names, least = self.entries()[:2]
        high = np.ascontiguousarray(names[:, 0])
        return by_bucket(self.name, buckets_of(high, self.ranges), high, np.ascontiguousarray(names[:, 1]), least)

    def learn(self, answers: pa.Table, entries: bool = True) -> None:
        """Takes in what the ranges said: kind 1, smaller documents of entries; kind 2, shared anchors; kind 3, removed runs; kind 4, runs of removed entries.

        Only kind 1 needs the entries; a step that is told kind 4 does without them.
        """
        self.shared, self.runs, gone = [], defaultdict(list), [np.empty((0, 2), np.int64)]
        if entries:
            names, least, starts, stops, owner, entry = self.entries()
            first = np.searchsorted(buckets_of(np.ascontiguousarray(names[:, 0]), self.ranges), np.arange(self.ranges))
        for kind, bucket, blob in zip(*(answers.column(c).to_pylist() for c in ("kind", "bucket", "blob")), strict=True):
            if kind == 1:
                at, smaller = spread(blob, np.uint32, np.int64)
                least[first[bucket] + at] = smaller
            elif kind == 2:
                self.shared.append(spread(blob, np.uint64, np.uint8))
            elif kind == 3:
                for text, at, n in np.frombuffer(blob, np.int64).reshape(-1, 3).tolist():
                    self.runs[text].append((at, n))
            else:
                gone.append(np.column_stack(spread(blob, np.int64, np.int64)))
        if entries:
            marks = owner > least[entry]
            begins, ends = starts[marks], stops[marks]
            apart = begins[1:] != ends[:-1]  # strings of two texts never meet
            gone.append(np.column_stack([begins[np.r_[True, apart]], ends[np.r_[apart, True]]]) if len(begins) else gone[0])
        #: begins and ends of the runs of strings that went with their entries
        self.gone = np.concatenate(gone)

    def open_strings(self) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
        """Block by block, where strings are open: begin of the block, which strings are open, their anchors' places, hashes by place."""
        gone = within(self.gone[:, 0], self.gone[:, 1], len(self.strings))
        for lo in range(0, len(self.body) - self.length + 1, STEP):
            body = self.body[lo : lo + STEP + self.length - 1]
            own = slice(lo, lo + len(body) - self.length + 1)
            here = self.strings[own] & ~gone[own]
            if here.any():
                hashes = rolling(body, self.gram)
                yield lo, here, least_places(hashes, self.length - self.gram + 1), hashes

    def anchors(self) -> tuple[np.ndarray, np.ndarray]:
        """Distinct anchor hashes of open strings, sorted, and how many texts hold each."""
        found, texts = [], []
        for lo, open_, places, hashes in self.open_strings():
            chosen = places[open_]
            fresh = np.empty(len(chosen), bool)
            fresh[0], fresh[1:] = True, chosen[1:] != chosen[:-1]
            chosen = chosen[fresh]
            found.append(hashes[chosen])
            texts.append(self.text_of(chosen + lo).astype(np.int32))
        if not found:
            return np.empty(0, np.uint64), np.empty(0, np.int64)
        keys, texts = np.concatenate(found), np.concatenate(texts)
        del found
        order = np.argsort(keys, kind="stable")  # texts stay in order
        keys, texts = keys[order], texts[order]
        fresh = np.ones(len(keys), bool)
        fresh[1:] = keys[1:] != keys[:-1]
        apart = fresh.copy()
        apart[1:] |= texts[1:] != texts[:-1]
        at = np.flatnonzero(fresh)
        return keys[at], np.add.reduceat(apart.astype(np.int64), at)

    def asked_anchors(self) -> pa.Table:
        """The anchors by range; and under a bucket below 0, for the steps to come, the runs that went with their entries."""
        keys, counts = self.anchors()
        asked = by_bucket(self.name, buckets_of(keys, self.ranges), keys, np.floor(np.log2(np.maximum(counts, 1))).astype(np.uint8))
        own = np.full(len(self.gone), -1 - self.name % self.ranges)
        return pa.concat_tables([asked, by_bucket(self.name, own, np.ascontiguousarray(self.gone[:, 0]), np.ascontiguousarray(self.gone[:, 1]))])

    def pieces(self) -> pa.Table:
        """Rows of PIECES: each distinct run of open strings around a shared anchor, with where it stands."""
        keys, split_too = (np.concatenate([f[k] for f in self.shared]) if self.shared else np.empty(0, t) for k, t in ((0, np.uint64), (1, np.uint8)))
        order = np.argsort(keys)
        keys, split_too = keys[order], split_too[order] == 2
        out = [pa.table([pa.array([], t) for t in arrow_schema(PIECES).types], schema=arrow_schema(PIECES))]
        held: list[tuple] = []
        size = 0
        single: dict[tuple[int, bytes], list[int]] = defaultdict(list)
        for lo, open_, places, hashes in self.open_strings() if len(keys) else ():
            # runs of open strings with one anchor, and which of these anchors are shared
            turns = np.empty(len(places) + 1, bool)
            turns[0] = turns[-1] = True
            turns[1:-1] = (places[1:] != places[:-1]) | (open_[1:] != open_[:-1])
            edges = np.flatnonzero(turns)
            runs = open_[edges[:-1]]
            begins, ends = edges[:-1][runs], edges[1:][runs]
            names = hashes[places[begins]]
            where = np.minimum(np.searchsorted(keys, names), len(keys) - 1)
            shared = keys[where] == names
            each = shared & split_too[where]
            for a, b in zip((begins[each] + lo).tolist(), (ends[each] + lo).tolist(), strict=True):
                for k in range(a, b):
                    string = self.body[k : k + self.length].tobytes()
                    single[xxhash.xxh3_64_intdigest(string) - 2**63, string].append(k)
            shared &= ~each
            held.append((names[shared].view(np.int64), begins[shared] + lo, ends[shared] - begins[shared] + self.length - 1))
            size += int(held[-1][2].sum())
            if size > HELD_BYTES:
                out.append(self._rows(*(np.concatenate(x) for x in zip(*held, strict=True))))
                held, size = [], 0
        if held:
            out.append(self._rows(*(np.concatenate(x) for x in zip(*held, strict=True))))
        if single:
            counts = [len(places) for places in single.values()]
            out.append(self._placed(np.array([key for key, _ in single]), np.array(counts), np.concatenate([np.array(x) for x in single.values()]), pa.array([string for _, string in single], pa.binary())))
        return pa.concat_tables(out)

    def _rows(self, names: np.ndarray, begins: np.ndarray, sizes: np.ndarray) -> pa.Table:
        """Rows of PIECES: equal pieces, which have equal anchors, are one row."""
        found = slices(self.body, begins, sizes).dictionary_encode()
        which = found.indices.to_numpy()
        order, counts = np.argsort(which, kind="stable"), np.bincount(which, minlength=len(found.dictionary))
        return self._placed(names[order[np.cumsum(counts) - counts]], counts, begins[order], found.dictionary)

    def _placed(self, keys: np.ndarray, counts: np.ndarray, begins: np.ndarray, pieces: pa.Array) -> pa.Table:
        """Rows of PIECES, each of which stands at so many of the places in turn."""
        text = self.text_of(begins)
        stands = np.column_stack([self.ids[text], text, begins - self.offsets[text]]).astype(np.int64)
        first = np.cumsum(counts) - counts
        least = np.minimum.reduceat(stands[:, 0], first) if len(first) else np.empty(0, np.int64)
        places = pa.Array.from_buffers(pa.binary(), len(keys), [None, pa.py_buffer(np.r_[0, 24 * np.cumsum(counts)].astype(np.int32)), pa.py_buffer(stands)])
        return pa.table([pa.array(keys, pa.int64()), pa.array(np.full(len(keys), self.name, np.int64)), pa.array(least), places, pieces], schema=arrow_schema(PIECES))

    def stripped(self) -> list[tuple[bytes, int, int, int] | None]:
        """Of each text, in the order of `at`: bytes that stay, bytes, removed bytes, removed runs; None where it stays whole."""
        told = np.array([(text, at, n) for text, runs in self.runs.items() for at, n in runs], np.int64).reshape(-1, 3)
        begins = np.r_[self.gone[:, 0], self.offsets[told[:, 0]] + told[:, 1]]
        ends = np.r_[self.gone[:, 1], self.offsets[told[:, 0]] + told[:, 1] + told[:, 2]] + self.length - 1
        out: list = [None] * len(self.ids)
        if not len(begins):
            return out
        order = np.argsort(begins)
        begins, ends, text = begins[order], np.maximum.accumulate(ends[order]), self.text_of(begins[order])
        apart = (begins[1:] > ends[:-1]) | (text[1:] != text[:-1])  # no string reaches into the next text
        begins, ends, text = begins[np.r_[True, apart]], ends[np.r_[apart, True]], text[np.r_[True, apart]]
        cuts = np.flatnonzero(np.r_[True, text[1:] != text[:-1], True])
        away = np.r_[0, np.cumsum(ends - begins)][cuts]
        view, offsets, begins, ends = memoryview(self.body), self.offsets.tolist(), begins.tolist(), ends.tolist()
        for k, number in enumerate(text[cuts[:-1]].tolist()):
            own = slice(cuts[k], cuts[k + 1])
            stay = b"".join([view[i:j] for i, j in zip([offsets[number], *ends[own]], [*begins[own], offsets[number + 1]], strict=True)])
            out[number] = stay, offsets[number + 1] - offsets[number], int(away[k + 1] - away[k]), int(cuts[k + 1] - cuts[k])
        return out


def smaller_documents(rows: pa.Table) -> pa.Table:
    """Of one range's entries: for each chunk the entries that a smaller document of another chunk holds."""
    chunks, blobs = rows.column("chunk").to_pylist(), rows.column("blob").to_pylist()
    parts = [spread(b, np.uint64, np.uint64, np.int64) for b in blobs]
    n = np.array([len(p[0]) for p in parts])
    h1, h2, ids = (np.concatenate([p[k] for p in parts]) for k in range(3))
    order = np.lexsort((ids, h2, h1))
    fresh = np.r_[True, (h1[order[1:]] != h1[order[:-1]]) | (h2[order[1:]] != h2[order[:-1]])]
    least = np.empty(len(order), np.int64)
    least[order] = ids[order[fresh]][np.cumsum(fresh) - 1]
    out, at = [], 0
    for chunk, size in zip(chunks, n.tolist(), strict=True):
        own = slice(at, at + size)
        where = np.flatnonzero(least[own] < ids[own])
        if len(where):
            out.append((chunk, 1, rows.column("bucket")[0].as_py(), squeeze(where.astype(np.uint32), least[own][where])))
        at += size
    return _answers(out)


def shared_anchors(rows: pa.Table, most_pieces: int) -> pa.Table:
    """Of one range's anchors: for each chunk which ones several texts hold (1), and which so many that they are split (2).

    What a chunk has sent to itself, below bucket 0, goes back as it is, as kind 4.
    """
    bucket = rows.column("bucket")[0].as_py()
    if bucket < 0:
        return _answers([(chunk, 4, bucket, blob) for chunk, blob in zip(*(rows.column(c).to_pylist() for c in ("chunk", "blob")), strict=True)])
    chunks = rows.column("chunk").to_pylist()
    parts = [spread(b, np.uint64, np.uint8) for b in rows.column("blob").to_pylist()]
    keys, counts = np.concatenate([p[0] for p in parts]), np.exp2(np.concatenate([p[1] for p in parts]).astype(float))
    order = np.argsort(keys, kind="stable")
    group = np.cumsum(np.r_[True, keys[order[1:]] != keys[order[:-1]]]) - 1
    total = np.bincount(group, counts[order])
    flags = np.empty(len(keys), np.uint8)
    flags[order] = ((total >= 2).astype(np.uint8) + (total > most_pieces).astype(np.uint8))[group]
    out, at = [], 0
    for chunk, part in zip(chunks, parts, strict=True):
        own = flags[at : at + len(part[0])]
        if own.any():
            out.append((chunk, 2, bucket, squeeze(part[0][own > 0], own[own > 0])))
        at += len(own)
    return _answers(out)


def _answers(rows: list[tuple]) -> pa.Table:
    schema = arrow_schema(ANSWERED)
    return pa.table([pa.array([r[k] for r in rows], t) for k, t in enumerate(schema.types)], schema=schema)


def suffix_ranks(text: np.ndarray, length: int, wanted: np.ndarray | None = None) -> np.ndarray:
    """Ranks of the suffixes in the order of their first `length` bytes (8 or more): equal for equal strings only.

    Prefix doubling, begun at eight bytes; places with fewer than `length` bytes after them are left out. With `wanted`,
    marks of these places, only they have ranks, and each doubling ranks only the places that the next one asks for.
    """
    steps, done = [], 8
    while done < length:
        steps.append(min(done, length - done))
        done += steps[-1]
    needs = [np.ones(max(len(text) - length + 1, 0), bool) if wanted is None else wanted]
    for step in reversed(steps):  # of every doubling, the places whose ranks the following one reads
        need = np.zeros(len(needs[-1]) + step, bool)
        need[:-step] = needs[-1]
        need[step:] |= needs[-1]
        needs.append(need)
    n = len(needs[-1])
    at = np.flatnonzero(needs.pop())
    value = np.ndarray((n,), ">u8", text[: n + 7].tobytes(), strides=(1,))[at].astype(np.uint64)
    rank = np.zeros(n, np.uint64)
    rank[at] = dense(value)
    for step in steps:
        at = np.flatnonzero(needs.pop())
        value = (rank[at] << np.uint64(32)) | rank[at + step]
        rank = np.zeros(len(rank) - step, np.uint64)
        rank[at] = dense(value)
    return rank


def dense(values: np.ndarray) -> np.ndarray:
    """The rank of each value among the different ones."""
    order = np.argsort(values)
    values = values[order]
    fresh = np.zeros(len(values), np.uint64)
    fresh[1:] = values[1:] != values[:-1]
    out = np.empty(len(values), np.uint64)
    out[order] = np.cumsum(fresh)
    return out


def removed_runs(rows: pa.Table, length: int) -> Iterator[tuple[int, bytes]]:
    """(chunk, runs): for every place of a piece the runs (text, begin, strings) that a smaller document starts as well.

    rows are rows of PIECES in the order of their keys.
    """
    counts = pc.binary_length(rows.column("places")).to_numpy() // 24
    ids = bytes_of(rows.column("places").combine_chunks())[0].view(np.int64)[::3]
    keys = rows.column("key").to_numpy()
    first = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
    stand = (np.cumsum(counts) - counts)[first]
    several = np.minimum.reduceat(ids, stand) < np.maximum.reduceat(ids, stand)  # of each key; a document takes nothing from itself
    if not several.all():
        rows = rows.filter(pa.array(np.repeat(several, np.diff(np.append(first, len(keys))))))
        if not rows.num_rows:
            return
    chunks, counts = rows.column("chunk").to_numpy(), pc.binary_length(rows.column("places")).to_numpy() // 24
    stands = bytes_of(rows.column("places").combine_chunks())[0].view(np.int64).reshape(-1, 3)
    found = rows.column("piece").combine_chunks().dictionary_encode()  # pieces that chunks share stand in the suffix array once
    which = found.indices.to_numpy()
    least = np.full(len(found.dictionary), np.iinfo(np.int64).max)
    np.minimum.at(least, which, rows.column("id").to_numpy())
    text, begins = bytes_of(found.dictionary)
    sizes = np.diff(begins)
    strings = sizes - length + 1  # of each entry
    wanted = within(begins[:-1], begins[:-1] + strings, len(text))[: len(text) - length + 1]
    rank, owner = suffix_ranks(text, length, wanted)[wanted].astype(np.int64), np.repeat(least, strings)
    first = np.full(int(rank.max()) + 1, np.iinfo(np.int64).max)
    np.minimum.at(first, rank, owner)
    smallest, offsets = first[rank], np.r_[0, np.cumsum(strings)]
    # every place of every piece, string by string
    row = np.repeat(np.arange(len(counts)), counts)
    entry = which[row]
    sizes = strings[entry]
    begins = np.cumsum(sizes) - sizes
    string = np.arange(sizes.sum()) + np.repeat(offsets[entry] - begins, sizes)
    away = smallest[string] < np.repeat(stands[:, 0], sizes)
    opens, closes = away.copy(), away.copy()
    opens[1:] &= ~away[:-1]
    closes[:-1] &= ~away[1:]
    opens[begins] = away[begins]
    closes[begins + sizes - 1] = away[begins + sizes - 1]
    first, last = np.flatnonzero(opens), np.flatnonzero(closes)
    place = np.searchsorted(begins, first, "right") - 1
    owner, runs = chunks[row[place]], np.column_stack([stands[place, 1], stands[place, 2] + first - begins[place], last - first + 1])
    order = np.argsort(owner, kind="stable")
    for part in np.split(order, np.flatnonzero(np.diff(owner[order])) + 1) if len(order) else ():
        yield int(owner[part[0]]), runs[part].tobytes()


def ordered_pieces(pieces: DataFrame, length: int, slice_bytes: int) -> DataFrame:
    """Answers of kind 3: pieces in ranges of their key, a bounded slice of whole keys at a time."""
    rows = pieces.repartition(shuffle_partitions(pieces.sparkSession), "key").sortWithinPartitions("key")

    def emit(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        size = 0

        def done() -> list[pa.RecordBatch]:
            return _answers([(chunk, 3, 0, blob) for chunk, blob in removed_runs(pa.Table.from_batches(held), length)]).to_batches()

        for batch in batches:
            while batch.num_rows:
                keys, sizes = batch.column("key").to_numpy(), np.cumsum(pc.binary_length(batch.column("piece")).to_numpy())
                # all of the slice that fits, and the rest of its last key
                fits = int(np.searchsorted(sizes, slice_bytes - size, "right"))
                last = keys[fits] if fits < len(keys) else None
                own = len(keys) if last is None else int(np.searchsorted(keys, held[-1].column("key")[-1].as_py() if not fits and held else last, "right"))
                if own:
                    held.append(batch.slice(0, own))
                    size += int(sizes[own - 1])
                batch = batch.slice(own)
                if batch.num_rows:
                    yield from done()
                    held, size = [], 0
        if held:
            yield from done()

    return rows.mapInArrow(emit, ANSWERED)


def chunk_of(body: Column) -> Column:
    """The chunk of a row: neighbours of one partition, fewer where texts are longer."""
    number, size = F.monotonically_increasing_id(), F.length(body)
    chunk = F.xxhash64(number)
    for k, (most, rows) in reversed(list(enumerate(CHUNK_ROWS.items()))):
        chunk = F.when(size <= most, F.xxhash64(F.floor(number / rows), F.lit(k))).otherwise(chunk)
    return chunk


def ranges_of(texts: DataFrame, least: int) -> int:
    """Ranges of hashes: one for each RANGE_BYTES of text, and no fewer than `least`; a task takes them one after the other."""
    total = texts.agg(F.coalesce(F.sum(F.length("body").cast("long")), F.lit(0))).first()[0]
    return max(least, -(-total // RANGE_BYTES))


def dedup_substrings(docs: DataFrame, length: int = 50, gram: int = 24, every: int = 64, id_col: str = "doc_id", text_col: str = "text", out: str = "_kept", most_pieces: int = 65_536, slice_bytes: int = 4_000_000) -> DataFrame:
    """docs with a column `out`: the bytes that stay, how many there were, how many went, in how many runs. length is 24 or more."""
    spark = docs.sparkSession
    rows = docs.select(packed(docs).alias("row"), id_of(id_col).alias("id"))
    body = F.coalesce(F.col(f"row.{quoted(text_col)}").cast("binary"), F.lit(bytearray()))
    table = bucketed(rows.withColumns({"chunk": chunk_of(body), "at": F.monotonically_increasing_id()}), "chunk")
    texts = table.select("chunk", "at", "id", body.alias("body"))

    ranges = ranges_of(texts, shuffle_partitions(spark))

    def chunk(rows: pa.Table) -> Chunk:
        return Chunk(rows, length, gram, every, ranges)

    def told(rows: pa.Table, answers: pa.Table, entries: bool = False) -> Chunk:
        own = chunk(rows)
        own.learn(answers, entries)
        return own

    asked = texts.groupBy("chunk").applyInArrow(lambda t: chunk(t).asked(), ASKED)
    first = stored(asked.groupBy("bucket").applyInArrow(smaller_documents, ANSWERED))
    grouped = lambda answers: texts.groupBy("chunk").cogroup(answers.groupBy("chunk"))
    anchors = grouped(first).applyInArrow(lambda t, a: told(t, a, entries=True).asked_anchors(), ASKED)
    second = stored(anchors.groupBy("bucket").applyInArrow(lambda t: shared_anchors(t, most_pieces), ANSWERED))
    pieces = grouped(second).applyInArrow(lambda t, a: told(t, a).pieces(), PIECES)
    third = stored(ordered_pieces(pieces, length, slice_bytes))
    kept = pa.struct([("kept", pa.binary()), ("bytes", pa.int64()), ("removed", pa.int64()), ("spans", pa.int64())])

    def strip(rows: pa.Table, answers: pa.Table) -> pa.Table:
        row = rows.column("row").combine_chunks()
        bodies = pc.fill_null(row.field(docs_columns.index(text_col)).cast(pa.binary()), b"")
        found = told(rows.append_column("body", bodies), answers).stripped()
        values: list = [None] * rows.num_rows
        for k, place in enumerate(np.argsort(rows.column("at").to_numpy()).tolist()):
            body = bodies[place].as_py() if found[k] is None else b""
            values[place] = dict(zip(kept.names, found[k] or (body, len(body), 0, 0), strict=True))
        return pa.table([row, pa.array(values, kept)], names=["row", "kept"])

    docs_columns = docs.columns
    result = T.StructType([T.StructField("row", table.schema["row"].dataType), T.StructField("kept", T._parse_datatype_string("kept binary, bytes long, removed long, spans long"))])
    stripped = table.select("chunk", "at", "id", "row").groupBy("chunk").cogroup(second.where("kind = 4").unionByName(third).groupBy("chunk")).applyInArrow(strip, result)
    return stripped.select(*[c for c, name in zip(unpacked(docs, "row"), docs.columns, strict=True) if name != out], F.col("kept").alias(out))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = dedup_substrings(read(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select(id_back(id_of()).alias("doc_id"), F.col("_kept.bytes").alias("n_bytes"), F.col("_kept.removed").alias("n_removed"), F.col("_kept.spans").alias("n_spans"), F.sha2("_kept.kept", 256).alias("kept_sha256"))


NAME = "op7_substring_dedup"
SQL = None
