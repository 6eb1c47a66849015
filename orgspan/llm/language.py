"""Language identification by prediction by partial matching: exact code lengths under frozen statistics.

Per language a tree of byte contexts of order 0 to 4 counts what follows each context; bytes are all 256,
ASCII letters lower-cased. Its order varies: a context of three or four bytes is a node only if the language's
sample holds it `min_count` times. A byte that a context has seen costs its share of the context's counts; one
unseen costs an escape (as likely as the context has different successors) and is then coded by the next
shorter context, at last uniformly over 256 bytes. A context that is no node is passed over for free. The
language with the shortest code for the whole text wins.

The frozen trees become sorted tables: for every (context, byte) that some language has seen, its resolved
cost in each language, and for every context the cost of its escape. A text's exact code length is a sum of
table entries; a byte goes down one order only where no language has seen it in its context. Languages are
scored in groups of `together`, so a table has at most as many columns.

Learning: documents with a language whose crc32(doc_id) mod 4 is not 2, of each language all rows whose hash falls
below sample / rows of that language, hence about `sample` texts at most. Counting is distributed; the driver sees counts
only, one language at a time, and keeps the nodes. Languages are at most `most_languages` (an error beyond).

Defined results: `und` with score 0 where the text is null, empty or has no letter, or where there
was nothing to learn from. Otherwise the score is the winner's posterior under equal priors. Ties
go to the language that sorts first.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from orgspan.llm.common import LOWER_BYTES, arrow_schema, body_of, bounded_rows, read, rows_of, stored
from orgspan.llm.toxicity import held_out

ORDER = 4
PIECE = 1_000_000


def symbols(body: bytes) -> Iterator[np.ndarray]:
    """For each byte the number made of the ORDER bytes before it and itself, in pieces of a long text; zeros stand before the text."""
    before = np.zeros(ORDER, np.uint64)
    for at in range(0, len(body), PIECE):
        codes = np.concatenate([before, np.frombuffer(body[at : at + PIECE].translate(LOWER_BYTES), np.uint8).astype(np.uint64)])
        packed = np.zeros(len(codes) - ORDER, np.uint64)
        for k in range(ORDER + 1):
            packed = (packed << np.uint64(8)) | codes[k : len(codes) - ORDER + k]
        yield packed
        before = codes[-ORDER:]


def lower_part(packed: np.ndarray, order: int) -> np.ndarray:
    return packed & np.uint64((1 << 8 * (order + 1)) - 1)


def _summed(keys: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    known, at = np.unique(keys, return_inverse=True)
    return known, np.bincount(at, n, len(known))


def _found(table: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where the keys stand in a sorted table, and whether they do."""
    if not len(table):
        return np.zeros(len(keys), np.int64), np.zeros(len(keys), bool)
    at = np.minimum(np.searchsorted(table, keys), len(table) - 1)
    return at, table[at] == keys


class Tree:
    """One language's nodes by order: contexts with their escape, and (context, byte) with the bits of the byte there."""

    def __init__(self, keys: np.ndarray, n: np.ndarray, min_count: int):
        self.symbols, self.bits, self.contexts, self.escapes = [], [], [], []
        for order in range(ORDER + 1):
            seen, count = _summed(lower_part(keys, order), n)
            above = seen >> np.uint64(8)
            contexts, at = np.unique(above, return_inverse=True)
            total, kinds = np.bincount(at, count, len(contexts)), np.bincount(at, minlength=len(contexts))
            keep = (total >= min_count) | (order < 3)
            self.contexts.append(contexts[keep])
            self.escapes.append(-np.log2(kinds[keep] / (total + kinds)[keep]))
            self.symbols.append(seen[keep[at]])
            self.bits.append((-np.log2(count / (total + kinds)[at]))[keep[at]])

    def cost(self, keys: np.ndarray, order: int) -> np.ndarray:
        """Bits of each (context, byte) of this order, with the escapes to shorter contexts."""
        if order < 0:
            return np.full(len(keys), 8.0)
        at, seen = _found(self.symbols[order], keys)
        out = np.zeros(len(keys))
        out[seen] = self.bits[order][at[seen]]
        rest = np.flatnonzero(~seen)
        if len(rest):
            where, node = _found(self.contexts[order], keys[rest] >> np.uint64(8))
            out[rest] = np.where(node, self.escapes[order][where] if len(self.escapes[order]) else 0.0, 0.0) + self.cost(lower_part(keys[rest], order - 1), order - 1)
        return out


class Group:
    """Sorted tables of a few languages: what any of them has seen, with every one's cost."""

    def __init__(self, trees: list[Tree]):
        self.symbols, self.costs, self.contexts, self.escapes = [], [], [], []
        for order in range(ORDER + 1):
            keys = np.unique(np.concatenate([t.symbols[order] for t in trees]))
            self.symbols.append(keys)
            self.costs.append(np.stack([t.cost(keys, order) for t in trees], 1).astype(np.float32))
            contexts = np.unique(np.concatenate([t.contexts[order] for t in trees]))
            columns = []
            for t in trees:
                at, node = _found(t.contexts[order], contexts)
                columns.append(np.where(node, t.escapes[order][at], 0.0))
            self.contexts.append(contexts)
            self.escapes.append(np.stack(columns, 1).astype(np.float32))

    def bits(self, packed: np.ndarray) -> np.ndarray:
        total = np.zeros(self.costs[0].shape[1])
        for order in range(ORDER, -1, -1):
            keys = lower_part(packed, order)
            at, seen = _found(self.symbols[order], keys)
            total += self.costs[order][at[seen]].sum(0, dtype=np.float64)
            packed = packed[~seen]
            if not len(packed):
                return total
            at, node = _found(self.contexts[order], keys[~seen] >> np.uint64(8))
            total += self.escapes[order][at[node]].sum(0, dtype=np.float64)
        return total + 8.0 * len(packed)


class Trees:
    def __init__(self, languages: list[str], trees: list[Tree], together: int):
        self.languages, self.groups = languages, [Group(trees[k : k + together]) for k in range(0, len(trees), together)]

    def bits(self, body: bytes) -> np.ndarray:
        """Code length of the text in each language."""
        total = np.zeros(len(self.languages))
        for packed in symbols(body):
            total += np.concatenate([g.bits(packed) for g in self.groups])
        return total

    def predict(self, body: bytes) -> tuple[str, float]:
        if not self.languages or not any(c.isalpha() for c in body.decode("utf-8", "replace")):
            return "und", 0.0
        bits = self.bits(body)
        best = int(bits.argmin())
        return self.languages[best], float(1 / np.exp2(np.clip(bits[best] - bits, -1000, 0)).sum())


def learn(docs: DataFrame, sample: int = 1000, min_count: int = 2, most_languages: int = 100, together: int = 8, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> Trees:
    rows = docs.where(~held_out(4, 2, id_col) & F.col(lang_col).isNotNull()).select(F.col(lang_col).cast("string").alias("lang"), F.col(id_col).alias("key"), body_of(text_col).alias("body"))
    sizes = {r.lang: r.n for r in bounded_rows(rows.groupBy("lang").agg(F.count("*").alias("n")), most_languages, "languages")}
    languages = sorted(sizes)
    if not languages:
        return Trees([], [], together)
    rate = F.coalesce(*[F.when(F.col("lang") == k, F.lit(min(1.0, sample / n))) for k, n in sizes.items()])
    picked = rows.where(F.pmod(F.xxhash64("key", F.lit(8)), F.lit(1_000_000)) < rate * 1_000_000).select("lang", "body")
    schema = arrow_schema("lang string, at long, n long")

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list[np.ndarray]] = {}
        size = 0

        def flush() -> Iterator[pa.RecordBatch]:
            for lang, parts in held.items():
                at, n = np.unique(np.concatenate(parts), return_counts=True)
                yield pa.record_batch([pa.array([lang] * len(at)), pa.array(at.astype(np.int64)), pa.array(n.astype(np.int64))], schema=schema)
            held.clear()

        for batch in batches:
            for lang, body in rows_of(batch, "lang", "body"):
                if body:
                    held.setdefault(lang, []).extend(symbols(body))
                size += len(body)
                if size > 4_000_000:
                    yield from flush()
                    size = 0
        yield from flush()

    summed = stored(picked.mapInArrow(count, "lang string, at long, n long").groupBy("lang", "at").agg(F.sum("n").alias("n")))
    trees = []
    for lang in languages:  # no more rows than its sample has bytes
        table = summed.where(F.col("lang") == lang).select("at", "n").toArrow()
        trees.append(Tree(table.column("at").to_numpy().astype(np.uint64), table.column("n").to_numpy().astype(float), min_count))
    return Trees(languages, trees, together)


def with_language(docs: DataFrame, trees: Trees, text_col: str = "text", out: str = "_language") -> DataFrame:
    """docs with a column `out`: the language and its score."""
    held = docs.sparkSession.sparkContext.broadcast(trees)
    kind = pa.struct([("lang", pa.string()), ("score", pa.float64())])

    def guess(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for bodies in batches:
            found = [held.value.predict(b) for at in range(0, len(bodies), 256) for b in bodies.slice(at, 256).to_pylist()]
            yield pa.StructArray.from_arrays([pa.array([f[0] for f in found], pa.string()), pa.array([f[1] for f in found], pa.float64())], fields=list(kind))

    return docs.withColumn(out, F.arrow_udf(guess, "struct<lang: string, score: double>").asNondeterministic()(body_of(text_col)))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    found = with_language(docs.select("doc_id", "text"), learn(docs))
    return found.select("doc_id", held_out(4, 2).alias("held_out"), F.col("_language.lang").alias("lang_pred"), F.col("_language.score").alias("score"))


NAME = "op8_language"
SQL = None
