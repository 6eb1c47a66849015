"""Toxicity by a weighted lexicon, matched by an Aho-Corasick automaton over folded text.

Folding lower-cases, strips accents and zero-width marks, turns look-alike letters of other scripts
into Latin ones and digits or signs that stand for letters into these; 1, l, i and j-like bars fall
together, in the lexicon too. An entry is a whole word or the beginning of one (abusive stems come in
many inflections); a hit must begin a word of the folded text, and end it if the entry is whole. Its weight counts
unless an exception phrase (a neighbouring word plus the lexicon word, or the reverse) covers it.
The sum is divided by the text's length in words, and a logistic curve of that density gives the score.

Learning: documents of the labelled rows whose crc32(doc_id) mod 5 is not 0 (class sizes count no others), at most about
`sample` of either class (every row whose hash falls below the class's rate), exact copies once. Words
and word beginnings that toxic documents hold far more often than the others (in at least `min_share` of them, and by a likelihood-ratio
test), form the lexicon with their log odds as weights, none that a shorter and stronger entry covers; phrases around lexicon words that stand in clean documents become the
exceptions. Broadcast are only the picked ids (bounded by `sample`) and the
model (bounded by `most` and `most_exceptions`); the documents are neither shuffled nor sorted.

Defined results: null and empty texts have no hit and get the score of density 0. Null labels are
left out; a document with several labels counts once for each. Without labels of both classes the
lexicon is empty and every score is 0.
"""

from __future__ import annotations

import math
import unicodedata
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from orgspan.llm.common import arrow_schema, body_of, bounded_rows, free_name, read, stored

# Look-alikes by target letter; digits and signs by the letter they stand for.
LOOKALIKES = {"a": "аɑα@4", "b": "ЬБв8", "c": "сϲ", "d": "ԁ", "e": "еєε3", "g": "ɡ9", "h": "һн", "i": "іιı1lӏ|", "j": "ј", "k": "кκ", "m": "м", "n": "ո", "o": "оοօ0", "p": "рρ", "q": "ԛ", "s": "ѕ5$", "t": "тτ7", "u": "υս", "v": "ν", "w": "ԝω", "x": "хχ", "y": "уγ", "z": "2"}
FOLD = {ord(c): letter for letter, signs in LOOKALIKES.items() for c in signs}
FOLD |= {c: None for c in (0xAD, 0x200B, 0x200C, 0x200D, 0x2060, 0xFEFF)}
FOLD |= {ord(c): unicodedata.normalize("NFD", c)[0] for c in map(chr, range(0xC0, 0x180)) if len(unicodedata.normalize("NFD", c)) > 1}


def fold(text: str) -> str:
    return text.lower().translate(FOLD)


def folded_words(text: str) -> list[str]:
    return "".join(c if c.isalpha() else " " for c in fold(text)).split() if not text.isascii() else fold(text).translate(_ASCII_WORD).split()


_ASCII_WORD = {c: " " for c in range(128) if not chr(c).isalpha()}


@dataclass
class Lexicon:
    #: By entry; an entry that ends in a blank is a whole word, any other the beginning of one.
    weights: dict[str, float] = field(default_factory=dict)
    exceptions: set[tuple[str, str]] = field(default_factory=set)
    slope: float = 0.0
    base: float = -math.inf
    zero: float = 0.0

    def score(self, density: float) -> float:
        if not self.weights:
            return self.zero
        return 1.0 / (1.0 + math.exp(-max(-500.0, min(500.0, self.slope * math.log1p(density) + self.base))))


class Matcher:
    """Finds lexicon words in folded text."""

    def __init__(self, lexicon: Lexicon):
        self.lexicon = lexicon
        self.automaton = ahocorasick.Automaton()
        for word, weight in lexicon.weights.items():
            self.automaton.add_word(word.rstrip(), (len(word.rstrip()), word, weight) if word.rstrip() not in lexicon.weights else (len(word.rstrip()), word.rstrip(), lexicon.weights[word.rstrip()]))
        if lexicon.weights:
            self.automaton.make_automaton()

    def hits(self, text: str) -> list[tuple[int, int, str, float]]:
        """(begin, end, word, weight) in the folded text, whole words outside exception phrases."""
        if not self.lexicon.weights:
            return []
        out = []
        for last, (size, word, weight) in self.automaton.iter(text):
            begin, end = last - size + 1, last + 1
            if (begin and text[begin - 1].isalpha()) or (word[-1] == " " and end < len(text) and text[end].isalpha()):
                continue
            if self.lexicon.exceptions and ((word_before(text, begin), word) in self.lexicon.exceptions or (word, word_after(text, end)) in self.lexicon.exceptions):
                continue
            out.append((begin, end, word, weight))
        return out

    def density(self, text: str) -> tuple[float, int, int]:
        """Weight per hundred words, hits, words."""
        text = fold(text)
        found, words = self.hits(text), len(text.split())
        return 100.0 * sum(h[3] for h in found) / max(20, words), len(found), words


def word_before(text: str, begin: int) -> str:
    end = begin
    while end and not text[end - 1].isalpha():
        end -= 1
    start = end
    while start and text[start - 1].isalpha():
        start -= 1
    return text[start:end]


def word_after(text: str, end: int) -> str:
    while end < len(text) and not text[end].isalpha():
        end += 1
    stop = end
    while stop < len(text) and text[stop].isalpha():
        stop += 1
    return text[end:stop]


def held_out(fold_count: int, held: int, id_col: str = "doc_id") -> Column:
    return F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")) % fold_count == held


def training_rows(docs: DataFrame, labels: DataFrame, label: str, sample: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(body, y): about `sample` labelled texts of each class at most, picked by a hash of the id, exact copies once.

    labels holds the rows that may be learned from. The picked ids are bounded, so they are broadcast and documents are
    only filtered; the texts they name are stored once for all passes over them.
    """
    y = labels.select(F.col(id_col).alias("key"), F.col(label).cast("int").alias("y")).where("key is not null and y is not null").distinct()
    sizes = {r.y: r.n for r in bounded_rows(y.groupBy("y").agg(F.count("*").alias("n")), 100, "classes of a label")}
    rate = F.coalesce(*[F.when(F.col("y") == k, F.lit(min(1.0, sample / n))) for k, n in sizes.items()], F.lit(0.0)) if sizes else F.lit(0.0)
    picked = y.where(F.pmod(F.xxhash64("key", F.lit(41)), F.lit(1_000_000)) < rate * 1_000_000)
    held = docs.sparkSession.createDataFrame(bounded_rows(picked, 2 * sample * max(2, len(sizes)) + 1000, "picked labels"), picked.schema)
    texts = docs.select(F.col(id_col).alias("key"), body_of(text_col).alias("body"))
    return stored(texts.join(F.broadcast(held), "key").groupBy(F.xxhash64("body"), "y").agg(F.first("body").alias("body")).select("body", "y"))


def learn(docs: DataFrame, labels: DataFrame, sample: int = 8000, most: int = 300, most_exceptions: int = 1000, min_docs: int = 3, min_share: float = 0.01, id_col: str = "doc_id", text_col: str = "text", label: str = "toxic") -> Lexicon:
    """The lexicon of `most` entries and `most_exceptions` phrases at most, from labels of ids that are not held out."""
    rows = training_rows(docs, labels.where(~held_out(5, 0, id_col)), label, sample, id_col, text_col)
    schema = arrow_schema("word string, y int, n long")

    def vocabulary(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: dict[tuple[str, int], int] = {}
        for batch in batches:
            for body, y in zip(batch.column("body").to_pylist(), batch.column("y").to_pylist(), strict=True):
                for entry in entries(folded_words(body.decode("utf-8", "replace"))):
                    counts[entry, y] = counts.get((entry, y), 0) + 1
            if len(counts) > 300_000:
                yield _counted(counts, schema)
                counts = {}
        yield _counted(counts, schema)

    words = rows.mapInArrow(vocabulary, "word string, y int, n long").groupBy("word").agg(F.sum(F.when(F.col("y") > 0, F.col("n")).otherwise(0)).alias("t"), F.sum(F.when(F.col("y") > 0, 0).otherwise(F.col("n"))).alias("f"))
    whole = words.where("word = ''").first()
    if whole is None or not whole.t or not whole.f:
        return Lexicon()
    toxic, fair = whole.t, whole.f
    t, f = F.col("t").cast("double"), F.col("f").cast("double")
    odds = F.log((t + 0.5) / (toxic + 1)) - F.log((f + 0.5) / (fair + 1))
    # at least min_share of the toxic texts hold each, so there are at most 1 / min_share times the entries of a text
    likely = words.where((F.col("word") != "") & (t >= max(min_docs, min_share * toxic)) & (t > f)).withColumn("odds", odds).where(odds > math.log(4))
    scored = []
    for r in bounded_rows(likely, 2_000_000, "frequent words of toxic texts"):
        if (ratio := _likelihood_ratio(r.t, r.f, toxic, fair)) > 22:
            scored.append((-ratio, -len(r.word), r.word, r.odds))
    lexicon = Lexicon()
    for _, _, entry, odds in sorted(scored):
        if len(lexicon.weights) < most and not any(entry[:k] in lexicon.weights for k in range(4, len(entry))):
            lexicon.weights[entry] = odds
    if not lexicon.weights:
        return lexicon
    lexicon.exceptions = _exceptions(rows, lexicon, min_docs, most_exceptions)
    _calibrate(rows, lexicon)
    return lexicon


def entries(words: Iterable[str]) -> set[str]:
    """What a text holds of possible entries: whole words, beginnings of 4 to 7 letters; the empty one is the text itself."""
    words = {w for w in words if 3 <= len(w) <= 40}
    return {""} | {f"{w} " for w in words} | {w[:k] for w in words for k in range(4, min(8, len(w) + 1))}


def _counted(counts: dict, schema: pa.Schema) -> pa.RecordBatch:
    return pa.record_batch([pa.array([k[0] for k in counts], pa.string()), pa.array([k[1] for k in counts], pa.int32()), pa.array(list(counts.values()), pa.int64())], schema=schema)


def _likelihood_ratio(t: int, f: int, toxic: int, fair: int) -> float:
    share = (t + f) / (toxic + fair)
    side = lambda k, n: sum(x * math.log(x / (n * s)) for x, s in ((k, share), (n - k, 1 - share)) if x)
    return 2 * (side(t, toxic) + side(f, fair)) if 0 < share < 1 else 0.0


def _exceptions(rows: DataFrame, lexicon: Lexicon, min_docs: int, most: int) -> set[tuple[str, str]]:
    schema = arrow_schema("a string, b string, y int")

    def emit(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher = Matcher(Lexicon(lexicon.weights))
        for batch in batches:
            out = set()
            for k, (body, y) in enumerate(zip(batch.column("body").to_pylist(), batch.column("y").to_pylist(), strict=True)):
                text = fold(body.decode("utf-8", "replace"))
                for begin, end, word, _ in matcher.hits(text):
                    out |= {(k, word_before(text, begin), word, y), (k, word, word_after(text, end), y)}
            yield pa.record_batch([pa.array([x[i] for x in out], schema.types[i - 1]) for i in (1, 2, 3)], schema=schema)

    pairs = rows.mapInArrow(emit, "a string, b string, y int").groupBy("a", "b").agg(F.sum((F.col("y") > 0).cast("int")).alias("t"), F.sum((F.col("y") <= 0).cast("int")).alias("f"))
    found = pairs.where((F.col("f") >= min_docs) & (F.col("f") > 9 * F.col("t"))).orderBy(F.col("f").desc(), "a", "b").limit(most).collect()
    return {(r.a, r.b) for r in found}


def _calibrate(rows: DataFrame, lexicon: Lexicon) -> None:
    """Slope and base of the logistic curve, by Newton's steps on histogram counts of the density."""

    @F.arrow_udf("double")
    def density(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        matcher = Matcher(lexicon)
        for bodies in batches:
            yield pa.array([round(math.log1p(matcher.density(b.decode("utf-8", "replace"))[0]), 2) for b in bodies.to_pylist()], pa.float64())

    bins = bounded_rows(rows.select(density("body").alias("x"), "y").groupBy("x").agg(F.sum((F.col("y") > 0).cast("int")).alias("t"), F.count("*").alias("n")), 5000, "bins of the density")
    x, t, n = (np.array([getattr(r, c) for r in bins], float) for c in ("x", "t", "n"))
    beta, design = np.zeros(2), np.stack([x, np.ones_like(x)], 1)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(design @ beta, -30, 30)))
        gradient = design.T @ (t - n * p) - 1e-2 * beta
        step = np.linalg.solve((design * (n * p * (1 - p))[:, None]).T @ design + 1e-2 * np.eye(2), gradient)
        beta += np.clip(step, -4, 4)
        if np.abs(step).max() < 1e-8:
            break
    lexicon.slope, lexicon.base = float(max(beta[0], 0.0)), float(beta[1])


def with_toxicity(docs: DataFrame, lexicon: Lexicon, text_col: str = "text", out: str = "_toxicity") -> DataFrame:
    """docs with a column `out`: score, hits and words of the text."""
    kind = pa.struct([("score", pa.float64()), ("hits", pa.int64()), ("words", pa.int64())])

    def rate(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        matcher = Matcher(lexicon)
        for bodies in batches:
            found = [matcher.density(b.decode("utf-8", "replace")) for b in bodies.to_pylist()]
            yield pa.StructArray.from_arrays([pa.array([lexicon.score(d) for d, _, _ in found], pa.float64()), pa.array([h for _, h, _ in found], pa.int64()), pa.array([w for _, _, w in found], pa.int64())], fields=list(kind))

    udf = F.arrow_udf(rate, "struct<score: double, hits: bigint, words: bigint>").asNondeterministic()
    return docs.withColumn(out, udf(body_of(text_col)))


def keep_civil(docs: DataFrame, lexicon: Lexicon, threshold: float = 0.5, text_col: str = "text") -> DataFrame:
    """The rows of docs below the threshold, as they are."""
    out = free_name(docs, "_toxicity")
    return with_toxicity(docs, lexicon, text_col, out).where(F.col(out)["score"] < threshold).drop(out)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    lexicon = learn(docs, read(spark, sf_dir, "labels"))
    score = F.col("_toxicity.score")
    return with_toxicity(docs, lexicon).select("doc_id", held_out(5, 0).alias("held_out"), score.alias("score"), (score >= 0.5).cast("int").alias("predicted"))


NAME = "op6_toxicity"
SQL = None
