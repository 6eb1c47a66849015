"""Scan for many lists and variants at once: every distinct form is looked for once, whatever lists hold it.

A form carries two sets of lists as bits: those that hold it as an official name and those that hold it as an alias.
Variants with stems match a window also where its stems spell the stems of a form's tokens. What is shuffled of the text
is its words and the windows that may spell a form, by a bitset of bounded size; no sentence is copied to its places.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orgspan.fixtures.tables import SOURCES, kept
from orgspan.names import aliases
from orgspan.text.stem_de import stem
from orgspan.text.tokens import tokenize

LISTS, VARIANTS = (*SOURCES, "ALL", "GOLD"), ("base", "alias", "stem", "alias_stem")
#: Variants in which a list finds its official names and its aliases, by their tokens and by their stems.
PLAIN, STEMMED = {True: ["base", "alias", "stem", "alias_stem"], False: ["alias", "alias_stem"]}, {True: ["stem", "alias_stem"], False: ["alias_stem"]}
#: Each list and variant has a bit; the list GOLD has no aliases.
SYSTEMS = [(s, v) for v in VARIANTS for s in LISTS]
_NAMED = sum(1 << k for k, (s, v) in enumerate(SYSTEMS) if s != "GOLD" or v in ("base", "stem"))
BITS = 26
_STEP = 40_503_331
SPANS = "array<struct<start: int, len: int, systems: bigint>>"


def bit(source: Column) -> Column:
    """The bit of a list; an error for a name that is none."""
    held = F.lit(None).cast("long")
    for k, name in reversed(list(enumerate(LISTS))):
        held = F.when(source == name, F.lit(1 << k).cast("long")).otherwise(held)
    return F.coalesce(held, F.raise_error(F.concat(F.lit("no list: "), source)).cast("long"))


def _systems(first: Column, other: Column, variants: dict[bool, list[str]]) -> Column:
    """The bits of lists and variants that find a form, by the bits of the lists that hold it as a name and as an alias."""
    out = F.lit(0).cast("long")
    for held, kind in ((first, True), (other, False)):
        for v in variants[kind]:
            out = out.bitwiseOR(F.shiftleft(held, len(LISTS) * VARIANTS.index(v)))
    return out.bitwiseAND(F.lit(_NAMED).cast("long"))


def _grouped(rows: DataFrame) -> DataFrame:
    """(form, first, other) of (form_tokens, at_first, held): a form is its tokens, which have no blanks, joined by blanks."""
    zero = F.lit(0).cast("long")
    rows = rows.where(F.size("form_tokens") > 0).select(F.array_join("form_tokens", " ").alias("form"), F.when(F.col("at_first"), F.col("held")).otherwise(zero).alias("first"), F.when(F.col("at_first"), zero).otherwise(F.col("held")).alias("other"))
    return rows.groupBy("form").agg(F.bit_or("first").alias("first"), F.bit_or("other").alias("other"))


def _gold(truth: DataFrame) -> DataFrame:
    return truth.select(tokenize(F.col("surface")).alias("form_tokens"), F.lit(True).alias("at_first"), bit(F.lit("GOLD")).alias("held"))


def tagged(forms: DataFrame, truth: DataFrame | None = None) -> DataFrame:
    """(form, first, other): forms of (source, step, form, stemmed) by list; truth (surface) is the list GOLD, which has no aliases."""
    rows = forms.where(~F.col("stemmed")).select(tokenize(F.col("form")).alias("form_tokens"), (F.col("step") == 0).alias("at_first"), bit(F.col("source")).alias("held"))
    return _grouped(rows if truth is None else rows.unionByName(_gold(truth)))


def of_names(names: DataFrame, truth: DataFrame) -> DataFrame:
    """tagged of the names (source, official), their union as the list ALL and truth: a name's ladder is worked out once, whatever lists have it."""
    held = names.groupBy("official").agg(F.bit_or(bit(F.col("source"))).bitwiseOR(bit(F.lit("ALL"))).alias("held"))
    forms = aliases.expand(held, stems=False)
    return _grouped(forms.select(tokenize(F.col("form")).alias("form_tokens"), (F.col("step") == 0).alias("at_first"), "held").unionByName(_gold(truth)))


def _slot(word: Column, size: Column) -> Column:
    """A word's place in the bitset, of itself (size 0) or as the first of a form of so many tokens."""
    return F.pmod(F.pmod(F.xxhash64(word), F.lit(1 << BITS)) + size * _STEP, F.lit(1 << BITS)).cast("int")


def _stem(word: Column) -> Column:
    """stem, never null: a join on it else asks of every single token whether it has one."""
    return F.coalesce(stem(word), F.lit(""))


def _bitset(sentences: DataFrame, words: DataFrame) -> tuple[np.ndarray, list[int]]:
    """Bits for the words of the text whose stem is one of the forms' words (word, sizes of the forms that it begins), and those sizes; 2^BITS / 8 bytes."""
    stems = words.groupBy(_stem(F.col("word")).alias("stem")).agg(F.array_distinct(F.flatten(F.collect_list("sizes"))).alias("sizes"))  # few words a stem
    text = sentences.select(F.explode("tokens").alias("word")).distinct().withColumn("stem", _stem(F.col("word")))
    sizes = F.concat(F.array(F.lit(0)), "sizes")
    slots = text.join(stems, "stem").select("word", F.explode(sizes).alias("size")).select("size", _slot(F.col("word"), F.col("size")).alias("s"))
    held = slots.groupBy(F.shiftrightunsigned("s", 5).alias("at")).agg(F.bit_or(F.expr("shiftleft(1L, s % 32)")).alias("held"), F.collect_set("size").alias("sizes"))
    out, seen = np.zeros((1 << BITS) >> 5, np.uint32), set()
    rows = held.toArrow()  # at most 2^BITS / 32 rows
    out[rows["at"].to_numpy()] = rows["held"].to_numpy().astype(np.uint32)
    seen.update(x.as_py() for x in rows["sizes"].combine_chunks().flatten().unique())
    return out, sorted(seen - {0, None})


def windows(sentences: DataFrame, index: DataFrame) -> DataFrame:
    """(doc_id, sent_no, start, len, plain): windows of the sentences' tokens whose words all have a stem of the forms' words, the first one that of a form as long."""
    words = index.select(F.posexplode(F.split("form", " ")).alias("at", "word"), F.size(F.split("form", " ")).alias("size"))
    words = words.groupBy("word").agg(F.collect_set(F.when(F.col("at") == 0, F.col("size"))).alias("sizes"))  # lengths of names in tokens: few
    table, sizes = _bitset(sentences, words)
    held = sentences.sparkSession.sparkContext.broadcast(table)

    def passing(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        bits = held.value
        has = lambda s: ((bits[s >> 5] >> (s & 31).astype(np.uint32)) & 1).astype(bool)
        for slots in batches:
            flat = slots.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
            counts = slots.value_lengths().fill_null(0).to_numpy(zero_copy_only=False)
            ends = np.cumsum(counts)
            known = has(flat)
            # how many words from a place on are known, to the end of the sentence at most
            stops = np.append(np.flatnonzero(~known), len(flat))
            run = np.minimum(stops[np.searchsorted(stops, np.arange(len(flat)))], np.repeat(ends, counts)) - np.arange(len(flat))
            starts, lens = [], []
            for size in sizes:
                at = np.flatnonzero(run >= size)
                at = at[has((flat[at] + size * _STEP) % (1 << BITS))]
                starts.append(at)
                lens.append(np.full(len(at), size, np.int32))
            start, size = (np.concatenate([*x, np.zeros(0, np.int64)]).astype(np.int64) for x in (starts, lens))
            order = np.argsort(start, kind="stable")
            start, size = start[order], size[order]
            row = np.searchsorted(ends, start, side="right")
            offsets = np.r_[0, np.cumsum(np.bincount(row, minlength=len(counts)))].astype(np.int32)
            fields = [pa.array((start - (ends - counts)[row]).astype(np.int32)), pa.array(size.astype(np.int32))]
            yield pa.ListArray.from_arrays(pa.array(offsets), pa.StructArray.from_arrays(fields, ["start", "len"]))

    udf = F.arrow_udf(passing, "array<struct<start: int, len: int>>").asNondeterministic()
    asked = sentences.where(F.size("tokens") > 0).select("doc_id", "sent_no", "tokens", udf(F.transform("tokens", lambda t: _slot(t, F.lit(0)))).alias("w"))
    spelled = lambda w: F.struct(w["start"].alias("start"), w["len"].alias("len"), F.array_join(F.slice("tokens", w["start"] + 1, w["len"]), " ").alias("plain"))
    return asked.where(F.size("w") > 0).select("doc_id", "sent_no", F.inline(F.transform("w", spelled)))


def _stems(form: Column) -> Column:
    return F.coalesce(F.array_join(F.transform(F.split(form, " "), stem), " "), F.lit(""))


def resolved(sentences: DataFrame, index: DataFrame) -> DataFrame:
    """(doc_id, sent_no, start, len, systems): every span that a list's variant finds as a greedy longest match, with the bits of those SYSTEMS; sentences have tokens."""
    found = kept(windows(sentences, index))
    spelled = found.select("plain").distinct().withColumn("stems", _stems(F.col("plain")))
    # forms whose stems no window has are dropped before they are told apart
    stemmed = index.select(_stems(F.col("form")).alias("stems"), "first", "other").groupBy("stems").agg(F.bit_or("first").alias("first"), F.bit_or("other").alias("other"))
    by_stems = spelled.join(stemmed, "stems").select("plain", _systems(F.col("first"), F.col("other"), STEMMED).alias("systems"))
    by_words = spelled.select("plain").join(index.withColumnRenamed("form", "plain"), "plain").select("plain", _systems(F.col("first"), F.col("other"), PLAIN).alias("systems"))
    tags = by_stems.unionByName(by_words).groupBy("plain").agg(F.bit_or("systems").alias("systems")).where("systems <> 0")
    taken = found.join(tags, "plain").groupBy("doc_id", "sent_no").agg(F.collect_list(F.struct("start", "len", "systems")).alias("found"))  # one sentence's windows
    return taken.select("doc_id", "sent_no", F.inline(greedy(F.col("found"))))


def greedy(found: Column) -> Column:
    """scan.greedy for each system's bit of (start, len, systems) structs at once: a span is left with the systems that take it."""
    ordered = F.array_sort(found, lambda a, b: F.when(a["start"] != b["start"], a["start"] - b["start"]).otherwise(b["len"] - a["len"]))
    none = F.array().cast(SPANS)
    zero = F.struct(none.alias("open"), none.alias("taken"))

    def step(acc: Column, x: Column) -> Column:
        still = F.filter(acc["open"], lambda o: o["start"] + o["len"] > x["start"])
        busy = F.aggregate(still, F.lit(0).cast("long"), lambda b, o: b.bitwiseOR(o["systems"]))
        mine = F.struct(x["start"].alias("start"), x["len"].alias("len"), x["systems"].bitwiseAND(F.bitwise_not(busy)).alias("systems"))
        return F.when(mine["systems"] == 0, acc).otherwise(F.struct(F.concat(still, F.array(mine)).alias("open"), F.concat(acc["taken"], F.array(mine)).alias("taken")))

    return F.aggregate(ordered, zero, step, lambda acc: acc["taken"])


def by_list(spans: DataFrame) -> DataFrame:
    """(source, variant, doc_id, sent_no, start, len): a row for each of the spans' systems."""
    names = F.array(*[F.struct(F.lit(s).alias("source"), F.lit(v).alias("variant"), F.lit(1 << k).cast("long").alias("bit")) for k, (s, v) in enumerate(SYSTEMS)])
    rows = spans.select("*", F.inline(F.filter(names, lambda x: x["bit"].bitwiseAND(F.col("systems")) != 0)))
    return rows.select("source", "variant", "doc_id", "sent_no", "start", "len")


def mentions(sentences: DataFrame, index: DataFrame) -> DataFrame:
    """(source, variant, doc_id, sent_no, start, len): each list's greedy longest matches."""
    return by_list(resolved(sentences, index))
