"""Feature strings of every token as column expressions over (tokens, in_list): no shuffle, no Python.

A feature is `group[offset]=value`; places outside the sentence read `<S>` or `</S>`.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orgspan.text.tokens import collapsed_shape, shape, token_type


@dataclass(frozen=True)
class FeatureSpec:
    words: int = 3
    shapes: int = 1
    prefixes: tuple[int, ...] = (-1, 0)
    suffixes: tuple[int, ...] = (-1, 0)
    ngrams: bool = True
    max_ngram: int | None = None
    list_mark: bool = False
    token_type: bool = False
    edge_grams: int = 0
    collapsed: bool = False
    disjunctive: int = 0


BASE = FeatureSpec()
WITH_LIST = FeatureSpec(list_mark=True)
#: Features of a general-purpose recogniser: neighbours, affixes up to 6, collapsed shapes, words nearby without place.
GENERAL = FeatureSpec(words=1, shapes=0, prefixes=(), suffixes=(), ngrams=False, edge_grams=6, collapsed=True, disjunctive=4)


def at(values: Column, i: Column, k: int) -> Column:
    place = i + F.lit(k)
    return F.when(place < 0, F.lit("<S>")).when(place >= F.size(values), F.lit("</S>")).otherwise(F.get(values, place))


def context(group: str, values: Column, i: Column, reach: int) -> Column:
    return F.array(*[F.concat(F.lit(f"{group}[{k}]="), at(values, i, k)) for k in range(-reach, reach + 1)])


def own(word: Column, spec: FeatureSpec) -> Column:
    """The features of a token that its word alone decides."""
    parts = [F.array(F.concat(F.lit("w[0]="), word), F.concat(F.lit("s[0]="), shape(word)))]
    if 0 in spec.prefixes:
        parts.append(prefixes(word, 0))
    if 0 in spec.suffixes:
        parts.append(suffixes(word, 0))
    if spec.ngrams:
        parts.append(char_ngrams_all(word, spec.max_ngram))
    if spec.token_type:
        parts.append(F.array(F.concat(F.lit("tt[0]="), token_type(word))))
    return F.concat(*parts)


def near(tokens: Column, shapes: Column, spec: FeatureSpec) -> Column:
    """The other features of every token: those of its neighbours, and the bias."""
    def of(i: Column) -> Column:
        parts = [F.array(F.lit("bias"))]
        for group, values, reach in (("w", tokens, spec.words), ("s", shapes, spec.shapes)):
            parts.append(F.array(*[F.concat(F.lit(f"{group}[{k}]="), at(values, i, k)) for k in range(-reach, reach + 1) if k]).cast("array<string>"))
        parts += [prefixes(at(tokens, i, k), k) for k in spec.prefixes if k] + [suffixes(at(tokens, i, k), k) for k in spec.suffixes if k]
        return F.concat(*parts)

    places = F.when(F.size(tokens) > 0, F.sequence(F.lit(0), F.size(tokens) - 1)).otherwise(F.array().cast("array<int>"))
    return F.transform(places, of)


def prefixes(word: Column, k: int, most: int | None = None) -> Column:
    n = F.length(word) if most is None else F.least(F.length(word), F.lit(most))
    return F.transform(F.sequence(F.lit(1), n), lambda m: F.concat(F.lit(f"pr[{k}]="), F.substring(word, F.lit(1), m)))


def suffixes(word: Column, k: int, most: int | None = None) -> Column:
    n = F.length(word) if most is None else F.least(F.length(word), F.lit(most))
    return F.transform(F.sequence(F.lit(1), n), lambda m: F.concat(F.lit(f"su[{k}]="), F.substring(word, F.length(word) - m + 1, m)))


def char_ngrams_all(word: Column, max_len: int | None = None) -> Column:
    """The set of the word's substrings, up to max_len characters where given."""
    n = F.length(word)
    top = n if max_len is None else F.least(n, F.lit(max_len))
    grams = F.transform(F.sequence(F.lit(1), top), lambda m: F.transform(F.sequence(F.lit(1), n - m + 1), lambda p: F.concat(F.lit("n="), F.substring(word, p, m))))
    return F.array_distinct(F.flatten(grams))


def build(sentences: DataFrame, spec: FeatureSpec = BASE) -> DataFrame:
    """sentences (tokens, and in_list where the spec marks lists) with feats: an array of feature strings a token."""
    held = sentences.withColumn("_shape", F.transform("tokens", shape))
    if spec.collapsed:
        held = held.withColumn("_coll", F.transform("tokens", collapsed_shape))

    def of(i: Column) -> Column:
        word = F.get(F.col("tokens"), i)
        parts = [F.array(F.lit("bias")), context("w", F.col("tokens"), i, spec.words), context("s", F.col("_shape"), i, spec.shapes)]
        for k in spec.prefixes:
            parts.append(prefixes(at(F.col("tokens"), i, k), k))
        for k in spec.suffixes:
            parts.append(suffixes(at(F.col("tokens"), i, k), k))
        if spec.ngrams:
            parts.append(char_ngrams_all(word, spec.max_ngram))
        if spec.list_mark:
            parts.append(F.when(F.get(F.col("in_list"), i) == 1, F.array(F.lit("list[0]=1"))).otherwise(F.array().cast("array<string>")))
        if spec.token_type:
            parts.append(F.array(F.concat(F.lit("tt[0]="), token_type(word))))
        if spec.edge_grams:
            parts += [prefixes(word, 0, spec.edge_grams), suffixes(word, 0, spec.edge_grams)]
        if spec.collapsed:
            parts.append(context("c", F.col("_coll"), i, 1))
            parts.append(F.array(F.concat(F.lit("cw="), F.get(F.col("_coll"), i), F.lit("|"), at(F.col("tokens"), i, -1))))
        if spec.disjunctive:
            reach = range(1, spec.disjunctive + 1)
            parts.append(F.array_distinct(F.array(*[F.concat(F.lit("dl="), at(F.col("tokens"), i, -k)) for k in reach], *[F.concat(F.lit("dr="), at(F.col("tokens"), i, k)) for k in reach])))
        return F.concat(*parts)

    places = F.when(F.size("tokens") > 0, F.sequence(F.lit(0), F.size("tokens") - 1)).otherwise(F.array().cast("array<int>"))
    return held.withColumn("feats", F.transform(places, of)).drop("_shape", "_coll")


def id_of(feature: Column, bits: int) -> Column:
    return F.pmod(F.xxhash64(feature), F.lit(1 << bits)).cast("int")


def hashed(features: DataFrame, bits: int = 22) -> DataFrame:
    """features with ids: each token's feature strings as ids below 2^bits, by hash, without a vocabulary."""
    return features.withColumn("ids", F.transform("feats", lambda fs: F.transform(fs, lambda f: id_of(f, bits)))).drop("feats")


def vocabulary(features: DataFrame, min_count: int = 1) -> DataFrame:
    """(feature, n): the exact feature strings and their counts."""
    return features.select(F.explode(F.flatten("feats")).alias("feature")).groupBy("feature").agg(F.count("*").alias("n")).where(F.col("n") >= min_count)
