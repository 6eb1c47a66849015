"""Tokens, sentences and word shapes as column expressions: no shuffle, no Python."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Patterns that Java's and RE2's regular expressions read alike.
STYLES = {"word_punct": r"[\p{L}\p{M}\p{N}]+|[^\p{L}\p{M}\p{N}\s]", "word_only": r"[\p{L}\p{M}\p{N}]+", "whitespace": r"\S+"}
SENTENCE_END = r"(?:[.!?]+\s+)|\n+"
# The same ends for Java: a place whose first character is none of these fails at once.
_ENDS = r"[.!?\n](?:(?<=\n)\n*|(?<=[.!?])[.!?]*\s+)"


def tokenize(text: Column, style: str = "word_punct") -> Column:
    return F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(STYLES[style]), F.lit(0))


def sentences(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, sent_no, tokens): sentences with at least one token, numbered from 0 in each document."""
    parts = F.filter(F.split(F.coalesce(F.col(text_col), F.lit("")), _ENDS, -1), lambda s: F.trim(s) != "")
    rows = docs.select(F.col(id_col).alias("doc_id"), F.posexplode(parts).alias("sent_no", "sentence"))
    return rows.select("doc_id", "sent_no", tokenize(F.col("sentence")).alias("tokens"))


def shape(token: Column) -> Column:
    return F.regexp_replace(F.regexp_replace(token, r"\p{Lu}", "X"), r"\p{Ll}", "x")


def collapsed_shape(token: Column) -> Column:
    squeezed = shape(F.regexp_replace(token, r"\p{N}", "9"))
    for pattern, mark in ((r"X+", "X"), (r"x+", "x"), (r"9+", "d")):
        squeezed = F.regexp_replace(squeezed, pattern, mark)
    return squeezed


def token_type(token: Column) -> Column:
    upper, lower, digit = token.rlike(r"\p{Lu}"), token.rlike(r"\p{Ll}"), token.rlike(r"\p{N}")
    return (
        F.when(token.rlike(r"^\p{N}+$"), "NUMERIC")
        .when(digit & (upper | lower), "ALNUM")
        .when(upper & ~lower, "ALL_UPPER")
        .when(lower & ~upper, "ALL_LOWER")
        .when(token.rlike(r"^\p{Lu}[^\p{Lu}]*$"), "INIT_UPPER")
        .when(upper | lower, "MIXED")
        .otherwise("PUNCT")
    )


def offsets(text: Column, style: str = "word_punct") -> Column:
    """The place of every token's first character in a sentence, from 0: what lies between tokens and the tokens before, in length."""
    gaps = F.transform(F.split(text, STYLES[style], -1), F.length)
    before = F.concat(F.array(F.lit(0)), F.transform(tokenize(text, style), F.length))
    # the gap before each token, behind the token before it; the last step leads to the end
    steps = F.zip_with(gaps, before, lambda gap, size: gap + size)
    places = F.aggregate(steps, F.array().cast("array<int>"), lambda acc, x: F.concat(acc, F.array(F.coalesce(F.try_element_at(acc, F.lit(-1)), F.lit(0)) + x)))
    return F.slice(places, F.lit(1), F.size(places) - 1)
