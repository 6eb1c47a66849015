"""Matches taken back, and matches by trigger words: the rivals and corrections of whole-name lists."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Words that end a company's name, and the code that ends a product's.
TRIGGERS = ["GmbH", "AG", "KG", "OHG", "Inc", "Ltd", "Holding"]
PRODUCT_CODE = r"^X[0-9]+$"


def overlaps(a: DataFrame, b: DataFrame) -> DataFrame:
    """(doc_id, sent_no, start, len, b_start, b_len): pairs of spans of one sentence that share a token."""
    other = b.select("doc_id", "sent_no", F.col("start").alias("b_start"), F.col("len").alias("b_len"))
    share = (F.col("start") < F.col("b_start") + F.col("b_len")) & (F.col("b_start") < F.col("start") + F.col("len"))
    return a.select("doc_id", "sent_no", "start", "len").join(other, ["doc_id", "sent_no"]).where(share)


def apply(mentions: DataFrame, vetoes: DataFrame) -> DataFrame:
    """mentions without those that a longer veto span overlaps."""
    lost = overlaps(mentions, vetoes).where("b_len > len").select("doc_id", "sent_no", "start", "len").distinct()
    return mentions.join(lost, ["doc_id", "sent_no", "start", "len"], "left_anti")


def product_phrases(mentions: DataFrame, sentences: DataFrame) -> DataFrame:
    """Veto spans by pattern: a mention and the product code right after it."""
    code = F.coalesce(F.get("tokens", F.col("start") + F.col("len")), F.lit("")).rlike(PRODUCT_CODE)
    held = mentions.join(sentences.select("doc_id", "sent_no", "tokens"), ["doc_id", "sent_no"]).where(code)
    return held.select("doc_id", "sent_no", "start", (F.col("len") + 1).alias("len"))


def trigger_spans(tokens: Column, triggers: list[str] = TRIGGERS) -> Column:
    """(start, len) structs: a trigger word with the run of capitalised words right before it, of one word at least."""
    capital = lambda i: F.coalesce(F.get(tokens, i).rlike(r"^\p{Lu}"), F.lit(False))
    places = F.when(F.size(tokens) > 0, F.sequence(F.lit(0), F.size(tokens) - 1)).otherwise(F.array().cast("array<int>"))
    is_trigger = lambda i: F.get(tokens, i).isin(triggers)
    ends = F.filter(places, lambda i: is_trigger(i) & capital(i - 1) & ~F.coalesce(is_trigger(i - 1), F.lit(False)))
    # places that end a run: no capital, or a trigger
    breaks = F.filter(places, lambda i: ~capital(i) | is_trigger(i))
    start = lambda e: F.coalesce(F.array_max(F.filter(breaks, lambda b: b < e)), F.lit(-1)) + 1
    return F.transform(ends, lambda e: F.struct(start(e).alias("start"), (e - start(e) + 1).alias("len")))
