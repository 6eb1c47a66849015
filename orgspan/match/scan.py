"""Greedy longest-match scan of sentences for the forms of a list, by two plans of equal result.

`join`: windows of the lengths that forms have, joined with forms on the hash of the window, then
resolved per sentence. `broadcast`: a token trie in each task, built from a broadcast of at most
`max_forms` forms. `auto` takes the broadcast where the count of forms allows it.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orgspan.text.stem_de import stem
from orgspan.text.tokens import tokenize

MAX_FORMS = 200_000
MATCH = "array<struct<start: int, len: int>>"


def tokenised(forms: DataFrame, form_col: str = "form") -> DataFrame:
    """(form_tokens, len): distinct non-empty token rows of the forms."""
    rows = forms.select(tokenize(F.col(form_col)).alias("form_tokens")).where(F.size("form_tokens") > 0).distinct()
    return rows.withColumn("len", F.size("form_tokens"))


def automaton(forms: DataFrame, form_col: str = "form") -> DataFrame:
    """(node, token, child, final): edges of the token automaton; a node is its prefix, joined by blanks."""
    rows = tokenised(forms, form_col)
    joined = lambda n: F.array_join(F.slice(F.col("form_tokens"), F.lit(1), n), " ")
    steps = rows.select("form_tokens", "len", F.explode(F.sequence(F.lit(1), F.col("len"))).alias("n"))
    edges = steps.select(joined(F.col("n") - 1).alias("node"), F.element_at("form_tokens", F.col("n")).alias("token"), joined(F.col("n")).alias("child"), (F.col("n") == F.col("len")).alias("final"))
    return edges.groupBy("node", "token", "child").agg(F.max("final").alias("final"))


def candidates(sentences: DataFrame, forms: DataFrame, form_col: str = "form") -> DataFrame:
    """(doc_id, sent_no, start, len): every window that spells a form."""
    rows = tokenised(forms, form_col).persist()
    firsts = rows.groupBy(F.col("form_tokens")[0].alias("token")).agg(F.collect_set("len").alias("lens"))  # lengths of names in tokens: few
    # of the first tokens those that the text has: where they are few, no sentence is shuffled with each of its places
    words = sentences.select(F.explode("tokens").alias("token")).distinct()
    firsts = firsts.join(words, "token", "left_semi").persist()
    if firsts.limit(MAX_FORMS + 1).count() <= MAX_FORMS:
        firsts = F.broadcast(firsts)
    places = sentences.select("doc_id", "sent_no", "tokens", F.posexplode("tokens").alias("start", "token"))
    windows = places.join(firsts, "token").select("doc_id", "sent_no", "start", "tokens", F.explode("lens").alias("len")).where(F.col("start") + F.col("len") <= F.size("tokens"))
    windows = windows.select("doc_id", "sent_no", "start", "len", F.slice("tokens", F.col("start") + 1, F.col("len")).alias("form_tokens"))
    return windows.join(rows.select("form_tokens"), "form_tokens", "left_semi").select("doc_id", "sent_no", "start", "len")


def greedy(found: Column) -> Column:
    """Of (start, len) structs: from the left, the longest at each place, none overlapping."""
    ordered = F.array_sort(found, lambda a, b: F.when(a["start"] != b["start"], a["start"] - b["start"]).otherwise(b["len"] - a["len"]))
    zero = F.struct(F.lit(0).alias("end"), F.array().cast(MATCH).alias("taken"))
    step = lambda acc, x: F.when(x["start"] >= acc["end"], F.struct((x["start"] + x["len"]).alias("end"), F.concat(acc["taken"], F.array(x)).alias("taken"))).otherwise(acc)
    return F.aggregate(ordered, zero, step, lambda acc: acc["taken"])


def longest(sentences: DataFrame, forms: DataFrame, form_col: str = "form", plan: str = "auto", max_forms: int = MAX_FORMS) -> DataFrame:
    """(doc_id, sent_no, start, len): the mentions, non-overlapping, longest first from the left."""
    if plan != "join":
        held = tokenised(forms, form_col).select("form_tokens").limit(max_forms + 1).collect()
        if len(held) <= max_forms:
            return _walk(sentences, [r.form_tokens for r in held])
        if plan == "broadcast":
            raise ValueError(f"more than {max_forms} forms; use plan='join'")
    grouped = candidates(sentences, forms, form_col).groupBy("doc_id", "sent_no").agg(F.collect_list(F.struct("start", "len")).alias("found"))  # one sentence's windows
    return grouped.select("doc_id", "sent_no", F.inline(greedy(F.col("found"))))


def longest_stemmed(sentences: DataFrame, forms: DataFrame, form_col: str = "form") -> DataFrame:
    """longest over windows that spell a form and over windows whose stems spell the stems of a form's tokens.

    forms hold the names as they are written; sentences have the column stems beside tokens.
    """
    stems = tokenised(forms, form_col).select(F.array_join(F.transform("form_tokens", stem), " ").alias("form")).distinct()
    both = candidates(sentences, forms, form_col).unionByName(candidates(sentences.select("doc_id", "sent_no", F.col("stems").alias("tokens")), stems)).distinct()
    grouped = both.groupBy("doc_id", "sent_no").agg(F.collect_list(F.struct("start", "len")).alias("found"))  # one sentence's windows
    return grouped.select("doc_id", "sent_no", F.inline(greedy(F.col("found"))))


def walk_with_words(sentences: DataFrame, forms: DataFrame, form_col: str = "form", max_forms: int = MAX_FORMS) -> DataFrame:
    """longest by a broadcast, with the words of each mention as surface; a map, so that streams can use it."""
    held = tokenised(forms, form_col).select("form_tokens").limit(max_forms + 1).collect()
    if len(held) > max_forms:
        raise ValueError(f"more than {max_forms} forms")
    words = F.array_join(F.slice("tokens", F.col("m.start") + 1, F.col("m.len")), " ")
    found = sentences.withColumn("m", _trie(sentences, [r.form_tokens for r in held])("tokens"))
    return found.select("doc_id", "sent_no", "tokens", F.explode("m").alias("m")).select("doc_id", "sent_no", "m.start", "m.len", words.alias("surface"))


def _walk(sentences: DataFrame, forms: list[list[str]]) -> DataFrame:
    return sentences.select("doc_id", "sent_no", _trie(sentences, forms)("tokens").alias("m")).select("doc_id", "sent_no", F.inline("m"))


def _trie(sentences: DataFrame, forms: list[list[str]]):
    """A function of tokens: the mentions by a trie of the forms."""
    held = sentences.sparkSession.sparkContext.broadcast(forms)

    def walk(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        root: dict = {}
        for form in held.value:
            node = root
            for token in form:
                node = node.setdefault(token, {})
            node[None] = True
        for batch in batches:
            yield pa.array([_mentions(root, tokens or []) for tokens in batch.to_pylist()], pa.list_(pa.struct([("start", pa.int32()), ("len", pa.int32())])))

    return F.arrow_udf(walk, MATCH).asNondeterministic()


def _mentions(root: dict, tokens: list[str]) -> list[dict]:
    out, at = [], 0
    while at < len(tokens):
        node, end, k = root, 0, at
        while k < len(tokens) and tokens[k] in node:
            node = node[tokens[k]]
            k += 1
            if None in node:
                end = k
        if end:
            out.append({"start": at, "len": end - at})
        at = end or at + 1
    return out


def marks(sentences: DataFrame, mentions: DataFrame) -> DataFrame:
    """sentences with in_list: 1 for each token inside a mention."""
    held = mentions.groupBy("doc_id", "sent_no").agg(F.collect_list(F.struct("start", "len")).alias("_m"))
    inside = F.transform(F.col("tokens"), lambda t, i: F.exists("_m", lambda m: (i >= m["start"]) & (i < m["start"] + m["len"])).cast("int"))
    return sentences.join(held, ["doc_id", "sent_no"], "left").withColumn("_m", F.coalesce("_m", F.array().cast(MATCH))).withColumn("in_list", inside).drop("_m")
