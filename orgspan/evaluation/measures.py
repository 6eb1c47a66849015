"""Measures beyond one system's counts: many systems at once, tokens, novelty, error classes, paired folds, label schemes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orgspan.evaluation.score import SPAN, prf


def by_system(found: DataFrame, truth: DataFrame, folds: DataFrame, systems: list[tuple[str, str]]) -> DataFrame:
    """(list, variant, fold, tp, fp, fn) of the mentions (source, variant, span) of each system; one that finds nothing counts too."""
    keys = found.sparkSession.createDataFrame(systems, "list string, variant string")
    p = found.withColumnRenamed("source", "list").join(F.broadcast(keys), ["list", "variant"]).select(*SPAN, "list", "variant").distinct()
    return _judged(p.groupBy(*SPAN).agg(F.collect_list(F.struct("list", "variant")).alias("systems")), truth, folds, systems)  # at most one a system


def by_bits(spans: DataFrame, truth: DataFrame, folds: DataFrame, systems: list[tuple[str, str]], names: list[tuple[str, str]]) -> DataFrame:
    """by_system of distinct spans (span, systems), whose systems are the bits of names."""
    held = F.array(*[F.struct(F.lit(s).alias("list"), F.lit(v).alias("variant"), F.lit(1 << names.index((s, v))).cast("long").alias("bit")) for s, v in systems])
    found = F.transform(F.filter(held, lambda x: x["bit"].bitwiseAND(F.col("systems")) != 0), lambda x: F.struct(x["list"].alias("list"), x["variant"].alias("variant")))
    return _judged(spans, truth, folds, systems, found)


def _judged(spans: DataFrame, truth: DataFrame, folds: DataFrame, systems: list[tuple[str, str]], named: Column | None = None) -> DataFrame:
    """Spans are compared with true ones once for all systems; what a system misses is all that is true without its hits."""
    g = truth.select(*SPAN).distinct().withColumn("g", F.lit(1))
    both = spans.join(g, SPAN, "full").join(F.broadcast(folds), "doc_id")
    sums = both.groupBy("fold", "systems", F.col("g").isNotNull().alias("real")).agg(F.count("*").alias("n"))  # a row a fold and set of systems
    every = F.array(*[F.struct(F.lit(s).alias("list"), F.lit(v).alias("variant")) for s, v in systems])
    one = F.lit(0).cast("long")
    rows = sums.select("fold", "n", "real", F.coalesce(F.col("systems") if named is None else named, F.array().cast("array<struct<list: string, variant: string>>")).alias("hits"))
    rows = rows.select("fold", "n", "real", "hits", F.inline(every))
    hit = F.array_contains("hits", F.struct("list", "variant"))
    count = lambda cond, name: F.sum(F.when(cond, F.col("n")).otherwise(one)).alias(name)
    totals = rows.groupBy("list", "variant", "fold").agg(count(F.col("real") & hit, "tp"), count(~F.col("real") & hit, "fp"), count(F.col("real") & ~hit, "fn"))
    return totals.where("tp + fp + fn > 0")


def token_spans(mentions: DataFrame) -> DataFrame:
    """Each token of a mention as a span of its own, for counts by token."""
    return mentions.select("doc_id", "sent_no", F.explode(F.sequence("start", F.col("start") + F.col("len") - 1)).alias("start"), F.lit(1).alias("len"))


def micro(counts: DataFrame) -> DataFrame:
    """Scores of the counts of all folds together."""
    total = prf(counts.agg(*[F.sum(c).alias(c) for c in ("tp", "fp", "fn")]))
    return total.select("tp", "fp", "fn", *[F.round(c, 6).alias(c) for c in ("p", "r", "f1")])


def paired(scores: DataFrame, before: str, after: str) -> DataFrame:
    """(n, mean, t, won, lost) of the differences of F1 between two variants over folds; t is null where they do not vary."""
    x, y = (scores.where(F.col("variant") == v).select("fold", F.col("f1").alias(n)) for v, n in ((before, "x"), (after, "y")))
    d = x.join(y, "fold").select((F.col("y") - F.col("x")).alias("d"))
    spread = F.stddev_samp("d")
    return d.agg(F.count("*").alias("n"), F.round(F.avg("d"), 6).alias("mean"), F.round(F.when(spread > 0, F.avg("d") / (spread / F.sqrt(F.count("*")))), 6).alias("t"), F.sum((F.col("d") > 0).cast("long")).alias("won"), F.sum((F.col("d") < 0).cast("long")).alias("lost"))


def surfaces(mentions: DataFrame, sentences: DataFrame) -> DataFrame:
    """mentions with the words they cover."""
    return mentions.join(sentences.select("doc_id", "sent_no", "tokens"), ["doc_id", "sent_no"]).select("doc_id", "sent_no", "start", "len", F.array_join(F.slice("tokens", F.col("start") + 1, F.col("len")), " ").alias("surface"))


def novelty(mentions: DataFrame, known: DataFrame, folds: DataFrame) -> DataFrame:
    """(fold, n, known, share_known): of the mentions (doc_id, surface) those whose surface the list holds."""
    judged = mentions.join(known.select("surface").distinct().withColumn("k", F.lit(1)), "surface", "left").join(F.broadcast(folds), "doc_id")
    return judged.groupBy("fold").agg(F.count("*").alias("n"), F.count("k").alias("known"), F.round(F.count("k") / F.count("*"), 6).alias("share_known"))


def error_classes(found: DataFrame, truth: DataFrame, planted: DataFrame) -> DataFrame:
    """(error, n) of false positives: the company in a product's phrase, a span that overlaps a true one, any other."""
    wrong = found.select(*SPAN).join(truth.select(*SPAN), SPAN, "left_anti").join(planted, ["doc_id", "sent_no"])
    true = truth.select("doc_id", "sent_no", F.col("start").alias("g"), F.col("len").alias("g_len")).groupBy("doc_id", "sent_no").agg(F.collect_list(F.struct("g", "g_len")).alias("true"))  # one sentence's mentions
    code = F.coalesce(F.get("tokens", F.col("start") + F.col("len")), F.lit("")).rlike("^X[0-9]+$")
    over = F.coalesce(F.exists("true", lambda m: (m["g"] < F.col("start") + F.col("len")) & (F.col("start") < m["g"] + m["g_len"])), F.lit(False))
    kind = F.when((F.col("mention_kind") == "product") & (F.col("start") >= F.col("m_start")) & code, "product").when(over, "boundary").otherwise("other")
    return wrong.join(true, ["doc_id", "sent_no"], "left").groupBy(kind.alias("error")).agg(F.count("*").alias("n"))


def transitions(scores: DataFrame, digits: int = 6) -> DataFrame:
    """(from_variant, to_variant, d_p, d_r, d_f1): mean change from no list to lists, to stems, to aliases, and from aliases to their stems."""
    level = scores.where("list <> 'GOLD'").groupBy(F.when(F.col("list") == "NONE", "none").otherwise(F.col("variant")).alias("v")).agg(*[F.avg(c).alias(c) for c in ("p", "r", "f1")])
    steps = level.sparkSession.createDataFrame([("none", "base"), ("base", "stem"), ("base", "alias"), ("alias", "alias_stem")], "from_variant string, to_variant string")
    before, after = (level.select(F.col("v").alias(f"{n}_variant"), *[F.col(c).alias(f"{n}_{c}") for c in ("p", "r", "f1")]) for n in ("from", "to"))
    return F.broadcast(steps).join(before, "from_variant").join(after, "to_variant").select("from_variant", "to_variant", *[F.round(F.col(f"to_{c}") - F.col(f"from_{c}"), digits).alias(f"d_{c}") for c in ("p", "r", "f1")])


def bio(tokens: Column, start: Column, size: Column) -> Column:
    """Labels B, I, O of a sentence with one mention."""
    return F.transform(tokens, lambda t, i: F.when(i == start, "B").when((i > start) & (i < start + size), "I").otherwise("O"))


def spans_of_bio(labels: Column) -> Column:
    """(start, len) structs; B begins a mention even right after another one, an I without a mention before it begins one too."""
    places = F.sequence(F.lit(0), F.size(labels) - 1)
    begins = F.filter(places, lambda i: (F.get(labels, i) == "B") | ((F.get(labels, i) == "I") & (F.coalesce(F.get(labels, i - 1), F.lit("O")) == "O")))
    ends = F.filter(places, lambda i: (F.get(labels, i) != "O") & (F.coalesce(F.get(labels, i + 1), F.lit("O")) != "I"))
    return F.zip_with(begins, ends, lambda a, b: F.struct(a.alias("start"), (b - a + 1).alias("len")))


def positional(sentences: DataFrame, mentions: DataFrame) -> DataFrame:
    """sentences with marks: O outside, S for a mention of one token, B, I, L for the tokens of a longer one."""
    held = mentions.groupBy("doc_id", "sent_no").agg(F.collect_list(F.struct("start", "len")).alias("found"))  # one sentence's mentions
    kind = lambda i, m: F.when(m["len"] == 1, "S").when(i == m["start"], "B").when(i == m["start"] + m["len"] - 1, "L").otherwise("I")
    mark = lambda t, i: F.coalesce(F.get(F.transform(F.filter("found", lambda m: (i >= m["start"]) & (i < m["start"] + m["len"])), lambda m: kind(i, m)), 0), F.lit("O"))
    return sentences.join(held, ["doc_id", "sent_no"], "left").select("*", F.transform("tokens", mark).alias("marks")).drop("found")
