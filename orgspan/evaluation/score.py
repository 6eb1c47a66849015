"""Precision, recall and F1 of mentions by exact span, folds, and means of score tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

SPAN = ["doc_id", "sent_no", "start", "len"]


def folds(docs: DataFrame, k: int = 10, salt: str = "fold") -> DataFrame:
    """(doc_id, fold): k folds of equal size by the order of a hash; for annotated samples, which are small."""
    key = F.md5(F.concat(F.col("doc_id").cast("string"), F.lit(salt)))
    return docs.select("doc_id").distinct().select("doc_id", F.ntile(k).over(W.orderBy(key, "doc_id")).alias("fold"))


def confusion(predicted: DataFrame, gold: DataFrame, by: list[str] = (), spread: DataFrame | None = None) -> DataFrame:
    """(by..., tp, fp, fn) over exact spans; spread: (doc_id, by...) gives each document its group."""
    p = predicted.select(*SPAN).distinct().withColumn("p", F.lit(1))
    g = gold.select(*SPAN).distinct().withColumn("g", F.lit(1))
    both = p.join(g, SPAN, "full")
    if spread is not None:
        both = both.join(spread, "doc_id")
    count = lambda cond, name: F.coalesce(F.sum(cond.cast("long")), F.lit(0).cast("long")).alias(name)
    hit, pos, neg = F.col("p").isNotNull() & F.col("g").isNotNull(), F.col("g").isNull(), F.col("p").isNull()
    return both.groupBy(*by).agg(count(hit, "tp"), count(pos, "fp"), count(neg, "fn"))


def prf(counts: DataFrame) -> DataFrame:
    """counts with p, r, f1; a share of nothing is 0."""
    share = lambda a, b: F.when(b > 0, a / b).otherwise(0.0)
    tp, fp, fn = (F.col(c) for c in ("tp", "fp", "fn"))
    return counts.withColumns({"p": share(tp, tp + fp), "r": share(tp, tp + fn), "f1": share(2 * tp, 2 * tp + fp + fn)})


def macro(by_fold: DataFrame, by: list[str]) -> DataFrame:
    return by_fold.groupBy(*by).agg(*[F.round(F.avg(c), 6).alias(c) for c in ("p", "r", "f1")])


def rounded(column: Column, digits: int = 6) -> Column:
    return F.round(column, digits)
