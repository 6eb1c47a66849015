"""Functions that SQL users register: the stem of a word, F1 as an aggregate, capitalised runs as a table function."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType


@F.pandas_udf(DoubleType())
def f1_of(tp: pd.Series, fp: pd.Series, fn: pd.Series) -> float:
    """F1 of summed counts; nothing counted is 0."""
    whole = 2 * tp.sum() + fp.sum() + fn.sum()
    return float(2 * tp.sum() / whole) if whole else 0.0


class CapitalRuns:
    """Table function: (start, len) of the runs of two or more capitalised tokens in a sentence; null has none."""

    def eval(self, tokens: list[str]) -> Iterator[tuple[int, int]]:
        start = None
        for at, token in enumerate([*(tokens or []), ""]):
            capital = (token or "")[:1].isupper()
            if capital and start is None:
                start = at
            elif not capital and start is not None:
                if at - start > 1:
                    yield start, at - start
                start = None


def register(spark: SparkSession) -> None:
    """f1_of(tp, fp, fn) and capital_runs(tokens) in the session's SQL."""
    spark.udf.register("f1_of", f1_of)
    spark.udtf.register("capital_runs", F.udtf(CapitalRuns, returnType="start int, len int"))
