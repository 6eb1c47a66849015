"""Name lists: rows (source, name_id, official)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def from_table(df: DataFrame, name_col: str, source: str) -> DataFrame:
    """The distinct names of a register, blanks dropped."""
    name = F.trim(F.col(name_col))
    return df.select(F.lit(source).alias("source"), name.alias("official")).where(F.col("official") != "").distinct().withColumn("name_id", F.xxhash64("official"))


def union_dictionary(lists: DataFrame, mode: str = "set", source: str = "ALL") -> DataFrame:
    """All lists but GOLD as one: distinct names (set) or all rows (bag)."""
    rows = lists.where(F.col("source") != "GOLD")
    if mode == "set":
        return rows.groupBy("official").agg(F.min("name_id").alias("name_id")).select(F.lit(source).alias("source"), "name_id", "official")
    return rows.select(F.lit(source).alias("source"), "name_id", "official")


def contained(lists: DataFrame) -> DataFrame:
    """(x, y): pairs of lists of which every name of x is in y."""
    names = lists.select("source", "official").distinct()
    sizes = names.groupBy("source").agg(F.count("*").alias("n")).withColumnRenamed("source", "x")
    both = names.withColumnRenamed("source", "x").join(names.withColumnRenamed("source", "y"), "official").where("x <> y").groupBy("x", "y").agg(F.count("*").alias("m"))
    return both.join(sizes, "x").where("m = n").select("x", "y")
