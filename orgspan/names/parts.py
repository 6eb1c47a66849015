"""Parts of a company's name by type, and the name without its legal form and place, as column expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orgspan.names.aliases import COUNTRIES, LEGAL_FORMS

# Regions of the given tables, and words that join parts.
REGIONS = ["Africa", "America", "Asia", "Europe", "Middle", "East"]
LEGAL_TOKEN = rf"(?i)^(?:{'|'.join(f for f in LEGAL_FORMS if ' ' not in f)})$"
PLACE_TOKEN = rf"(?i)^(?:{'|'.join([c for c in COUNTRIES if ' ' not in c] + REGIONS)})$"
JOINER = r"^(?:&|\+|und|and|of|für|for)$"
GIVEN = r"^(?:Karl|Hans|Peter|Maria|Anna)$"


def part_type(token: Column, place: Column) -> Column:
    """legal, place, joiner, person (a given name at the start), number or core."""
    return F.when(token.rlike(LEGAL_TOKEN), "legal").when(token.rlike(PLACE_TOKEN), "place").when(token.rlike(JOINER), "joiner").when((place == 0) & token.rlike(GIVEN), "person").when(token.rlike(r"^\p{N}+$"), "number").otherwise("core")


def _words(name: Column) -> Column:
    return F.filter(F.split(name, " "), lambda w: w != "")


def segment(name: Column) -> Column:
    """Structs (part, type) of a name's words."""
    return F.transform(_words(name), lambda w, i: F.struct(w.alias("part"), part_type(w, i).alias("type")))


def counted(names: DataFrame, name_col: str) -> DataFrame:
    """(type, part, n): segment's parts of all names, counted; each different word is typed once, first in a name and elsewhere."""
    words = names.select(F.posexplode(_words(F.col(name_col))).alias("i", "part")).groupBy("part", (F.col("i") != 0).cast("int").alias("place")).agg(F.count("*").alias("n"))
    return words.groupBy(part_type(F.col("part"), F.col("place")).alias("type"), "part").agg(F.sum("n").alias("n"))


def colloquial(name: Column) -> Column:
    """The words of a name that are neither legal form nor place, and no joiner at an end."""
    return F.regexp_replace(F.array_join(F.transform(F.filter(segment(name), lambda p: ~p["type"].isin("legal", "place")), lambda p: p["part"]), " "), r"^(?:& |\+ )+|(?: &| \+)+$", "")
