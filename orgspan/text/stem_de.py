"""German suffix stemming (the published Snowball rules) as one column expression.

R1 begins after the first vowel followed by a consonant, at the fourth letter at the earliest; R2 is
the same again within. Of each step's suffixes the longest at the word's end counts, and it goes if
its region holds it whole. The capital of a capitalised word comes back at the end.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

_REGION = "^[^aeiouyäöü]*[aeiouyäöü]+[^aeiouyäöü]"


def _bind(value: Column, use) -> Column:
    """use(value) with value worked out once, however often use mentions it."""
    return F.element_at(F.transform(F.array(value), use), 1)


def _cut(word: Column, size: int) -> Column:
    return F.substring(word, F.lit(1), F.length(word) - size)


def _less(word: Column, suffix: Column) -> Column:
    return F.substring(word, F.lit(1), F.length(word) - F.length(suffix))


def _ends(word: Column, region: Column, pattern: str) -> Column:
    """The suffix that the pattern finds at the end, if it lies in the region that begins after `region` letters."""
    return _bind(F.regexp_extract(word, f"({pattern})$", 1), lambda found: F.when((found != "") & (F.length(word) - F.length(found) >= region), found).otherwise(""))


def stem(token: Column) -> Column:
    done = _bind(_bind(F.regexp_replace(F.lower(token), "ß", "ss"), _protected), _stemmed)
    return _bind(done, lambda word: F.when(token.rlike(r"^\p{Lu}"), F.concat(F.upper(F.substring(word, 1, 1)), F.substring(word, F.lit(2), F.length(word)))).otherwise(word))


def _protected(word: Column) -> Column:
    """u and y between vowels as capitals."""
    out = word
    for _ in range(2):  # neighbours may overlap
        out = F.regexp_replace(F.regexp_replace(out, "([aeiouyäöü])u([aeiouyäöü])", "$1U$2"), "([aeiouyäöü])y([aeiouyäöü])", "$1Y$2")
    return F.when(word.rlike("[aeiouyäöü][uy][aeiouyäöü]"), out).otherwise(word)


def _stemmed(word: Column) -> Column:
    """The word without its suffixes; it and its two regions travel as a struct, so that each step's word is computed once."""
    def regions(start: Column, rest: Column) -> Column:
        none = F.length(start) == 0
        p1 = F.when(none, 10_000).otherwise(F.greatest(F.length(start), F.lit(3)))
        p2 = F.when(none | (F.length(rest) == 0), 10_000).otherwise(F.length(start) + F.length(rest))
        return F.array(_state(word, p1, p2))

    after = lambda start: F.regexp_extract(F.substring(word, F.length(start) + 1, F.length(word)), _REGION, 0)
    state = _bind(F.regexp_extract(word, _REGION, 0), lambda start: _bind(after(start), lambda rest: regions(start, rest)))
    for step in (_step_one, _step_two, _step_three):
        state = _applied(state, step)
    return F.translate(F.element_at(state, 1)["w"], "UYäöü", "uyaou")


def _applied(state: Column, step) -> Column:
    return F.transform(state, lambda s: _state(step(s["w"], s["p1"], s["p2"]), s["p1"], s["p2"]))


def _state(word: Column, p1: Column, p2: Column) -> Column:
    return F.named_struct(F.lit("w"), word, F.lit("p1"), p1, F.lit("p2"), p2)  # struct loses its names inside some functions


def _step_one(w: Column, p1: Column, p2: Column) -> Column:
    return _bind(_ends(w, p1, "ern|em|er|en|es|e|s"), lambda found: F.when(found == "s", F.when(w.rlike("[bdfghklmnrt]s$"), _cut(w, 1)).otherwise(w)).when(found != "", _less(w, found)).otherwise(w))


def _step_two(w: Column, p1: Column, p2: Column) -> Column:
    return _bind(_ends(w, p1, "est|en|er|st"), lambda found: F.when(found == "st", F.when(w.rlike("^.{3,}[bdfghklmnt]st$"), _cut(w, 2)).otherwise(w)).when(found != "", _less(w, found)).otherwise(w))


def _step_three(w: Column, p1: Column, p2: Column) -> Column:
    def cut(found: Column, left: Column) -> Column:
        after_ig = F.when((_ends(left, p2, "ig") != "") & ~left.rlike("eig$"), _cut(left, 2)).otherwise(left)
        after_er = F.when(_ends(left, p1, "er|en") != "", _cut(left, 2)).otherwise(left)
        after_lich = _bind(_ends(left, p2, "lich|ig"), lambda tail: _less(left, tail))
        return (
            F.when(found.isin("end", "ung"), after_ig)
            .when(found.isin("ig", "ik", "isch"), F.when(left.rlike("e$"), w).otherwise(left))
            .when(found.isin("lich", "heit"), after_er)
            .when(found == "keit", after_lich)
            .otherwise(w)
        )

    return _bind(_ends(w, p2, "end|ung|isch|ig|ik|lich|heit|keit"), lambda found: F.when(found == "", w).otherwise(_bind(_less(w, found), lambda left: cut(found, left))))
