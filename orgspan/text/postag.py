"""Part-of-speech tags by rules: closed classes, endings, capitals, digits, signs; a column expression a token.

No tagged text is at hand, so rules stand in for a trained tagger. Later rules are asked only where earlier ones are silent.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

# Closed classes of German and English, endings of open ones.
CLOSED = {
    "DET": "der die das den dem des ein eine einen einem einer eines the a an this that these those",
    "PREP": "in an auf aus bei mit nach von zu vor über unter durch für gegen ohne um of at by for from with on to into",
    "CONJ": "und oder aber denn sondern weil dass wenn and or but because if that",
    "PRON": "ich du er sie es wir ihr mich dich sich uns euch i you he she it we they him her them",
    "VERB": "ist sind war waren hat haben hatte wird werden wurde kann können soll is are was were has have had will would can could should",
}
ENDINGS = {"ADJ": "(?:ige|iger|iges|igen|isch|ische|lich|liche|lichen|able|ous|ful)$", "ADV": "(?:weise|wards|ly)$", "VERB": "(?:ieren|iert|ierte|ing|ed)$", "NOUN": "(?:ung|heit|keit|schaft|tion|ness|ment)$"}
CAPITAL, DIGIT, SIGN = r"^\p{Lu}", r"^\p{N}", r"^[^\p{L}\p{M}\p{N}]"


def tags(words: Column) -> Column:
    """A tag for every token of a sentence; a capital within the sentence makes a noun."""
    def one(word: Column, i: Column) -> Column:
        low = F.lower(word)
        tag = F.when(word.rlike(SIGN), "PUNCT").when(word.rlike(DIGIT), "NUM")
        for name, members in CLOSED.items():
            tag = tag.when(low.isin(members.split()), name)
        tag = tag.when((i > 0) & word.rlike(CAPITAL), "NOUN")
        for name, ending in ENDINGS.items():
            tag = tag.when(low.rlike(ending), name)
        return tag.when(word.rlike(CAPITAL), "NOUN").otherwise("X")

    return F.transform(words, one)


def sql(word: str, place: str) -> str:
    """The same rules in DuckDB's SQL; place counts from 1."""
    closed = " ".join(f"when lower({word}) in ({', '.join(repr(m) for m in members.split())}) then '{name}'" for name, members in CLOSED.items())
    endings = " ".join(f"when regexp_matches(lower({word}), '{ending}') then '{name}'" for name, ending in ENDINGS.items())
    return f"case when regexp_matches({word}, '{SIGN}') then 'PUNCT' when regexp_matches({word}, '{DIGIT}') then 'NUM' {closed} when {place} > 1 and regexp_matches({word}, '{CAPITAL}') then 'NOUN' {endings} when regexp_matches({word}, '{CAPITAL}') then 'NOUN' else 'X' end"
