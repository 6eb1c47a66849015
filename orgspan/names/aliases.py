"""The alias ladder: four cumulative clean-up steps, then stems; a projection and an explode, no shuffle."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orgspan.text.stem_de import stem

# Legal forms (longest first) and country names, as regular expressions.
LEGAL_FORMS = [
    r"GmbH & Co\.? KGaA", r"GmbH & Co\.? OHG", r"GmbH & Co\.? KG", r"AG & Co\.? KG", r"UG & Co\.? KG", r"Ltd\.? & Co\.? KG", r"GmbH & Co\.?", r"UG \(haftungsbeschränkt\)",
    r"Gesellschaft mit beschränkter Haftung", r"offene Handelsgesellschaft", r"Kommanditgesellschaft", r"Aktiengesellschaft", r"Incorporated", r"Corporation", r"Limited", r"Company",
    r"S\.à r\.l\.", r"Sp\. z o\.o\.", r"S\.r\.l\.", r"L\.L\.C\.", r"s\.r\.o\.", r"e\.Kfr\.", r"Sdn Bhd", r"S\.p\.A\.", r"gGmbH", r"e\.K\.", r"e\.V\.", r"S\.A\.", r"S\.L\.", r"Corp\.?", r"Inc\.?", r"Ltd\.?", r"Co\.?",
    r"GmbH", r"KGaA", r"SARL", r"Oyj", r"OHG", r"GbR", r"mbH", r"LLC", r"LLP", r"PLC", r"SAS", r"SNC", r"SpA", r"Pty", r"Kft", r"ApS", r"ASA", r"A/S", r"AG", r"KG", r"UG", r"eG", r"SE", r"SA", r"BV", r"NV", r"AB", r"AS", r"Oy", r"LP", r"KK",
]
COUNTRIES = [
    "Bundesrepublik Deutschland", "Vereinigte Staaten", "Vereinigtes Königreich", "United States", "United Kingdom", "Saudi Arabia", "Middle East", "Deutschland", "Allemagne", "Germany", "Alemania", "Österreich", "Austria", "Schweiz",
    "Switzerland", "Suisse", "Frankreich", "France", "Francia", "Spanien", "Spain", "España", "Italien", "Italy", "Italia", "Großbritannien", "England", "Niederlande", "Netherlands", "Belgien", "Belgium", "Polen", "Poland", "China", "Indien",
    "India", "Japan", "Brasilien", "Brazil", "Argentina", "Canada", "Kanada", "Egypt", "Ethiopia", "Indonesia", "Iran", "Iraq", "Jordan", "Kenya", "Morocco", "Mozambique", "Peru", "Romania", "Russia", "Vietnam", "Algeria", "Africa", "America", "Asia", "Europe", "USA", "UK", "UAE",
]
LEGAL = rf"(?i)(^|[\s,(])(?:{'|'.join(LEGAL_FORMS)})($|[\s,)])"
SPECIAL = r'[®™©()\[\]{}"*#|/\\+=~^_]'
COUNTRY = rf"(?i)(^|\s)(?:{'|'.join(COUNTRIES)})($|\s)"
DANGLING = r"^[\s&+,]+|[\s&+,]+$"


def _tidy(name: Column) -> Column:
    return F.regexp_replace(F.regexp_replace(name, r"\s+", " "), DANGLING, "")


def strip_legal_form(name: Column) -> Column:
    """Applied twice, since neighbouring forms share a delimiter; forms with words between them go both."""
    return _tidy(F.regexp_replace(F.regexp_replace(name, LEGAL, "$1$2"), LEGAL, "$1$2"))


def strip_special(name: Column) -> Column:
    return _tidy(F.regexp_replace(name, SPECIAL, " "))


def normalise_case(name: Column) -> Column:
    """Tokens over four characters in capitals only keep their first capital."""
    def one(token: Column) -> Column:
        loud = (F.length(token) > 4) & token.rlike(r"\p{Lu}") & ~token.rlike(r"\p{Ll}")
        return F.when(loud, F.concat(F.substring(token, 1, 1), F.lower(F.substring(token, F.lit(2), F.length(token))))).otherwise(token)

    return F.array_join(F.transform(F.split(name, " "), one), " ")


def strip_country(name: Column) -> Column:
    return _tidy(F.regexp_replace(F.regexp_replace(name, COUNTRY, " "), COUNTRY, " "))


STEPS = (strip_legal_form, strip_special, normalise_case, strip_country)


def expand(names: DataFrame, official: str = "official", steps: int = len(STEPS), stems: bool = True) -> DataFrame:
    """names with (step, form, stemmed): the official name, up to four aliases, up to five stems, without repeats.

    A null or blank name has no forms. A step that leaves no letter or digit makes no alias and
    passes on what it was given. Steps beyond `steps` and, unless wanted, stems are not worked out.
    """
    return names.where(F.trim(F.col(official)) != "").select(*names.columns, F.inline(ladder(F.col(official), steps, stems)))


def ladder(official: Column, steps: int = len(STEPS), stems: bool = True) -> Column:
    """expand's rows of a name as an array of structs."""
    def climbed(rungs: list[Column], left: tuple) -> Column:
        return _bind(_climb(rungs[-1], left[0]), lambda new: climbed([*rungs, new], left[1:])) if left else F.array(*rungs)

    plain = _bind(F.trim(F.regexp_replace(official, r"\s+", " ")), lambda name: climbed([name], STEPS[:steps]))

    row = lambda step, form, stemmed: F.named_struct(F.lit("step"), step, F.lit("form"), form, F.lit("stemmed"), F.lit(stemmed))

    def firsts(seen: Column) -> Column:
        return F.filter(seen, lambda x: ~F.exists(seen, lambda y: (y["step"] < x["step"]) & (y["form"] == x["form"])))

    def stemmed(written: Column) -> Column:
        """Stems of forms without repeats, each of their words worked out once."""
        words = F.array_distinct(F.flatten(F.transform(written, lambda x: F.split(x["form"], " "))))
        spelled = lambda x, of: F.array_join(F.transform(F.split(x["form"], " "), lambda w: F.element_at(of, w)), " ")
        rows = _bind(_bind(words, lambda ws: F.map_from_arrays(ws, F.transform(ws, stem))), lambda of: F.transform(written, lambda x: row(x["step"] + 5, spelled(x, of), True)))
        return _bind(rows, firsts)

    written = _bind(_bind(plain, lambda rungs: F.transform(rungs, lambda form, k: row(k, form, False))), firsts)
    return _bind(written, lambda held: F.concat(held, stemmed(held))) if stems else written


def _bind(value: Column, use) -> Column:
    """use(value) with value worked out once, however often use mentions it."""
    return F.element_at(F.transform(F.array(value), lambda x: use(x)), 1)


def _climb(old: Column, step) -> Column:
    """The next rung: the step's result, or the old name where no letter is left."""
    return _bind(old, lambda name: _bind(step(name), lambda new: F.when(new.rlike(r"\p{L}"), new).otherwise(name)))


def variant(forms: DataFrame, name: str) -> DataFrame:
    """Rows of the variant base, alias, alias_stem or stem."""
    keep = {"base": F.col("step") == 0, "alias": F.col("step") <= 4, "alias_stem": F.lit(True), "stem": F.col("step").isin(0, 5)}[name]
    return forms.where(keep)
