"""The ladder's last step: stems of the name and of its aliases are forms too, in the queries and in their SQL."""

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from orgspan.names import aliases
from orgspan.queries import experiments
from orgspan.text.stem_de import stem

NAMES = [(1, "Deutsche Presse AG"), (1, "Deutschen Presse"), (2, "NORDISCHE BANKEN™ GmbH Deutschland"), (3, " "), (4, None), (5, "AG")]


def test_stems_are_those_of_every_rung(spark):
    names = spark.createDataFrame(NAMES, "id int, official string")
    rows = [tuple(r) for r in aliases.expand(names).collect()]
    written = [r for r in rows if not r[4]]
    words = {w for r in written for w in r[3].split(" ")}
    stems = {r.w: r.s for r in spark.createDataFrame([(w,) for w in sorted(words)], "w string").select("w", stem(F.col("w")).alias("s")).collect()}
    want = {}
    for k, name, step, form, _ in sorted(written, key=lambda r: r[2]):
        want.setdefault((k, name, " ".join(stems[w] for w in form.split(" "))), step + 5)
    assert sorted(r for r in rows if r[4]) == sorted((k, name, step, form, True) for (k, name, form), step in want.items())
    assert (1, "Deutsche Presse AG", 6, "Deutsch Press", True) in rows and (1, "Deutschen Presse", 5, "Deutsch Press", True) in rows


@pytest.fixture
def listed(monkeypatch, spark):
    names = spark.createDataFrame([("GAZ", 1, "Deutsche Presse AG"), ("ENC", 1, "Deutsche Presse AG"), ("GAZ", 2, "Sonne")], "source string, name_id long, official string")
    monkeypatch.setattr(experiments.fixture, "entries", lambda *_, **__: names)


def test_alias_counts_count_stems(spark, listed):
    found = entry.queries()["q_alias_counts"](spark, "")
    assert sorted(map(tuple, found.select("source", "forms", "n").collect())) == [("ENC", 4, 1), ("GAZ", 2, 1), ("GAZ", 4, 1)]
    assert "rungs" in entry.oracle_sql()["q_alias_counts"]


def test_alias_ladder_has_stems(spark, listed):
    found = entry.queries()["q_alias_ladder"](spark, "")
    rows = sorted((r.step, r.form) for r in found.where("source = 'GAZ' and name_id = 1").collect())
    assert rows == [(0, "Deutsche Presse AG"), (1, "Deutsche Presse"), (5, "Deutsch Press Ag"), (6, "Deutsch Press")]
    assert "rungs" in entry.oracle_sql()["q_alias_ladder"]
