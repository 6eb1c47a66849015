"""The scan for all lists at once: what it finds, what it counts, and that sentences are not copied to their places."""

import random

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from orgspan.evaluation import measures
from orgspan.fixtures import tables
from orgspan.match import lists
from orgspan.names import aliases
from orgspan.queries import reference
from orgspan.text import stem_de
from test_fixture_plans import small  # noqa: F401

NAMES = [("ENC", 1, "Deutsche Bank AG"), ("ENC", 2, "Bank"), ("GAZ", 3, "Deutsche Bank Leasing Europe GmbH"), ("GAZ", 4, "Bank Leasing"), ("LEI", 5, "LEASING EUROPE AG"), ("ALL", 6, "Bank Leasing"), ("ALL", 7, " ")]


@pytest.fixture(scope="module")
def held(spark):
    words = "Deutsche Deutschen Bank Banken Leasing LEASING Europe AG und , .".split()
    draw = random.Random(7)
    rows = [(k // 3, k % 3, [draw.choice(words) for _ in range(draw.choice((0, 1, 5, 30)))]) for k in range(120)] + [(99, 0, None)]
    sents = spark.createDataFrame(rows, "doc_id long, sent_no int, tokens array<string>").withColumn("stems", F.transform("tokens", stem_de.stem)).persist()
    forms = aliases.expand(spark.createDataFrame(NAMES, "source string, name_id int, official string"), stems=False).persist()
    truth = spark.createDataFrame([(1, 0, 2, 2, "Deutsche Bank"), (4, 1, 0, 1, "Bank")], "doc_id long, sent_no int, start int, len int, surface string").persist()
    return sents, forms, truth


def test_no_sentence_is_joined_at_its_places(spark, held):
    sents, forms, truth = held
    found = lists.windows(sents, lists.tagged(forms, truth))
    assert found.count() and "Join" not in found._jdf.queryExecution().optimizedPlan().toString()


def test_all_lists_at_once_find_what_each_finds_alone(spark, held):
    sents, forms, truth = held
    found = sorted(map(tuple, lists.mentions(sents, lists.tagged(forms, truth)).collect()))
    assert len(found) > 100 and len(set(found)) == len(found)
    for source, variant in (("ENC", "base"), ("ENC", "alias"), ("GAZ", "alias_stem"), ("LEI", "alias"), ("ALL", "stem"), ("GOLD", "base"), ("GOLD", "stem")):
        kind = forms.where("step = 0") if variant == "stem" and source != "GOLD" else forms
        alone = reference.grid_mentions(sents.where("tokens is not null"), kind, truth, source, variant)
        assert [r[2:] for r in found if r[:2] == (source, variant)] == sorted(map(tuple, alone.select("doc_id", "sent_no", "start", "len").collect())), (source, variant)
    with pytest.raises(Exception, match="no list"):
        lists.tagged(forms.withColumn("source", F.lit("OTHER"))).collect()


def test_index_of_names_is_that_of_their_forms_and_of_their_union(spark, held):
    truth = held[2]
    names = spark.createDataFrame([n for n in NAMES if n[0] != "ALL"], "source string, name_id int, official string")
    both = names.unionByName(names.withColumn("source", F.lit("ALL")))
    want = lists.tagged(aliases.expand(both, stems=False), truth)
    assert sorted(map(tuple, lists.of_names(names, truth).collect())) == sorted(map(tuple, want.collect()))


def test_counts_equal_brute_force(spark, held):
    sents, forms, truth = held
    folds = spark.createDataFrame([(1, 1), (4, 2), (5, 2)], "doc_id long, fold int")
    fold = {1: 1, 4: 2, 5: 2}
    index, systems = lists.tagged(forms, truth), [("ENC", "alias"), ("GAZ", "base"), ("DIR", "base"), ("GOLD", "stem")]
    spans = lists.resolved(sents, index).persist()
    found = {tuple(r) for r in lists.by_list(spans).collect()}
    true = {tuple(r)[:4] for r in truth.collect()}
    want = []
    for s, v in systems:
        mine = {r[2:] for r in found if r[:2] == (s, v)}
        for k in (1, 2):
            p, g = ({x for x in y if fold.get(x[0]) == k} for y in (mine, true))
            want.append((s, v, k, len(p & g), len(p - g), len(g - p)))
    rows = measures.by_bits(spans, truth, folds, systems, lists.SYSTEMS), measures.by_system(lists.by_list(spans), truth, folds, systems)
    for got in rows:
        assert sorted((r.list, r.variant, r.fold, r.tp, r.fp, r.fn) for r in got.collect()) == sorted(want)


def test_means_write_sentences_down_once_and_equal_their_sql(spark, small, monkeypatch):  # noqa: F811
    sf_dir, con = small
    seen = {"cut": [], "kept": []}
    for name in seen:
        plain = getattr(tables, name)
        monkeypatch.setattr(tables, name, lambda df, name=name, plain=plain: seen[name].append(df.columns) or plain(df))
    found = entry.queries()["q_variant_means"](spark, sf_dir)
    want = con.execute(entry.oracle_sql()["q_variant_means"])
    names = [c[0] for c in want.description]
    rows = sorted(map(repr, want.fetchall()))
    assert sorted(map(repr, map(tuple, found.select(*names).collect()))) == rows and rows
    assert [c for c in seen["kept"] if "tokens" in c] == [["doc_id", "sent_no", "tokens", "mention_kind", "m_start", "m_len"]]
    assert not [c for c in seen["cut"] + seen["kept"] if "stems" in c] and not [c for c in seen["cut"] if "tokens" in c or "form" in c or "official" in c]
