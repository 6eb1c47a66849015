import datetime

import pytest
from pyspark.sql import functions as F

from orgspan.match import bloom, scan, veto
from orgspan.names import parts
from orgspan.operators import joins
from orgspan.streaming import recognise
from orgspan.text import markup, tokens

NOON = datetime.datetime(2024, 1, 1, 12)


def later(minutes):
    return NOON + datetime.timedelta(minutes=minutes)


def test_asof_takes_only_earlier_rows_of_the_same_key_across_blocks(spark):
    left = spark.createDataFrame([(1, "a", later(0)), (2, "a", later(300)), (3, "b", later(10)), (4, "a", later(1))], "id int, k string, ts timestamp")
    right = spark.createDataFrame([("a", later(0), 7), ("a", later(200), 8), ("a", later(200), 9), ("a", later(300), 10)], "k string, ts timestamp, e int")
    assert {r.id: r.last_e for r in joins.asof(left, right, "k", "ts", "e").collect()} == {1: None, 2: 9, 3: None, 4: 7}
    assert joins.asof(left.limit(0), right, "k", "ts", "e").count() == 0


def test_within_counts_both_ends_once(spark):
    left = spark.createDataFrame([(1, "a", later(60))], "id int, k string, ts timestamp")
    right = spark.createDataFrame([(n, "a", later(n)) for n in (-1, 0, 30, 60, 61)] + [(99, "b", later(30))], "id int, k string, ts timestamp")
    assert sorted(r.r_id for r in joins.within(left, right, "k", "ts", 3600).collect()) == [0, 30, 60]


def test_bloom_plan_equals_walk(spark):
    sents = spark.createDataFrame([(1, 0, "die Nord Bank Leasing und Nord Bank".split()), (2, 0, []), (3, 0, ["Bank"]), (4, 0, None)], "doc_id long, sent_no int, tokens array<string>")
    forms = spark.createDataFrame([("Nord Bank",), ("Nord Bank Leasing",), ("Bank",)], "form string")
    for bits in (5, 22):
        assert sorted(map(tuple, bloom.longest(sents, forms, bits=bits).collect())) == sorted(map(tuple, scan.longest(sents.where("tokens is not null"), forms, plan="broadcast").collect())) == [(1, 0, 1, 3), (1, 0, 5, 2), (3, 0, 0, 1)]


def test_veto_and_triggers(spark):
    sents = spark.createDataFrame([(1, 0, "die Firma Nord X5 und Sonne Licht GmbH AG , GmbH".split())], "doc_id long, sent_no int, tokens array<string>")
    found = spark.createDataFrame([(1, 0, 2, 1), (1, 0, 5, 2)], "doc_id long, sent_no int, start int, len int")
    assert [(r.start, r.len) for r in veto.apply(found, veto.product_phrases(found, sents)).collect()] == [(5, 2)]
    assert [tuple(r) for r in sents.select(F.inline(veto.trigger_spans(F.col("tokens")))).collect()] == [(5, 3)]


def test_offsets_and_main_text(spark):
    text = "ab,  cd é."
    row = spark.createDataFrame([(text,), ("",), (None,)], "x string").select(tokens.offsets(F.col("x")).alias("o"), tokens.tokenize(F.col("x")).alias("t")).collect()
    assert [text[o : o + len(t)] for o, t in zip(row[0].o, row[0].t)] == row[0].t == ["ab", ",", "cd", "é", "."]
    assert not row[1].o and not row[2].o
    page = "<html><nav>weg</nav><article><script>x</script><h1>Kopf &amp; Fuß</h1><p>eins <b>zwei</b><br>drei<!-- nein --></p></article></html>"
    found = spark.createDataFrame([(page,), (None,), ("<p>kein</p>",)], "x string").select(markup.main_text(F.col("x")).alias("y")).collect()
    assert [r.y for r in found] == ["Kopf & Fuß\neins zwei\ndrei", "", ""]


@pytest.mark.parametrize("name,want", [("Karl Sonnenfeld GmbH & Co. KG", "Karl Sonnenfeld"), ("Nordlicht Europe AG", "Nordlicht"), ("GmbH", ""), ("", "")])
def test_colloquial_name(spark, name, want):
    assert spark.createDataFrame([(name,)], "x string").select(parts.colloquial(F.col("x")).alias("y")).first().y == want


def run(frame, name, tmp_path, mode="append"):
    frame.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{tmp_path}/{name}").trigger(availableNow=True).start().awaitTermination(120)
    return frame.sparkSession.table(name)


def test_streams_equal_their_batch_twins(spark, tmp_path):
    rows = [(1, later(0), "Die Nord Bank kam. Nord Bank ging"), (2, later(5), "Die Nord Bank kam. Nord Bank ging"), (3, later(90), "Sonne AG"), (4, later(91), None)]
    docs = spark.createDataFrame(rows, recognise.SCHEMA)
    docs.coalesce(1).write.parquet(f"{tmp_path}/in")
    forms = spark.createDataFrame([("Nord Bank",), ("Sonne AG",)], "form string")
    stream = recognise.read(spark, f"{tmp_path}/in")
    found = recognise.mentions(stream, forms)
    batch = recognise.mentions(docs, forms)
    assert sorted(map(tuple, run(found, "found", tmp_path).collect())) == sorted(map(tuple, batch.collect())) and batch.count() == 5
    assert run(recognise.without_copies(stream), "distinct_documents", tmp_path).count() == 3
    totals = run(recognise.counts(found), "totals", tmp_path, "complete").collect()
    assert sorted((r.start, r.surface, r.n) for r in totals) == sorted((r.start, r.surface, r.n) for r in recognise.counts(batch).collect())
    seen = run(recognise.first_seen(found), "seen", tmp_path).collect()
    assert sorted((r.surface, r.ts) for r in seen) == [("Nord Bank", later(0)), ("Sonne AG", later(90))]
    spark.createDataFrame([("Nord Bank", later(30)), ("Nord Bank", later(70)), ("Sonne AG", later(80))], "event_key string, event_ts timestamp").coalesce(1).write.parquet(f"{tmp_path}/events")
    events = spark.readStream.schema("event_key string, event_ts timestamp").parquet(f"{tmp_path}/events")
    joined = run(recognise.near_events(found, events), "joined", tmp_path).collect()
    assert sorted((r.doc_id, r.start) for r in joined) == [(1, 0), (1, 1), (2, 0), (2, 1)]


def test_list_is_read_anew_for_every_batch(spark, tmp_path):
    for n, word in enumerate(("Nord", "Nord Sonne")):
        spark.createDataFrame([(n, later(n), word)], recognise.SCHEMA).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    known, got = ["Nord"], {}

    def sink(frame, number):
        got[number] = sorted(r.surface for r in frame.collect())
        known.append("Sonne")

    query = recognise.refreshed(recognise.read(spark, f"{tmp_path}/in", 1), lambda s: s.createDataFrame([(k,) for k in known], "form string"), sink, f"{tmp_path}/state")
    query.awaitTermination(120)
    assert got == {0: ["Nord"], 1: ["Nord", "Sonne"]}
