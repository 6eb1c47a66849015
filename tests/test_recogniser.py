from pyspark.sql import functions as F

from orgspan.evaluation import tables
from orgspan.match import scan
from orgspan.names import aliases
from orgspan.similarity import overlap
from orgspan.text import stem_de, tokens


def one(spark, value, f):
    return spark.createDataFrame([(value,)], "x string").select(f(F.col("x")).alias("y")).first().y


def test_shape(spark):
    assert one(spark, "Bosch", tokens.shape) == "Xxxxx"


def test_case_rule(spark):
    assert one(spark, "VOLKSWAGEN AG", aliases.normalise_case) == "Volkswagen AG"
    assert one(spark, "BASF INDIA LIMITED", aliases.normalise_case) == "BASF India Limited"


def test_interleaved_legal_form(spark):
    assert one(spark, "Stern GmbH & Co Waschanlage Leipzig KG", aliases.strip_legal_form) == "Stern Waschanlage Leipzig"


def test_stem_joins_inflections(spark):
    assert one(spark, "Deutsche", stem_de.stem) == one(spark, "Deutschen", stem_de.stem) == "Deutsch"
    assert one(spark, "häuser", stem_de.stem) == "haus"


def test_ladder_bounds_and_blank_names(spark):
    rows = spark.createDataFrame([(1, "TOLLE FIRMA™ USA INC."), (2, ""), (3, None), (4, "AG")], "k int, official string")
    found = aliases.expand(rows).collect()
    first = [r for r in found if r.k == 1]
    assert [r.form for r in sorted(first, key=lambda r: r.step) if not r.stemmed] == ["TOLLE FIRMA™ USA INC.", "TOLLE FIRMA™ USA", "TOLLE FIRMA USA", "Tolle Firma USA", "Tolle Firma"]
    assert len(first) <= 10 and {r.k for r in found} == {1, 4}


def test_greedy_plans_agree(spark):
    sents = spark.createDataFrame([(1, 0, "die Nord Bank Leasing und Nord Bank".split()), (2, 0, [])], "doc_id long, sent_no int, tokens array<string>")
    forms = spark.createDataFrame([("Nord Bank",), ("Nord Bank Leasing",), ("Bank",)], "form string")
    for plan in ("broadcast", "join"):
        assert sorted(map(tuple, scan.longest(sents, forms, plan=plan).collect())) == [(1, 0, 1, 3), (1, 0, 5, 2)]


def test_benchmark_scan_of_every_length(spark, tmp_path):
    from orgspan.queries import reference

    long = " ".join(f"Wort{k}" for k in range(30))
    spark.createDataFrame([(1, f"{long}. Nord"), (2, "ein Satz")], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    spark.createDataFrame([(7, f"davor {long} danach. Hier Nord und ein Satz")], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    found = sorted((r.start, r.len) for r in reference.q_benchmark_scan_full(spark, str(tmp_path)).collect())
    assert [n for _, n in found if n >= 30] and {n for _, n in found} >= {1, 2}
    assert {r.len for r in reference.q_benchmark_scan(spark, str(tmp_path)).collect()} == {2}


def test_grid_has_every_row_and_stems_match_inflected_text(spark):
    from orgspan.match import lists
    from orgspan.queries import reference

    assert len(set(reference.GRID)) == 20
    text = "die Deutschen Bank und die Deutsche Bank".split()
    sents = spark.createDataFrame([(1, 0, text)], "doc_id long, sent_no int, tokens array<string>").withColumn("stems", F.transform("tokens", stem_de.stem))
    names = spark.createDataFrame([("ENC", 1, "Deutsche Bank AG"), ("ENC", 2, "Deutsche Bank")], "source string, name_id int, official string")
    forms, truth = aliases.expand(names), spark.createDataFrame([("Deutsche Bank",)], "surface string")
    want = {("ENC", "alias"): [5], ("ENC", "alias_stem"): [1, 5], ("GOLD", "base"): [5], ("GOLD", "stem"): [1, 5]}
    found = {(s, v): sorted(r.start for r in reference.grid_mentions(sents, forms, truth, s, v).collect()) for s, v in want}
    assert found == want  # list by list, and all at once
    rows = lists.mentions(sents, lists.tagged(forms, truth)).collect()
    assert {k: sorted(r.start for r in rows if (r.source, r.variant) == k) for k in want} == want


def test_fuzzy_plans_agree(spark):
    names = spark.createDataFrame([(x,) for x in ("Nordbank Leasing", "Nordbank Leasings", "Ab", "Sonne", "Nordbank")], "official string")
    found = [sorted(map(tuple, overlap.fuzzy_pairs(names, plan=p).collect())) for p in ("prefix", "gram", "cross")]
    assert found[0] == found[1] == found[2] and len(found[0]) == 1


def test_transitions_of_published_scores(spark):
    moved = {(r.from_variant, r.to_variant): (r.d_p, r.d_r, r.d_f1) for r in tables.transitions(tables.published(spark)).collect()}
    assert all(abs(a - b) < 0.006 for a, b in zip(moved["none", "base"], (-0.45, 4.28, 2.43)))
    assert all(abs(a - b) < 0.006 for a, b in zip(moved["base", "alias"], (-0.02, 0.49, 0.26)))
