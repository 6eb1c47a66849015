
import numpy as np
from pyspark.sql import functions as F

from orgspan.llm import bpe, language, license_scan, near_dedup, quality, vector_search

EDGES = [(1, None, "x"), (2, "", "x"), (3, "a b " * 300, "x"), (4, "a b " * 300, "x"), (None, "one two three", "x")]


def docs(spark, rows=EDGES):
    return spark.createDataFrame(rows, "doc_id long, text string, body string")


def test_bpe_matches_the_library_and_round_trips(spark):
    from orgspan import _tokenizer_assets
    import tiktoken

    own = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=bpe.ranks_of(_tokenizer_assets.path("byte_bpe_50k.tiktoken")), special_tokens={})
    for r in bpe.round_trip(docs(spark), bpe.Vocabulary(spark)).collect():
        text = {k: t or "" for k, t, _ in EDGES}[r.doc_id]
        assert bytes(r.bytes) == text.encode() and bytes(r.ids) == np.array(own.encode_ordinary(text), "<u4").tobytes()


def test_near_dedup_edges(spark):
    found = {r.id: (r.n, r.component) for r in near_dedup.near_duplicates(docs(spark), size=2).collect()}
    assert found[1] == (0, 1) and found[2] == (0, 2) and found[4] == (2, 3) and len(found) == 5
    assert near_dedup.near_duplicates(docs(spark).limit(0), size=2).count() == 0


def boilerplate(count, seed=5):
    """Texts of 70 common words and 30 of 90 others (similarity about 0.67); each has a partner that shares 21 of its 30 (0.83)."""
    rng, rows = np.random.default_rng(seed), []
    ids = rng.permutation(2 * count).tolist()
    for k in range(count):
        own = rng.permutation(90)
        for at, chosen in enumerate((own[:30], np.r_[own[:21], own[30:39]])):
            rows.append((ids[2 * k + at], " ".join([f"w{i}" for i in range(70)] + [f"o{i}" for i in chosen]), "x"))
    return rows


def brute_components(rows, size, percent=80):
    sets = {k: {tuple(w[i : i + size]) for i in range(len(w) - size + 1)} for k, w in ((k, t.split()) for k, t, _ in rows)}
    part = {k: k for k in sets}
    for a in sets:
        for b in sets:
            if a < b and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
                x, y = part[a], part[b]
                part = {k: min(x, y) if v in (x, y) else v for k, v in part.items()} if x != y else part
    return part


def test_near_dedup_of_one_loosely_similar_bucket_against_brute_force(spark):
    rows = boilerplate(300)
    want = brute_components(rows, 1)
    assert 200 < len(set(want.values())) <= 300
    assert {r.id: r.component for r in near_dedup.near_duplicates(docs(spark, rows), size=1).collect()} == want


def test_near_dedup_blocks_compare_every_pair(spark):
    rows = boilerplate(50)
    sets = near_dedup.shingle_sets(docs(spark, rows), 1).select(F.col("id").alias("c"), "n", "shingles").persist()
    members = sets.select(F.lit(1).cast("long").alias("key"), "c", "n", F.when(F.col("c") < 40, F.lit(0)).otherwise(F.col("c")).cast("long").alias("p"))
    groups = members.groupBy("key", "p").agg(F.count("*").alias("g"), F.sum("n").alias("s"))
    links = near_dedup.compared(members, groups, lambda wanted: sets.join(wanted, "c", "left_semi").select("c", "shingles"), 80, most=7)
    part = {r.c: r.p for r in members.collect()}
    for r in links.collect():
        x, y = part[r.a], part[r.b]
        part = {k: min(x, y) if v in (x, y) else v for k, v in part.items()}
    want = {k: 0 if v < 40 else v for k, v in brute_components(rows, 1).items()}
    assert part == want


def test_vector_search_against_brute_force(spark):
    rng = np.random.default_rng(1)
    vectors = np.round(rng.normal(size=(300, 8)), 2)
    rows = [(k, v.tolist()) for k, v in enumerate(vectors)] + [(900, None), (901, [float("nan")] * 8)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    found = {(r.query_id, r.rank): (r.vec_id, r.score) for r in vector_search.top_k(df, df.where("vec_id % 20 = 0"), leaf=16).collect()}
    grid = np.floor(64 * vectors).astype(int)
    for q in range(0, 300, 20):
        best = sorted((-int(grid[q] @ grid[c]), c) for c in range(300) if c != q)[:20]
        assert [found[q, k + 1] for k in range(20)] == [(c, -s) for s, c in best]


def test_license_edges(spark):
    rows = [*EDGES, (7, "Under the\nMIT license. Under the MIT License", "x")]
    found = {r.doc_id: r._license for r in license_scan.with_licenses(docs(spark, rows)).collect()}
    assert found[1].words == 0 and found[1].score == 0.0 and found[1].labels == ""
    assert (found[7].places, found[7].first, found[7].last, found[7].base) == (2, 0, 4, "mit")


def test_license_over_wrapped_lines_and_short_form(spark):
    bsd = "Redistribution and use in source and binary forms, with or\nwithout modification, are permitted"
    gpl = "This program is free software: you can redistribute it and/or modify\nit under the terms of the GNU General\nPublic License"
    rows = [(1, bsd, "x"), (2, gpl, "x"), (3, "This work is licensed under the GNU General Public License, version 3.", "x"), (4, "licensed " + "far apart " * 9 + "under the gnu general public", "x"), (5, None, "x")]
    found = {r.doc_id: (r._license.labels, r._license.score) for r in license_scan.with_licenses(docs(spark, rows)).collect()}
    assert [found[k][0] for k in (1, 2, 3, 5)] == ["bsd", "gpl", "gpl", ""] and found[3][1] == 1.0
    assert {r.doc_id: r._license.labels for r in license_scan.with_licenses(docs(spark, rows), windows=False).collect()}[1] == ""
    split = lambda t: t.lower().encode().translate(license_scan.WORD_BYTES).split()
    join = license_scan.Joiner({}, license_scan.TEMPLATES, {}, 80, windows=True)
    rng, words = np.random.default_rng(2), sorted({w for t in license_scan.TEMPLATES for w in split(t)})
    for _ in range(60):
        text = [words[k] for k in rng.integers(0, len(words), 60)] + split(list(license_scan.TEMPLATES)[int(rng.integers(0, 9))])
        want: dict[tuple[str, int], float] = {}
        for k, (t, label) in enumerate(license_scan.TEMPLATES.items()):
            own, width = set(split(t)), -(-100 * len(split(t)) // 80)
            share = max(len(own & set(text[p : p + width])) for p in range(len(text))) / len(own)
            if 100 * share >= 80 - 1e-9:
                want[label, k] = share
        assert sorted(join.runs(text)) == sorted((label, share) for (label, _), share in want.items())


def test_language_without_letters_or_training(spark):
    trees = language.learn(docs(spark).limit(0).withColumn("lang", F.lit("en")))
    assert {r._language.lang for r in language.with_language(docs(spark), trees).collect()} == {"und"}


def test_quality_of_empty_texts_is_defined(spark):
    labels = spark.createDataFrame([], "doc_id long, quality int")
    assert {r._quality for r in quality.with_quality(docs(spark), quality.learn(docs(spark), labels)).collect()} == {0.0}
