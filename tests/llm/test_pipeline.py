"""Line dedup, decontamination and the whole pipeline against brute force; columns whose names clash."""

import hashlib

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from orgspan.llm import bpe, decontaminate, license_scan, line_dedup, near_dedup, substring_dedup, toxicity, vector_search

BLANKS = " \t\n\x0b\x0c\r"


def brute_lines(rows, min_chars=20, min_docs=3):
    """(lines, dropped, kept text) by row number."""
    holders = {}
    low = lambda line: "".join(c.lower() if "A" <= c <= "Z" else c for c in line.strip(BLANKS))
    for k, text in rows:
        for line in (text or "").split("\n"):
            if len(low(line)) >= min_chars:
                holders.setdefault(low(line), set()).add(k)
    out = []
    for k, text in rows:
        lines = (text or "").split("\n")
        kept = [x for x in lines if len(low(x)) < min_chars or len(holders[low(x)]) < min_docs or k == max(holders[low(x)])]
        out.append((len(lines), len(lines) - len(kept), "\n".join(kept)))
    return out


def words_of(text):
    return "".join(c.lower() if "A" <= c <= "Z" else c if c.isascii() and (c.isdigit() or "a" <= c <= "z") or ord(c) > 127 else " " for c in text or "").split(" ")


def brute_hits(text, items, window=13):
    words = [w for w in words_of(text) if w]
    hit, found = set(), set()
    for item, body in items:
        own = [w for w in words_of(body) if w]
        windows = {tuple(own[p : p + window]) for p in range(max(1, len(own) - window + 1))} if own else set()
        for w in windows:
            for p in range(len(words) - len(w) + 1):
                if tuple(words[p : p + len(w)]) == w:
                    hit |= set(range(p, p + len(w)))
                    found.add(str(item))
    return len(words), len(hit), sorted(found)


def brute_near(rows, size=5, percent=80):
    low = lambda t: "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")
    sets = []
    for _, text in rows:
        w = [x for x in low(text).replace("\t", " ").replace("\n", " ").split(" ") if x]
        sets.append({tuple(w[p : p + size]) for p in range(max(1, len(w) - size + 1))} if w else set())
    part = [k for k, _ in rows]
    for i in range(len(rows)):
        for j in range(i):
            if sets[i] and 100 * len(sets[i] & sets[j]) >= percent * len(sets[i] | sets[j]) and part[i] != part[j]:
                lo, hi = sorted((part[i], part[j]))
                part = [lo if p == hi else p for p in part]
    return part


def corpus(seed=9, count=160):
    rng = np.random.default_rng(seed)
    vocabulary = [f"w{chr(97 + k % 26)}{chr(97 + k // 26)}" for k in range(300)]
    say = lambda n: " ".join(rng.choice(vocabulary, n))
    shared = [f"This line is shared by many documents {k}" for k in range(3)]
    items = [(k, say(20)) for k in range(4)] + [(9, "short item"), (10, None)]
    rows = []
    for k in range(count):
        kind = k % 8
        text = "\n".join([say(25), say(20)])
        if kind == 1 and rows:
            text = rows[int(rng.integers(0, len(rows)))][1]
        elif kind == 2 and rows:
            text = (rows[int(rng.integers(0, len(rows)))][1] or "x") + " " + say(1)
        elif kind == 3:
            text = f"  {shared[k % 3].upper()} \n{text}\n{shared[(k + 1) % 3]}"
        elif kind == 4:
            text = f"{text} {items[k % 4][1]}"
        elif kind == 5:
            text = f"{say(10)} grolak {text}"
        rows.append((k, text))
    rows += [(500, None), (501, ""), (502, "short item"), (503, f"{items[0][1]}"), (504, "\n\n"), (505, "é ü " * 30)]
    labels = [(k, int(k % 8 == 5), 1) for k in range(count)]
    return rows, items, labels


def test_line_dedup_against_brute_force(spark):
    rows, _, _ = corpus()
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    found = {r.doc_id: (r._lines, r._dropped, r.text or "") for r in line_dedup.dedup_lines(df).collect()}
    assert found == {k: want for (k, _), want in zip(rows, brute_lines(rows))} and sum(f[1] for f in found.values()) > 20


def test_decontamination_against_brute_force(spark):
    rows, items, _ = corpus()
    df, bench = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    for block_bytes in (16_000_000, 100):
        found = {r.doc_id: (r._hits.words, r._hits.hit, r._hits["items"]) for r in decontaminate.with_hits(df, bench, block_bytes=block_bytes).collect()}
        assert found == {k: brute_hits(t, items) for k, t in rows}
    assert decontaminate.with_hits(df, bench.limit(0)).where("_hits.hit > 0").count() == 0


def test_pipeline_against_brute_force(spark, tmp_path):
    from orgspan import _tokenizer_assets
    import tiktoken

    rows, items, labels = corpus()
    spark.createDataFrame([(k, t, "en", "s", 1) for k, t in rows], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, toxic int, quality int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    model = toxicity.learn(spark.read.parquet(f"{tmp_path}/documents.parquet"), spark.read.parquet(f"{tmp_path}/labels.parquet"))
    assert any(e.startswith("gro") for e in model.weights)
    matcher = toxicity.Matcher(model)
    left = [(k, t) for k, t in rows if model.score(matcher.density(t or "")[0]) < 0.5]
    assert not any("grolak" in (t or "") for _, t in left) and len(left) > 120
    left = [(k, kept if dropped or t is not None else None) for (k, t), (_, dropped, kept) in zip(left, brute_lines(left))]
    left = [(k, t) for (k, t), p in zip(left, brute_near(left)) if k == p]
    left = [(k, t) for k, t in left if not (lambda n, h, _: h > 0 and 20 * h >= n)(*brute_hits(t, items))]
    own = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=bpe.ranks_of(_tokenizer_assets.path("byte_bpe_50k.tiktoken")), special_tokens={})
    want = {}
    for k, t in left:
        ids = np.array(own.encode_ordinary(t or ""), "<u4")
        want[k] = (len(ids), hashlib.sha256(ids.tobytes()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest())
    found = {r.doc_id: (r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in corpus_pipeline.run(spark, str(tmp_path)).collect()}
    assert found == want and 40 < len(found) < len(rows)


CLASH = ["id", "body", "row", "chunk", "at", "part", "_id", "_version", "_keep", "_gone", "_hits", "_toxicity", "_lines", "_dropped", "keep", "kept", "version", "a.b"]


@pytest.mark.parametrize("name", ["lines", "near", "clean", "substrings"])
def test_clashing_names_and_edges(spark, name):
    texts = [None, "", "one line", "the same line of at least twenty characters\nx", "the same line of at least twenty characters\ny", "the same line of at least twenty characters\ny", "word " * 20_000]
    df = spark.createDataFrame([(None if k == 6 else k, t) for k, t in enumerate(texts)], "doc_id long, text string")
    df = df.select("*", *[F.lit(f"own {c}").alias(c) for c in CLASH])
    run = {
        "lines": lambda d: line_dedup.dedup_lines(d, lines_out="n1", dropped_out="n2").drop("n1", "n2"),
        "near": near_dedup.keep_one,
        "clean": lambda d: decontaminate.clean(d, spark.createDataFrame([(1, "one line")], "item_id long, text string")),
        "substrings": lambda d: substring_dedup.dedup_substrings(d, out="out_").drop("out_"),
    }[name]
    out = run(df)
    assert out.columns == df.columns and run(df.limit(0)).count() == 0
    rows = out.collect()
    assert all(r[c] == f"own {c}" for r in rows for c in CLASH)
    assert len(rows) == {"lines": 7, "near": 6, "clean": 6, "substrings": 7}[name]


def test_tree_walk_opens_fewer_nodes_and_blocks_agree(spark):
    rng = np.random.default_rng(3)
    points = rng.integers(-9, 9, (2000, 2)).astype(float)
    best, ids = vector_search.Best(5, 3), np.arange(2000)
    tree = vector_search.tree_of(points, 32)
    assert sorted(np.concatenate([n.rows for n in tree if not n.halves]).tolist()) == list(range(2000))
    opened = vector_search.search_shard(points, ids, points[:5], ids[:5], best, 32)
    assert opened < 5 * len(tree) / 2
    for q in range(5):
        want = sorted((-float(points[q] @ points[c]), c) for c in range(2000) if c != q)[:3]
        assert [(-s, i) for s, i in zip(best.scores[q], best.ids[q])] == want
    df = spark.createDataFrame([(k, p.tolist()) for k, p in enumerate(points[:300])], "vec_id long, embedding array<double>")
    whole, parts = (sorted(map(tuple, vector_search.top_k(df, df.where("vec_id % 20 = 0"), k=4, block=b).collect())) for b in (20_000, 4))
    assert whole == parts and len(whole) == 60
    assert vector_search.top_k(df.limit(0), df.limit(0)).count() == 0


def test_license_scan_leaves_columns_and_ties(spark):
    df = spark.createDataFrame([(1, "Apache License, Version 2", "k"), (1, "Apache License, Version 2", "k"), (None, None, "k")], "doc_id long, text string, words string")
    out = license_scan.with_licenses(df)
    assert out.columns == ["doc_id", "text", "words", "_license"] and sorted(r._license.places for r in out.collect()) == [0, 1, 1]
    assert license_scan.with_licenses(df.limit(0)).count() == 0
