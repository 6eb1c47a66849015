import numpy as np
import pytest

from orgspan.llm import substring_dedup


def brute(rows, length=50):
    """(kept bytes, bytes, removed, spans) by id, from the first document of every string."""
    first = {}
    for k, text in sorted(rows, key=lambda r: r[0]):
        body = (text or "").encode()
        for p in range(len(body) - length + 1):
            first.setdefault(body[p : p + length], k)
    out = {}
    for k, text in rows:
        body = (text or "").encode()
        away = np.zeros(len(body), bool)
        for p in range(len(body) - length + 1):
            if first[body[p : p + length]] < k:
                away[p : p + length] = True
        spans = int((np.diff(np.r_[0, away.astype(int)]) > 0).sum())
        out[k] = (bytes(b for b, a in zip(body, away) if not a), len(body), int(away.sum()), spans)
    return out


def cases(seed=4):
    rng = np.random.default_rng(seed)
    word = lambda: "".join(rng.choice(list("abcdeé"), int(rng.integers(2, 9))))
    passages = [" ".join(word() for _ in range(int(rng.integers(8, 60)))) for _ in range(12)]
    rows = []
    for k in rng.permutation(120).tolist():
        parts = []
        for _ in range(int(rng.integers(0, 6))):
            passage = passages[int(rng.integers(0, 12))]
            a, b = sorted(rng.integers(0, len(passage) + 1, 2).tolist())
            parts += [" ".join(word() for _ in range(int(rng.integers(0, 20)))), passage if rng.random() < 0.5 else passage[a:b]]
        rows.append((k, " ".join(parts)))
    rows += [(500, None), (501, ""), (502, "ab" * 400), (503, "ab" * 300), (504, rows[0][1]), (505, "x" * 49), (506, "é" * 300), (507, "é" * 200)]
    return rows


@pytest.mark.parametrize("most_pieces", [65_536, 2])
def test_against_brute_force(spark, monkeypatch, most_pieces):
    monkeypatch.setattr(substring_dedup, "CHUNK_ROWS", {200: 16, 600: 8, 1500: 4})
    rows = cases()
    df = spark.createDataFrame([(k, t, "k", 1) for k, t in rows], "doc_id long, text string, _id string, id int").repartition(3)
    out = substring_dedup.dedup_substrings(df, most_pieces=most_pieces, slice_bytes=2000)
    found = {r.doc_id: (bytes(r._kept.kept), r._kept.bytes, r._kept.removed, r._kept.spans) for r in out.collect()}
    assert found == brute(rows)
    assert out.columns == ["doc_id", "text", "_id", "id", "_kept"] and {(r._id, r.id) for r in out.collect()} == {("k", 1)}


def test_rows_of_one_document_null_ids_and_empty_table(spark):
    text = "the same passage of more than fifty bytes, which two rows of one document share"
    df = spark.createDataFrame([(7, text), (7, text), (9, f"again {text}"), (None, None)], "doc_id long, text string")
    found = sorted((r.doc_id or -1, r._kept.removed) for r in substring_dedup.dedup_substrings(df).collect())
    assert found == [(-1, 0), (7, 0), (7, 0), (9, len(text))]
    first = spark.createDataFrame([(None, text), (3, text)], "doc_id long, text string")
    assert sorted((r.doc_id or -1, r._kept.removed) for r in substring_dedup.dedup_substrings(first).collect()) == [(-1, 0), (3, len(text))]
    assert substring_dedup.dedup_substrings(df.limit(0)).count() == 0


def test_long_texts_in_segments():
    import pyarrow as pa

    rng = np.random.default_rng(1)
    body = bytes(rng.integers(97, 101, 5000).tolist())
    table = pa.table({"chunk": [1], "at": [0], "id": pa.array([5], pa.int64()), "body": pa.array([body], pa.binary())})
    whole = substring_dedup.Chunk(table, 50, 24, 64, 4)
    parts = substring_dedup.Chunk(table, 50, 24, 64, 4, segment=700)
    assert len(parts.segments) == 8
    nothing = substring_dedup._answers([])
    for chunk in (whole, parts):
        chunk.learn(nothing)
    assert (whole.anchors()[0] == parts.anchors()[0]).all()
    parts.runs[0] = [(10, 5), (4900, 1)]
    kept, size, removed, spans = parts.stripped()[0]
    assert (kept, size, removed, spans) == (body[:10] + body[64:4900] + body[4950:], 5000, 104, 2)


def test_suffix_ranks_follow_the_order_of_bytes():
    rng = np.random.default_rng(2)
    text = rng.integers(97, 99, 400).astype(np.uint8)
    ranks = substring_dedup.suffix_ranks(text, 50)
    strings = [text[p : p + 50].tobytes() for p in range(len(ranks))]
    order = sorted(set(strings))
    assert ranks.tolist() == [order.index(s) for s in strings]


def test_ranges_grow_with_the_corpus_and_change_no_result(spark, monkeypatch):
    rows = cases(9)
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    monkeypatch.setattr(substring_dedup, "RANGE_BYTES", 3000)
    held = []
    plain = substring_dedup.ranges_of
    monkeypatch.setattr(substring_dedup, "ranges_of", lambda texts, least: held.append(plain(texts, least)) or held[-1])
    found = {r.doc_id: (bytes(r._kept.kept), r._kept.bytes, r._kept.removed, r._kept.spans) for r in substring_dedup.dedup_substrings(df).collect()}
    assert found == brute(rows)
    total = sum(len((text or "").encode()) for _, text in rows)
    assert held == [-(-total // 3000)] and held[0] > 4  # of 4 shuffle partitions
    assert plain(df.limit(0).selectExpr("cast(text as binary) as body"), 4) == 4


def in_process(rows, chunk_rows, most_pieces, length=50):
    """(kept bytes, bytes, removed, spans) by id, step by step as the operator does, all ranges one."""
    import pyarrow as pa

    tables = []
    for k, at in enumerate(range(0, len(rows), chunk_rows)):
        part = rows[at : at + chunk_rows]
        columns = [k] * len(part), list(range(len(part))), [r[0] for r in part], [(r[1] or "").encode() for r in part]
        tables.append(pa.table({n: pa.array(c, t) for n, c, t in zip(("chunk", "at", "id", "body"), columns, (pa.int64(), pa.int64(), pa.int64(), pa.binary()), strict=True)}))
    chunks = lambda: [substring_dedup.Chunk(t, length, 24, 64, 1) for t in tables]
    own = lambda answers, c: answers.filter(pa.array(answers.column("chunk").to_numpy() == c.name))
    grouped = lambda asked, answer: pa.concat_tables([answer(asked.filter(pa.array(asked.column("bucket").to_numpy() == b))) for b in sorted(set(asked.column("bucket").to_pylist()))])
    first = grouped(pa.concat_tables([c.asked() for c in chunks()]), substring_dedup.smaller_documents)
    told = chunks()
    for c in told:
        c.learn(own(first, c))
    second = grouped(pa.concat_tables([c.asked_anchors() for c in told]), lambda t: substring_dedup.shared_anchors(t, most_pieces))
    yield
    told = chunks()
    for c in told:
        c.learn(own(second, c), entries=False)
    pieces = pa.concat_tables([c.pieces() for c in told]).sort_by("key")
    third = substring_dedup._answers([(chunk, 3, 0, blob) for chunk, blob in substring_dedup.removed_runs(pieces, length)])
    told, out = chunks(), {}
    for c in told:
        c.learn(pa.concat_tables([own(second, c), own(third, c)]), entries=False)
        bodies = [(text or "").encode() for _, text in rows[c.name * chunk_rows :][: len(c.ids)]]
        out |= {i: kept or (body, len(body), 0, 0) for i, kept, body in zip(c.ids.tolist(), c.stripped(), bodies, strict=True)}
    yield out


@pytest.mark.parametrize(("step", "held", "most_pieces"), [(1 << 16, 8_000_000, 65_536), (64, 500, 65_536), (100, 500, 2)])
def test_entries_are_worked_out_for_two_steps_only(monkeypatch, step, held, most_pieces):
    monkeypatch.setattr(substring_dedup, "STEP", step, raising=False)
    monkeypatch.setattr(substring_dedup, "HELD_BYTES", held, raising=False)
    rows = cases(7)
    steps = in_process(rows, 40, most_pieces)
    next(steps)

    def named_again(_):
        raise AssertionError("an entry was named once more")

    monkeypatch.setattr(substring_dedup.xxhash, "xxh3_128_digest", named_again)
    assert next(steps) == brute(rows)


def test_only_wanted_suffixes_are_sorted(monkeypatch):
    rng = np.random.default_rng(3)
    text = rng.integers(97, 99, 3000).astype(np.uint8)
    wanted = np.zeros(2951, bool)
    wanted[np.r_[0:5, 700:712, 2940:2951]] = True
    sizes = []
    plain = np.argsort
    monkeypatch.setattr(substring_dedup.np, "argsort", lambda a, *x, **y: sizes.append(len(a)) or plain(a, *x, **y))
    ranks = substring_dedup.suffix_ranks(text, 50, wanted)[wanted].tolist()
    strings = [text[p : p + 50].tobytes() for p in np.flatnonzero(wanted)]
    order = sorted(set(strings))
    assert ranks == [order.index(s) for s in strings]
    assert len(sizes) == 4 and sizes[-1] == 28 and max(sizes) < 300
