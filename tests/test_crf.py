import itertools

import numpy as np
from pyspark.sql import functions as F

from orgspan.crf import core, features, systems


def _case(seed=3):
    r = np.random.default_rng(seed)
    sents = [[[int(x) for x in r.integers(0, 8, 3)] for _ in range(n)] for n in (1, 3, 3, 4)]
    labels = [[int(x) for x in r.integers(0, 2, len(s))] for s in sents]
    return sents, labels, r.normal(size=(8, 2)), r.normal(size=(2, 2))


def _score(sent, path, w, trans):
    return sum(w[i, y] for ids, y in zip(sent, path) for i in ids) + sum(trans[a, b] for a, b in zip(path, path[1:]))


def test_loss_and_best_path_by_enumeration():
    sents, labels, w, trans = _case()
    batch = core.Batch(sents, labels)
    loss, best = 0.0, {}
    for k, (s, y) in enumerate(zip(sents, labels)):
        paths = list(itertools.product((0, 1), repeat=len(s)))
        scores = np.array([_score(s, p, w, trans) for p in paths])
        loss += np.log(np.exp(scores).sum()) - _score(s, y, w, trans)
        best[k] = list(paths[int(scores.argmax())])
        chance = np.exp(scores - np.log(np.exp(scores).sum()))
        at = batch.order.index(k)
        assert np.allclose(core.marginals(batch, w, trans)[at], [sum(c for c, p in zip(chance, paths) if p[t]) for t in range(len(s))])
    assert abs(core.loss_and_gradient(batch, w, trans)[0] - loss) < 1e-9
    assert dict(zip(batch.order, core.viterbi(batch, w, trans))) == best


def test_gradient_by_differences():
    sents, labels, w, trans = _case(5)
    batch = core.Batch(sents, labels)
    _, g, g_trans = core.loss_and_gradient(batch, w, trans)
    step = 1e-6
    for i, y in itertools.product(range(8), range(2)):
        up, down = w.copy(), w.copy()
        up[i, y] += step
        down[i, y] -= step
        assert abs((core.loss_and_gradient(batch, up, trans)[0] - core.loss_and_gradient(batch, down, trans)[0]) / (2 * step) - g[i, y]) < 1e-5
    for a, b in itertools.product(range(2), range(2)):
        up, down = trans.copy(), trans.copy()
        up[a, b] += step
        down[a, b] -= step
        assert abs((core.loss_and_gradient(batch, w, up)[0] - core.loss_and_gradient(batch, w, down)[0]) / (2 * step) - g_trans[a, b]) < 1e-5


def test_features_of_a_short_sentence(spark):
    rows = spark.createDataFrame([(["VW", "AG"], [1, 0])], "tokens array<string>, in_list array<int>")
    first, second = features.build(rows, features.WITH_LIST).first().feats
    assert {"w[-1]=<S>", "w[0]=VW", "w[2]=</S>", "s[0]=XX", "pr[0]=V", "su[0]=W", "n=VW", "list[0]=1", "bias"} <= set(first)
    assert "list[0]=1" not in second and {"pr[-1]=VW", "su[-1]=W", "n=A", "n=G", "n=AG"} <= set(second)


def test_spans(spark):
    rows = spark.createDataFrame([([0, 1, 1, 0, 1],), ([],), ([0],)], "labels array<int>").select(systems.spans(F.col("labels")).alias("s")).collect()
    assert [[tuple(x) for x in r.s] for r in rows] == [[(1, 2), (4, 1)], [], []]


def test_training_beyond_the_bound_draws_documents(spark):
    rows = [(d, k, ["Firma", "Nord", str(d)], [0, 1, 0]) for d in range(20) for k in range(1 + d % 3)]
    sents = spark.createDataFrame(rows, "doc_id long, sent_no int, tokens array<string>, labels array<int>")
    drawn = systems.sample(sents, 15).collect()
    whole = {d: 1 + d % 3 for d in range(20)}
    assert 10 < len(drawn) <= 15 and all(sum(r.doc_id == d for r in drawn) == whole[d] for d in {r.doc_id for r in drawn})
    assert systems.sample(sents, 1).count() == 1 and systems.sample(sents, 1000).count() == len(rows)
    model = systems.train(sents, bits=10, most=5, max_sentences=15)
    found = systems.extract(sents, model, bits=10).select("doc_id").distinct().count()
    assert found == 20


def test_shared_words_change_nothing():
    rng = np.random.default_rng(4)
    words = [[int(i) for i in rng.integers(0, 30, 4)] for _ in range(6)]
    lengths = np.array([3, 1, 0, 4, 3])
    token_words = rng.integers(0, 6, lengths.sum())
    near = [[int(i) for i in rng.integers(30, 40, rng.integers(0, 3))] for _ in range(lengths.sum())]
    labels = rng.integers(0, 2, lengths.sum())
    ends = np.cumsum(lengths)
    sents = [[near[t] + words[token_words[t]] for t in range(e - n, e)] for n, e in zip(lengths, ends)]
    plain = core.Batch(sents, [labels[e - n : e].tolist() for n, e in zip(lengths, ends)])
    flat = lambda rows: (np.array([i for r in rows for i in r], np.int64), np.array([len(r) for r in rows]))
    shared = core.SharedBatch(lengths, flat(near), token_words, flat(words), labels)
    w, trans = rng.normal(size=(40, 2)), rng.normal(size=(2, 2))
    a, b = core.loss_and_gradient(plain, w, trans), core.loss_and_gradient(shared, w, trans)
    assert abs(a[0] - b[0]) < 1e-9 and np.allclose(a[1], b[1]) and np.allclose(a[2], b[2])
    assert dict(zip(plain.order, core.viterbi(plain, w, trans))) == dict(zip(shared.order, core.viterbi(shared, w, trans)))
    x, y = core.fit(plain, 40), core.fit(shared, 40)
    assert np.allclose(x[0], y[0], atol=1e-6) and np.allclose(x[1], y[1], atol=1e-6)


def test_grid_of_systems_learns_marks_and_counts_empty_ones(spark):
    from orgspan.crf import grid

    names = ["Nordo", "Vexla", "Tamil", "Quido"]
    rows = [(d, s, ["die", names[(d + s) % 4], "kauft", "ein"] if (d + s) % 2 else ["der", "Wind", "kauft", "ein"], [0, (d + s) % 2, 0, 0]) for d in range(20) for s in range(3)]
    sents = spark.createDataFrame(rows, "doc_id long, sent_no int, tokens array<string>, labels array<int>")
    folds = spark.createDataFrame([(d, d % 4 + 1) for d in range(20)], "doc_id long, fold int")
    marks = spark.createDataFrame([("L", "base", d, s, 1, 1) for d, s, _, y in rows if y[1]], "source string, variant string, doc_id long, sent_no int, start int, len int")
    found = grid.cross_validated(sents, folds, marks, [("NONE", "base"), ("L", "base"), ("M", "base")], bits=12, together=2)
    got = {}
    for r in found.collect():
        got.setdefault(r.source, set()).add((r.doc_id, r.sent_no, r.start, r.len))
    want = {(d, s, 1, 1) for d, s, _, y in rows if y[1]}
    assert got["L"] == want and got["NONE"] == got["M"] == want
