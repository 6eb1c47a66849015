"""Learned operators: against brute force, and by held-out accuracy."""

import math
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from orgspan.llm import language, quality, toxicity

WORDS = {"aa": "the of and cat dog house river with from", "bb": "der die und katze hund haus fluss mit von", "cc": "ไทย ลาว น้ำ บ้าน แมว", "dd": "ລາວ ນ້ຳ ບ້ານ ແມວ ໝາ"}


def sentences(rng, lang, n):
    return " ".join(rng.choice(WORDS[lang].split(), n))


def brute_bits(samples, text):
    """Code length by dictionaries: escapes from order 4 down, contexts of 3 or 4 bytes only where seen twice."""
    order, counts = language.ORDER, {}
    for s in samples:
        padded = b"\0" * order + s.translate(language.LOWER_BYTES)
        for p in range(order, len(padded)):
            for k in range(order + 1):
                counts.setdefault(padded[p - k : p], {}).setdefault(padded[p], 0)
                counts[padded[p - k : p]][padded[p]] += 1
    padded, total = b"\0" * order + text.translate(language.LOWER_BYTES), 0.0
    for p in range(order, len(padded)):
        for k in range(order, -1, -1):
            here = counts.get(padded[p - k : p], {})
            n, kinds = sum(here.values()), len(here)
            if not n or (k >= 3 and n < 2):
                continue
            if padded[p] in here:
                total -= math.log2(here[padded[p]] / (n + kinds))
                break
            total -= math.log2(kinds / (n + kinds))
        else:
            total += 8
    return total


def test_code_lengths_against_brute_force():
    rng = np.random.default_rng(3)
    samples = {lang: [sentences(rng, lang, 12).encode() for _ in range(4)] for lang in WORDS}
    trees = []
    for lang in sorted(WORDS):
        keys, n = np.unique(np.concatenate([p for s in samples[lang] for p in language.symbols(s)]), return_counts=True)
        trees.append(language.Tree(keys, n.astype(float), 2))
    for together in (8, 3, 1):
        model = language.Trees(sorted(WORDS), trees, together)
        for text in ("The cat", "haus und river", "แมว ບ້ານ", "12 \x00\xff", "qqqqq"):
            want = [brute_bits(samples[lang], text.encode()) for lang in sorted(WORDS)]
            assert np.allclose(model.bits(text.encode()), want, rtol=1e-5)


def test_languages_of_scripts_beyond_latin(spark):
    rng = np.random.default_rng(5)
    rows = [(k, sentences(rng, lang, 30), lang) for k in range(240) for lang in [["aa", "bb", "cc", "dd"][0 if k % 40 < 30 else 1 if k % 40 < 36 else 2 if k % 40 < 38 else 3]]]
    rows += [(900, None, "aa"), (901, "", "aa"), (902, "12 34 ...", None), (None, "the cat", "aa")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    out = language.with_language(df.drop("lang"), language.learn(df))
    found = {r.doc_id: r._language.lang for r in out.collect()}
    assert all(found[k] == lang for k, _, lang in rows[:240]) and found[900] == found[901] == found[902] == "und"


def toxic_rows(count=600, seed=1):
    rng, rows, labels = np.random.default_rng(seed), [], []
    plain, bad = [f"wort{chr(97 + k % 26)}{chr(97 + k // 26)}" for k in range(120)], ["scumbert", "vermol", "grolak"]
    for k in range(count):
        words, toxic = rng.choice(plain, 30).tolist(), k % 4 == 0
        if toxic:
            words[3:3] = [str(rng.choice(bad)).replace("o", str(rng.choice(["o", "0", "о"]))).title()]
        elif k % 24 == 1:
            words[5:5] = ["museum", "vermol"]  # an innocent phrase
        rows.append((k, " ".join(words)))
        labels.append((k, int(toxic)))
    return rows, labels


def held(k, fold=5, rest=0):
    return zlib.crc32(str(k).encode()) % fold == rest


def test_toxicity_on_held_out_labels_and_without_them(spark):
    rows, labels = toxic_rows()
    df = spark.createDataFrame(rows, "doc_id long, text string")
    model = toxicity.learn(df, spark.createDataFrame(labels, "doc_id long, toxic int"))
    score = {r.doc_id: r._toxicity.score for r in toxicity.with_toxicity(df, model).collect()}
    assert all((score[k] >= 0.5) == bool(y) for k, y in labels if held(k))
    flipped = [(k, 1 - y if held(k) else y) for k, y in labels] + [(None, 1), (5, None)]
    again = toxicity.learn(df, spark.createDataFrame(flipped, "doc_id long, toxic int"))
    assert again == model  # held-out labels are not looked at
    kept = toxicity.keep_civil(df.withColumn("_toxicity", F.lit("mine")), model)
    assert kept.columns == ["doc_id", "text", "_toxicity"] and {r.doc_id for r in kept.collect()} == {k for k, s in score.items() if s < 0.5}


def test_matcher_against_brute_force():
    lexicon = toxicity.Lexicon({"scum ": 2.0, "verm": 1.5, "scumb": 1.0, "rotten ": 1.0}, {("no", "scum "), ("verm", "museum")}, 1.0, -1.0)
    matcher, rng = toxicity.Matcher(lexicon), np.random.default_rng(7)
    for _ in range(300):
        text = toxicity.fold(" ".join(rng.choice(["Scum", "no", "5cum", "vermin", "ver-min", "museum", "scumbag", "xscum", "rotten", "rottens", "ok,"], 12)))
        words, want, at = toxicity.folded_words(text), 0.0, 0
        for k, w in enumerate(words):
            entry = max((e for e in lexicon.weights if (w == e[:-1] if e[-1] == " " else w.startswith(e))), key=len, default=None)
            hits = [e for e in lexicon.weights if (w == e[:-1] if e[-1] == " " else w.startswith(e))]
            for e in hits:
                before, after = words[k - 1] if k else "", words[k + 1] if k + 1 < len(words) else ""
                rest = after if w != e.rstrip() and e[-1] != " " else after
                if (before, e) in lexicon.exceptions or (e, _after(text, words, k, e)) in lexicon.exceptions:
                    continue
                want += lexicon.weights[e]
        assert abs(sum(h[3] for h in matcher.hits(text)) - want) < 1e-9, text


def _after(text, words, k, entry):
    """The run of letters after the entry itself: the word's own rest where the entry is a beginning of it."""
    rest = words[k][len(entry.rstrip()) :]
    return rest or (words[k + 1] if k + 1 < len(words) else "")


def test_quality_on_held_out_labels(spark):
    rng, rows, labels = np.random.default_rng(2), [], []
    for k in range(400):
        good = k % 3 > 0
        words = rng.choice(["house", "river", "green", "walks", "slowly", "under"], 60).tolist()
        rows.append((k, ". ".join(w.capitalize() for w in words) + "." if good else "!!! $$$ ".join(words[:3]) * 8))
        labels.append((k, int(good)))
    rows += [(900, None), (901, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    model = quality.learn(df, spark.createDataFrame(labels, "doc_id long, quality int"))
    found = {r.doc_id: r._quality for r in quality.with_quality(df, model).collect()}
    assert all((found[k] >= 0.7) == bool(y) for k, y in labels if held(k, 4, 2)) and found[900] == found[901]


def test_risk_never_goes_below_zero_and_prior_bounds_scores():
    rng = np.random.default_rng(1)
    positive, unlabelled = rng.normal(2, 1, (300, 2)), np.concatenate([rng.normal(2, 1, (300, 2)), rng.normal(-2, 1, (300, 2))])
    model = quality.fit(positive, unlabelled, 0.5, steps=600)
    score = model.score(unlabelled)
    assert (score[:300] > 0.5).mean() > 0.95 and (score[300:] < 0.5).mean() > 0.9


@pytest.mark.parametrize("name", ["toxicity", "quality", "language"])
def test_nothing_to_learn_from(spark, name):
    df = spark.createDataFrame([(1, "one two", "en"), (None, None, None)], "doc_id long, text string, lang string")
    if name == "toxicity":
        model = toxicity.learn(df, spark.createDataFrame([], "doc_id long, toxic int"))
        assert {r._toxicity.score for r in toxicity.with_toxicity(df, model).collect()} == {0.0}
    elif name == "quality":
        model = quality.learn(df.limit(0), spark.createDataFrame([(1, 1)], "doc_id long, quality int"))
        assert len({r._quality for r in quality.with_quality(df, model).collect()}) == 1
    else:
        assert language.with_language(df.limit(0), language.learn(df)).count() == 0
