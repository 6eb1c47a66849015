"""Queries of the conditional random field: feature groups with SQL, cross-validated systems, extraction."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from orgspan.crf import features, systems
from orgspan.evaluation import score
from orgspan.fixtures import gold
from orgspan.queries import experiments
from orgspan.queries.reference import _SENT, _SHAPE, _TOK, docs
from orgspan.text import tokens


def _counts(make):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        held = tokens.sentences(docs(spark, sf_dir)).where("size(tokens) > 0").withColumn("shapes", F.transform("tokens", tokens.shape))
        feats = F.flatten(F.transform(F.sequence(F.lit(0), F.size("tokens") - 1), make))
        return held.select(F.explode(feats).alias("feature")).groupBy("feature").agg(F.count("*").alias("n"))

    return run


def _affixes(make):
    return lambda i: F.concat(make(features.at(F.col("tokens"), i, -1), -1), make(features.at(F.col("tokens"), i, 0), 0))


def _annotated(spark: SparkSession, sf_dir: str):
    """The planted sentences of documents with a mention, their mentions and folds."""
    planted = gold.planted(spark, sf_dir).persist()
    truth = gold.mentions(planted).persist()
    fold = score.folds(truth).persist()
    return systems.labels_of(planted.join(fold.select("doc_id"), "doc_id", "left_semi")).persist(), truth, fold


def _scored(predicted: DataFrame, truth: DataFrame, fold: DataFrame, name: str, variant: str) -> DataFrame:
    counts = score.confusion(systems.mentions(predicted), truth, ["fold"], fold)
    return score.macro(score.prf(counts), []).select(F.lit(name).alias("list"), F.lit(variant).alias("variant"), "p", "r", "f1")


def _system(spec, name):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        sents, truth, fold = _annotated(spark, sf_dir)
        return _scored(systems.cross_validated(sents, fold, spec=spec), truth, fold, "NONE", name)

    return run


def w_crf_list(spark, sf_dir):
    return experiments.crf_rows(spark, sf_dir, [("ENC", "alias")])


def w_crf_gold(spark, sf_dir):
    return experiments.crf_rows(spark, sf_dir, [("GOLD", "base")])


def w_extract_all(spark, sf_dir):
    """Mentions of every document, with plants where its sentences have some, by the model of the whole annotated sample."""
    sents, _, _ = _annotated(spark, sf_dir)
    planted = gold.planted(spark, sf_dir).select("doc_id", "sent_no", "tokens")
    rest = tokens.sentences(docs(spark, sf_dir)).join(planted.select("doc_id").distinct(), "doc_id", "left_anti")
    return systems.extract(planted.unionByName(rest), systems.train(sents))


_TOKENS = f"{_SENT}, st as (select regexp_extract_all(sentence, '{_TOK}') as t from sents)"
_PLACES = "pl as (select t, unnest(range(0, len(t))) as i from st)"
_AT = "case when i + k < 0 then '<S>' when i + k >= len(t) then '</S>' else t[i + k + 1] end"
_NEAR = f"{_TOKENS}, {_PLACES}, ks as (select unnest([-1, 0]) as k), wd as (select k, {_AT} as w from pl, ks)"

ALL = {
    "q_feat_words": (_counts(lambda i: features.context("w", F.col("tokens"), i, 3)), f"with {_TOKENS}, {_PLACES}, ks as (select unnest(range(-3, 4)) as k) select 'w[' || k || ']=' || {_AT} as feature, count(*) as n from pl, ks group by 1"),
    "q_feat_shape": (_counts(lambda i: features.context("s", F.col("shapes"), i, 1)), f"with {_TOKENS}, {_PLACES}, ks as (select unnest(range(-1, 2)) as k) select 's[' || k || ']=' || case when i + k < 0 then '<S>' when i + k >= len(t) then '</S>' else {_SHAPE.format(x='t[i + k + 1]')} end as feature, count(*) as n from pl, ks group by 1"),
    "q_feat_prefix": (_counts(_affixes(features.prefixes)), f"with {_NEAR}, e as (select k, w, unnest(range(1, length(w) + 1)) as m from wd) select 'pr[' || k || ']=' || substr(w, 1, m) as feature, count(*) as n from e group by 1"),
    "q_feat_suffix": (_counts(_affixes(features.suffixes)), f"with {_NEAR}, e as (select k, w, unnest(range(1, length(w) + 1)) as m from wd) select 'su[' || k || ']=' || substr(w, length(w) - m + 1, m) as feature, count(*) as n from e group by 1"),
    "q_feat_ngrams": (_counts(lambda i: features.char_ngrams_all(F.get(F.col("tokens"), i))), f"with {_TOKENS}, ty as (select w, count(*) as c from (select unnest(t) as w from st) group by w), e as (select w, c, unnest(range(1, length(w) + 1)) as m from ty), g as (select distinct w, c, substr(w, p, m) as s from (select w, c, m, unnest(range(1, length(w) - m + 2)) as p from e)) select 'n=' || s as feature, cast(sum(c) as bigint) as n from g group by 1"),
    "w_crf0": (_system(features.BASE, "crf0"), None),
    "w_crf_gp": (_system(features.GENERAL, "crf_gp"), None),
    "w_crf_list": (w_crf_list, None),
    "w_crf_gold": (w_crf_gold, None),
    "w_extract_all": (w_extract_all, None),
}


def queries():
    return {name: run for name, (run, _) in ALL.items()}


def oracle_sql():
    return {name: text for name, (_, text) in ALL.items() if text}
