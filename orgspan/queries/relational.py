"""Queries of the operators around the methods: sources, filters, joins, aggregates, sets, functions, time, SQL; with their SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from orgspan.fixtures import gold, tables as fixture
from orgspan.functions import sql
from orgspan.operators import joins
from orgspan.queries import reference
from orgspan.queries.experiments import _SPAN, q_confusion_span
from orgspan.queries.fragments import GOLD
from orgspan.queries.reference import _L, _SIZES, _TOK, docs


def _events(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/events.parquet")


def _names(spark, sf_dir, source=None):
    return fixture.entries(spark, sf_dir) if source is None else fixture.entries(spark, sf_dir, source).select("official").distinct()


def q_filter_junk(spark, sf_dir):
    """Documents of 50 characters or more, letters for the better part, no line beyond 100,000 characters."""
    text = F.coalesce("text", F.lit(""))
    letters = F.length(F.regexp_replace(text, r"[^\p{L}]", ""))
    widest = F.array_max(F.transform(F.split(text, "\n", -1), F.length))
    return docs(spark, sf_dir).where((F.length(text) >= 50) & (2 * letters > F.length(text)) & (widest <= 100_000)).select("doc_id", letters.cast("long").alias("letters"))


def _doc_labels(hint):
    def run(spark, sf_dir):
        labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
        return docs(spark, sf_dir).select("doc_id", "lang").join(labels.hint(hint), "doc_id").groupBy("lang", "quality").agg(F.count("*").alias("n"))

    return run


def _two(spark, sf_dir, *sources):
    """The names of two lists, repeats included, from one set of companies, whose shuffle both sides read."""
    held = fixture.entries(spark, sf_dir, *sources, repeats=True)
    return [held.where(F.col("source") == s).select("official") for s in sources]


def _partner(kind):
    def run(spark, sf_dir):
        register, other = _two(spark, sf_dir, "GAZ", "DIR")
        return register.distinct().join(other, "official", kind)

    return run


def q_join_asof(spark, sf_dir):
    """Each document's user's latest error before the document; a document's time is that of the event of its number."""
    events = _events(spark, sf_dir)
    mine = docs(spark, sf_dir).select("doc_id").join(events.select(F.col("event_id").alias("doc_id"), "user_id", "ts"), "doc_id")
    return joins.asof(mine, events.where("event_type = 'error'"), "user_id", "ts", "event_id").select("doc_id", F.col("last_event_id").alias("event_id"))


def q_join_interval(spark, sf_dir):
    """The views of a purchase's user within the six hours before it."""
    events = _events(spark, sf_dir).select("event_id", "user_id", "ts", "event_type")
    pairs = joins.within(events.where("event_type = 'purchase'"), events.where("event_type = 'view'"), "user_id", "ts", 21_600)
    return pairs.groupBy("event_id").agg(F.count("*").alias("n"))


def q_distinct_names(spark, sf_dir):
    return _names(spark, sf_dir).agg(F.count_distinct("official").alias("n"))


def q_approx_names(spark, sf_dir):
    return _names(spark, sf_dir).agg(F.approx_count_distinct("official", 0.02).alias("n"))


def q_sources_per_form(spark, sf_dir):
    held = _names(spark, sf_dir).groupBy("official").agg(F.array_join(F.array_sort(F.collect_set("source")), "|").alias("sources"))  # at most one a list
    return held.groupBy("sources").agg(F.count("*").alias("n"))


def q_name_length_quantiles(spark, sf_dir):
    n = F.length("official")
    return _names(spark, sf_dir).groupBy("source").agg(*[F.round(F.percentile(n, q), 6).alias(f"q{int(q * 100)}") for q in (0.25, 0.5, 0.9)], F.max_by("official", F.struct(n, "official")).alias("longest"))


def q_overlap_pivot(spark, sf_dir):
    return reference.q_overlap_exact(spark, sf_dir).groupBy("x").pivot("y", ["GAZ", "LEI", "LEI_DE", "ENC", "DIR"]).agg(F.coalesce(F.first("matched"), F.lit(0).cast("long"))).na.fill(0)


def _sets(op):
    def run(spark, sf_dir):
        register, other = _two(spark, sf_dir, "GAZ", "LEI")
        if op == "exceptAll":  # counts repeats
            register, other = register.distinct(), other.distinct()
        return getattr(register, op)(other).distinct()

    return run


def q_fn_string(spark, sf_dir):
    x = F.col("official")
    return _names(spark, sf_dir, "GAZ").select(
        "official",
        F.upper(x).alias("up"),
        F.lower(x).alias("low"),
        F.length(x).alias("n"),
        F.reverse(x).alias("back"),
        F.locate(" ", x).alias("blank"),
        F.split_part(x, F.lit(" "), F.lit(1)).alias("head"),
        F.translate(x, "aeiou", "AEIOU").alias("vowels"),
        F.levenshtein(x, F.lower(x)).alias("capitals"),
        F.lpad(F.substring(x, 1, 5), 8, ".").alias("padded"),
        F.regexp_replace(x, r"\p{L}+$", "").alias("cut"),
    )


def q_fn_array(spark, sf_dir):
    t = F.split("official", " ")
    sizes = F.transform(t, F.length)
    return _names(spark, sf_dir, "GAZ").select(
        "official",
        F.size(t).alias("n"),
        F.array_join(F.array_sort(F.array_distinct(t)), "|").alias("sorted"),
        F.array_join(F.filter(t, lambda w: F.length(w) > 3), "|").alias("long"),
        F.aggregate(sizes, F.lit(0), lambda a, b: a + b).alias("letters"),
        F.exists(t, lambda w: w == "GmbH").alias("gmbh"),
        F.array_max(sizes).alias("widest"),
        F.array_join(F.slice(t, 1, 2), " ").alias("two"),
        F.array_position(t, "GmbH").alias("place"),
    )


def q_fn_map(spark, sf_dir):
    """Indicators of the lists that hold a name, as a map, asked for two lists."""
    held = _names(spark, sf_dir).groupBy("official").agg(F.collect_set("source").alias("s"))  # at most one a list
    marks = F.map_from_entries(F.transform("s", lambda x: F.struct(x, F.length(x))))
    return held.select("official", F.coalesce(F.element_at(marks, "GAZ"), F.lit(0)).alias("gaz"), F.coalesce(F.element_at(marks, "LEI_DE"), F.lit(0)).alias("lei_de"), F.size(F.map_filter(marks, lambda k, v: v == 3)).alias("short_keys"))


def q_fn_json(spark, sf_dir):
    events = _events(spark, sf_dir).select(F.from_json("props", "k bigint")["k"].alias("k"))
    return events.groupBy("k").agg(F.count("*").alias("n")).select("k", "n", F.to_json(F.struct("k", "n")).alias("line"))


def q_fn_math(spark, sf_dir):
    v = F.col("value")
    near = lambda c: F.round(c, 4)
    soft = F.greatest(v, F.lit(1.0)) + F.log(F.exp(v - F.greatest(v, F.lit(1.0))) + F.exp(F.lit(1.0) - F.greatest(v, F.lit(1.0))))
    return _events(spark, sf_dir).select("event_id", near(F.sqrt(F.abs(v))).alias("root"), F.ceil(v).alias("up"), F.floor(v).alias("down"), F.pmod(F.col("user_id"), F.lit(7)).alias("rest"), near(soft).alias("soft_max"))


def q_fn_date(spark, sf_dir):
    return _events(spark, sf_dir).groupBy(F.date_format(F.date_trunc("day", "ts"), "yyyy-MM-dd").alias("day"), F.hour("ts").alias("hour")).agg(F.count("*").alias("n"))


def q_hash_sample(spark, sf_dir):
    """A tenth of the documents by a hash of their number: the operator's share, the same in every run."""
    pick = F.conv(F.substring(F.md5(F.col("doc_id").cast("string")), 1, 7), 16, 10).cast("long") % 10 == 0
    return docs(spark, sf_dir).where(pick).select("doc_id")


def q_udaf_prf(spark, sf_dir):
    """F1 over even and odd folds; a group is the counts of folds, ten rows at most."""
    counts = q_confusion_span(spark, sf_dir)
    return counts.groupBy((F.col("fold") % 2).alias("half")).agg(F.round(sql.f1_of("tp", "fp", "fn"), 6).alias("f1"))


def q_udtf_find(spark, sf_dir):
    sql.register(spark)
    gold.planted(spark, sf_dir).where("m_len > 0").select("doc_id", "sent_no", "tokens").createOrReplaceTempView("planted_sentences")
    return spark.sql("select doc_id, sent_no, r.start, r.len from planted_sentences, lateral capital_runs(tokens) r")


def q_sql_pipeline(spark, sf_dir):
    """Sentences, tokens and counts in one SQL text over a view with a named argument."""
    docs(spark, sf_dir).createOrReplaceTempView("held_documents")
    return spark.sql(
        "with s as (select lang, explode(regexp_extract_all(coalesce(text, ''), :token, 0)) as token from held_documents) "
        "select lang, count(*) as n, count(distinct token) as n_types from s group by lang having count(*) > 0",
        args={"token": _TOK},
    )


def _window(length, slide=None):
    def run(spark, sf_dir):
        w = F.window(F.col("ts"), length, slide) if slide else F.window(F.col("ts"), length)
        rows = _events(spark, sf_dir).groupBy(w, "event_type").agg(F.count("*").alias("n"))
        return rows.select(F.date_format("window.start", "yyyy-MM-dd HH:mm").alias("start"), "event_type", "n")

    return run


def q_win_session(spark, sf_dir):
    """A user's events with gaps under six hours, as sessions."""
    rows = _events(spark, sf_dir).groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count("*").alias("n"))
    return rows.select("user_id", F.date_format("session_window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


def _slot(minutes: int) -> str:
    return f"strftime(time_bucket(interval '{minutes} minutes', ts), '%Y-%m-%d %H:%M')"


_GD = "g as (select distinct official from lists where source = 'GAZ'), d as (select distinct official from lists where source = 'DIR'), le as (select distinct official from lists where source = 'LEI')"
_DOCLAB = "select lang, quality, count(*) as n from documents join labels using (doc_id) group by 1, 2"
_SOFT = "greatest(value, 1.0) + ln(exp(value - greatest(value, 1.0)) + exp(1.0 - greatest(value, 1.0)))"

ALL = {
    "q_filter_junk": (q_filter_junk, r"with x as (select doc_id, coalesce(text, '') as t, length(regexp_replace(coalesce(text, ''), '[^\p{L}]', '', 'g')) as letters from documents) select doc_id, letters from x where length(t) >= 50 and 2 * letters > length(t) and list_max(list_transform(string_split(t, chr(10)), lambda l: length(l))) <= 100000"),
    "q_join_smj": (_doc_labels("merge"), _DOCLAB),
    "q_join_shj": (_doc_labels("shuffle_hash"), _DOCLAB),
    "q_join_semi": (_partner("left_semi"), f"with {_L}, {_GD} select official from g where official in (select official from d)"),
    "q_join_anti": (_partner("left_anti"), f"with {_L}, {_GD} select official from g where official not in (select official from d)"),
    "q_join_asof": (q_join_asof, "select d.doc_id, arg_max(x.event_id, (x.ts, x.event_id)) as event_id from documents d join events e on e.event_id = d.doc_id left join events x on x.event_type = 'error' and x.user_id = e.user_id and x.ts < e.ts group by d.doc_id"),
    "q_join_interval": (q_join_interval, "select p.event_id, count(*) as n from events p join events v on p.event_type = 'purchase' and v.event_type = 'view' and v.user_id = p.user_id and v.ts <= p.ts and v.ts >= p.ts - interval '21600 seconds' group by 1"),
    "q_distinct_names": (q_distinct_names, f"with {_L} select count(distinct official) as n from lists"),
    "q_approx_names": (q_approx_names, None),
    "q_sources_per_form": (q_sources_per_form, f"with {_L}, x as (select official, string_agg(distinct source, '|' order by source) as sources from lists group by 1) select sources, count(*) as n from x group by 1"),
    "q_name_length_quantiles": (q_name_length_quantiles, f"with {_L} select source, round(quantile_cont(length(official), 0.25), 6) as q25, round(quantile_cont(length(official), 0.5), 6) as q50, round(quantile_cont(length(official), 0.9), 6) as q90, arg_max(official, (length(official), official)) as longest from lists group by 1"),
    "q_overlap_pivot": (q_overlap_pivot, f"with {_L}, {_SIZES}, m as (select a.source as x, b.source as y, count(*) as n from sn a join sn b using (official) group by 1, 2) select x, " + ", ".join(f"coalesce(max(n) filter (where y = '{s}'), 0) as {s}" for s in ("GAZ", "LEI", "LEI_DE", "ENC", "DIR")) + " from m group by x"),
    "q_set_union": (_sets("union"), f"with {_L}, {_GD} select official from g union select official from le"),
    "q_set_intersect": (_sets("intersect"), f"with {_L}, {_GD} select official from g intersect select official from le"),
    "q_set_except": (_sets("exceptAll"), f"with {_L}, {_GD} select official from g except select official from le"),
    "q_fn_string": (q_fn_string, f"with {_L}, {_GD} select official, upper(official) as up, lower(official) as low, cast(length(official) as int) as n, reverse(official) as back, cast(strpos(official, ' ') as int) as blank, split_part(official, ' ', 1) as head, translate(official, 'aeiou', 'AEIOU') as vowels, cast(length(official) - len(list_filter(range(1, length(official) + 1), lambda i: substr(official, i, 1) = substr(lower(official), i, 1))) as int) as capitals, lpad(substr(official, 1, 5), 8, '.') as padded, regexp_replace(official, '\\p{{L}}+$', '') as cut from g"),
    "q_fn_array": (q_fn_array, f"with {_L}, {_GD}, t as (select official, string_split(official, ' ') as t from g) select official, cast(len(t) as int) as n, array_to_string(list_sort(list_distinct(t)), '|') as sorted, array_to_string(list_filter(t, lambda w: length(w) > 3), '|') as long, cast(list_sum(list_transform(t, lambda w: length(w))) as int) as letters, list_contains(t, 'GmbH') as gmbh, cast(list_max(list_transform(t, lambda w: length(w))) as int) as widest, array_to_string(t[1:2], ' ') as two, cast(coalesce(list_position(t, 'GmbH'), 0) as bigint) as place from t"),
    "q_fn_map": (q_fn_map, f"with {_L} select official, max(case when source = 'GAZ' then 3 else 0 end) as gaz, max(case when source = 'LEI_DE' then 6 else 0 end) as lei_de, cast(count(distinct source) filter (where length(source) = 3) as int) as short_keys from lists group by 1"),
    "q_fn_json": (q_fn_json, """with x as (select cast(json_extract(props, '$.k') as bigint) as k, count(*) as n from events group by 1) select k, n, '{"k":' || k || ',"n":' || n || '}' as line from x"""),
    "q_fn_math": (q_fn_math, f"select event_id, round(sqrt(abs(value)), 4) as root, cast(ceil(value) as bigint) as up, cast(floor(value) as bigint) as down, user_id % 7 as rest, round({_SOFT}, 4) as soft_max from events"),
    "q_fn_date": (q_fn_date, "select strftime(date_trunc('day', ts), '%Y-%m-%d') as day, cast(hour(ts) as int) as hour, count(*) as n from events group by 1, 2"),
    "q_hash_sample": (q_hash_sample, "select doc_id from documents where cast('0x' || substr(md5(cast(doc_id as varchar)), 1, 7) as bigint) % 10 = 0"),
    "q_udaf_prf": (q_udaf_prf, f"with recursive {_SPAN} select fold % 2 as half, round(2 * sum(tp) / (2 * sum(tp) + sum(fp) + sum(fn)), 6) as f1 from cf group by 1"),
    "q_udtf_find": (q_udtf_find, rf"with {GOLD}, e as (select doc_id, sent_no, unnest(tokens) as w, cast(unnest(range(0, len(tokens))) as int) as i from gold where m_len > 0), c as (select *, i - row_number() over (partition by doc_id, sent_no order by i) as run from e where regexp_matches(w, '^\p{{Lu}}')) select doc_id, sent_no, min(i) as start, cast(count(*) as int) as len from c group by doc_id, sent_no, run having count(*) > 1"),
    "q_sql_pipeline": (q_sql_pipeline, f"with s as (select lang, unnest(regexp_extract_all(coalesce(text, ''), '{_TOK}')) as token from documents) select lang, count(*) as n, count(distinct token) as n_types from s group by 1"),
    "q_win_tumbling": (_window("1 hour"), f"select {_slot(60)} as start, event_type, count(*) as n from events group by 1, 2"),
    "q_win_sliding": (_window("1 hour", "15 minutes"), "with s as (select unnest([0, 15, 30, 45]) as off) select strftime(time_bucket(interval '15 minutes', ts) - to_minutes(off), '%Y-%m-%d %H:%M') as start, event_type, count(*) as n from events, s group by 1, 2"),
    "q_win_session": (q_win_session, "with g as (select *, case when lag(ts) over w is null or ts - lag(ts) over w >= interval '6 hours' then 1 else 0 end as fresh from events window w as (partition by user_id order by ts)), s as (select *, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as k from g) select user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') as start, count(*) as n from s group by user_id, k"),
}


def queries():
    return {name: run for name, (run, _) in ALL.items()}


def oracle_sql():
    return {name: text for name, (_, text) in ALL.items() if text}
