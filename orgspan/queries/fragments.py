"""Pieces of DuckDB SQL that several checks share: planted sentences, folds, the ladder of all lists, the greedy walk."""

from __future__ import annotations

from orgspan.fixtures import gold, tables as fixture
from orgspan.queries.reference import _END, _L, _LADDER, _TOK
from orgspan.queries.stem_sql import stems

_CUES = "[" + ", ".join(f"'{c}'" for c in gold.CUES) + "]"
GOLD = f"""good as (select distinct doc_id from labels where quality = 1),
gparts as (select doc_id, list_filter(string_split_regex(coalesce(text, ''), '{_END}'), lambda s: trim(s, ' ') <> '') as ss from documents join good using (doc_id)),
gs as (select doc_id, cast(unnest(range(0, len(ss))) as int) as sent_no, unnest(ss) as sentence from gparts),
gt as (select doc_id, sent_no, regexp_extract_all(sentence, '{_TOK}') as t from gs),
firms as (select row_number() over (order by uid) as rnk, colloquial, official from ({fixture.duck(fixture.COMPANIES)}) z),
gr as (select doc_id, sent_no, t, len(t) as n, case when len(t) between 3 and 60 and (13 * doc_id + 7 * sent_no) % 9 = 0 then (31 * doc_id + 17 * sent_no) % (select greatest(1, count(*)) from firms) + 1 end as rnk from gt),
gp as (select gr.*, colloquial as c, official as o, (doc_id + 3 * sent_no) % 10 as f from gr left join firms using (rnk)),
gx as (select *, case when c is null then 'none' when f = 5 then 'official' when f = 6 then 'inflected' when f = 7 then 'product' when f = 8 then 'colloquial_legal' when f = 9 then 'newcomer' else 'colloquial' end as mention_kind,
       regexp_extract_all(case when f = 5 then o when f = 6 then regexp_replace(c, '^Nordische', 'Nordischen') when f = 7 then c || ' X' || cast(doc_id % 9 + 1 as varchar) when f = 8 then c || ' AG'
                               when f = 9 then substr(c, 1, 3) || 'ingo' || cast(sent_no % 10 as varchar) || ' GmbH' else c end, '{_TOK}') as plant,
       case when (5 * doc_id + sent_no) % 5 < 3 then [list_extract({_CUES}, cast((doc_id + sent_no) % 5 + 1 as int))] else cast([] as varchar[]) end as cue,
       cast(1 + (doc_id + sent_no) % least(n, 8) as int) as p from gp),
gold as (select doc_id, sent_no, case when c is null then t else t[1 : p] || cue || plant || t[p + 1 : n] end as tokens, mention_kind,
         cast(case when c is null then -1 else p + len(cue) end as int) as m_start, cast(case when c is null or mention_kind = 'product' then 0 else len(plant) end as int) as m_len from gx),
truth as (select doc_id, sent_no, m_start as start, m_len as len, array_to_string(tokens[m_start + 1 : m_start + m_len], ' ') as surface from gold where m_len > 0),
folds as (select doc_id, cast(ntile(10) over (order by md5(cast(doc_id as varchar) || 'fold'), doc_id) as int) as fold from (select distinct doc_id from truth)),
asked as (select doc_id, sent_no, tokens as t from gold where doc_id in (select doc_id from folds))"""

#: The lists with their union, and all their forms without stems.
LADDER = _LADDER.replace(_L, f"lists0 as ({fixture.duck(fixture.LISTS)}), lists as (select * from lists0 union all select 'ALL', min(name_id), official from lists0 group by official)", 1)

#: Forms by list and variant, windows of asked sentences that spell them, and each list's greedy walk.
GRID = f"""{LADDER}, {GOLD},
ft as (select distinct source, step = 0 as first, regexp_extract_all(form, '{_TOK}') as t from forms union all select distinct 'GOLD', true, regexp_extract_all(surface, '{_TOK}') from truth),
ff as (select row_number() over () as fid, * from ft where len(t) > 0),
wordlist as (select unnest(t) as word from ff union all select unnest(t) from asked),
{stems('wordlist')},
fs as (select fid, list(stem order by i) as t from (select fid, unnest(t) as word, generate_subscripts(t, 1) as i from ff) join stems using (word) group by fid),
ast as (select doc_id, sent_no, list(stem order by i) as t from (select doc_id, sent_no, unnest(t) as word, generate_subscripts(t, 1) as i from asked) join stems using (word) group by all),
vp as (select distinct source, v, t from (select source, unnest(case when source = 'GOLD' then ['base', 'stem'] when first then ['base', 'alias', 'stem', 'alias_stem'] else ['alias', 'alias_stem'] end) as v, t from ff)),
vs as (select distinct source, v, t from (select source, unnest(case when source = 'GOLD' then ['stem'] when first then ['stem', 'alias_stem'] else ['alias_stem'] end) as v, fs.t from ff join fs using (fid))),
p1 as (select doc_id, sent_no, t, cast(unnest(range(0, len(t))) as int) as start from asked),
p2 as (select doc_id, sent_no, t, cast(unnest(range(0, len(t))) as int) as start from ast),
cands as (select source, v, doc_id, sent_no, start, cast(len(vp.t) as int) as len from p1 join vp on p1.t[start + 1] = vp.t[1] and p1.t[start + 1 : start + len(vp.t)] = vp.t
          union select source, v, doc_id, sent_no, start, cast(len(vs.t) as int) from p2 join vs on p2.t[start + 1] = vs.t[1] and p2.t[start + 1 : start + len(vs.t)] = vs.t),
best as (select source, v, doc_id, sent_no, start, max(len) as len from cands group by all),
walk as (select source, v, doc_id, sent_no, start, len from (select *, row_number() over (partition by source, v, doc_id, sent_no order by start) as k from best) where k = 1
         union all select w.source, w.v, w.doc_id, w.sent_no, b.start, b.len from walk w, lateral (select start, len from best where best.source = w.source and best.v = w.v and best.doc_id = w.doc_id and best.sent_no = w.sent_no and best.start >= w.start + w.len order by best.start limit 1) b)"""

#: Counts of exact spans by list, variant and fold, and the scores of each.
SCORED = f"""{GRID},
keys as (select distinct source, v from vp),
hits as (select coalesce(w.source, k.source) as source, coalesce(w.v, k.v) as v, coalesce(w.doc_id, k.doc_id) as doc_id, w.doc_id is not null as p, k.doc_id is not null as g
         from walk w full join (select source, v, doc_id, sent_no, start, len from truth, keys) k on w.source = k.source and w.v = k.v and w.doc_id = k.doc_id and w.sent_no = k.sent_no and w.start = k.start and w.len = k.len),
counts as (select source, v, fold, count(*) filter (where p and g) as tp, count(*) filter (where p and not g) as fp, count(*) filter (where g and not p) as fn from hits join folds using (doc_id) group by all),
scores as (select *, case when tp + fp > 0 then tp / (tp + fp) else 0.0 end as p, case when tp + fn > 0 then tp / (tp + fn) else 0.0 end as r, case when 2 * tp + fp + fn > 0 then 2 * tp / (2 * tp + fp + fn) else 0.0 end as f1 from counts),
grid as (select source as list, v as variant, round(avg(p), 6) as p, round(avg(r), 6) as r, round(avg(f1), 6) as f1 from scores group by all)"""
