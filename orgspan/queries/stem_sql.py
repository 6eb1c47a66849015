"""DuckDB SQL of the German stemmer, and of the stems that are the ladder's last step."""

from __future__ import annotations

_VOWEL = "aeiouyäöü"
_REGION = f"^[^{_VOWEL}]*[{_VOWEL}]+[^{_VOWEL}]"


def _protect(x: str) -> str:
    for _ in range(2):
        for a, b in (("u", "U"), ("y", "Y")):
            x = rf"regexp_replace({x}, '([{_VOWEL}]){a}([{_VOWEL}])', '\1{b}\2', 'g')"
    return x


def _ends(word: str, region: str, pattern: str) -> str:
    found = f"regexp_extract({word}, '({pattern})$', 1)"
    return f"case when {found} <> '' and length({word}) - length({found}) >= {region} then {found} else '' end"


def stems(words: str) -> str:
    """CTEs up to stems(word, stem) of the words that a CTE (word) gives."""
    cut = lambda w, n: f"substr({w}, 1, length({w}) - {n})"
    return f"""z0 as (select word, {_protect("replace(lower(word), 'ß', 'ss')")} as w from (select distinct word from {words})),
z1 as (select word, w, length(regexp_extract(w, '{_REGION}')) as l1, length(regexp_extract(substr(w, length(regexp_extract(w, '{_REGION}')) + 1), '{_REGION}')) as l2 from z0),
z2 as (select word, w, case when l1 = 0 then 10000 else greatest(l1, 3) end as p1, case when l1 = 0 or l2 = 0 then 10000 else l1 + l2 end as p2 from z1),
z3 as (select *, {_ends('w', 'p1', 'ern|em|er|en|es|e|s')} as f from z2),
z4 as (select word, p1, p2, case when f = 's' then case when regexp_matches(w, '[bdfghklmnrt]s$') then {cut('w', 1)} else w end else {cut('w', 'length(f)')} end as w from z3),
z5 as (select *, {_ends('w', 'p1', 'est|en|er|st')} as f from z4),
z6 as (select word, p1, p2, case when f = 'st' then case when regexp_matches(w, '^.{{3,}}[bdfghklmnt]st$') then {cut('w', 2)} else w end else {cut('w', 'length(f)')} end as w from z5),
z7 as (select *, {_ends('w', 'p2', 'end|ung|isch|ig|ik|lich|heit|keit')} as f from z6),
z8 as (select *, {cut('w', 'length(f)')} as l from z7),
z9 as (select word, case when f in ('end', 'ung') then case when {_ends('l', 'p2', 'ig')} <> '' and not regexp_matches(l, 'eig$') then {cut('l', 2)} else l end
              when f in ('ig', 'ik', 'isch') then case when regexp_matches(l, 'e$') then w else l end
              when f in ('lich', 'heit') then case when {_ends('l', 'p1', 'er|en')} <> '' then {cut('l', 2)} else l end
              when f = 'keit' then {cut('l', f"length({_ends('l', 'p2', 'lich|ig')})")} else w end as w from z8),
stems as (select word, case when regexp_matches(word, '^\\p{{Lu}}') then upper(substr(d, 1, 1)) || substr(d, 2) else d end as stem from (select word, translate(w, 'UYäöü', 'uyaou') as d from z9))"""


#: CTE rungs(source, name_id, step, form) after the ladder's l4: its forms without repeats, steps 0 to 4 as written and 5 to 9 as stems.
RUNGS = f"""r0 as (select row_number() over () as rid, source, name_id, [f0, f1, f2, f3, f4] as fs from (select distinct source, name_id, f0, f1, f2, f3, f4 from l4)),
r1 as (select rid, source, name_id, unnest(fs) as form, cast(unnest([0, 1, 2, 3, 4]) as int) as step from r0),
r2 as (select distinct form, unnest(string_split(form, ' ')) as word, generate_subscripts(string_split(form, ' '), 1) as i from (select distinct form from r1)),
{stems("r2")},
r3 as (select form, string_agg(stem, ' ' order by i) as stemmed from r2 join stems using (word) group by form),
rungs as (select distinct source, name_id, step, form from (
          select source, name_id, form, min(step) over (partition by rid, form) as step from r1
          union all select source, name_id, stemmed, min(step + 5) over (partition by rid, stemmed) from r1 join r3 using (form)))"""
