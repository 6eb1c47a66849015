"""Queries on planted sentences and name lists drop repeats before names are worked out, and work out no more than they return."""

import duckdb
import pytest

import __spark_entry__ as entry
from test_fixture_plans import plans_of

# of a query's optimized plan, and of the last plan that it writes down
SLIM = {
    "q_export_conll": lambda plan, written: "(?<=" in plan and "colloquial" not in written,
    "q_docs_with_mention": lambda plan, written: "Nordische" not in written and "AS plant" not in plan and "RLIKE" in plan,
    "q_mentions_per_doc": lambda plan, written: "Nordische" not in written and "AS plant" not in plan and "RLIKE" in plan,
    "q_gold_stats": lambda plan, written: plan.count("posexplode") == 1,
    "q_overlap_ratio": lambda plan, written: "collect_set" not in plan,
    "q_overlap_pivot": lambda plan, written: "Aggregate [uid" not in plan,
    "q_join_semi": lambda plan, written: plan.count("Aggregate [") == 1,
    "q_set_intersect": lambda plan, written: plan.count("Aggregate [") == 1,
    "q_set_union": lambda plan, written: plan.count("Aggregate [") == 1,
}


@pytest.fixture(scope="module")
def odd(tmp_path_factory):
    """Repeated rows of every register, null keys, a part without a second word, sentence ends of all sorts."""
    at = tmp_path_factory.mktemp("odd")
    con = duckdb.connect()
    made = {
        "region": "select * from (values (0, 'AFRICA'), (1, 'EUROPE'), (1, 'EUROPE'), (2, 'MIDDLE EAST')) t(r_regionkey, r_name)",
        "nation": "select range % 7 as n_nationkey, range % 7 % 3 as n_regionkey from range(9)",
        "supplier": "select nullif(range % 150, 77) as s_suppkey, range % 7 as s_nationkey from range(300)",
        "customer": "select range % 500 as c_custkey, (range % 500) % 7 as c_nationkey from range(900)",
        "part": "select 7 * range % 97 as p_partkey, case when range % 5 = 0 then 'red' when range % 11 = 0 then null else 'red stone' || range end as p_name from range(97)",
        "documents": "select range as doc_id, 'Ein Satz von der Bank!? Noch einer folgt gleich...\n\n Er heißt d.h. so ! .\n Und hier steht ein dritter Satz.\tEnde' as text from range(400) union all select 400, null union all select 401, ''",
        "labels": "select range as doc_id, (range % 4 > 0)::int as quality from range(410) union all select 1, 1",
    }
    for name, text in made.items():
        con.execute(f"create table {name} as {text}")
        con.execute(f"copy {name} to '{at}/{name}.parquet' (format parquet)")
    return str(at), con


@pytest.mark.parametrize("query", SLIM)
def test_odd_registers_and_texts_equal_their_sql(spark, odd, monkeypatch, query):
    sf_dir, con = odd
    seen = plans_of(monkeypatch)
    found = entry.queries()[query](spark, sf_dir)
    want = con.execute(entry.oracle_sql()[query])
    names = [c[0] for c in want.description]
    rows = sorted(map(repr, want.fetchall()))
    assert sorted(map(repr, map(tuple, found.select(*names).collect()))) == rows and rows
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert SLIM[query](plan, seen[-1]), plan
