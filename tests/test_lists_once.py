"""Queries on name lists and planted sentences work the companies out once, write down no more than numbers need, and equal their SQL."""

import pytest

import __spark_entry__ as entry
from orgspan.fixtures import tables
from test_fixture_plans import plans_of, small  # noqa: F401

# checkpoints that a query may make: one a numbering
MOST = {
    "q_mentions_per_doc": 2,
    "q_export_conll": 2,
    "q_docs_with_mention": 2,
    "q_gold_stats": 2,
    "q_novel_curve": 3,
    "q_automaton_edges": 1,
    "q_alias_counts": 1,
    "q_overlap_ratio": 1,
    "q_overlap_pivot": 1,
    "q_overlap_exact": 1,
    "q_name_parts": 1,
    "q_name_colloquial": 1,
    "q_set_union": 1,
    "q_set_intersect": 1,
    "q_set_except": 1,
    "q_join_semi": 1,
    "q_join_anti": 1,
    "q_fn_array": 1,
    "q_distinct_names": 1,
    "q_dict_all_bag": 1,
}


def test_entries_of_some_lists_are_the_rows_of_those_lists(spark, small):  # noqa: F811
    sf_dir, con = small
    for some in ((), ("GAZ",), ("LEI_DE", "DIR")):
        want = [r for r in con.execute(tables.duck(tables.LISTS)).fetchall() if not some or r[0] in some]
        found = tables.entries(spark, sf_dir, *some)
        assert sorted(map(tuple, found.collect())) == sorted(want) and want
        assert "Broadcast" not in str(found._jdf.queryExecution().optimizedPlan().toString()) and "strategy=merge" in found._jdf.queryExecution().optimizedPlan().toString()


@pytest.mark.parametrize("query", MOST)
def test_companies_are_worked_out_once(spark, small, monkeypatch, query):  # noqa: F811
    sf_dir, con = small
    seen = plans_of(monkeypatch)
    found = entry.queries()[query](spark, sf_dir)
    assert len(seen) <= MOST[query]
    want = con.execute(entry.oracle_sql()[query])
    names = [c[0] for c in want.description]
    rows = sorted(map(repr, want.fetchall()))
    assert sorted(map(repr, map(tuple, found.select(*names).collect()))) == rows and rows
