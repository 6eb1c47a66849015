import duckdb
import pytest

from orgspan.fixtures import gold, tables
from orgspan.match import scan
from orgspan.names import aliases


@pytest.fixture(scope="module")
def small(tmp_path_factory):
    """Few companies and parts, parts in several files and out of order."""
    at = tmp_path_factory.mktemp("tables")
    con = duckdb.connect()
    made = {
        "region": "select * from (values (0, 'AFRICA'), (1, 'EUROPE'), (2, 'MIDDLE EAST')) t(r_regionkey, r_name)",
        "nation": "select range as n_nationkey, range % 3 as n_regionkey from range(7)",
        "supplier": "select range as s_suppkey, range % 7 as s_nationkey from range(300)",
        "customer": "select range as c_custkey, range % 7 as c_nationkey from range(900)",
        "part": "select 7 * range % 211 as p_partkey, 'red stone' || range as p_name from range(211)",
        "documents": "select range as doc_id, 'Ein Satz von der Bank steht hier. Noch einer folgt gleich!\nEnde' as text from range(90)",
        "labels": "select range as doc_id, (range % 2)::int as quality from range(90)",
    }
    for name, text in made.items():
        con.execute(f"create table {name} as {text}")
        con.execute(f"copy {name} to '{at}/{name}.parquet' (format parquet)")
    return str(at), con


def plans_of(monkeypatch, module=tables):
    seen, plain = [], tables.cut

    def cut(df):
        seen.append(df._jdf.queryExecution().executedPlan().toString())
        return plain(df)

    monkeypatch.setattr(module, "cut", cut)
    return seen


def test_companies_and_lists_equal_their_sql_without_comparing_all_pairs(spark, small, monkeypatch):
    sf_dir, con = small
    seen = plans_of(monkeypatch)
    for run, text in ((tables.companies, tables.COMPANIES), (tables.lists, tables.LISTS)):
        want = con.execute(tables.duck(text)).fetchall()
        assert sorted(map(tuple, run(spark, sf_dir).collect())) == sorted(want) and want
    assert seen and not [p for p in seen if "NestedLoop" in p or "Cartesian" in p or "Window" in p]


def test_numbers_follow_the_order_over_several_ranges(spark):
    rows = spark.range(1000).selectExpr("(id * 389) % 1009 as k").repartition(5)
    held, total = tables.numbered(rows, "k")
    found = sorted(map(tuple, held.collect()))
    assert total == 1000 and [place for _, place in found] == list(range(1, 1001))
    assert tables.numbered(rows.limit(0), "k")[1] == 0


def test_plants_join_only_sentences_with_a_key_and_no_list_is_sent_to_all(spark, small):
    plan = gold.planted(spark, small[0])._jdf.queryExecution().optimizedPlan().toString()
    assert "rnk" in plan and "strategy=broadcast" not in plan
    mentions = gold.mentions(gold.planted(spark, small[0]))._jdf.queryExecution().optimizedPlan().toString()
    assert "Union" not in mentions  # sentences without a plant are not even read


def test_a_ladder_without_stems_works_no_step_out_twice(spark):
    names = spark.createDataFrame([(1, "Nordlicht GmbH & Co. KG Europe"), (2, "BORKAL™ AG"), (3, " ")], "id int, official string")
    full = sorted(map(tuple, aliases.expand(names).where("not stemmed").collect()))
    slim = aliases.expand(names, stems=False)
    assert sorted(map(tuple, slim.collect())) == full
    plan = slim._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("UG \\(haftungsbeschränkt\\)") <= 4  # the first step holds it twice
    assert sorted(map(tuple, aliases.expand(names, steps=0, stems=False).collect())) == [r for r in full if r[2] == 0]


def test_join_plan_shuffles_no_sentence_with_its_places(spark, monkeypatch):
    rows = [(1, 0, "die Nord Bank Leasing und Nord Bank".split()), (1, 1, ["Bank"]), (None, 0, "Nord Bank".split()), (3, 0, []), (4, 0, None)]
    sents = spark.createDataFrame(rows, "doc_id long, sent_no int, tokens array<string>")
    forms = spark.createDataFrame([("Nord Bank",), ("Nord Bank Leasing",), ("Bank",), ("fehlt hier",)], "form string")
    want = [("1", 0, 1, 2), ("1", 0, 1, 3), ("1", 0, 2, 1), ("1", 0, 5, 2), ("1", 0, 6, 1), ("1", 1, 0, 1), ("None", 0, 0, 2), ("None", 0, 1, 1)]
    for most in (200_000, 0):
        monkeypatch.setattr(scan, "MAX_FORMS", most)
        found = scan.candidates(sents, forms)
        assert sorted((str(r.doc_id), r.sent_no, r.start, r.len) for r in found.collect()) == want
        assert ("strategy=broadcast" in found._jdf.queryExecution().optimizedPlan().toString()) == (most > 0)
