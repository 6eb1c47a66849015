"""Test fixtures derived from the given tables, in SQL that Spark and DuckDB read alike (FIXTURES.md).

They are inputs, not methods: both engines start from the same invented companies and lists.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

# Syllables and legal forms of the invented names.
SYLLABLES = "bor kal ven mar tis lon dra fex gul hem nor pax qui rud sol tam ulf wex yor zan"
FORMS = "GmbH|AG|KG|OHG|GmbH & Co. KG|e.K.|Inc.|Ltd."


def _title(x: str) -> str:
    return f"upper(substr({x}, 1, 1)) || substr({x}, 2)"


def _syllable(n: str) -> str:
    return f"split_part('{SYLLABLES}', ' ', cast({n} as int) + 1)"


_TRADE = "split_part(p_name, ' ', 2)"
_KEYS = """(select 2 * s_suppkey as uid, s_nationkey as nk from supplier union all select 2 * c_custkey + 1, c_nationkey from customer) k
            join nation on n_nationkey = nk join region on r_regionkey = n_regionkey"""
_PARTS = "(select p_name, row_number() over (order by p_partkey) - 1 as pk, count(*) over () as np from part) p on pk = k.uid % np"
COMPANIES = f"""
select uid, h, kind, region, core, trade,
       case kind when 2 then core || ' ' || trade when 4 then 'Nordische ' || core when 5 then substr(core, 1, 1) || substr(trade, 1, 1) || 'H' || cast(uid % 100 as string)
                 when 3 then 'Karl ' || core else core end as colloquial,
       case kind when 1 then core || ' ' || trade when 2 then core || ' ' || trade when 3 then 'Karl ' || core when 4 then 'Nordische ' || core when 5 then core || ' ' || trade || ' Holding' else core end
         || case when uid % 7 = 0 then '™' else '' end || case when uid % 3 = 0 then ' ' || {_title('lower(region)')} else '' end
         || case when kind = 3 then '' else ' ' || split_part('{FORMS}', '|', cast(h % 8 as int) + 1) end as official
from (select distinct uid, h, cast(h % 6 as int) as kind, region, {_title('raw')} as core, {_title(_TRADE)} as trade
      from (select distinct k.uid, cast(floor(k.uid / 2) as bigint) as h, r_name as region, p_name,
                   {_syllable('k.uid % 20')} || {_syllable('floor(k.uid / 20) % 20')} || {_syllable('floor(k.uid / 400) % 20')}
                   || case when k.uid >= 8000 then {_syllable('floor(k.uid / 8000) % 20')} else '' end as raw
            from {_KEYS}
            join {_PARTS}) x) y
"""

# Every list: its name, the name that it gives a company, the companies that it holds.
_LOUD = "case when uid % 4 = 1 then upper(official) else official end"
_ENTRIES = (
    ("GAZ", "official", "h % 10 < 6"),
    ("LEI", _LOUD, "h % 10 between 3 and 8"),
    ("LEI_DE", _LOUD, "h % 10 between 3 and 8 and region = 'EUROPE'"),
    ("ENC", "colloquial", "h % 10 in (0, 4, 9)"),
    ("DIR", "case when uid % 5 = 0 then substr(official, 1, 2) || substr(official, 4) else official end", "h % 10 in (2, 5, 6)"),
)
SOURCES = tuple(e[0] for e in _ENTRIES)
_LISTS = "union all ".join(f"select '{s}'{'' if k else ' as source'}, uid{'' if k else ' as name_id'}, {name} from c where {held}\n" for k, (s, name, held) in enumerate(_ENTRIES))
LISTS = f"""
with c as ({COMPANIES})
{_LISTS}"""


def _views(spark: SparkSession, sf_dir: str, names: str) -> dict[str, DataFrame]:
    return {name: spark.read.parquet(f"{sf_dir}/{name}.parquet") for name in names.split()}


def companies(spark: SparkSession, sf_dir: str, repeats: bool = False) -> DataFrame:
    """COMPANIES with its parts numbered beforehand: a remainder by a column of the other side would compare every company with every part.

    A uid and its region make a company: repeats are dropped before names are worked out, or left in for those who drop repeated names.
    """
    parts, total = _parts(spark, sf_dir)
    keys = _keys(spark, sf_dir, total)
    return _named(keys if repeats else keys.distinct(), parts, total)


def ranked(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, int]:
    """numbered(companies, "uid"); the numbers are given to keys, before names are worked out."""
    parts, total = _parts(spark, sf_dir)
    keys, n = numbered(_keys(spark, sf_dir, total), "uid", repeats=False)
    return _named(keys, parts, total, "place"), n


def _parts(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, int]:
    """(word, pk): the second words of the parts' names, which go into companies' names, by number from 0, and how many parts there are."""
    parts, total = numbered(spark.read.parquet(f"{sf_dir}/part.parquet").select("p_partkey", "p_name"), "p_partkey")
    return parts.select(F.split_part("p_name", F.lit(" "), F.lit(2)).alias("word"), (F.col("place") - 1).alias("pk")), total


def _keys(spark: SparkSession, sf_dir: str, total: int) -> DataFrame:
    """(uid, r_name) of the companies for which there is a part."""
    text, tables = _KEYS, _views(spark, sf_dir, "supplier customer nation region")
    for name in tables:
        text = text.replace(f"from {name} ", f"from {{{name}}} ").replace(f"join {name} ", f"join {{{name}}} ").replace(f"from {name})", f"from {{{name}}})")
    return spark.sql(f"select uid, r_name from {text} where {total} > 0 and uid % {max(1, total)} >= 0", **tables)


def _named(keys: DataFrame, parts: DataFrame, total: int, *more: str) -> DataFrame:
    """COMPANIES of keys without repeats, and more of their columns."""
    extra = "".join(f", {c}" for c in more)
    text = COMPANIES.replace("select uid, h, kind, region, core, trade,", f"select uid, h, kind, region, core, trade{extra},").replace("(select distinct uid, h,", f"(select uid, h{extra},").replace("(select distinct k.uid", f"(select k.uid{extra}")
    text = text.replace(_KEYS, "{keys} k").replace("r_name as region, p_name", "r_name as region, word").replace(_TRADE, "word").replace(_PARTS, f"{{parts}} p on pk = k.uid % {max(1, total)}")
    # a list in place of a text that every row would cut anew
    text = text.replace(f"split_part('{SYLLABLES}', ' ', ", f"element_at(split('{SYLLABLES}', ' '), ").replace(f"split_part('{FORMS}', '|', ", f"element_at(split('{FORMS}', '[|]'), ")
    # parts are not sent to all: their size in a file says little of their size in memory
    return keys.sparkSession.sql(text, keys=keys, parts=parts.hint("merge"))


def lists(spark: SparkSession, sf_dir: str) -> DataFrame:
    """LISTS behind a checkpoint, for those who read it more than once."""
    return cut(entries(spark, sf_dir))


def entries(spark: SparkSession, sf_dir: str, *sources: str, repeats: bool = False) -> DataFrame:
    """LISTS, or those of its lists that are named: a company is worked out once and gives its entries of all of them."""
    firms, wanted = companies(spark, sf_dir, repeats), [e for e in _ENTRIES if not sources or e[0] in sources]
    given = ", ".join(f"case when {held} then named_struct('source', '{source}', 'official', {name}) end" for source, name, held in wanted)
    return firms.selectExpr("uid as name_id", f"inline(array({given}))").where("source is not null").select("source", "name_id", "official")


def numbered(df: DataFrame, *order, repeats: bool = True) -> tuple[DataFrame, int]:
    """df with `place`, its rows' number from 1 in an order, and how many rows there are: ranges are sorted and counted, no task sees all rows.

    Repeated rows are in one range, and are dropped there unless wanted.
    """
    ranges = df.repartitionByRange(*order)
    ranges = (ranges if repeats else ranges.distinct()).sortWithinPartitions(*order)
    held = cut(ranges.select("*", F.spark_partition_id().alias("_range"), F.monotonically_increasing_id().bitwiseAND(F.lit(2**33 - 1)).alias("_at")))
    sizes = dict(held.groupBy("_range").agg(F.count("*")).collect())  # a row a partition
    before, total = [], 0
    for k in range(max(sizes, default=0) + 1):
        before.append(total)
        total += sizes.get(k, 0)
    place = F.element_at(F.lit(before).cast("array<long>"), F.col("_range") + 1) + F.col("_at") + 1
    return held.select(*df.columns, place.alias("place")), total


def cut(df: DataFrame) -> DataFrame:
    """The rows behind a checkpoint: the long expressions of the fixture would otherwise be copied into every plan."""
    _shared(df.sparkSession)
    return df.checkpoint(eager=True)


def kept(df: DataFrame) -> DataFrame:
    """cut as a compressed table, for rows of words; it goes when the driver ends."""
    spark = df.sparkSession
    text = f"{_shared(spark)}/orgspan-{uuid.uuid4().hex}"
    path = spark._jvm.org.apache.hadoop.fs.Path(text)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(path)
    df.write.option("compression", "zstd").parquet(text)
    return spark.read.schema(df.schema).parquet(text)


def _shared(spark: SparkSession) -> str:
    """The folder that driver and executors share."""
    context = spark.sparkContext
    if not context._jsc.sc().getCheckpointDir().isDefined():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None and not context.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="orgspan-"))
    return context._jsc.sc().getCheckpointDir().get()


def duck(text: str) -> str:
    return text.replace("as string)", "as varchar)")
