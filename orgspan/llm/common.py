"""What the operators of this subpackage share: input columns, shared scratch space, Arrow helpers.

Conventions of every operator here
* A document is a row; a null text counts as an empty text unless an operator says otherwise.
* A null id behaves as the smallest long, so that it sorts before every other id.
* Only the columns an operator needs are read, under names of its own, so further columns of the
  input, whatever they are called, neither disturb it nor get lost where rows are passed on: the
  caller's row then travels as one struct. An `out` column replaces a column of the same name.
* Texts travel to Python as bytes, so malformed UTF-8 cannot fail a task.
"""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Stands for a null id inside the operators.
NULL_ID = -(2**63)

#: Bytes, A-Z folded to a-z; everything that is not a-z, 0-9 or non-ASCII becomes a blank.
WORD_BYTES = bytes(c + 32 if 65 <= c <= 90 else c if c >= 128 or 48 <= c <= 57 or 97 <= c <= 122 else 32 for c in range(256))
#: Bytes, A-Z folded to a-z, all else as it is.
LOWER_BYTES = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))
#: The white space of the contracts.
BLANKS = b" \t\n\x0b\x0c\r"


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def id_of(column: str = "doc_id") -> Column:
    return F.coalesce(F.col(column).cast("long"), F.lit(NULL_ID))


def id_back(column: Column) -> Column:
    """The public id: null again where it was null."""
    return F.when(column != F.lit(NULL_ID), column)


def body_of(column: str = "text") -> Column:
    return F.coalesce(F.col(column).cast("binary"), F.lit(bytearray()))


def ids_and_bodies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    return docs.select(id_of(id_col).alias("id"), body_of(text_col).alias("body"))


def packed(docs: DataFrame) -> Column:
    """The caller's whole row as one struct, whatever its columns are called."""
    return F.struct(*[F.col(quoted(c)) for c in docs.columns])


def unpacked(docs: DataFrame, row: str, **instead: Column) -> list[Column]:
    """The columns of docs out of the struct `row`, some replaced."""
    return [(instead[c] if c in instead else F.col(f"{row}.{quoted(c)}")).alias(c) for c in docs.columns]


def quoted(name: str) -> str:
    return "`" + name.replace("`", "``") + "`"


def free_name(docs: DataFrame, name: str) -> str:
    """The name, with as many marks as it takes to differ from all columns of docs."""
    taken = {c.lower() for c in docs.columns}
    while name.lower() in taken:
        name += "_"
    return name


def scratch(spark: SparkSession) -> str:
    """The cluster's shared folder (spark.checkpoint.dir); a folder of this machine only in local mode, where driver and executors are one."""
    context = spark.sparkContext
    if not context._jsc.sc().getCheckpointDir().isDefined():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None and not re.fullmatch(r"local(\[.*\])?", context.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        if named is None:
            named = tempfile.mkdtemp(prefix="orgspan-")
        context.setCheckpointDir(named)
    return context._jsc.sc().getCheckpointDir().get()


def _fresh_path(spark: SparkSession) -> str:
    """A new path in the shared folder; what is written there goes when the driver ends."""
    text = f"{scratch(spark)}/orgspan-{uuid.uuid4().hex}"
    path = spark._jvm.org.apache.hadoop.fs.Path(text)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(path)
    return text


def cut(df: DataFrame) -> DataFrame:
    """The same rows, in the same partitions and order, kept in the shared folder; lineage ends here."""
    scratch(df.sparkSession)
    return df.checkpoint(eager=True)


def stored(df: DataFrame, codec: str = "zstd") -> DataFrame:
    """The same rows as a compressed table in the shared folder."""
    path = _fresh_path(df.sparkSession)
    df.write.option("compression", codec).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def bucketed(df: DataFrame, column: str, codec: str = "zstd") -> DataFrame:
    """The same rows as a table of the shared folder in buckets by `column`: groups and cogroups by it need no shuffle.

    Each task writes its own rows where they are; the catalog holds the table's name only while it is written.
    """
    spark = df.sparkSession
    name, path = f"orgspan_{uuid.uuid4().hex}", _fresh_path(spark)
    df.write.format("parquet").option("compression", codec).option("path", path).bucketBy(min(shuffle_partitions(spark), 100_000), column).saveAsTable(name)
    rows = spark.table(name)
    spark.sql(f"drop table {name}")  # the files stay: the table is external
    return rows


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def arrow_schema(ddl: str) -> pa.Schema:
    """Arrow's schema of simple DDL such as 'a long, b binary'."""
    kinds = {"long": pa.int64(), "int": pa.int32(), "double": pa.float64(), "float": pa.float32(), "binary": pa.binary(), "string": pa.string(), "boolean": pa.bool_(), "array<long>": pa.list_(pa.int64()), "array<int>": pa.list_(pa.int32()), "array<string>": pa.list_(pa.string())}
    return pa.schema([(name, kinds[kind]) for name, kind in (part.split() for part in ddl.split(", "))])


def ints(batch: pa.RecordBatch, name: str) -> np.ndarray:
    return batch.column(name).to_numpy(zero_copy_only=False)


def rows_of(batch: pa.RecordBatch, *names: str, step: int = 256) -> Iterator[tuple]:
    """The rows of a batch as Python values, a few at a time, so that large texts are not held twice."""
    for at in range(0, batch.num_rows, step):
        part = batch.slice(at, step)
        yield from zip(*(part.column(c).to_pylist() for c in names), strict=True)


def bounded_rows(df: DataFrame, most: int, what: str) -> list:
    """Rows collected to the driver, for inputs whose size is bounded; an error beyond the bound."""
    rows = df.limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"{what}: more than {most} rows")
    return rows
