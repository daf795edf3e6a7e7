"""Helpers shared by the corpus operators: staging in the shared folder, Arrow row loops, constants.

Every operator takes a DataFrame that has at least ``doc_id`` and ``text`` and ignores all other
columns, so extra or oddly named ones do no harm.  A null text counts as empty unless an operator's
docstring says otherwise.
"""

from __future__ import annotations

import atexit
import uuid
import zlib
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType, _parse_datatype_string

#: Rows handed to the Python code of an operator at once; bounds the texts held as objects.
ROWS_AT_ONCE = 200


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share, as the cluster sets it.

    Where it is unset, a session on one machine uses the warehouse folder; a cluster has to set it.
    """
    path = spark.conf.get("spark.checkpoint.dir", None)
    if not path and not spark.sparkContext.master.startswith("local["):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return path or f"{spark.conf.get('spark.sql.warehouse.dir')}/shared"


#: Spark's setting by which a query's shuffle files go as soon as it has ended.
SHUFFLES_GO = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def stage(df: DataFrame, what: str, tidy: bool = False) -> DataFrame:
    """Write df as Parquet into the shared folder and return it reread.

    This cuts the lineage and survives lost executors.  The files go when the driver ends; with
    ``tidy`` the shuffle files of the write go with its end, not when the driver's memory is next cleaned.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{what}-{uuid.uuid4().hex}"
    before = spark.conf.get(SHUFFLES_GO, "false")
    if tidy:
        spark.conf.set(SHUFFLES_GO, "true")
    try:
        df.write.parquet(path)
    finally:
        if tidy:
            spark.conf.set(SHUFFLES_GO, before)
    atexit.register(_drop, spark, path)
    out = spark.read.schema(df.schema).parquet(path)
    out._staged_at = path
    return out


def unstage(*staged: DataFrame) -> None:
    """Delete the files of staged tables that nothing will read again."""
    for df in staged:
        _drop(df.sparkSession, df._staged_at)


def _drop(spark: SparkSession, path: str) -> None:
    try:
        jvm = spark.sparkContext._jvm
        at = jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
    except Exception:  # the session may be gone by now; the cluster's own cleaning then applies
        pass


def documents(df: DataFrame) -> DataFrame:
    """Only doc_id and text, a null text as the empty one."""
    return df.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).alias("text"))


def map_rows(df: DataFrame, each: Callable[[], Callable[[list], dict[str, list]]], schema: str | StructType) -> DataFrame:
    """Apply a Python function to slices of rows by Arrow.

    ``each()`` runs once a task and returns a function from the columns of a slice (lists, in the
    order of df's columns; strings come as UTF-8 bytes) to the columns of the result.
    """
    out = to_arrow_schema(_parse_datatype_string(schema) if isinstance(schema, str) else schema)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = each()
        for columns in slices(batches):
            got = f(columns)
            yield pa.RecordBatch.from_arrays([pa.array(got[x.name], x.type) for x in out], schema=out)

    # columns go by place, so that their names may hold anything
    return df.toDF(*[f"_{i}" for i in range(len(df.columns))]).mapInArrow(run, schema)


def slices(batches: Iterable[pa.RecordBatch], rows: int = ROWS_AT_ONCE) -> Iterator[list[list]]:
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield [as_list(c) for c in batch.slice(at, rows).columns]


def as_list(column: pa.Array) -> list:
    if pa.types.is_string(column.type):
        column = column.cast(pa.binary())
    elif pa.types.is_large_string(column.type):
        column = column.cast(pa.large_binary())
    return column.to_pylist()


def crc_mod(doc_id, n: int) -> int:
    """crc32 of the id as decimal text, modulo n; a null id counts as the empty text."""
    return zlib.crc32(b"" if doc_id is None else str(doc_id).encode()) % n


def crc_mod_col(column: str, n: int):
    return F.pmod(F.crc32(F.coalesce(F.col(column).cast("string"), F.lit(""))), F.lit(n))


class Memo(dict):
    """A cache of at most ``most`` entries: when full it starts anew, so memory stays bounded."""

    def __init__(self, make: Callable, most: int):
        super().__init__()
        self.make, self.most = make, most

    def __missing__(self, key):
        if len(self) >= self.most:
            self.clear()
        value = self[key] = self.make(key)
        return value


class AgedMemo(dict):
    """A cache of at most ``most`` entries in two ages: the older half goes at once, but for what was used again."""

    def __init__(self, make: Callable, most: int):
        super().__init__()
        self.make, self.half, self.old = make, most // 2, {}

    def __missing__(self, key):
        value = self.old.pop(key, None)
        if value is None:
            value = self.make(key)
        if len(self) >= self.half:
            self.old = dict(self)
            self.clear()
        self[key] = value
        return value
