"""What the operators of this subpackage share.

Every operator reads only the columns that it needs, so extra columns of any
name, clashing or not, never reach the Python side.
"""

from __future__ import annotations

import ctypes
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

#: ASCII white space: 0x20 and 0x09-0x0D, which is what bytes.split() splits at.
LOCAL_CHECKPOINTS = "/tmp/checkpoints/frontier"  # local masters only
#: Whole rows that a worker holds as Python objects at once.
ROWS_AT_ONCE = 1000


def read(spark: SparkSession, sf_dir: str, table: str, *columns: str) -> DataFrame:
    """A table of the given folder with only the named columns."""
    df = spark.read.parquet(f"{sf_dir}/{table}.parquet")
    return df.select(*columns) if columns else df


def shared_dir(spark: SparkSession) -> str:
    """A fresh path in the folder that driver and executors share.

    The session's ``spark.checkpoint.dir`` counts; only where it is unset and the
    master is local a folder of this machine is set. On a cluster that raises.
    """
    context = spark.sparkContext
    base = spark.conf.get("spark.checkpoint.dir", None) or context.getCheckpointDir()
    if not base:
        if not context.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        context.setCheckpointDir(LOCAL_CHECKPOINTS)
        base = context.getCheckpointDir()
    return f"{base.rstrip('/')}/frontier-{uuid.uuid4().hex}"


class Cuts:
    """``cut`` for the steps of one operator. Leaving the block empties the folders
    of all frames but those cut with ``keep``, whose readers are still to come."""

    def __init__(self, spark: SparkSession):
        self.spark, self.paths = spark, []

    def __enter__(self) -> Cuts:
        return self

    def __call__(self, df: DataFrame, keep: bool = False) -> DataFrame:
        path = shared_dir(self.spark)
        if not keep:
            self.paths.append(path)
        df.write.parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def __exit__(self, *_) -> None:
        nothing = self.spark.range(0).coalesce(1)
        for path in self.paths:
            nothing.write.mode("overwrite").parquet(path)


@contextmanager
def arrow_rows(spark: SparkSession, most: int) -> Iterator[None]:
    """At most so many rows in an Arrow batch of the jobs run inside the block."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, str(most))
    try:
        yield
    finally:
        spark.conf.set(key, before)


def fresh_name(df: DataFrame, wish: str) -> str:
    """A column name that no column of the table has, in either case."""
    taken = {c.lower() for c in df.columns}
    while wish.lower() in taken or "." in wish:
        wish = f"{wish}_"
    return wish


def cut(df: DataFrame) -> DataFrame:
    """The rows written to the shared folder and read again: lineage ends here
    and a lost executor costs nothing that was done before."""
    path = shared_dir(df.sparkSession)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def give_back() -> None:
    """Free memory goes back to the system. Workers live on between tasks and
    stages, and Arrow and the C library would keep what they once had."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def lean(work: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """``work`` over a task's batches, whose memory is given back at the task's end."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from work(batches)
        finally:
            give_back()

    return task


def parts_of(batch: pa.RecordBatch, at_once: int) -> Iterator[pa.RecordBatch]:
    """All rows of a batch, at most so many at a time."""
    for at in range(0, batch.num_rows, at_once):
        yield batch.slice(at, at_once)


def map_columns(df: DataFrame, ddl: str | StructType, work: Callable[[dict[str, list]], dict[str, list]], at_once: int | None = None) -> DataFrame:
    """Arrow batches in and out: ``work`` gets the batch's columns as lists and
    returns the new columns. Batches are bounded by Spark's Arrow settings, and by
    ``at_once`` rows where it is given."""
    schema = StructType.fromDDL(ddl) if isinstance(ddl, str) else ddl

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        arrow = to_arrow_schema(schema)
        for batch in batches:
            for part in parts_of(batch, at_once or max(1, batch.num_rows)):
                out = work({name: part.column(i).to_pylist() for i, name in enumerate(part.schema.names)})
                yield pa.RecordBatch.from_pydict({name: out[name] for name in arrow.names}, schema=arrow)

    return df.mapInArrow(lean(each), schema)


def kept_rows(df: DataFrame, decide: Callable[[list], list[bool]]) -> DataFrame:
    """The rows whose text ``decide`` keeps, with all columns as they were."""
    at, names = df.columns.index("text"), df.columns
    # Places instead of names on the way: a name may hold a dot.
    own = df.toDF(*(f"c{i}" for i in range(len(names))))

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in parts_of(batch, ROWS_AT_ONCE):
                yield part.filter(pa.array(decide(part.column(at).to_pylist()), pa.bool_()))

    return own.mapInArrow(lean(each), own.schema).toDF(*names)


def crc_text(column) -> F.Column:
    """crc32 of an id written as text, as the hold-out rules use it."""
    return F.crc32(column.cast("string").cast("binary"))
