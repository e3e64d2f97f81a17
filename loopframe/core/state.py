"""Places where state that must outlive a plan is kept.

Every store writes to the folder all executors share (``spark.checkpoint.dir``)
or to Spark's own replicated storage, so a lost executor costs a task retry and
never the state itself.
"""

from __future__ import annotations

import gc
import tempfile
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

BATCH_ROWS = 1024
_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch"


def shared_dir(spark: SparkSession) -> str:
    """The folder shared by driver and executors, as the session names it.

    Only where the session names none and runs on one machine is one made: on a
    cluster the executors would write where the driver cannot read.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    sc = spark.sparkContext
    known = sc._jsc.sc().getCheckpointDir()
    if known.isDefined():
        return known.get()
    if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
        raise RuntimeError("no shared folder: set spark.checkpoint.dir")
    sc.setCheckpointDir(tempfile.mkdtemp(prefix="loopframe-"))
    return sc._jsc.sc().getCheckpointDir().get()


def local_frame(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """A few rows as a relation inside the plan: reading it, joining it or collecting it runs no job."""
    import pyarrow as pa
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    kind = _parse_datatype_string(schema)
    fields = to_arrow_schema(kind)
    columns = list(zip(*rows, strict=True)) or [[]] * len(fields)
    return spark.createDataFrame(pa.Table.from_arrays([pa.array(list(c), f.type) for c, f in zip(columns, fields, strict=True)], schema=fields), kind)


def remove(spark: SparkSession, path: str) -> None:
    """Delete a folder written by :func:`materialise` through Spark's own file system layer."""
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def release(spark: SparkSession) -> None:
    """Let Spark delete shuffle files that no plan refers to any more: it does so only when the driver's garbage is collected."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


@contextmanager
def small_batches(spark: SparkSession, rows: int = BATCH_ROWS):
    """Plans run meanwhile hand Python at most ``rows`` rows at once: Spark's batches count rows, and 10,000 whole texts can be a task's whole input."""
    before = spark.conf.get(_ROWS)
    spark.conf.set(_ROWS, str(min(rows, int(before)) if int(before) > 0 else rows))
    try:
        yield
    finally:
        spark.conf.set(_ROWS, before)


class Table:
    """A written state table: ``df`` reads it, ``drop()`` deletes its files."""

    def __init__(self, spark: SparkSession, path: str, schema):
        self.spark, self.path = spark, path
        self.df = spark.read.schema(schema).parquet(path)

    def drop(self) -> None:
        remove(self.spark, self.path)

    def size(self) -> int:
        """Bytes of the files."""
        where = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.path)
        return where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(where).getLength()


class Appended:
    """A written table that grows: each ``add`` appends files, ``df`` reads all of them."""

    def __init__(self, df: DataFrame, label: str):
        self.spark, self.schema = df.sparkSession, df.schema
        self.path = f"{shared_dir(self.spark)}/{label}-{uuid.uuid4().hex}"
        df.write.parquet(self.path)

    def add(self, df: DataFrame) -> None:
        df.write.mode("append").parquet(self.path)

    @property
    def df(self) -> DataFrame:
        return self.spark.read.schema(self.schema).parquet(self.path)

    def drop(self) -> None:
        remove(self.spark, self.path)


def materialise_table(df: DataFrame, label: str = "state", partition_by: list[str] | None = None) -> Table:
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    writer = df.write
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.parquet(path)
    return Table(spark, path, df.schema)


def laid_out(df: DataFrame, label: str, keys: list[str], parts: int | None = None) -> DataFrame:
    """Write ``df`` once, dealt and bucketed by ``keys``: later joins and groupings by these keys leave its rows where they are.

    ``parts`` buckets (the session's number of shuffle partitions if not given).
    The catalogue's entry goes at once, the files in the shared folder stay.
    """
    spark = df.sparkSession
    parts = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    name = f"{label.replace('-', '_')}_{uuid.uuid4().hex}"
    df.repartition(parts, *keys).write.option("path", f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}").bucketBy(parts, *keys).saveAsTable(name)
    written = spark.table(name)
    written.schema  # noqa: B018  resolved before the entry goes
    spark.sql(f"DROP TABLE {name}")
    return written


def materialise(df: DataFrame, label: str = "state") -> DataFrame:
    """Write ``df`` once to the shared folder and return a scan of what was written.

    The scan has no lineage into ``df``, knows its size (so that Catalyst can
    choose join sides), and prunes columns.
    """
    return materialise_table(df, label).df
