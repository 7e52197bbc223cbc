"""Helpers that the operators of this subpackage share."""

from __future__ import annotations

import contextlib
import gc
import tempfile
import uuid
from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space, as a Java and Python character class.
SPACE = r"[\x20\x09-\x0D]"
NOT_SPACE = r"[^\x20\x09-\x0D]"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that the driver and all executors share: ``spark.checkpoint.dir``.

    Where the session sets none, a temporary folder is set once for the whole
    context, but on one machine only: elsewhere that is an error, as executors
    would write to disks of their own.
    """
    sc = spark.sparkContext
    at = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not at:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="stsketch-"))
        at = sc.getCheckpointDir()
    return at.rstrip("/")


_scratch: list[str] = []


@contextlib.contextmanager
def scratch(spark: SparkSession) -> Iterator[None]:
    """Tables that ``cut`` writes in this block, but those to ``keep``, go at its end."""
    _scratch.append(f"{shared_dir(spark)}/stsketch-{uuid.uuid4().hex}")
    try:
        yield
    finally:
        at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(_scratch.pop())
        at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def cut(df: DataFrame, name: str, keep: bool = False) -> DataFrame:
    """``df`` written as Parquet into the shared folder and read again.

    Ends the lineage: what follows neither recomputes ``df`` nor needs the
    executors that made it. ``keep``: it outlives the innermost ``scratch``.
    """
    spark = df.sparkSession
    inside = _scratch[:-1] if keep else _scratch
    path = f"{inside[-1] if inside else shared_dir(spark)}/stsketch-{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def collect_garbage(spark: SparkSession) -> None:
    """Broadcasts, plans and shuffle files of past steps go only when the driver collects its garbage; many steps call for it."""
    gc.collect()  # Python holds on to the JVM's objects
    spark.sparkContext._jvm.System.gc()


ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch"


def limit_batches(spark: SparkSession, rows: int = 1000) -> None:
    """From now on the session sends Python this many rows at a time at most: whole texts fill memory on both sides.

    A setting for the session, as results are computed after the operator has returned.
    """
    if not 0 < int(spark.conf.get(ROWS)) <= rows:
        spark.conf.set(ROWS, str(rows))


@contextlib.contextmanager
def batches(spark: SparkSession, rows: int = 10_000) -> Iterator[None]:
    """Jobs of this block send Python so many rows at a time: for short rows."""
    before = spark.conf.get(ROWS)
    spark.conf.set(ROWS, str(rows))
    try:
        yield
    finally:
        spark.conf.set(ROWS, before)


def ascii_lower(c: Column) -> Column:
    """Lower-cases A-Z only."""
    return F.translate(c, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def sha256(c: Column) -> Column:
    return F.sha2(c.cast("binary"), 256)


def parts(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
