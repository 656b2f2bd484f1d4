"""What the operators of this package share: reading tables, and a place for intermediate tables."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words as every operator here counts them: runs of anything but space and the five ASCII controls.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or on a local master one of our own where it is unset."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not found:
        context = spark.sparkContext._jsc.sc().getCheckpointDir()
        if context.isDefined():
            return context.get()
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        found = tempfile.mkdtemp(prefix="viewkeeper-")
        spark.sparkContext.setCheckpointDir(found)
    return found


#: Intermediate tables written so far, oldest first.
_WRITTEN: list[str] = []


def work_path(spark: SparkSession, label: str) -> str:
    path = f"{shared_dir(spark).rstrip('/')}/{label}-{uuid.uuid4().hex[:12]}"
    _WRITTEN.append(path)
    return path


def remove(spark: SparkSession, *paths: str) -> None:
    for path in paths:
        at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
        if path in _WRITTEN:
            _WRITTEN.remove(path)


@contextmanager
def scratch(spark: SparkSession) -> Iterator[None]:
    """Intermediate tables written inside are removed behind it: what is built on them must have been written elsewhere by then."""
    before = set(_WRITTEN)
    yield
    remove(spark, *[p for p in _WRITTEN if p not in before])


def stored(df: DataFrame, label: str) -> DataFrame:
    """df written as Parquet in the shared folder and read again: cuts lineage, survives lost executors."""
    path = work_path(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


#: Bytes of the texts that a Python worker is given at a time, where the session says nothing.
BATCH_BYTES = 6 << 20
_BATCHES = "spark.sql.execution.arrow.maxBytesPerBatch"


def small_batches(spark: SparkSession) -> None:
    """From now on the session gives Python workers at most BATCH_BYTES and a row at a time: 10,000 long texts can be any size. A bound that is set already stays."""
    if spark.conf.get(_BATCHES, None) is None:
        spark.conf.set(_BATCHES, str(BATCH_BYTES))


def text_of(name: str = "text") -> Column:
    """The text column, null as the empty text."""
    return F.coalesce(F.col(name), F.lit(""))


def first_by_hash(rows: DataFrame, h: str, n: int, *ties: str) -> DataFrame:
    """The n rows with the lowest h, a hash. What cannot be among them is left out first, so that few tasks send more than they must."""
    total = rows.count()
    if total > 8 * n:
        near = rows.where(F.col(h) < -(2**63) + 2**64 * 4 * n // total)
        rows = near if near.count() >= n else rows
    return rows.orderBy(h, *ties).limit(n)
