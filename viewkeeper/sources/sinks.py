"""Where results go besides stored views."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame


def append(df: DataFrame, path: str, kind: str = "parquet", by: Sequence[str] = ()) -> None:
    """More files beside those that are there, in folders by partition columns if any."""
    writer = df.write.format(kind).mode("append")
    (writer.partitionBy(*by) if by else writer).save(path)


def overwrite_partitions(df: DataFrame, path: str, by: Sequence[str]) -> None:
    """Replace the partitions that df has rows for, and leave the others."""
    df.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(*by).parquet(path)


def bucketed(df: DataFrame, table: str, by: Sequence[str], buckets: int, path: str | None = None) -> None:
    """A catalog table whose joins and groupings on `by` need no shuffle."""
    writer = df.write.mode("overwrite").bucketBy(buckets, by[0], *by[1:]).sortBy(by[0], *by[1:])
    (writer.option("path", path) if path else writer).saveAsTable(table)


def each_batch(stream: DataFrame, put: Callable[[DataFrame, int], None], checkpoint: str, once: bool = True):
    """Give every micro-batch and its number to `put`, which must take a repeated number as done."""
    writer = stream.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if once else writer).start()
