"""Sinks: violations, fixes and star tables to files."""

from __future__ import annotations

from pyspark.sql import DataFrame


def write(df: DataFrame, path: str, form: str = "parquet", by: list[str] | None = None, mode: str = "overwrite") -> None:
    """Partitioned by the given columns, rows of one partition value written together."""
    writer = (df.repartition(*by) if by else df).write.mode(mode).format(form)
    (writer.partitionBy(*by) if by else writer).save(path)


def write_bucketed(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """A managed table bucketed and sorted by a key, so that later joins on it need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)
