"""Sinks: stage tables, sorted suffix tables, bucketed lexicons."""

from __future__ import annotations

from pyspark.sql import DataFrame


def write_stage(df: DataFrame, path: str, config: str, stage: int) -> None:
    """Frequencies of a stage under ``path/config=…/stage=…``; a repeated stage replaces itself only."""
    df.write.mode("overwrite").parquet(f"{path}/config={config}/stage={stage}")


def write_sorted(df: DataFrame, path: str, key: str, partitions: int = 8) -> None:
    """Range-partitioned and sorted, so that row-group statistics prune lookups by key range."""
    df.repartitionByRange(partitions, key).sortWithinPartitions(key).write.mode("overwrite").parquet(path)


def write_bucketed(df: DataFrame, table: str, key: str = "w", buckets: int = 16) -> None:
    """A lexicon too large to broadcast, bucketed so that joins on ``key`` need no exchange of it."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)
