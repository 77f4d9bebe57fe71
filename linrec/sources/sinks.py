"""Writing levels, arcs and answers."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def write_levels(levels: DataFrame, path: str, files: int = 1) -> None:
    """``level, node`` partitioned by level, so that a reader of one level reads one folder; each of at most ``files`` files a level is one task's."""
    levels.repartition("level", F.pmod(F.xxhash64("node"), F.lit(files))).write.mode("overwrite").partitionBy("level").parquet(path)


def save_arcs(arcs: DataFrame, table: str, key: str, buckets: int = 64) -> None:
    """A table bucketed and sorted by the join key: rounds that join on it shuffle the frontier alone."""
    arcs.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


def run_only(df: DataFrame) -> None:
    """Computes all rows and keeps none: for timing."""
    df.write.format("noop").mode("overwrite").save()
