"""Reading tables and arcs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One table of a directory of Parquet tables; the scan prunes columns and takes pushed filters."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_arcs(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | None = None, columns: tuple[str, str] = ("x", "x1"), names: tuple[str, str] = ("x", "x1")) -> DataFrame:
    """Two columns of a Parquet, ORC, CSV or JSON source as arcs; text sources need a schema, so none is inferred by a scan."""
    if fmt in ("csv", "json") and not schema:
        raise ValueError("text sources need a schema")
    reader = spark.read.format(fmt)
    if schema:
        reader = reader.schema(schema)
    if fmt == "csv":
        reader = reader.option("header", True)
    return reader.load(path).select(F.col(columns[0]).alias(names[0]), F.col(columns[1]).alias(names[1]))


def literal_arcs(spark: SparkSession, rows: list[tuple], a: str, b: str, key_type: str = "string") -> DataFrame:
    return spark.createDataFrame(rows, f"{a} {key_type}, {b} {key_type}")


def micros_of(df: DataFrame, column: str = "ts"):
    """Microseconds since 1970 of a timestamp column, read as UTC where it has no zone; the session's zone does not matter."""
    if df.schema[column].dataType.typeName() == "timestamp_ntz":
        return F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', {column})")
    return F.unix_micros(column)
