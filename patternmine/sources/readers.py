"""Reading baskets and relations from files, and writing results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType

FORMATS = ("parquet", "orc", "csv", "json", "text")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One Parquet table of a folder; columns and filters are pushed down by Catalyst."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, fmt: str, path: str, schema: str | StructType | None = None, **options) -> DataFrame:
    """A file source with a declared schema (never inferred for text formats)."""
    if fmt not in FORMATS:
        raise ValueError(f"format {fmt} is not one of {FORMATS}")
    if fmt in ("csv", "json") and schema is None:
        raise ValueError(f"{fmt} needs a schema")
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema is not None and fmt != "text" else reader).load(path)


def write(df: DataFrame, path: str, fmt: str = "parquet", partition_by: list[str] = (), mode: str = "errorifexists") -> None:
    writer = df.write.format(fmt).mode(mode)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def write_bucketed(df: DataFrame, table: str, key: str, buckets: int, mode: str = "errorifexists") -> None:
    """A table bucketed and sorted by its join key: later joins on the key need no shuffle."""
    df.write.mode(mode).bucketBy(buckets, key).sortBy(key).saveAsTable(table)


def discard(df: DataFrame) -> None:
    """Run a plan completely and keep nothing (benchmarks)."""
    df.write.format("noop").mode("overwrite").save()
