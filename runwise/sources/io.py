"""Sources and sinks."""
from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from runwise.operators.rows import lexicographic


def table(spark: SparkSession, folder: str, name: str, cols: list[str] | None = None, where: Column | str | None = None) -> DataFrame:
    """A given table; columns and filters reach the parquet scan."""
    df = spark.read.parquet(f"{folder}/{name}.parquet")
    if where is not None:
        df = df.where(where)
    return df.select(*cols) if cols else df


def read(spark: SparkSession, fmt: str, path: str, schema: str | None = None, **options) -> DataFrame:
    r = spark.read.format(fmt).options(**options)
    return (r.schema(schema) if schema else r).load(path)


def with_position(df: DataFrame) -> DataFrame:
    """``df`` of a file source with file and row number in the file: the stored order."""
    return df.select("*", F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("row_index"))


def write_ordered(df: DataFrame, keys: list[str], path: str, fmt: str = "parquet", partitions: int | None = None, **options) -> None:
    """Sorted by range partitions: file i holds keys below those of file i + 1."""
    lexicographic(df, keys, partitions).write.mode("overwrite").format(fmt).options(**options).save(path)


def save_table(df: DataFrame, name: str, bucket_by: list[str], buckets: int, sort_by: list[str] | None = None) -> None:
    w = df.write.mode("overwrite").bucketBy(buckets, *bucket_by)
    (w.sortBy(*sort_by) if sort_by else w).saveAsTable(name)


def report(df: DataFrame, path: str, fmt: str = "csv") -> None:
    df.coalesce(1).write.mode("overwrite").options(header=True).format(fmt).save(path)


def drain(df: DataFrame) -> None:
    """Run a plan for its time alone."""
    df.write.format("noop").mode("overwrite").save()
