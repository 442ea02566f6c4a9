"""Readers and writers: one call for every format, explicit schemas, idempotent stores."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T


def read(spark: SparkSession, where: str, name: str, fmt: str = "parquet", schema: T.StructType | str | None = None, **options) -> DataFrame:
    """Table `name` under `where`. Without a schema Parquet's own is used; text formats should be given one."""
    reader = spark.read.options(**options)
    if schema is not None:
        reader = reader.schema(schema)
    return reader.format(fmt).load(f"{where}/{name}.{fmt}")


def write(df: DataFrame, path: str, fmt: str = "parquet", by: tuple[str, ...] = (), mode: str = "overwrite", **options) -> None:
    writer = df.write.mode(mode).options(**options).format(fmt)
    (writer.partitionBy(*by) if by else writer).save(path)


def store_bucketed(df: DataFrame, name: str, key: str, buckets: int) -> None:
    """Save as a table bucketed and sorted by key: later joins on the key need no exchange of it."""
    df.repartition(buckets, key).write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)


def stream(spark: SparkSession, path: str, schema, files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)
