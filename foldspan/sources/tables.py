"""Readers and writers of tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """Parquet, csv, json, text or orc; text formats need a schema, nothing is inferred."""
    if kind in ("csv", "json") and not schema:
        raise ValueError(f"{kind} needs a schema")
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def read_stream(spark: SparkSession, path: str, schema: str, kind: str = "parquet", files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.format(kind).schema(schema).option("maxFilesPerTrigger", files_per_trigger).load(path)


def kafka_stream(spark: SparkSession, servers: str, topic: str, schema: str) -> DataFrame:
    """JSON values of a Kafka topic (needs the connector on the class path)."""
    from pyspark.sql import functions as F

    raw = spark.readStream.format("kafka").option("kafka.bootstrap.servers", servers).option("subscribe", topic).load()
    return raw.select(F.from_json(F.col("value").cast("string"), schema).alias("v")).select("v.*")


def write(df: DataFrame, path: str, partition_by: list[str] | None = None, sort_by: list[str] | None = None, mode: str = "errorifexists") -> None:
    """Parquet, clustered by what later filters and windows use."""
    out = df.repartition(*partition_by) if partition_by else df
    out = out.sortWithinPartitions(*sort_by) if sort_by else out
    writer = out.write.mode(mode)
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)


def save_bucketed(df: DataFrame, name: str, by: list[str], buckets: int, sort_by: list[str]) -> None:
    """A table in buckets sorted in window order: windows partitioned by ``by`` then need no shuffle."""
    df.write.bucketBy(buckets, *by).sortBy(*sort_by).mode("overwrite").saveAsTable(name)
