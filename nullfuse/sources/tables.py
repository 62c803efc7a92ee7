"""Readers and writers, and the given tables."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
FORMATS = ("parquet", "csv", "json", "orc", "text", "avro", "jdbc")


def read(spark: SparkSession, source: str, fmt: str = "parquet", schema: str | None = None, **options: object) -> DataFrame:
    """A relation from files, a catalog table (fmt table) or JDBC (source: table name)."""
    if fmt == "table":
        return spark.table(source)
    if fmt not in FORMATS:
        raise ValueError(f"format is table or one of {FORMATS}")
    reader = spark.read.format(fmt).options(**{k: str(v) for k, v in options.items()})
    reader = reader.schema(schema) if schema else reader
    return reader.option("dbtable", source).load() if fmt == "jdbc" else reader.load(source)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name not in TABLES:
        raise ValueError(f"no table {name}")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register_views(spark: SparkSession, sf_dir: str) -> None:
    for name in TABLES:
        table(spark, sf_dir, name).createOrReplaceTempView(name)


def write_by_pattern(df: DataFrame, path: str, cols: Sequence[str], mode: str = "errorifexists") -> None:
    """Parquet ranged by NULL pattern: files' statistics of __pattern skip those that can't hold a subsumer."""
    from nullfuse.functions.tuples import null_mask

    df.withColumn("__pattern", null_mask(cols)).repartitionByRange("__pattern", *cols[:1]).sortWithinPartitions("__pattern").write.mode(mode).parquet(path)


def write_bucketed(df: DataFrame, name: str, key: str, buckets: int, mode: str = "errorifexists") -> None:
    """A catalog table bucketed and sorted by the partitioning column: later removals by it need no shuffle."""
    df.write.mode(mode).bucketBy(buckets, key).sortBy(key).saveAsTable(name)


def sample(df: DataFrame, key: str, of: int, keep: int = 1) -> DataFrame:
    """A reproducible sample: keys whose remainder is under keep."""
    return df.where(F.pmod(F.col(key), F.lit(of)) < keep)
