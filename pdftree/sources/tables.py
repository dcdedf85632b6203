"""The given tables, read with projection, and files of other formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    """A table, only the named columns of it."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def register_views(spark: SparkSession, sf_dir: str) -> None:
    """All tables as temporary views for SQL."""
    for t in TABLES:
        load(spark, sf_dir, t).createOrReplaceTempView(t)


def read_log(spark: SparkSession, path: str, schema: str, fmt: str = "parquet") -> DataFrame:
    """A measurement log as CSV (with header), JSON lines, ORC, text or Parquet under an explicit schema: nothing is inferred."""
    reader = spark.read.schema(schema)
    if fmt == "csv":
        reader = reader.option("header", True)
    return reader.format(fmt).load(path)


def write_by_attribute(samples: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Long samples (attr, x, ...) partitioned by attribute, sorted by x: a reader of one attribute or of a range of x prunes the rest."""
    samples.repartition("attr").sortWithinPartitions("attr", "x").write.mode("overwrite").partitionBy("attr").format(fmt).save(path)


def write_bucketed(df: DataFrame, table: str, key: str, buckets: int = 64) -> None:
    """A catalog table bucketed and sorted by key, so that joins and sums by it need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)
