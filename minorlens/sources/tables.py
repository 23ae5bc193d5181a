"""Reading inputs and writing results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load(spark: SparkSession, path: str, form: str = "parquet", schema: T.StructType | str | None = None, **options) -> DataFrame:
    """A file source. Text forms need a schema: inferring one would read the data twice."""
    if form in ("csv", "json") and schema is None:
        raise ValueError(f"{form} needs an explicit schema")
    reader = spark.read.format(form).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def register_views(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = TABLES) -> None:
    """Temporary views over the tables, for SQL users."""
    for name in names:
        load_table(spark, sf_dir, name).createOrReplaceTempView(name)


def save_cells(cells: DataFrame, path: str, by: str = "star_mask", mode: str = "overwrite") -> None:
    """Cells as Parquet, one folder per group-by or level, so that readers of one prune the rest."""
    cells.repartition(by).write.mode(mode).partitionBy(by).parquet(path)


def save_table(cells: DataFrame, name: str, buckets: int = 0, keys: tuple[str, ...] = (), mode: str = "overwrite") -> None:
    """Cells as a managed table; bucketed by keys, later joins on them need no shuffle."""
    writer = cells.write.mode(mode)
    (writer.bucketBy(buckets, *keys) if buckets else writer).saveAsTable(name)
