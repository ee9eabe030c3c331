"""Given tables, and sinks for results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = frozenset("region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split())


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name not in TABLES:
        raise ValueError(f"no table {name!r}")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def with_origin(df: DataFrame) -> DataFrame:
    """df with the file each row was read from."""
    return df.withColumn("origin", F.col("_metadata.file_path"))


def write_results(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "errorifexists") -> None:
    """Flat results in Parquet, ORC, JSON or CSV (with a header line)."""
    if fmt not in ("parquet", "orc", "json", "csv"):
        raise ValueError(f"no format {fmt!r}")
    writer = df.write.mode(mode)
    (writer.option("header", True) if fmt == "csv" else writer).format(fmt).save(path)
