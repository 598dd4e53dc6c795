"""Reading and writing tables with fixed schemas."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def read_table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None, where: Column | str | None = None) -> DataFrame:
    """A table of the given folder; the filter and the columns reach the Parquet scan."""
    df = spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")
    df = df.where(where) if where is not None else df
    return df.select(*columns) if columns else df


def read_text(spark: SparkSession, path: str) -> DataFrame:
    """(path, text): a row for each line of text files."""
    return spark.read.text(path).select(F.input_file_name().alias("path"), F.col("value").alias("text"))


def read_csv(spark: SparkSession, path: str, schema: str, *, header: bool = True) -> DataFrame:
    return spark.read.schema(schema).csv(path, header=header)


def read_json(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).json(path)


def write_report(df: DataFrame, path: str, kind: str = "csv") -> None:
    """A report of a few rows, as one file."""
    writer = df.coalesce(1).write.mode("overwrite")
    writer.csv(path, header=True) if kind == "csv" else writer.json(path)


def publish(df: DataFrame, view: str) -> DataFrame:
    """Name a frame for SQL."""
    df.createOrReplaceTempView(view)
    return df
