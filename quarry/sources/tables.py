"""Reading and writing tables in the formats Spark has built in."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

FORMATS = ("parquet", "orc", "json", "csv", "text")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def read(spark: SparkSession, path: str, fmt: str = "parquet", schema: T.StructType | str | None = None) -> DataFrame:
    """Files of a format; those without a schema of their own (json, csv) want one, so that no file is read twice."""
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt}")
    if fmt in ("json", "csv") and schema is None:
        raise ValueError(f"{fmt} needs a schema")
    reader = spark.read.format(fmt)
    if fmt == "csv":
        reader = reader.option("header", "true").option("multiLine", "true").option("escape", '"')
    return (reader.schema(schema) if schema is not None and fmt != "text" else reader).load(path)


def read_texts(spark: SparkSession, path: str) -> DataFrame:
    """(path, text): one row for each file of a folder of plain texts."""
    from pyspark.sql import functions as F

    return spark.read.text(path, wholetext=True).select(F.input_file_name().alias("path"), F.col("value").alias("text"))


def write(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "errorifexists", partition_by: tuple[str, ...] = ()) -> None:
    writer = df.write.format(fmt).mode(mode).partitionBy(*partition_by)
    (writer.option("header", "true").option("escape", '"') if fmt == "csv" else writer).save(path)
