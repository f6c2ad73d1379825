"""Tables, files and streams as DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import spread


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def texts(spark: SparkSession, sf_dir: str, name: str = "documents") -> DataFrame:
    """A text table spread over all cores."""
    return spread(table(spark, sf_dir, name))


def binary_files(spark: SparkSession, glob: str) -> DataFrame:
    """(path, bytes) of files read as they are."""
    return spark.read.format("binaryFile").load(glob).select("path", F.col("content").alias("bytes"))


def text_files(spark: SparkSession, glob: str) -> DataFrame:
    """(path, text) of files read as UTF-8, errors replaced."""
    return spark.read.text(glob, wholetext=True).select(F.input_file_name().alias("path"), F.col("value").alias("text"))


def stream(spark: SparkSession, folder: str, schema, files_per_batch: int = 1) -> DataFrame:
    """Parquet files that arrive in a folder, as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(folder)
