"""Readers and writers around the tokenizer."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table by name."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def spread(df: DataFrame, least: int = 64_000_000) -> DataFrame:
    """``df`` dealt over the cores if Catalyst estimates it at under ``least`` bytes a core: the rules are bound by CPU, and
    a small file is one row group, so one task. Anything larger has its own row groups and is left without an exchange;
    no paths are listed on the driver."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return df.repartition(cores) if size < least * cores else df


def read_text(spark: SparkSession, path: str, whole: bool = False) -> DataFrame:
    """(path, text) of text files, a row a line or a row a file."""
    return spark.read.text(path, wholetext=whole).select(F.col("_metadata.file_path").alias("path"), F.col("value").alias("text"))


def read_json_lines(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).json(path)


def read_csv(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).csv(path, header=True, multiLine=True, escape='"')


def write_tokens(tokens: DataFrame, path: str, partition: str | None = None) -> None:
    """Token rows as Parquet, partitioned by a column of few values."""
    writer = tokens.write.mode("overwrite")
    (writer.partitionBy(partition) if partition else writer).parquet(path)


def write_vertical(arrays: DataFrame, path: str, tokens: str = "tokens") -> None:
    """One token a line and a blank line after each text, from arrays of (token, token_class): no shuffle."""
    arrays.select(F.concat(F.array_join(F.transform(tokens, lambda t: t["token"]), "\n"), F.lit("\n")).alias("value")).write.mode("overwrite").text(path)


def write_json(tokens: DataFrame, path: str) -> None:
    tokens.write.mode("overwrite").json(path)
