"""How the word lists are found: candidates from titles and texts, with counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _counted(df: DataFrame, words) -> DataFrame:
    return df.select(F.explode_outer(words).alias("entry")).where("entry is not null").groupBy("entry").agg(F.count("*").alias("n"))


def mine_amp_plus(df: DataFrame, col: str) -> DataFrame:
    """(entry, n): chunks with a plus sign or ampersand between letters or digits."""
    return _counted(df, F.regexp_extract_all(col, F.lit(r"([\p{L}\p{N}]+[&+][\p{L}\p{N}]+)"), 1))


def mine_camel(df: DataFrame, col: str) -> DataFrame:
    """(entry, n): words with a capital after at least one small letter."""
    return _counted(df, F.regexp_extract_all(col, F.lit(r"(\p{L}*\p{Ll}\p{Lu}\p{L}*)"), 1))


def mine_abbreviations(df: DataFrame, col: str, min_ratio: float = 0.8, min_count: int = 2) -> DataFrame:
    """(entry, with_dot, without_dot): words seen mostly with a full stop; single letters left out. A contrast of
    frequencies in the place of a check by hand."""
    words = df.select(F.explode_outer(F.regexp_extract_all(col, F.lit(r"(\p{L}{2,}\.?)"), 1)).alias("w")).where("w is not null")
    dot = F.col("w").endswith(".")
    counts = words.groupBy(F.regexp_replace("w", r"\.$", "").alias("entry")).agg(F.sum(dot.cast("long")).alias("with_dot"), F.sum((~dot).cast("long")).alias("without_dot"))
    return counts.where((F.col("with_dot") >= min_count) & (F.col("with_dot") >= min_ratio * (F.col("with_dot") + F.col("without_dot"))))
