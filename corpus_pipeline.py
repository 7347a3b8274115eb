"""A training corpus from raw documents: quality rules, near-duplicates, secrets, mixture, tokens.

Each stage takes (spark, docs, sf_dir) and returns a table that is written as Parquet and read again as the next
stage's docs. Stages 1 to 4 return the columns of documents, and any others that came with them, whatever their names;
n_chars follows the text where secrets are masked. Every stage takes an empty table and gives one, and handles repeated
rows and ties as its docstring says.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tokencascade.llm import bpe, mixing, near_duplicates, quality_rules, secret_scan
from tokencascade.llm.storage import materialize


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the text rules and are not condemned with their host. Null and empty texts have no words and
    go; null sources are one host; repeated rows are judged one by one, each alike."""
    return quality_rules.keep(docs)


def deduplicate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that with the smallest id, of each group linked by five-word shingles at 0.8. Null and empty texts
    link with nothing and stay, as do rows without an id; of rows that share an id all stay or all go."""
    return near_duplicates.keep_firsts(docs)


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with secrets in their texts replaced by a mark; null texts stay null, with null n_chars."""
    return secret_scan.redact(docs).withColumn("n_chars", F.length("text").cast("long"))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in the proportions of the sources' weights, some repeated, some left out. Texts without a word stay out;
    a null source is a source of its own; rows that share an id, null included, get the copies of the first of them."""
    return mixing.sample(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of every row of the mixture; null and empty texts have no tokens."""
    from tokencascade import _tokenizer_assets

    return bpe.encode(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [("quality", quality), ("near_duplicates", deduplicate), ("secrets", mask_secrets), ("mixture", mixture), ("tokens", tokens)]
#: Candidate search, entropy spans and byte-pair merges have no SQL form; tests/llm hold each stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
