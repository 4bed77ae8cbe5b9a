"""Training-text pipeline: five stages, each written as Parquet and read again by the next."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ecoroute.llm import bpe, decontaminate, line_dedup, quality_rules, simhash
from ecoroute.llm.common import cut, ship


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the learned decision list keeps."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return quality_rules.keep_good(docs, quality_rules.learn(quality_rules.labelled_statistics(docs, labels)))


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that stand in ten documents or more go; a text that loses lines gets a new n_chars."""
    runs = line_dedup.LineRuns(spark)
    runs.load(docs)
    found = line_dedup.strip(docs, runs.frequent(10))
    lost = F.col("_ld_n_dropped") > 0
    found = found.withColumn("text", F.when(lost, F.col("_ld_text")).otherwise(F.col("text")))
    return found.withColumn("n_chars", _chars(found, lost)).select(*docs.columns)


def keep_first(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates."""
    ship(spark)
    return simhash.keep_first(docs).select(*docs.columns)


def drop_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of benchmark items are cut out of the texts that hold them."""
    ship(spark)
    before = docs.withColumn("_length", F.length("text"))
    found = decontaminate.remove_spans(before, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    changed = F.length("text") != F.col("_length")
    return found.withColumn("n_chars", _chars(found, changed)).select(*docs.columns)


def to_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each text, and the hash of what they decode to."""
    from ecoroute import _tokenizer_assets as known

    ship(spark)
    return bpe.encode(docs, known.path("byte_bpe_50k.tiktoken"), known.PATTERN)


def _chars(docs: DataFrame, changed):
    return F.when(changed, F.length("text")).otherwise(F.col("n_chars")).cast(docs.schema["n_chars"].dataType)


STAGES = [
    ("quality rules", keep_quality),
    ("line dedup", drop_lines),
    ("simhash near-dedup", keep_first),
    ("benchmark decontamination", drop_benchmark),
    ("byte-level bpe", to_tokens),
]
#: The learned rules and the tokenizer cannot be said in SQL; tests compare single stages, and lines and near copies in a row, with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
