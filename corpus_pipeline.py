"""A corpus pipeline of five stages; each works on all that the one before it kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from bitjoin.llm import decontamination, mixing, neardup, quality, tokens
from bitjoin.sources.storage import remove, scratch_path


def classify(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Quality classifier: rejected documents go.  Null and empty texts are scored by the base rate; a null doc_id is scored too."""
    return quality.accept(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def deduplicate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Near duplicates on five-word shingles at similarity 0.8: one document of each group stays.

    Documents without words and rows with a null doc_id stay; rows that repeat a doc_id are one document.
    """
    return neardup.drop_near_duplicates(docs, width=5, percent=80)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a passage of the benchmark go, each row judged by its own text, whatever its doc_id."""
    return decontamination.drop_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources at their target weights: documents that the mix takes, as often as it takes them; texts without words go."""
    return mixing.take(docs)


def tokenize(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token-id shards, and their index as read back from the files; null and empty texts are the end id alone."""
    from bitjoin import _tokenizer_assets

    return tokens.tokenize(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [("quality classifier", classify), ("near-duplicate removal", deduplicate), ("decontamination", decontaminate), ("source mixing", mix), ("token ids", tokenize)]
#: The classifier is learned and token ids come from a vocabulary file, which SQL cannot express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each is written and read again before the next, and goes when that is written."""
    docs, last = spark.read.parquet(f"{sf_dir}/documents.parquet"), None
    for name, stage in STAGES[:-1]:
        path = scratch_path(spark, name.replace(" ", "-"))
        made = stage(spark, docs, sf_dir)
        made.write.parquet(path)
        docs = spark.read.schema(made.schema).parquet(path)
        if last:
            remove(spark, last)
        last = path
    return STAGES[-1][1](spark, docs, sf_dir)
