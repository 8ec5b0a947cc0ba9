"""What the operators share: written tables, row keys and broadcasts by weight."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitjoin.sources.storage import keep, scratch_path, ship, small_or_shuffled, written

__all__ = ["ROW", "keep", "light_or_shuffled", "rows_of", "scratch_path", "ship", "small_or_shuffled", "written"]

#: The key of a row: rows that share a doc_id differ in their texts, and equal rows may share what is found in one.
ROW = ["doc", "tag"]


def rows_of(docs: DataFrame, *columns: str) -> DataFrame:
    """doc_id as long, text and the key of the row, which no null is part of; other columns only if named."""
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").alias("text"), *columns)
    return own.select("doc_id", "text", *columns, F.coalesce("doc_id", F.lit(0).cast("long")).alias("doc"), F.xxhash64(F.col("doc_id").isNull(), "text").alias("tag"))


def light_or_shuffled(df: DataFrame, body: str, byte_limit: int = 32 << 20) -> DataFrame:
    """Broadcast hint for a written table whose ``body`` column holds at most ``byte_limit`` bytes, 32 a row added."""
    held = df.agg(F.coalesce(F.sum(F.octet_length(body) + 32), F.lit(0))).first()[0]
    return F.broadcast(df) if held <= byte_limit else df
