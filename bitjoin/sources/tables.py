"""Bit-string sources on the given tables, other file formats, a generated universe, and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from bitjoin.functions import bits as B


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def base_bits(spark: SparkSession, sf_dir: str) -> int:
    """Exponent e of the scaled workloads: four times 2^e strings are no more than the rows of ``orders``."""
    return (load(spark, sf_dir, "orders").count() // 4).bit_length() - 1


def random_subset(spark: SparkSession, bits: int, n: int) -> DataFrame:
    """n distinct strings of b bits: the scramble of the first n numbers."""
    return spark.range(n).select(B.scramble("id", bits).alias("s"))


def order_bits(spark: SparkSession, sf_dir: str) -> int:
    """Width that holds every order key."""
    most = load(spark, sf_dir, "orders").agg(F.max("o_orderkey")).first()[0]
    return max(1, int(most or 0).bit_length())


def order_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every order key as it is."""
    return load(spark, sf_dir, "orders").select(F.col("o_orderkey").cast("long").alias("s"))


def every_order(spark: SparkSession, sf_dir: str, bits: int) -> DataFrame:
    """Every order key, scrambled into b bits, which must hold them all."""
    return load(spark, sf_dir, "orders").select(B.scramble("o_orderkey", bits).alias("s"))


def lines(spark: SparkSession, sf_dir: str, bits: int = 18) -> DataFrame:
    """Scrambled order keys of line items, with repeats: (id, s)."""
    key = B.scramble(F.col("l_orderkey"), bits)
    return load(spark, sf_dir, "lineitem").select((F.col("l_orderkey") * 10 + F.col("l_linenumber")).alias("id"), key.alias("s"), "l_extendedprice")


def event_bits(spark: SparkSession, sf_dir: str) -> int:
    """Width that holds every event id, 13 at least."""
    most = load(spark, sf_dir, "events").agg(F.max("event_id")).first()[0]
    return max(13, int(most or 0).bit_length())


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scrambled ids of all events with time and type; the time is a timestamp, as watermarks need."""
    own, bits = load(spark, sf_dir, "events"), event_bits(spark, sf_dir)
    return own.select("event_id", B.scramble("event_id", bits).alias("s"), F.col("ts").cast("timestamp").alias("ts"), "event_type")


def vectors(spark: SparkSession, sf_dir: str, bits: int = 32) -> DataFrame:
    return load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), B.sign_bits("embedding", bits).alias("s"), "label")


def fingerprints(spark: SparkSession, sf_dir: str, table: str = "documents", key: str = "doc_id", text: str = "text") -> DataFrame:
    return B.simhash(load(spark, sf_dir, table), key, text)


def read_bits(spark: SparkSession, path: str, format: str, column: str = "s", text: bool = False) -> DataFrame:
    """Distinct strings from parquet, orc, json, csv or text files; ``text`` reads 0/1 strings."""
    if format == "text":
        raw = spark.read.text(path).select(F.col("value").alias(column))
    elif format in ("csv", "json"):
        raw = spark.read.schema(f"{column} {'string' if text else 'long'}").format(format).option("header", format == "csv").load(path)
    else:
        raw = spark.read.format(format).load(path)
    value = B.pack_bits(column) if text or format == "text" else F.col(column).cast("long")
    return raw.select(value.alias("s")).filter("s is not null").distinct()


def anchors_from_range(spark: SparkSession, bits: int, m: int) -> DataFrame:
    """m scrambled anchors, the same in every engine."""
    return spark.range(m).select(F.col("id").alias("anchor_id"), B.scramble("id", bits).alias("a"))


class _Slice(InputPartition):
    def __init__(self, start: int, stop: int) -> None:
        self.start, self.stop = start, stop


class _UniverseReader(DataSourceReader):
    def __init__(self, options) -> None:
        self.bits = int(options.get("bits", "8"))
        self.parts = max(1, int(options.get("partitions", "4")))

    def partitions(self):
        size = 1 << self.bits
        step = -(-size // self.parts)
        return [_Slice(a, min(size, a + step)) for a in range(0, size, step)]

    def read(self, partition):
        import pyarrow as pa

        for a in range(partition.start, partition.stop, 65536):
            yield pa.RecordBatch.from_pydict({"s": pa.array(range(a, min(a + 65536, partition.stop)), pa.int64())})


class BitUniverse(DataSource):
    """``spark.read.format("bit_universe").option("bits", b)``: all strings of b bits."""

    @classmethod
    def name(cls) -> str:
        return "bit_universe"

    def schema(self) -> str:
        return "s long"

    def reader(self, schema):
        return _UniverseReader(self.options)


def universe(spark: SparkSession, bits: int) -> DataFrame:
    return spark.range(1 << bits).select(F.col("id").alias("s"))


def dictionary(rows: DataFrame, id_: str = "id") -> DataFrame:
    """Distinct strings with the number of rows that have each."""
    return rows.filter("s is not null").groupBy("s").agg(F.count(F.lit(1)).alias("copies"), F.min(id_).alias("first_id"))


def pairs_to_ids(pairs: DataFrame, rows: DataFrame, id_: str = "id", include_equal: bool = False) -> DataFrame:
    """Pairs of ids from pairs of strings; equal strings too if asked for."""
    own = lambda name: rows.select(F.col(id_).alias(f"id_{name}"), F.col("s").alias(name))
    out = pairs.join(own("x"), "x").join(own("y"), "y").select(F.least("id_x", "id_y").alias("id_x"), F.greatest("id_x", "id_y").alias("id_y"), "dist")
    if include_equal:
        equal = own("x").join(own("y"), F.col("x") == F.col("y")).filter("id_x < id_y").select("id_x", "id_y", F.lit(0).alias("dist"))
        out = out.unionByName(equal)
    return out


def write_pairs(pairs: DataFrame, path: str) -> None:
    """Pairs as parquet, a folder for each distance."""
    pairs.write.partitionBy("dist").parquet(path)


def write_bucketed(pairs: DataFrame, table: str, buckets: int) -> None:
    """Pairs as a table that is bucketed and sorted by x: joins on x need no exchange of it."""
    pairs.write.bucketBy(buckets, "x").sortBy("x").saveAsTable(table)
