"""Bit-string expressions: distance, masks, packing and encoders.  All are built-in functions, kept in codegen.

A string of b bits is a non-negative long below 2^b, b at most 62.  Null strings never match.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from bitjoin.sources.storage import ship

MAX_BITS = 62
#: Odd multipliers of the scramble.
SCRAMBLE = (81007, 69069)


def check_bits(bits: int, d: int = 0) -> None:
    if not 1 <= bits <= MAX_BITS:
        raise ValueError(f"bits must be 1 to {MAX_BITS}, not {bits}")
    if not 0 <= d <= bits:
        raise ValueError(f"distance must be 0 to {bits}, not {d}")


def col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def distance(x: Column | str, y: Column | str) -> Column:
    return F.bit_count(col(x).bitwiseXOR(col(y)))


def within(x: Column | str, y: Column | str, d: int) -> Column:
    return distance(x, y) <= d


def scramble(k: Column | str, bits: int) -> Column:
    """A bijection of b-bit numbers, the same in every engine; products stay below 2^63 for b up to 40."""
    x, shift, mask = col(k).cast("long"), bits // 2 + 1, (1 << bits) - 1
    for factor in SCRAMBLE:
        x = (x.bitwiseXOR(F.shiftright(x, shift)) * factor).bitwiseAND(F.lit(mask))
    return x.bitwiseXOR(F.shiftright(x, shift))


def low_bits(mask: Column, count: Column, most: int) -> Column:
    """The lowest ``count`` set bits of a mask, count being at most ``most``."""
    out, rest = F.lit(0).cast("long"), mask
    for i in range(most):
        low = rest.bitwiseAND(-rest)
        out = F.when(count > i, out.bitwiseOR(low)).otherwise(out)
        rest = rest.bitwiseXOR(low)
    return out


def pack_bits(text: Column | str) -> Column:
    """A string of 0 and 1 as a number; anything else is null."""
    text = col(text)
    return F.when(text.rlike("^[01]{1,62}$"), F.conv(text, 2, 10).cast("long"))


def bits_to_string(s: Column | str, bits: int) -> Column:
    return F.lpad(F.bin(col(s)), bits, "0")


def sign_bits(vector: Column | str, bits: int) -> Column:
    """Bit i is set when element i is above 0."""
    vector = col(vector)
    return sum((F.when(F.element_at(vector, i + 1) > 0, F.lit(1 << i)).otherwise(F.lit(0)).cast("long") for i in range(bits)), F.lit(0).cast("long"))


def token_hash(token: Column) -> Column:
    """The first 32 bits of the md5 of a token, the same in every engine."""
    return F.conv(F.substring(F.md5(token.cast("binary")), 1, 8), 16, 10).cast("long")


def simhash(docs: DataFrame, key: str, text: str = "text", bits: int = 32) -> DataFrame:
    """(key, s): for every bit, whether most of the text's tokens have it set in their hash."""
    tokens = docs.select(key, F.explode(F.split(F.coalesce(F.col(text), F.lit("")), " ")).alias("t")).withColumn("h", token_hash(F.col("t")))
    votes = tokens.groupBy(key).agg(*(F.sum(F.when(F.col("h").bitwiseAND(F.lit(1 << i)) != 0, 1).otherwise(-1)).alias(f"v{i}") for i in range(bits)))
    packed = sum((F.when(F.col(f"v{i}") > 0, F.lit(1 << i)).otherwise(F.lit(0)).cast("long") for i in range(bits)), F.lit(0).cast("long"))
    return votes.select(key, packed.alias("s"))


def register_functions(spark: SparkSession) -> None:
    """SQL function ``hd(a, b)``, inlined by the analyzer, and table function ``hamming_ball(s, bits, r)``."""
    ship(spark)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION hd(a BIGINT, b BIGINT) RETURNS INT RETURN bit_count(a ^ b)")
    from pyspark.sql.functions import udtf

    @udtf(returnType="t long, weight int")
    class HammingBall:
        def eval(self, s: int, bits: int, r: int):
            from itertools import combinations

            for weight in range(r + 1):
                for places in combinations(range(bits), weight):
                    yield s ^ sum(1 << p for p in places), weight

    spark.udtf.register("hamming_ball", HammingBall)
