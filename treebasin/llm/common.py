"""Pieces that several text operators share."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
#: ASCII white space, which parts words.
SPACE = r"[\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fresh(name: str) -> str:
    """A column name that no input has."""
    return f"_{name}_{uuid.uuid4().hex}"


def ascii_lower(text: Column) -> Column:
    """Lower-cases A-Z alone. Pure ASCII texts, told by equal byte and character counts, take the fast path."""
    return F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).otherwise(
        F.translate(text, UPPER, UPPER.lower())
    )


def utf8_size(text: Column) -> Column:
    return F.octet_length(F.coalesce(text, F.lit(""))).cast("long")


#: Bits of one row of a key filter; fixed by bitmap_construct_agg's 4 KB bitmaps.
_ROW_BITS = 32768


def key_filter(keys: DataFrame, hashed: Column, bits: int = 1 << 24) -> DataFrame:
    """A bitmap of hashed keys, at most ``bits / 8`` bytes whatever the number of keys.

    It may be broadcast at any scale. It has no false negatives; when it fills up, more rows pass it, and what
    follows has to be exact.
    """
    spot = F.pmod(hashed, F.lit(bits))
    return (
        keys.select(spot.alias("spot"))
        .groupBy(F.expr(f"spot div {_ROW_BITS}").alias("_row"))
        .agg(F.bitmap_construct_agg(F.pmod(F.col("spot"), F.lit(_ROW_BITS))).alias("_map"))
    )


def passes_filter(rows: DataFrame, hashed: Column, bitmap: DataFrame, name: str, bits: int = 1 << 24) -> DataFrame:
    """``rows`` with a boolean column ``name``: whether the key may be in the filter."""
    spot = F.pmod(hashed, F.lit(bits))
    hit = F.pmod(F.col("_spot"), F.lit(_ROW_BITS)).cast("int")
    byte = F.conv(F.hex(F.substring(F.col("_map"), F.expr(f"cast(_spot % {_ROW_BITS} div 8 as int) + 1"), F.lit(1))), 16, 10)
    return (
        rows.withColumn("_spot", spot)
        .withColumn("_row", F.expr(f"_spot div {_ROW_BITS}"))
        .join(F.broadcast(bitmap), "_row", "left")
        .withColumn(name, F.coalesce(F.getbit(byte.cast("int"), F.pmod(hit, F.lit(8))) == 1, F.lit(False)))
        .drop("_spot", "_row", "_map")
    )
