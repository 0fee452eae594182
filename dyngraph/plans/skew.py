"""Salting and size checks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def salted_count(df: DataFrame, key: str, salt: int = 32) -> DataFrame:
    """(key, n) in two steps; the first spreads a hot key over ``salt`` groups."""
    part = df.groupBy(key, F.pmod(F.monotonically_increasing_id(), F.lit(salt)).alias("__salt")).agg(F.count("*").alias("__n"))
    return part.groupBy(key).agg(F.sum("__n").alias("n"))


def salted_join(left: DataFrame, right: DataFrame, key: str, salt: int = 16) -> DataFrame:
    """Inner join with hot keys of ``left`` spread: ``right`` is repeated ``salt`` times; a fixed factor."""
    a = left.withColumn("__salt", F.pmod(F.monotonically_increasing_id(), F.lit(salt)).cast("int"))
    b = right.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(salt - 1))))
    return a.join(b, [key, "__salt"]).drop("__salt")


def small_side(df: DataFrame, most: int) -> DataFrame:
    """``df`` marked for broadcast only where it has at most ``most`` rows; otherwise as it is."""
    held = len(df.limit(most + 1).take(most + 1)) <= most
    return F.broadcast(df) if held else df
