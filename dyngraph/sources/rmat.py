"""Recursive-matrix generator with integer arithmetic only, so that SQL can repeat it."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

PRIME = 2147483647  # 2**31 - 1
STEP = 48271


def lehmer(x: Column, salt: int = 0) -> Column:
    """31-bit mix of a non-negative integer below 2**40."""
    return ((x * 2654435 + salt) % PRIME) * STEP % PRIME


def rmat(spark: SparkSession, scale: int, m: int, **how) -> DataFrame:
    """m edges over 2**scale vertices, numbered from 0: ``rmat_of`` over ``spark.range``."""
    return rmat_of(spark.range(m), scale, **how)


def rmat_of(ids: DataFrame, scale: int, salt: int = 7, probs: tuple = (60, 15, 15, 10), labels: int = 100) -> DataFrame:
    """An edge over 2**scale vertices per row of ids (id): (src, dst, lam, w, eid); quadrant shares in percent.

    One pass over the rows; each edge draws its ``scale`` quadrants from its own number,
    so any part can be made again anywhere.
    """
    if sum(probs) != 100:
        raise ValueError("quadrant shares are percent")
    a, b, c, _ = probs
    start = F.struct(lehmer(F.col("id"), salt).alias("s"), F.lit(0).cast("bigint").alias("row"), F.lit(0).cast("bigint").alias("col"))

    def level(state, _):
        s = state["s"]
        r = s.bitwiseXOR(F.floor(s / 65536)) % 100
        down = (r >= a + b).cast("bigint")
        right = (((r >= a) & (r < a + b)) | (r >= a + b + c)).cast("bigint")
        mixed = (s.bitwiseXOR(F.floor(s / 65536)) * STEP + salt) % PRIME
        return F.struct(mixed.alias("s"), (state["row"] * 2 + down).alias("row"), (state["col"] * 2 + right).alias("col"))

    drawn = ids.select("id", F.aggregate(F.sequence(F.lit(1), F.lit(scale)), start, level).alias("x"))
    return drawn.select(F.col("x.row").alias("src"), F.col("x.col").alias("dst"), (F.col("x.s") % labels + 1).alias("lam"),
                        F.lit(1).cast("bigint").alias("w"), F.col("id").alias("eid"))
