"""Edge-list sources and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EDGE_SCHEMA = "src BIGINT, dst BIGINT, lam BIGINT, w BIGINT"


def read_edges(spark: SparkSession, path: str, form: str = "parquet") -> DataFrame:
    """Edges from parquet, orc, json, csv or whitespace-separated text; bad lines become nulls and go."""
    if form in ("parquet", "orc"):
        return getattr(spark.read.schema(EDGE_SCHEMA), form)(path)
    if form == "text":
        parts = F.split(F.trim("value"), r"\s+")
        cols = [F.try_element_at(parts, F.lit(i + 1)).try_cast("bigint").alias(n) for i, n in enumerate(("src", "dst", "lam", "w"))]
        out = spark.read.text(path).filter(~F.col("value").startswith("#")).select(*cols)
    else:
        out = getattr(spark.read.schema(EDGE_SCHEMA).option("mode", "PERMISSIVE"), form)(path)
    return out.filter("src is not null and dst is not null").fillna({"w": 1, "lam": 0})


def write_edges(edges: DataFrame, path: str, form: str = "parquet", label_bucket: int | None = None) -> None:
    """Sink; with ``label_bucket`` the folder is partitioned by lam div label_bucket, so that
    interval filters skip whole folders, and rows are sorted by src inside files."""
    flat = edges.select("src", "dst", "lam", "w")
    if form == "text":
        flat.select(F.concat_ws(" ", *[F.col(c).cast("string") for c in flat.columns]).alias("value")).write.text(path)
        return
    if label_bucket:
        flat = flat.withColumn("lam_bucket", F.expr(f"lam div {label_bucket}")).repartition("lam_bucket", "src").sortWithinPartitions("src", "lam")
        getattr(flat.write.partitionBy("lam_bucket"), form)(path)
        return
    getattr(flat.write, form)(path)


def write_bucketed(edges: DataFrame, name: str, buckets: int) -> None:
    """Table bucketed and sorted by src: later joins on src need no exchange of it."""
    edges.select("src", "dst", "lam", "w").write.bucketBy(buckets, "src").sortBy("src", "lam").mode("overwrite").saveAsTable(name)
