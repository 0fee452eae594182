"""Versioned edge tables: publish, append, read, compact."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


class EdgeLake:
    """Folder of versions ``v=<n>`` and of deltas ``d=<n>`` after them; one counts once its ``_SUCCESS`` mark is written.

    Writing is idempotent on the number, so a batch that is tried again replaces its own
    files and no other's.
    """

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")

    def _folder(self):
        path = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.root)
        return path, path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())

    def _numbers(self, kind: str) -> list[int]:
        path, fs = self._folder()
        if not fs.exists(path):
            return []
        child = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path
        names = [s.getPath().getName() for s in fs.listStatus(path)]
        return sorted(int(n[2:]) for n in names if n.startswith(f"{kind}=") and fs.exists(child(f"{self.root}/{n}/_SUCCESS")))

    def versions(self) -> list[int]:
        return self._numbers("v")

    def deltas(self) -> list[int]:
        """Numbers of the deltas that no version holds yet."""
        base = max(self.versions(), default=-1)
        return [n for n in self._numbers("d") if n > base]

    def publish(self, edges: DataFrame, version: int, label_bucket: int = 100) -> None:
        flat = edges.withColumn("lam_bucket", F.expr(f"lam div {label_bucket}"))
        flat.repartition("lam_bucket", "src").sortWithinPartitions("src", "lam").write.mode("overwrite").partitionBy("lam_bucket").parquet(f"{self.root}/v={version}")

    def append(self, rows: DataFrame, number: int) -> None:
        """One batch as a delta of its own: what is written is the batch, however long the log."""
        rows.write.mode("overwrite").parquet(f"{self.root}/d={number}")

    def compact(self, label_bucket: int = 100, least: int = 8) -> bool:
        """Deltas go into a new version once there are as many as the base already took in, ``least`` at least.

        The waits double, so every row is rewritten a logarithmic number of times.
        """
        waiting, base = self.deltas(), max(self.versions(), default=-1)
        if len(waiting) < max(least, base + 1):
            return False
        self.publish(self.log(), waiting[-1], label_bucket)
        return True

    def log(self) -> DataFrame:
        """The latest version and the deltas after it."""
        held, waiting = self.versions(), self.deltas()
        if not held and not waiting:
            raise FileNotFoundError(self.root)
        parts = [self.read(held[-1])] if held else []
        if waiting:
            parts.append(self.spark.read.parquet(*[f"{self.root}/d={n}" for n in waiting]))
        return parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])

    def read(self, version: int | None = None) -> DataFrame:
        held = self.versions()
        if not held:
            raise FileNotFoundError(self.root)
        return self.spark.read.parquet(f"{self.root}/v={held[-1] if version is None else version}").drop("lam_bucket")

    def forget_before(self, version: int) -> None:
        _, fs = self._folder()
        child = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path
        for kind in "vd":
            for n in self._numbers(kind):
                if n < version or kind == "d" and n == version and version in self.versions():
                    fs.delete(child(f"{self.root}/{kind}={n}"), True)
