"""Durable intermediate tables and code shipping.

Loops and fan-outs cut lineage by writing Parquet below the shared folder that the
cluster names in ``spark.checkpoint.dir``: a lost executor then costs a re-read, never a
recomputation of the whole loop.  ``tidy`` deletes what a kernel wrote on its way.
"""

from __future__ import annotations

import atexit
import functools
import os
import shutil
import tempfile
import uuid
import zipfile

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

_shipped: set[str] = set()
_own_dirs: dict[str, str] = {}
_open: list[list[DataFrame]] = []


def shared_dir(spark: SparkSession) -> str:
    """Folder shared by driver and executors; a temporary one only on a local master where none is set."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if named:
        return named.rstrip("/")
    if not sc.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    key = sc.applicationId
    if key not in _own_dirs:
        _own_dirs[key] = tempfile.mkdtemp(prefix="dyngraph-")
        atexit.register(shutil.rmtree, _own_dirs[key], ignore_errors=True)
    return "file://" + _own_dirs[key]


def scratch_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/dyngraph-{uuid.uuid4().hex}/{name}"


def _noted(out: DataFrame, path: str) -> DataFrame:
    out.durable_path = path
    if _open:
        _open[-1].append(out)
    return out


def materialise(df: DataFrame, name: str, path: str | None = None) -> DataFrame:
    """Write ``df`` once to the shared folder and return the table read back."""
    path = path or scratch_path(df.sparkSession, name)
    df.write.parquet(path)
    return _noted(df.sparkSession.read.schema(df.schema).parquet(path), path)


def counted(df: DataFrame, name: str) -> tuple[DataFrame, int]:
    """``materialise`` and the number of rows written, in one job; the table remembers it as ``durable_rows``."""
    seen = Observation()
    out = materialise(df.observe(seen, F.count(F.lit(1)).alias("n")), name)
    out.durable_rows = seen.get["n"]
    return out, out.durable_rows


def partitioned(df: DataFrame, key: str | list[str], name: str) -> DataFrame:
    """``df`` written bucketed and sorted by ``key`` (one column or several): joins on it exchange the other side only."""
    keys = [key] if isinstance(key, str) else list(key)
    spark = df.sparkSession
    path, table = scratch_path(spark, name), f"dyngraph_{uuid.uuid4().hex}"
    buckets = int(spark.conf.get("spark.sql.shuffle.partitions"))
    df.repartition(buckets, *keys).write.format("parquet").bucketBy(buckets, *keys).sortBy(*keys).option("path", path).saveAsTable(table)
    out = _noted(spark.table(table), path)
    out.durable_table = table
    return out


def forget(df: DataFrame | None) -> None:
    """Delete a table made by ``materialise`` or ``partitioned`` that nothing reads any more."""
    path = getattr(df, "durable_path", None)
    if not path:
        return
    spark = df.sparkSession
    if table := getattr(df, "durable_table", None):
        spark.sql(f"DROP TABLE IF EXISTS {table}")
    jvm = spark.sparkContext._jvm
    folder = jvm.org.apache.hadoop.fs.Path(path)
    folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(folder.getParent(), True)


def tidy(kernel):
    """The kernel's result is written, and every other table it made on the way is deleted.

    A result may be one table or a tuple of tables; a table the kernel wrote itself is kept as it is.
    """
    @functools.wraps(kernel)
    def run(*args, **how):
        made: list[DataFrame] = []
        _open.append(made)
        try:
            out = kernel(*args, **how)
            several = isinstance(out, tuple)
            parts = [p if any(p is m for m in made) else materialise(p, kernel.__name__) for p in (out if several else (out,))]
        finally:
            _open.pop()
        for table in made:
            if not any(table is p for p in parts):
                forget(table)
        if _open:
            _open[-1].extend(parts)
        return tuple(parts) if several else parts[0]
    return run


def ship_code(spark: SparkSession) -> None:
    """Send this package to the executors once per application, as one small zip."""
    sc = spark.sparkContext
    if sc.applicationId in _shipped:
        return
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    target = os.path.join(tempfile.mkdtemp(prefix="dyngraph-code-"), "dyngraph_code.zip")
    with zipfile.ZipFile(target, "w") as bundle:
        for folder, dirs, names in os.walk(root):
            dirs[:] = [d for d in dirs if d != "__pycache__"]
            for name in names:
                if name.endswith(".py"):
                    full = os.path.join(folder, name)
                    bundle.write(full, os.path.relpath(full, os.path.dirname(root)))
    sc.addPyFile(target)
    _shipped.add(sc.applicationId)
