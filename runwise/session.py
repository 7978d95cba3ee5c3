"""Scratch tables in the session's shared folder."""
from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def scratch_root(spark: SparkSession) -> str:
    """spark.checkpoint.dir; a temporary folder, one per application, only where it is unset on a local master."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root
    if not spark.sparkContext.master.startswith("local"):
        return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_scratch"
    sc = spark.sparkContext
    if getattr(sc, "_runwise_scratch", None) is None:  # the setting itself is fixed once a session has started
        sc._runwise_scratch = tempfile.mkdtemp(prefix="runwise-")
    return sc._runwise_scratch


def fresh_path(spark: SparkSession, tag: str) -> str:
    return f"{scratch_root(spark)}/rw-{uuid.uuid4().hex[:12]}-{tag}"


def materialize(df: DataFrame, tag: str) -> DataFrame:
    """Write to a fresh shared table and read it back; the lineage ends there."""
    path = fresh_path(df.sparkSession, tag)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._runwise_path = path
    return out


def delete_path(spark: SparkSession, path: str) -> None:
    """Delete a folder of any file system that the cluster knows."""
    sc = spark.sparkContext
    at = sc._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(sc._jsc.hadoopConfiguration()).delete(at, True)


def discard(*tables: DataFrame, sweep: bool = True) -> None:
    """Delete scratch tables (results of materialize) that nothing will read again, and let go of finished shuffles' files.

    Tables that a lazy result still reads must stay; the scratch folder is then the cluster's to clean.
    """
    spark = None
    for t in tables:
        if path := getattr(t, "_runwise_path", None):
            spark = t.sparkSession
            delete_path(spark, path)
    if sweep and spark is not None:  # Spark deletes shuffle files once their plans are garbage, by default looked for twice an hour
        spark.sparkContext._jvm.System.gc()


def ship_code(spark: SparkSession) -> None:
    """Give executors this package, once per application, so that they need no path of the driver's."""
    import zipfile
    from pathlib import Path

    sc = spark.sparkContext
    if getattr(sc, "_runwise_shipped", False):
        return
    top = Path(__file__).resolve().parent
    target = Path(tempfile.mkdtemp(prefix="runwise-code-")) / "runwise_code.zip"
    with zipfile.ZipFile(target, "w") as z:
        for f in sorted(top.rglob("*.py")):
            z.write(f, f.relative_to(top.parent))
    sc.addPyFile(str(target))
    sc._runwise_shipped = True
