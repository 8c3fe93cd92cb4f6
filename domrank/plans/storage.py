"""Tables that cut lineage: written to shared storage, read back, alive after executors are lost."""

from __future__ import annotations

import atexit
import io
import os
import shutil
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

PACKAGE = Path(__file__).resolve().parents[1]
#: With this setting Spark removes a statement's shuffle files at its end, not when its plan is collected.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def ship(spark: SparkSession) -> None:
    """Make this package importable in Python workers, whatever their working folder is."""
    sc = spark.sparkContext
    if getattr(sc, "_domrank_shipped", False):
        return
    buf = io.BytesIO()
    with zipfile.ZipFile(buf, "w", zipfile.ZIP_DEFLATED) as z:
        for f in sorted(PACKAGE.rglob("*.py")):
            z.write(f, f"{PACKAGE.name}/{f.relative_to(PACKAGE)}")
    path = os.path.join(own_folder("domrank_code_"), "domrank_pkg.zip")
    Path(path).write_bytes(buf.getvalue())
    sc.addPyFile(path)
    sc._domrank_shipped = True


def own_folder(prefix: str) -> str:
    """A folder of this process alone, removed at its end."""
    path = tempfile.mkdtemp(prefix=prefix)
    atexit.register(shutil.rmtree, path, ignore_errors=True)
    return path


def shared_folder(spark: SparkSession) -> str:
    """The folder ``spark.checkpoint.dir`` names; a local one only where that is unset and all tasks
    run on this machine."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        base = getattr(spark, "_domrank_tables", None)
        if not base:
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
            base = spark._domrank_tables = "file://" + own_folder("domrank_tables_")
    return base.rstrip("/")


def spread(df: DataFrame) -> int:
    """Number of tasks for work that is heavy for its bytes: the engine would coalesce it."""
    spark = df.sparkSession
    return max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions", "200")))


def materialize(df: DataFrame, what: str, partition_by: list[str] | None = None) -> DataFrame:
    """``df`` written as Parquet and read back. What was shuffled for it is removed at once: nothing reads
    it again, and the shuffles of many tables would fill the disk together."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{what}-{uuid.uuid4().hex[:12]}"
    before = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        w = df.write.mode("overwrite")
        (w.partitionBy(*partition_by) if partition_by else w).parquet(path)
    finally:
        spark.conf.unset(CLEANUP) if before is None else spark.conf.set(CLEANUP, before)
    return spark.read.schema(df.schema).parquet(path)
