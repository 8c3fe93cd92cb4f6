"""Shared helpers of the training-data operators: tables, work folder, shipping.

Nothing outside this subpackage imports it.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

from ..plans import storage

#: Rows of an Arrow batch: whole texts make the default of 10,000 rows several tens of MB, held by
#: the executor and the worker at once.
ARROW_ROWS = 2000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given Parquet tables."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ship(spark: SparkSession) -> None:
    """Make this package importable in Python workers, whatever their working folder is, and keep
    their Arrow batches small."""
    rows = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(rows, "10000")) <= ARROW_ROWS:
        spark.conf.set(rows, ARROW_ROWS)
    storage.ship(spark)


def workdir(spark: SparkSession, what: str) -> str:
    """A fresh folder in the shared storage that ``spark.checkpoint.dir`` names.

    Only where that setting is absent (tests, local mode) a local folder is used.
    """
    return f"{storage.shared_folder(spark)}/{what}-{uuid.uuid4().hex[:12]}"


def materialize(df: DataFrame, what: str, small: bool = False) -> DataFrame:
    """Write ``df`` as Parquet into shared storage and read it back: lineage is cut and the files
    outlive any executor. ``small`` relations are rebalanced into few files first."""
    spark = df.sparkSession
    path = workdir(spark, what)
    (df.hint("rebalance") if small else df).write.mode("overwrite").option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def slices(batches: Iterator[pa.RecordBatch], text: str, rows: int = 256, chars: int = 2_000_000) -> Iterator[pa.RecordBatch]:
    """Cut Arrow batches into runs of few rows and bounded text volume, so a worker's memory
    does not follow the batch size. A single longer text is passed whole."""
    for b in batches:
        n, at = b.num_rows, 0
        if not n:
            continue
        col = b.column(b.schema.get_field_index(text))
        size = pc.fill_null(pc.binary_length(col), 0).to_numpy(zero_copy_only=False)
        while at < n:
            end, total = at + 1, int(size[at])
            while end < n and end - at < rows and total + size[end] <= chars:
                total += int(size[end])
                end += 1
            yield b.slice(at, end - at)
            at = end


def arrow_map(df: DataFrame, fn: Callable, schema: str) -> DataFrame:
    """``mapInArrow`` after making the package importable in the workers."""
    ship(df.sparkSession)
    return df.mapInArrow(fn, schema)
