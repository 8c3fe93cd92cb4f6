"""Readers and writers around the methods: files, tables, and a generated-region data source."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..operators.pyramid import Index
from ..plans.storage import shared_folder, ship


def read(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """A file source; text formats need a schema, which is never inferred."""
    r = spark.read.format(fmt).options(**options)
    if fmt in ("csv", "json") and schema is None:
        raise ValueError("give a schema")
    return (r.schema(schema) if schema else r).load(path)


def write(df: DataFrame, path: str, fmt: str = "parquet", partition_by: list[str] | None = None, mode: str = "overwrite", **options) -> str:
    """A file sink."""
    w = df.write.format(fmt).mode(mode).options(**options)
    (w.partitionBy(*partition_by) if partition_by else w).save(path)
    return path


def write_bucketed(instances: DataFrame, table: str, buckets: int = 64) -> DataFrame:
    """Instances as a table bucketed and sorted by object, so that joins by object need no exchange."""
    instances.write.mode("overwrite").bucketBy(buckets, "object_id").sortBy("object_id").saveAsTable(table)
    return instances.sparkSession.table(table)


def save_index(index: Index, path: str) -> str:
    """An index in one folder: instances sorted by cell, groups, and the pyramid by level."""
    write(index.instances.repartitionByRange("cell").sortWithinPartitions("cell"), f"{path}/instances")
    write(index.groups, f"{path}/groups")
    write(index.pyramid, f"{path}/pyramid", partition_by=["level"])
    write(index.pyramid.sparkSession.createDataFrame([(index.d, index.levels)], "d int, levels int"), f"{path}/meta", "json")
    return path


def load_index(spark: SparkSession, path: str) -> Index:
    """The index of a folder."""
    meta = read(spark, f"{path}/meta", "json", "d int, levels int").first()
    return Index(meta.d, meta.levels, read(spark, f"{path}/instances"), read(spark, f"{path}/groups"), read(spark, f"{path}/pyramid"))


def scratch(spark: SparkSession, name: str) -> str:
    """A path in shared storage."""
    import uuid

    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex[:12]}"


class Regions(DataSource):
    """``spark.read.format("uncertain_regions")``: skewed or uniform objects, generated in parallel.

    Options: objects, instances, dims, radius, skew (exponent), seed, partitions.
    """

    @classmethod
    def name(cls) -> str:
        return "uncertain_regions"

    def schema(self) -> str:
        d = int(self.options.get("dims", 3))
        return f"object_id long, inst_no int, {', '.join(f'a{i} double' for i in range(1, d + 1))}, p double"

    def reader(self, schema) -> DataSourceReader:
        return _RegionsReader(dict(self.options))


class _RegionsReader(DataSourceReader):
    def __init__(self, options: dict):
        self.options = options

    def partitions(self):
        return [InputPartition(i) for i in range(int(self.options.get("partitions", 8)))]

    def read(self, partition):
        import numpy as np

        o = self.options
        total, n, d = int(o.get("objects", 1000)), int(o.get("instances", 6)), int(o.get("dims", 3))
        parts, r, skew, seed = int(o.get("partitions", 8)), float(o.get("radius", 3)), float(o.get("skew", 1)), int(o.get("seed", 42))
        for obj in range(partition.value, total, parts):
            rng = np.random.default_rng([seed, obj])
            c = 100 * rng.random(d) ** skew
            size = r * rng.random()
            for i in range(n):
                g = rng.standard_normal(d)
                x = c + size * rng.random() ** (1 / d) * g / np.linalg.norm(g)
                yield (obj, i + 1, *map(float, x), 1.0 / n)


def register(spark: SparkSession) -> None:
    """Make the ``uncertain_regions`` format known to a session."""
    ship(spark)
    spark.dataSource.register(Regions)
