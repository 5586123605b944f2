"""Reading base relations and writing cubes."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

from .relations import thresholds

FORMATS = ("parquet", "orc", "csv", "json")


def read(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | StructType | None = None, **options: str) -> DataFrame:
    """Files of one format; csv and json need a schema, so that nothing is read twice to guess one."""
    if fmt not in FORMATS:
        raise ValueError(f"no format {fmt}; there are {', '.join(FORMATS)}")
    if fmt in ("csv", "json") and schema is None:
        raise ValueError(f"{fmt} needs a schema")
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def read_stream(spark: SparkSession, path: str, schema: str | StructType, fmt: str = "parquet", files_each: int = 1) -> DataFrame:
    return spark.readStream.format(fmt).schema(schema).option("maxFilesPerTrigger", files_each).load(path)


def write_cube(cells: DataFrame, path: str, fmt: str = "parquet", mode: str = "errorifexists") -> None:
    """Cells by cuboid: a reader that filters by gid opens the files of its cuboids only. Rows of a cuboid are spread by the exchange's own partitions, so that large cuboids do not meet in one task."""
    cells.write.partitionBy("gid").mode(mode).format(fmt).save(path)


def read_cube(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | StructType | None = None) -> DataFrame:
    """A cube as written; gid is a long again."""
    reader = spark.read.format(fmt)
    found = (reader.schema(schema) if schema else reader).load(path)
    return found.withColumn("gid", found["gid"].cast("long"))


def write_bucketed(cells: DataFrame, table: str, dims: list[str], buckets: int) -> None:
    """A table bucketed by dimensions: joins on them need no exchange."""
    cells.write.bucketBy(buckets, *dims).sortBy(*dims).mode("overwrite").saveAsTable(table)


class _Rows(InputPartition):
    def __init__(self, first: int, last: int):
        super().__init__((first, last))
        self.first, self.last = first, last


class _ZipfReader(DataSourceReader):
    def __init__(self, options: dict):
        self.d, self.c, self.t = int(options.get("d", 5)), int(options.get("c", 10)), int(options.get("t", 1000))
        self.s, self.parts, self.seed = float(options.get("s", 0)), int(options.get("partitions", 4)), int(options.get("seed", 42))

    def partitions(self) -> list[InputPartition]:
        size = -(-self.t // self.parts) if self.t else 1
        return [_Rows(a, min(a + size, self.t)) for a in range(0, self.t, size)]

    def read(self, partition: _Rows) -> Iterator:
        import numpy as np
        import pyarrow as pa

        cuts = np.array(thresholds(self.c, self.s))
        for first in range(partition.first, partition.last, 1 << 16):
            last = min(first + (1 << 16), partition.last)
            rng = np.random.default_rng([self.seed, first])
            slots = rng.integers(4096, size=(last - first, self.d))
            values = np.searchsorted(cuts, slots, "right").astype(np.int32)
            yield pa.RecordBatch.from_arrays([pa.array(values[:, j]) for j in range(self.d)], names=[f"d{j + 1}" for j in range(self.d)])


class ZipfSource(DataSource):
    """Synthetic relations: options d (dimensions), c (cardinality), t (tuples), s (Zipf exponent), partitions, seed. Same options, same tuples."""

    @classmethod
    def name(cls) -> str:
        return "zipf"

    def schema(self) -> str:
        return ", ".join(f"d{j + 1} int" for j in range(int(self.options.get("d", 5))))

    def reader(self, schema: StructType) -> DataSourceReader:
        return _ZipfReader(dict(self.options))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(ZipfSource)
