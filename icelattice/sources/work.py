"""Work tables between jobs: Parquet in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_OWN: dict[str, str] = {}


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir as the session has it; where it is unset, one of our own, on one machine only."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir is unset: driver and executors need a folder they share")
    if "dir" not in _OWN:
        _OWN["dir"] = tempfile.mkdtemp(prefix="icelattice-work-")
    return f"file://{_OWN['dir']}"


def free_exchanges(spark: SparkSession) -> None:
    """Shuffle files that no plan holds any more go now, rather than at the JVM's next collection."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


class WorkTables:
    """Tables of one computation; lineage ends at each, and they go when Python ends."""

    def __init__(self, spark: SparkSession):
        self.spark, self.n = spark, 0
        self.root = f"{shared_folder(spark)}/icelattice-{uuid.uuid4().hex[:12]}"
        atexit.register(self.drop)

    def keep(self, df: DataFrame) -> DataFrame:
        self.n += 1
        path = f"{self.root}/{self.n}"
        df.write.parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self) -> None:
        sc = self.spark.sparkContext
        if sc._jsc is None or sc._jsc.sc().isStopped():
            return
        path = sc._jvm.org.apache.hadoop.fs.Path(self.root)
        path.getFileSystem(sc._jsc.hadoopConfiguration()).delete(path, True)
