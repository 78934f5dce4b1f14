"""The shared scratch folder, and the repository of snapshots, spaces and pathways."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_LOCAL: dict[str, str] = {}


def scratch_dir(spark: SparkSession) -> str:
    """The folder named by ``spark.checkpoint.dir``; a temporary one only in local mode, where it is unset."""
    shared = spark.conf.get("spark.checkpoint.dir", None)
    if shared:
        return shared.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    app = spark.sparkContext.applicationId
    if app not in _LOCAL:
        _LOCAL[app] = "file://" + tempfile.mkdtemp(prefix="elastispark-")
    return _LOCAL[app]


def state_of(spark: SparkSession, path: str) -> tuple[str, int, int]:
    """path, time of change and size of a file or folder, by the store's own account."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    store = at.getFileSystem(spark._jsc.hadoopConfiguration())
    return path, store.getFileStatus(at).getModificationTime(), store.getContentSummary(at).getLength()


def scratch(spark: SparkSession, name: str) -> str:
    """A folder of its own in the scratch folder."""
    return f"{scratch_dir(spark)}/elastispark/{name}-{uuid.uuid4().hex}"


def stored(df: DataFrame, name: str, files: int | None = None) -> DataFrame:
    """``df`` written to the scratch folder and read back: its lineage is cut, and it is computed once."""
    spark = df.sparkSession
    path = f"{scratch_dir(spark)}/elastispark/{name}-{uuid.uuid4().hex}"
    (df.repartition(files) if files else df).write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


class Repository:
    """Parquet tables by kind, partitioned by day; a day is overwritten as a whole, so a rerun is safe."""

    def __init__(self, spark: SparkSession, base: str):
        self.spark, self.base = spark, base.rstrip("/")

    def write(self, df: DataFrame, kind: str, mode: str = "overwrite") -> None:
        dated = df.withColumn("date", F.to_date("window_start")) if "window_start" in df.columns else df.withColumn("date", F.lit(None).cast("date"))
        dated.write.mode(mode).option("partitionOverwriteMode", "dynamic").partitionBy("date").parquet(f"{self.base}/{kind}")

    def read(self, kind: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.base}/{kind}")
