"""Cutting lineage in the folder that the whole cluster shares."""

from __future__ import annotations

import posixpath
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; a folder of our own only where none is set (local tests)."""
    context = spark.sparkContext
    at = context.getCheckpointDir()
    if at is None:
        at = spark.conf.get("spark.checkpoint.dir", None)
        if at is None:
            if not context.master.startswith("local"):
                raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
            at = tempfile.mkdtemp(prefix="keytree-checkpoint-")
        context.setCheckpointDir(at)
        at = context.getCheckpointDir()
    return at


def cut(df: DataFrame) -> DataFrame:
    """The rows of ``df``, written once to the shared folder; later reads survive lost executors."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def parallelism(spark: SparkSession) -> int:
    return max(int(spark.conf.get("spark.sql.shuffle.partitions", "200")), spark.sparkContext.defaultParallelism)


class Tables:
    """Intermediate results as Parquet in the shared folder: smaller than checkpoints, and removed as soon as they have served."""

    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.folder = posixpath.join(shared_dir(spark), f"tables-{uuid.uuid4().hex}")
        self.at: dict[int, tuple[DataFrame, str]] = {}

    def write(self, df: DataFrame) -> DataFrame:
        path = posixpath.join(self.folder, str(len(self.at)))
        df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        self.at[id(out)] = (out, path)
        return out

    def drop(self, *tables: DataFrame) -> None:
        """Removes tables that nothing reads any more."""
        for table in tables:
            _, path = self.at[id(table)]
            place = self.spark._jvm.org.apache.hadoop.fs.Path(path)
            place.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True)
