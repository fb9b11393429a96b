"""What every operator needs from the session: shared scratch tables, code on the executors, clean-up."""

from __future__ import annotations

import gc
import os
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows up to which :meth:`Scratch.small` holds a table on the driver.
LOCAL_ROWS = 20_000


def ship(spark: SparkSession) -> None:
    """Give the executors this package, once for each Spark application."""
    sc = spark.sparkContext
    if getattr(sc, "_graphprox_shipped", False):
        return
    root = Path(__file__).resolve().parent
    out = os.path.join(tempfile.mkdtemp(prefix="graphprox"), "graphprox_src.zip")
    with zipfile.ZipFile(out, "w", zipfile.ZIP_DEFLATED) as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, str(p.relative_to(root.parent)))
    sc.addPyFile(out)
    sc._graphprox_shipped = True


def scratch_dir(spark: SparkSession) -> str:
    """The shared folder that the cluster names in spark.checkpoint.dir; in local mode a temporary one where none is set, as in tests."""
    sc = spark.sparkContext
    folder = sc.getConf().get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not folder:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        folder = "file://" + tempfile.mkdtemp(prefix="graphprox-scratch")
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(folder)
    return folder


def saved(spark: SparkSession, df: DataFrame, name: str = "step") -> DataFrame:
    """``df`` written to the shared folder and read back: loops keep no lineage, and a lost executor loses no round."""
    path = f"{scratch_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def drop_path(spark: SparkSession, path: str) -> None:
    """Delete a folder of the shared file system."""
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


class Scratch:
    """Tables of one run that nothing reads once its result is written: :meth:`clear` deletes them."""

    def __init__(self, spark: SparkSession):
        self.spark, self.paths, self.tables = spark, [], []

    def saved(self, df: DataFrame, name: str = "step") -> DataFrame:
        path = f"{scratch_dir(self.spark)}/{name}-{uuid.uuid4().hex}"
        df.write.parquet(path)
        self.paths.append(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def small(self, df: DataFrame, name: str = "small") -> DataFrame:
        """A table that is expected to be small: up to ``LOCAL_ROWS`` rows come to the driver and are broadcast from there.

        What has more rows is written as by :meth:`saved`, and joins by the size of its files.
        """
        rows = df.limit(LOCAL_ROWS + 1).toArrow()
        if rows.num_rows > LOCAL_ROWS:
            return self.saved(df, name)
        return F.broadcast(self.spark.createDataFrame(rows, df.schema))

    def bucketed(self, df: DataFrame, key: str, name: str = "buckets") -> DataFrame:
        """``df`` as a table in the shared folder, bucketed and sorted by ``key``: joins on it exchange the other side alone."""
        n = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        table, path = f"graphprox_{uuid.uuid4().hex}", f"{scratch_dir(self.spark)}/{name}-{uuid.uuid4().hex}"
        df.repartition(n, key).write.bucketBy(n, key).sortBy(key).option("path", path).saveAsTable(table)
        self.paths.append(path)
        self.tables.append(table)
        return self.spark.table(table)

    def clear(self) -> None:
        for table in self.tables:
            self.spark.sql(f"DROP TABLE IF EXISTS {table}")
        for path in self.paths:
            drop_path(self.spark, path)
        self.paths, self.tables = [], []


def release(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of data frames that nothing refers to."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()
