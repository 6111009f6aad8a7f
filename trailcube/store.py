"""Where intermediate and index tables are written: the folder all executors share."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session, or a temporary folder where it is unset (tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    jdir = spark.sparkContext._jsc.sc().getCheckpointDir()
    if jdir.isDefined():
        return jdir.get()
    found = tempfile.mkdtemp(prefix="trailcube-")
    spark.sparkContext.setCheckpointDir(found)
    return found


def ship_package(spark: SparkSession) -> None:
    """Lets Python workers on this machine import the package; clusters ship it with --py-files."""
    env, here = spark.sparkContext.environment, str(Path(__file__).resolve().parents[1])
    if here not in env.get("PYTHONPATH", "").split(":"):
        env["PYTHONPATH"] = ":".join(filter(None, [here, env.get("PYTHONPATH", "")]))


class Store:
    """Tables under one folder. Writing a table cuts the lineage, and later plans start from files that survive the
    loss of executors."""

    def __init__(self, spark: SparkSession, name: str = "trailcube", root: str | None = None):
        self.spark = spark
        self.root = root or f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
        if root is None:
            atexit.register(self._forget)

    def path(self, name: str) -> str:
        """Of a table under the root; whole paths stay."""
        return name if name.startswith("/") or "://" in name or name.startswith("file:/") else f"{self.root}/{name}"

    def put(self, df: DataFrame, name: str, partition_by: list[str] | None = None) -> DataFrame:
        writer = df.write.mode("overwrite")
        if partition_by:
            writer = writer.partitionBy(*partition_by)
        writer.parquet(self.path(name))
        return self.get(name)

    def get(self, name: str) -> DataFrame:
        return self.spark.read.parquet(self.path(name))

    def drop(self, name: str) -> None:
        jvm = self.spark.sparkContext._jvm
        p = jvm.org.apache.hadoop.fs.Path(self.path(name))
        p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)

    def _forget(self) -> None:
        try:
            if self.spark.sparkContext._jsc is not None:
                self.drop("")
        except Exception:  # the session may be gone when the interpreter ends
            pass
