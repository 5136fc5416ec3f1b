"""Session helpers that work with whatever Spark session the caller already has."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_SHIPPED: set[str] = set()


def ship_package(spark: SparkSession) -> None:
    """Let Python workers on every executor import this package (once per application)."""
    app = spark.sparkContext.applicationId
    if app in _SHIPPED:
        return
    root = Path(__file__).resolve().parent
    archive = Path(tempfile.mkdtemp(prefix="snaplane-ship-")) / "snaplane_pkg.zip"
    with zipfile.ZipFile(archive, "w", zipfile.ZIP_DEFLATED) as out:
        for path in sorted(root.rglob("*.py")):
            out.write(path, os.path.join(root.name, path.relative_to(root)))
    spark.sparkContext.addPyFile(str(archive))
    _SHIPPED.add(app)


def shared_dir(spark: SparkSession) -> str:
    """The folder all nodes share: spark.checkpoint.dir, or a temporary one where that is unset and the master is local."""
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if configured:
        return configured.rstrip("/")
    context = spark.sparkContext
    current = context._jsc.sc().getCheckpointDir()
    if current.isDefined():
        return current.get().rstrip("/")
    if not (context.master or "").startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all nodes share")
    context.setCheckpointDir(tempfile.mkdtemp(prefix="snaplane-ckpt-"))
    return context._jsc.sc().getCheckpointDir().get().rstrip("/")


class Scratch:
    """Tables written to the shared folder: they cut lineage and survive lost executors."""

    def __init__(self, spark: SparkSession, label: str):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"

    def save(self, df: DataFrame, name: str, *folders: str) -> DataFrame:
        """Write and reread; ``folders`` are columns to keep apart, so that reads of some values skip the others."""
        path = f"{self.root}/{name}"
        df.write.mode("overwrite").partitionBy(*folders).parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def free(self, *names: str) -> None:
        """Delete tables that no later result reads."""
        jvm = self.spark._jvm
        for name in names:
            path = jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}")
            path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)

    def drop_shuffles(self) -> None:
        """Spark deletes shuffle files of ended jobs only after the driver has collected its garbage: let it do so now."""
        self.spark._jvm.System.gc()

    def keep_only(self, *names: str) -> None:
        """Delete all tables but these."""
        jvm = self.spark._jvm
        root = jvm.org.apache.hadoop.fs.Path(self.root)
        files = root.getFileSystem(self.spark._jsc.hadoopConfiguration())
        if files.exists(root):
            self.free(*(name for name in (f.getPath().getName() for f in files.listStatus(root)) if name not in names))

    def close(self) -> None:
        """Delete everything; no result may read it any more."""
        self.keep_only()
