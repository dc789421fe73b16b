"""Tables that cut lineage, in the folder that all executors share.

``spark.checkpoint.dir`` of the session names that folder. Only where it is unset and the
session runs on one machine (tests) a temporary folder of this machine is taken.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_own: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder for lineage cuts: the session's setting, or a local one where there is none."""
    set_dir = spark.conf.get("spark.checkpoint.dir", None)
    if set_dir:
        return set_dir.rstrip("/")
    active = spark.sparkContext.getCheckpointDir()
    if active:
        return active.rstrip("/")
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not _own:
        _own.append("file://" + tempfile.mkdtemp(prefix="neardup-"))
    return _own[0]


class Scratch:
    """Writes DataFrames as Parquet tables in the shared folder and reads them back.

    A table read back has a short lineage, survives the loss of executors and has a known
    size, so the optimizer can check it against the broadcast threshold.
    """

    def __init__(self, spark: SparkSession, name: str = "job"):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
        self._n = 0

    def keep(self, df: DataFrame) -> DataFrame:
        """Runs ``df`` once; the returned DataFrame reads the stored rows."""
        self._n += 1
        path = f"{self.root}/{self._n}"
        schema = df.schema
        df.write.parquet(path)
        out = self.spark.read.schema(schema).parquet(path)
        out._scratch_path = path
        return out

    def free(self, df: DataFrame | None) -> None:
        """Deletes a table that ``keep`` made and that nothing reads any more."""
        path = getattr(df, "_scratch_path", None)
        if path:
            self._delete(path)

    def collect(self) -> None:
        """Lets Spark delete shuffle files that no plan in use reads; it does so when the JVM collects garbage."""
        self.spark._jvm.System.gc()

    def close(self) -> None:
        """Deletes all tables of this job."""
        self._delete(self.root)

    def _delete(self, path: str) -> None:
        jvm = self.spark._jvm
        at = jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(at, True)
