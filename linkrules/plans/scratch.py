"""Tables written between the steps of a plan.

Everything goes to the folder that the cluster names in spark.checkpoint.dir, which every executor and the driver
can reach. A local session without that setting gets a temporary folder of its own; a cluster without it is refused.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_local: dict[str, str] = {}


def folder(spark: SparkSession) -> str:
    """The shared folder for written tables."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    app = spark.sparkContext.applicationId
    if app not in _local:
        _local[app] = tempfile.mkdtemp(prefix="linkrules-")
    return _local[app]


class Scratch:
    """Written tables of one run.

    Results are lazy and read these tables, so an operator cannot remove them itself: clear() removes them once the
    result has been written elsewhere, drop() a single one that nothing reads any more. What is left when the session's
    driver ends is removed then.
    """

    def __init__(self, spark: SparkSession, name: str = "run") -> None:
        self.spark, self.path, self.count = spark, f"{folder(spark)}/{name}-{uuid.uuid4().hex}", 0
        self.kept: dict[int, tuple[DataFrame, str]] = {}
        path, files = self._files(self.path)
        files.deleteOnExit(path)

    def _files(self, at: str):
        jvm, conf = self.spark.sparkContext._jvm, self.spark.sparkContext._jsc.hadoopConfiguration()
        path = jvm.org.apache.hadoop.fs.Path(at)
        return path, path.getFileSystem(conf)

    def place(self, name: str = "t") -> str:
        self.count += 1
        return f"{self.path}/{self.count:03d}-{name}"

    def keep(self, df: DataFrame, name: str = "t") -> DataFrame:
        """The same rows, written as Parquet and read back, so that no later failure recomputes them."""
        at = self.place(name)
        df.write.parquet(at)
        out = self.spark.read.schema(df.schema).parquet(at)
        self.kept[id(out)] = (out, at)
        return out

    def drop(self, df: DataFrame) -> None:
        """Removes a table of this scratch that keep() returned."""
        held = self.kept.pop(id(df), None)
        if held:
            path, files = self._files(held[1])
            files.delete(path, True)

    def clear(self) -> None:
        path, files = self._files(self.path)
        files.delete(path, True)
