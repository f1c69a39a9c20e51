"""Where intermediate tables and stream checkpoints go."""

from __future__ import annotations

import tempfile

from pyspark.sql import SparkSession

#: By application, the temporary folder where no shared one is named.
_OWN: dict[str, str] = {}


def shared_root(spark: SparkSession) -> str:
    """The folder that ``spark.checkpoint.dir`` names.

    Where that is unset, a local session gets a temporary folder; on a cluster that is an error, since executors and
    driver share no temporary folder.
    """
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        app = spark.sparkContext.applicationId
        if app not in _OWN:
            _OWN[app] = "file://" + tempfile.mkdtemp(prefix="grove-scratch-")
        root = _OWN[app]
    return root.rstrip("/")


def delete(spark: SparkSession, path: str) -> None:
    """Delete a file or folder wherever Spark can."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
