"""Tables that cut a lineage: written once to the folder that driver and executors share, and read again.

A method reads its profiles, pairs and votes many times. From a cached frame every later plan still carries the whole
plan behind it, and the driver holds and describes all of them; from a table it carries one scan.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_own: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir; in local mode an own folder where that is unset."""
    if given := spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir():
        return given
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    app = spark.sparkContext.applicationId
    if app not in _own:
        _own[app] = tempfile.mkdtemp(prefix="weavealign-")
        atexit.register(shutil.rmtree, _own[app], True)
    return f"file://{_own[app]}"


def folder(spark: SparkSession, name: str) -> str:
    """A new folder, removed when the program ends."""
    path = f"{shared_dir(spark)}/weavealign/{name}-{uuid.uuid4().hex[:12]}"
    atexit.register(remove, spark, path)
    return path


def remove(spark: SparkSession, path: str) -> None:
    try:
        p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
    except Exception:  # noqa: BLE001, S110  the session may have ended before the program
        pass


def kept(df: DataFrame, name: str, path: str | None = None) -> DataFrame:
    """df, computed once; the table stays until the program ends, for frames that are returned may read it, or until its path is removed."""
    path = path or folder(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
