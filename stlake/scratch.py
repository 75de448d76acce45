"""Staging in the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_FALLBACK: dict[str, str] = {}
_OWN: dict[str, str] = {}


def shared_root(spark: SparkSession) -> str:
    """Folder from ``spark.checkpoint.dir``. Where it is unset, a temporary folder in local mode; on a cluster nothing else is known to be shared, so staging is refused."""
    known = spark.conf.get("spark.checkpoint.dir", None)
    if known:
        return known
    app, master = spark.sparkContext.applicationId, spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    if app not in _FALLBACK:
        _FALLBACK[app] = tempfile.mkdtemp(prefix="stlake-")
    return _FALLBACK[app]


def fresh(spark: SparkSession, name: str) -> str:
    """A path that nothing has used, in a folder of this application that its driver deletes when it exits."""
    app = spark.sparkContext.applicationId
    if app not in _OWN:
        own = f"{shared_root(spark).rstrip('/')}/stlake-{uuid.uuid4().hex}"
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(own)
        fs = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        fs.mkdirs(path)
        fs.deleteOnExit(path)
        _OWN[app] = own
    return f"{_OWN[app]}/{uuid.uuid4().hex}/{name}"


def stage(df: DataFrame, name: str) -> DataFrame:
    """Write and read again: cuts lineage, survives lost executors, and is computed once."""
    path = fresh(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
