"""Makes the package importable in Python workers of a running session."""

from __future__ import annotations

import shutil
import tempfile
from pathlib import Path

from pyspark.sql import SparkSession

_SHIPPED: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Send this package to the executors once per application.

    Workers on other hosts have neither the driver's ``sys.path`` nor its
    folders; Spark's file server hands them a copy of the archive, and the folder it was made in goes.
    """
    app = spark.sparkContext.applicationId
    if app in _SHIPPED:
        return
    root = Path(__file__).resolve().parent
    made = tempfile.TemporaryDirectory(prefix="stlake-")
    shutil.copytree(root, Path(made.name) / "tree" / root.name, ignore=shutil.ignore_patterns("__pycache__"))
    spark.sparkContext.addPyFile(shutil.make_archive(f"{made.name}/{root.name}", "zip", f"{made.name}/tree"))
    _HELD.append(made)
    _SHIPPED.add(app)


#: Folders of archives, which the file server reads while the driver lives; removed with this process.
_HELD: list[tempfile.TemporaryDirectory] = []
