"""What a given session needs before the package's Python kernels run on executors."""

from __future__ import annotations

import os
import tempfile
import weakref
import zipfile

from pyspark.sql import SparkSession

_shipped: weakref.WeakSet = weakref.WeakSet()


def ship(spark: SparkSession) -> SparkSession:
    """Give the executors this package, once for each context, as a zip that Spark distributes."""
    context = spark.sparkContext
    if context not in _shipped:
        root = os.path.dirname(os.path.abspath(__file__))
        path = os.path.join(tempfile.mkdtemp(), "distindex_package.zip")
        with zipfile.ZipFile(path, "w", zipfile.ZIP_DEFLATED) as z:
            for folder, _, names in os.walk(root):
                for name in names:
                    if name.endswith(".py"):
                        full = os.path.join(folder, name)
                        z.write(full, os.path.relpath(full, os.path.dirname(root)))
        context.addPyFile(path)
        _shipped.add(context)
    return spark


def small_batches(spark: SparkSession, rows: int = 500) -> None:
    """Send texts to Python in batches of few rows, so that long texts cannot fill a worker.

    Arrow batches are counted in rows only. The session's limit is lowered, never raised.
    """
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(spark.conf.get(key))
    if now <= 0 or now > rows:
        spark.conf.set(key, str(rows))
