"""Tables written once to the folder that driver and executors share."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


_written: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; only a session of one machine may do without, and uses a temporary folder."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        found = f"file://{tempfile.gettempdir()}/distindex-tables"
    return found.rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    """A new folder for a table, deleted when the process ends."""
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    _written.append((spark, path))
    return path


def keep(df: DataFrame, name: str, path: str | None = None, partition_by: str | None = None) -> DataFrame:
    """Write ``df`` as Parquet and read it back: later plans start from the files."""
    path = path or fresh_path(df.sparkSession, name)
    writer = df.write.partitionBy(partition_by) if partition_by else df.write
    writer.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.saved_path = path
    return out


def forget(*tables: DataFrame) -> None:
    """Delete tables made by :func:`keep` that nothing reads any more."""
    for table in tables:
        path = getattr(table, "saved_path", None)
        if path:
            _delete(table.sparkSession, path)
            _written[:] = [x for x in _written if x[1] != path]


def _delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


@atexit.register
def _clean() -> None:
    for spark, path in _written:
        try:
            if spark.sparkContext._jsc is not None:
                _delete(spark, path)
        except Exception:  # the session may be gone; the folder's owner clears it then
            return


def spread(df: DataFrame) -> DataFrame:
    """A table below 1 GB in fewer files than cores over all cores: it may be one row group, that is one task."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    small = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) < 1 << 30
    return df.repartition(cores) if small and len(df.inputFiles()) < cores else df


def settled(df: DataFrame, most: int = 20_000) -> tuple[DataFrame, list[dict] | None]:
    """A table of at most ``most`` rows as a local one to broadcast, with its rows; a larger one as it is, with None."""
    rows = df.limit(most + 1).toArrow()
    if rows.num_rows > most:
        return df, None
    return F.broadcast(df.sparkSession.createDataFrame(rows, df.schema)), rows.to_pylist()


def ranked(df: DataFrame, order: list, name: str = "rank", tasks: int | None = None) -> DataFrame:
    """``df`` with its 0-based place in the order over ``order``, without a window over all rows.

    Rows are range-partitioned and written; the rows per range (a count each) give the
    offsets, and places are numbered inside ranges.
    """
    spark = df.sparkSession
    tasks = tasks or int(spark.conf.get("spark.sql.shuffle.partitions"))
    parts = keep(df.repartitionByRange(tasks, *order).withColumn("__range", F.spark_partition_id()), name)
    sizes = parts.groupBy("__range").agg(F.count("*").alias("__n"))
    ahead = F.sum("__n").over(Window.orderBy("__range").rowsBetween(Window.unboundedPreceding, -1))
    offsets = sizes.select("__range", F.coalesce(ahead, F.lit(0)).alias("__ahead"))
    own = F.row_number().over(Window.partitionBy("__range").orderBy(*order)) - 1
    return parts.withColumn("__own", own).join(offsets, "__range").withColumn(name, (F.col("__ahead") + F.col("__own")).cast("long")).drop("__range", "__own", "__ahead")
