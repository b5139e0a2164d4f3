"""Shared storage, text access and column helpers of the operators here."""

from __future__ import annotations

import atexit
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import small_batches  # noqa: F401  (operators here import it from this module)

WORD = r"[^\x20\x09-\x0D]+"
_written: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``.

    Only in a session of one machine (master ``local``) a temporary folder stands in where that
    is unset; on a cluster it is an error.
    """
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        found = f"file://{tempfile.gettempdir()}/distindex-checkpoints"
    return found.rstrip("/")


def save(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back, which cuts its lineage."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _written.append((spark, path))
    out = spark.read.schema(df.schema).parquet(path)
    out.saved_path = path
    return out


def forget(*tables: DataFrame) -> None:
    """Delete tables made by :func:`save` that nothing reads any more."""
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


def text_bytes(column: str = "text") -> Column:
    """The whole text as UTF-8 bytes; null counts as empty."""
    return F.coalesce(F.col(column), F.lit("")).cast("binary")


def id_remainder(column: str, base: int) -> Column:
    """crc32 of the id written as text, modulo ``base``; a null id counts as remainder 0 of ''."""
    return F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")) % base


def finite_vector(column: str) -> Column:
    """True for vectors without null or non-finite parts that are not all zero."""
    c = F.col(column)
    bad = F.exists(c, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return F.coalesce(c.isNotNull() & ~bad & F.exists(c, lambda x: x != 0), F.lit(False))


def flat_matrix(column) -> np.ndarray:
    """Arrow list column of equal lengths to a float64 matrix."""
    n = len(column)
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.astype(np.float64).reshape(n, -1) if n else np.zeros((0, 0))


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Column names like the given ones that ``df`` does not have, whatever the case of letters."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in names:
        while name.lower() in taken:
            name = f"_{name}"
        taken.add(name.lower())
        out.append(name)
    return out


def tasks_for(spark: SparkSession, units: int, per_task: int) -> int:
    """Tasks for so many units of work; not below what the session's shuffles use by default."""
    return max(1, -(-units // per_task), min(units, int(spark.conf.get("spark.sql.shuffle.partitions"))))


class Bloom:
    """A Bloom filter of 64-bit keys: 32 bits a key and 6 probes, 2^31 bits at most; without keys it holds nothing."""

    PROBES, MOST, BLOB = 6, 1 << 31, 1 << 19  # the last: bits in one row while it is built

    def __init__(self, keys: DataFrame, n: int):
        self.size = 1 << max(19, min((32 * n).bit_length(), self.MOST.bit_length() - 1))
        self.bits = None
        if not n:
            return
        size = self.size

        def probes(batches):
            for b in batches:
                at = np.unique(Bloom._places(b.column(0).to_numpy(), size))
                yield pa.RecordBatch.from_arrays([pa.array(at // Bloom.BLOB), pa.array(at % Bloom.BLOB)], names=["blob", "bit"])

        def packed(t: pa.Table) -> pa.Table:
            bits = np.zeros(Bloom.BLOB, np.uint8)
            bits[t.column("bit").to_numpy()] = 1
            return pa.table({"blob": [t.column("blob")[0].as_py()], "bits": pa.array([np.packbits(bits).tobytes()], pa.binary())})

        blobs = keys.mapInArrow(probes, "blob long, bit long").distinct().groupBy("blob").applyInArrow(packed, "blob long, bits binary")
        self.bits = np.zeros(size // 8, np.uint8)
        for r in blobs.toLocalIterator():
            self.bits[r["blob"] * Bloom.BLOB // 8 : (r["blob"] + 1) * Bloom.BLOB // 8] = np.frombuffer(r["bits"], np.uint8)

    @staticmethod
    def _places(keys: np.ndarray, size: int) -> np.ndarray:
        h = keys.view(np.uint64)
        step = (h * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(7)) | np.uint64(1)
        return np.concatenate([((h + np.uint64(k) * step) & np.uint64(size - 1)).astype(np.int64) for k in range(Bloom.PROBES)])

    def holds(self, keys: np.ndarray) -> np.ndarray:
        if self.bits is None:
            return np.zeros(len(keys), bool)
        at = self._places(keys, self.size)
        return ((self.bits[at >> 3] >> (7 - (at & 7))) & 1).reshape(self.PROBES, -1).all(0)


def held(bloom, keep: bool):
    """A mapInArrow kernel for rows with a key first: those whose key the broadcast filter holds, or does not hold."""

    def kernel(batches):
        for b in batches:
            yield b.filter(pa.array(bloom.value.holds(b.column(0).to_numpy()) == keep))

    return kernel
