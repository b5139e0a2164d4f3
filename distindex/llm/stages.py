"""The stages of the corpus pipeline: each takes ``(spark, docs, sf_dir)`` and returns documents.

Documents have at least doc_id, text, lang, source and n_chars; other columns pass through.
"""

from __future__ import annotations

import gc

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import ship
from . import mixing as mix
from . import packing as pack
from . import secrets as scan
from . import simhash
from . import toxicity as tox
from .common import fresh, id_remainder, save


def _measured(docs: DataFrame) -> DataFrame:
    """``n_chars`` follows the text where a stage changed it."""
    return docs.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else docs


def _begin(spark: SparkSession) -> None:
    """Ship the package, and let the driver collect its garbage, so that Spark's cleaner drops shuffles and broadcasts of the stage before."""
    ship(spark)
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose score reaches the threshold of their language go.

    Null and empty texts score as no words; rows repeat as they are; without labels nothing goes.
    """
    _begin(spark)
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = tox.fit(spark.read.parquet(f"{sf_dir}/documents.parquet"), labels, only=id_remainder("doc_id", 5) != 0)
    name = "toxic"
    while {name, f"{name}_rejects"} & {c.lower() for c in docs.columns}:
        name = f"_{name}"
    return tox.scored(docs, model, out=name).where(~F.col(f"{name}_rejects")).select(*docs.columns)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group stays: the one whose id names the group.

    Texts are linked by fingerprints within 3 bits, or by five-word shingles at a similarity of 0.8 or more. Null and empty texts are one group. Rows whose id is null stay once for each group that has no other id.
    """
    _begin(spark)
    found = save(simhash.grouped(docs, similar=0.8), "near")
    of, kept, root, fp = fresh(docs, "of", "kept", "root", "fp")
    keep = found.where(F.col("id").eqNullSafe(F.col("component"))).select(F.col("id").alias(of), F.col("fp").alias(kept), F.col("root").alias(root))
    if not found.groupBy("id").count().where("count > 1").limit(1).count():
        return docs.join(keep.select(of), F.col("doc_id").eqNullSafe(F.col(of)), "left_semi")
    # ids that stand for several rows: decide by id and fingerprint, and keep one row of each group
    schema = docs.select("*", F.lit(0).cast("long").alias(fp)).schema
    at = docs.columns.index("text")

    def kernel(batches):
        for b in batches:
            fps = [simhash.fingerprint((x.as_py() or "").encode()) for x in b.column(at)]
            signed = [x - (1 << 64) if x >> 63 else x for x in fps]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(signed, pa.int64())], names=schema.names)

    wide = docs.mapInArrow(kernel, schema)
    same = F.col("doc_id").eqNullSafe(F.col(of)) & (F.col(fp) == F.col(kept))
    return wide.join(keep.distinct(), same).dropDuplicates([root]).select(*docs.columns)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are masked in place; every document stays, null texts as they are."""
    _begin(spark)
    return _measured(scan.redact(docs))


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources to their target weights: rows repeat by epoch and end at the budget; empty texts have nothing to take."""
    return _measured(mix.mixed(docs))


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in sequences of at most 1024 tokens; null texts are an end token alone."""
    _begin(spark)
    return pack.pack(docs)
