"""The ten registered queries and the pipeline, with production parameters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import ego, lm, mixing, packing, secrets, simhash, substring, toxicity, vptree, warc
from .common import id_remainder


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_epsilon_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ego.near_vectors(_table(spark, sf_dir, "embeddings"))


def op2_toxicity_cnn(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    model = toxicity.fit(docs, _table(spark, sf_dir, "labels"), only=id_remainder("doc_id", 5) != 0)
    got = toxicity.scored(docs.select("doc_id", "text", "lang"), model, out="score")
    held = (id_remainder("doc_id", 5) == 0).alias("held_out")
    return got.select("doc_id", held, "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), F.col("score_rejects").alias("rejected"))


def op3_maxent_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    held = id_remainder("doc_id", 7) == 2
    got = lm.scored(_table(spark, sf_dir, "documents"), ~held)
    return got.select(F.col("id").alias("doc_id"), (id_remainder("id", 7) == 2).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")


def op4_warc_revisits(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(_table(spark, sf_dir, "pages"))


def op5_vantage_point(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = _table(spark, sf_dir, "embeddings")
    return vptree.nearest(vectors, vectors.where("vec_id % 20 = 0"), factor=1.15)


def op6_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.digest(secrets.secret_spans(_table(spark, sf_dir, "documents")))


def op7_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring.repeated_windows(_table(spark, sf_dir, "documents"))


def op8_slack_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_table(spark, sf_dir, "documents"))


def op9_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(_table(spark, sf_dir, "documents"))


def op10_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(_table(spark, sf_dir, "documents"))
    return found.select(F.col("id").alias("doc_id"), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), F.col("component").alias("component_id"))


QUERIES = {f.__name__: f for f in (op1_epsilon_grid, op2_toxicity_cnn, op3_maxent_lm, op4_warc_revisits, op5_vantage_point, op6_secret_scan, op7_substring_dedup, op8_slack_packing, op9_source_mixing, op10_simhash)}
ORACLES = {"op1_epsilon_grid": ego.ORACLE, "op7_substring_dedup": substring.ORACLE, "op4_warc_revisits": warc.ORACLE, "op9_source_mixing": mixing.ORACLE}
