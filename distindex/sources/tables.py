"""The given tables, and other tables as corpora."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.text import html_text

NAMES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name not in NAMES:
        raise ValueError(f"unknown table {name}")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def page_texts(pages: DataFrame) -> DataFrame:
    """``doc_id, text, site``: pages as documents."""
    return pages.select(F.col("page_id").alias("doc_id"), html_text("html").alias("text"), F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1).alias("site"))


def turn_texts(conversations: DataFrame) -> DataFrame:
    """Each turn as a document; its id is built from conversation and turn."""
    return conversations.select((F.col("conv_id") * 1000 + F.col("turn")).alias("doc_id"), "text", "role", "conv_id")


def basket_postings(lineitem: DataFrame) -> DataFrame:
    """Order lines as postings: an order is a document, a part a word; lines are numbered by all their columns."""
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_shipdate")
    return lineitem.select(F.col("l_partkey").cast("string").alias("word"), F.col("l_orderkey").alias("doc_id"), (F.row_number().over(w) - 1).alias("pos"))


def good_documents(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Documents labelled of quality and not toxic."""
    return docs.join(labels.where("quality = 1 and toxic = 0").select("doc_id"), "doc_id", "left_semi")
