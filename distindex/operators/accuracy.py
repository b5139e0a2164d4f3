"""How far the model's document counts and answers are from the measured ones."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.model import presence
from ..functions.text import tokenize


def model_error(docs: DataFrame, by: str | None = None, length: str = "mean") -> DataFrame:
    """``stratum, bucket, words, error``: mean relative error of the expected document counts.

    Shares are refitted in each stratum (a column of ``docs``). Document lengths are the stratum's mean, or
    each document's own; for those, documents are grouped by length and words by count first, so the sum runs over
    pairs of these and not over words and documents. Buckets are ranks 0-9, 10-99, 100-999 and the rest.
    """
    stratum = F.col(by) if by else F.lit("all")
    tokens = tokenize(docs).join(docs.select("doc_id", stratum.alias("stratum")), "doc_id")
    per_doc = tokens.groupBy("stratum", "word", "doc_id").agg(F.count("*").alias("tf"))
    words = per_doc.groupBy("stratum", "word").agg(F.sum("tf").alias("cf"), F.count("*").alias("df"))
    lengths = per_doc.groupBy("stratum", "doc_id").agg(F.sum("tf").alias("n")).groupBy("stratum", "n").agg(F.count("*").alias("d"))
    totals = lengths.groupBy("stratum").agg(F.sum(F.col("n") * F.col("d")).alias("t"), F.sum("d").alias("docs"))
    kept = words.join(totals, "stratum").withColumn("p", F.col("cf") / F.col("t"))
    # ranks within the stratum, by counting how many words are more frequent
    often = kept.groupBy("stratum", "cf").agg(F.count("*").alias("same"))
    ahead = F.coalesce(F.sum("same").over(Window.partitionBy("stratum").orderBy(F.desc("cf")).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    often = often.select("stratum", "cf", ahead.alias("rank"))
    kept = kept.join(often, ["stratum", "cf"])
    if length == "mean":
        expected = kept.withColumn("expected", F.col("docs") * presence("p", F.col("t") / F.col("docs")))
    else:
        pairs = kept.select("stratum", "cf", "p").distinct().join(lengths, "stratum")
        expected = kept.join(pairs.groupBy("stratum", "cf").agg(F.sum(F.col("d") * presence("p", F.col("n"))).alias("expected")), ["stratum", "cf"])
    bucket = F.when(F.col("rank") < 10, 0).when(F.col("rank") < 100, 1).when(F.col("rank") < 1000, 2).otherwise(3).alias("bucket")
    return expected.groupBy("stratum", bucket).agg(F.count("*").alias("words"), F.avg(F.abs(F.col("expected") - F.col("df")) / F.col("df")).alias("error"))
