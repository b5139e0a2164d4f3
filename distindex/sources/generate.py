"""Synthetic corpora and queries drawn from the word model."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..functions.model import PUBLISHED, Curve


def cumulative(vocabulary: int, curve: Curve = PUBLISHED) -> np.ndarray:
    """Running sum of the word distribution by rank; rebuilt in tasks from five numbers."""
    x = np.log(np.arange(1, vocabulary + 1))
    c = np.cumsum(np.exp(curve.c0 + x * (curve.c1 + curve.c2 * x)) / curve.norm)
    return c / c[-1]


def synthetic_documents(spark: SparkSession, documents: int, words: int, vocabulary: int, seed: int = 0, curve: Curve = PUBLISHED) -> DataFrame:
    """``doc_id, pos, rank``: independent draws, ``words`` to a document."""

    @F.pandas_udf("long")
    def draw(frames: Iterator[pd.Series]) -> Iterator[pd.Series]:
        c = cumulative(vocabulary, curve)
        for u in frames:
            yield pd.Series(np.searchsorted(c, u.to_numpy(), side="right").clip(0, vocabulary - 1))

    rows = spark.range(documents * words).select(F.floor(F.col("id") / words).cast("long").alias("doc_id"), (F.col("id") % words).cast("int").alias("pos"), F.rand(seed).alias("u"))
    return rows.select("doc_id", "pos", draw("u").alias("rank"))


def synthetic_queries(spark: SparkSession, n: int, k: int, query_words: int, seed: int = 0) -> DataFrame:
    """``query_id, rank``: k uniform keywords each, repeats dropped."""
    q = spark.range(n * k).select(F.floor(F.col("id") / k).cast("long").alias("query_id"), F.floor(F.rand(seed) * query_words).cast("long").alias("rank"))
    return q.distinct()


class _Docs(InputPartition):
    def __init__(self, first: int, last: int):
        super().__init__((first, last))
        self.first, self.last = first, last


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.docs, self.words = int(options.get("documents", 1000)), int(options.get("words", 100))
        self.vocabulary, self.seed, self.parts = int(options.get("vocabulary", 10000)), int(options.get("seed", 0)), int(options.get("partitions", 8))

    def partitions(self):
        cuts = [self.docs * i // self.parts for i in range(self.parts + 1)]
        return [_Docs(a, b) for a, b in zip(cuts, cuts[1:]) if b > a]

    def read(self, part):
        c = cumulative(self.vocabulary)
        for doc in range(part.first, part.last):
            draws = np.random.default_rng((self.seed, doc)).random(self.words)
            ranks = np.searchsorted(c, draws, side="right").clip(0, self.vocabulary - 1)
            yield doc, " ".join(f"w{r}" for r in ranks)


class SyntheticCorpus(DataSource):
    """``spark.read.format("synthetic_corpus")`` with options documents, words, vocabulary, seed and partitions."""

    @classmethod
    def name(cls):
        return "synthetic_corpus"

    def schema(self):
        return "doc_id bigint, text string"

    def reader(self, schema):
        return _Reader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(SyntheticCorpus)
