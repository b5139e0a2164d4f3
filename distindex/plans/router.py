"""Where keywords live and which subquery goes first."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.model import expected_answers
from ..params import Exec, Layout, Topology
from . import layout as place


def home_site(query_id, topo: Topology) -> Column:
    """The host at which a query arrives."""
    c = F.col(query_id) if isinstance(query_id, str) else query_id
    return F.pmod(c, F.lit(topo.hosts)).cast("int")


def route(queries: DataFrame, vocab: DataFrame, topo: Topology) -> DataFrame:
    """``query_id, rank, host, df, cf``: distinct keywords with the host that owns their list in the global layout."""
    q = queries.select("query_id", "rank").distinct().join(vocab.select("rank", "df", "cf"), "rank", "left")
    owner = place.host_of(place.list_disk(Layout.GLOBAL, F.lit(0), "rank", topo), topo)
    return q.select("query_id", "rank", owner.alias("host"), F.coalesce("df", F.lit(0)).alias("df"), F.coalesce("cf", F.lit(0)).alias("cf"))


def _tie(seed: int) -> Column:
    return F.md5(F.concat_ws(":", F.col("query_id").cast("string"), F.col("host").cast("string"), F.lit(str(seed))).cast("binary"))


def pick_phase1(routes: DataFrame, pick: Exec, tie: str = "hash", seed: int = 0) -> DataFrame:
    """``routes`` with ``phase``: 1 for what goes first, 2 for the rest.

    Rarest first sends the keyword with the shortest list (of equal ones the higher rank);
    widest first sends the host with most keywords, with ties at random or by hash; widest rarest
    breaks those ties by the shorter lists.
    """
    if pick is Exec.RAREST_FIRST:
        w = Window.partitionBy("query_id").orderBy("df", F.desc("rank"))
        return routes.withColumn("phase", F.when(F.row_number().over(w) == 1, 1).otherwise(2))
    hosts = routes.groupBy("query_id", "host").agg(F.count("*").alias("n_kw"), F.sum("df").alias("sum_df"))
    loose = F.rand(seed) if tie == "random" else _tie(seed)
    order = [F.desc("n_kw"), "sum_df", "host"] if pick is Exec.WIDEST_RAREST else [F.desc("n_kw"), loose, "host"]
    first = hosts.withColumn("nr", F.row_number().over(Window.partitionBy("query_id").orderBy(*order)))
    return routes.join(first.select("query_id", "host", "nr"), ["query_id", "host"]).withColumn("phase", F.when(F.col("nr") == 1, 1).otherwise(2)).drop("nr")


def choose_exec(queries: DataFrame, shares: DataFrame, words: float, documents: float, threshold_docs: float) -> DataFrame:
    """``query_id, exec``: the plain split where the expected answer is small, else rarest first."""
    e = expected_answers(queries, shares, words, documents)
    return e.select("query_id", F.when(F.col("expected") <= threshold_docs, Exec.SPLIT_AND.value).otherwise(Exec.RAREST_FIRST.value).alias("exec"))
