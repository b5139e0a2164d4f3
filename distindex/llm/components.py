"""Connected components of an edge table by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import forget, save


def _towards_least(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Hang every larger neighbour of a node on the least node it sees."""
    both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = save(both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")), "least")
    return both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")), least


def _flatten(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Hang a node and all its smaller neighbours on the least of them."""
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u <> v")
    least = save(down.groupBy("u").agg(F.min("v").alias("m")), "least")
    rest = down.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return rest.union(least.select("u", F.col("m").alias("v"))).distinct(), least


def _mark(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.expr("bit_xor(xxhash64(u, v))")).first())


def components(edges: DataFrame) -> DataFrame:
    """``edges(u long, v long)`` to ``(node, root)``: root is the least node reachable.

    Nodes that only have loops, or none at all, do not appear. Each round is written
    to the shared folder. No group is gathered in one task: minima are pre-aggregated
    and written, so that the joins that follow are of the kind whose hot keys Spark splits.
    """
    table = save(edges.select("u", "v").where("u <> v").distinct(), "edges")
    mark = _mark(table)
    while True:
        nearer, first = _towards_least(table)
        flat, second = _flatten(nearer)
        after = save(flat, "edges")
        seen = _mark(after)
        forget(table, first, second)
        table = after
        if seen == mark:
            return table.select(F.col("u").alias("node"), F.col("v").alias("root"))
        mark = seen
