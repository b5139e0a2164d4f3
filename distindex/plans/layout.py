"""Placement of documents, lists and blocks on disks, as column expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..params import Layout, Topology


def disks(spark: SparkSession, topo: Topology) -> DataFrame:
    """``disk, bus, host`` of the hardware tree."""
    d = spark.range(topo.disks).select(F.col("id").cast("int").alias("disk"))
    return d.select("disk", bus_of("disk", topo).alias("bus"), host_of("disk", topo).alias("host"))


def _div(c, n: int) -> Column:
    c = F.col(c) if isinstance(c, str) else c
    return F.floor(c / F.lit(n)).cast("int")


def bus_of(disk, topo: Topology) -> Column:
    return _div(disk, topo.disks_per_bus)


def host_of(disk, topo: Topology) -> Column:
    return _div(disk, topo.disks_per_host)


def document_disk(doc_id, topo: Topology, how: str = "round_robin", documents: int | None = None) -> Column:
    """Disk of a document: by id in turn, by hash, or by ranges of ``documents`` ids."""
    c = F.col(doc_id) if isinstance(doc_id, str) else doc_id
    if how == "round_robin":
        return F.pmod(c, F.lit(topo.disks)).cast("int")
    if how == "hash":
        return F.pmod(F.xxhash64(c), F.lit(topo.disks)).cast("int")
    if how == "range" and documents:
        return F.least(_div(c * topo.disks, documents), F.lit(topo.disks - 1))
    raise ValueError(f"unknown placement {how}")


def place_documents(docs: DataFrame, topo: Topology, how: str = "round_robin", documents: int | None = None) -> DataFrame:
    """``doc_id, disk, bus, host``; the same for every layout, and without a shuffle."""
    placed = docs.select("doc_id", document_disk("doc_id", topo, how, documents).alias("disk"))
    return placed.select("doc_id", "disk", bus_of("disk", topo).alias("bus"), host_of("disk", topo).alias("host"))


def shard_of(layout: Layout, disk, topo: Topology) -> Column:
    """The index that covers the documents of a disk."""
    return _div(disk, layout.span(topo))


def list_disk(layout: Layout, shard, rank, topo: Topology) -> Column:
    """Home disk of a list: words go round the shard's disks by rank."""
    s = F.col(shard) if isinstance(shard, str) else shard
    r = F.col(rank) if isinstance(rank, str) else rank
    x = layout.span(topo)
    return (s * x + F.pmod(r, F.lit(x))).cast("int")


def is_striped(rank, stripe_frac: float, query_words: float) -> Column:
    """The most frequent words, counted from 1, strictly below the given share of query words."""
    r = F.col(rank) if isinstance(rank, str) else rank
    return (r + 1) < F.lit(float(stripe_frac * query_words))


def block_disk(layout: Layout, home, block_no, topo: Topology) -> Column:
    """Disk of a striped list's block: round the stripe group from the home disk on."""
    h, b = (F.col(x) if isinstance(x, str) else x for x in (home, block_no))
    k = layout.stripe_span(topo)
    first = _div(h, k) * k
    return (first + F.pmod(h - first + b, F.lit(k))).cast("int")
