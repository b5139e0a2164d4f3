"""Incremental indexing and arrival statistics as streams."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.text import tokenize
from ..params import Layout, Topology
from ..plans import layout as place


def read_documents(spark: SparkSession, folder: str, schema: str = "doc_id bigint, text string", files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(folder)


def index_stream(docs: DataFrame, layout: Layout, topo: Topology, path: str, checkpoint: str) -> StreamingQuery:
    """Append ``shard, word, doc_id, pos`` files by shard for each micro-batch of documents.

    Words stay words: ranks change as the corpus grows and are joined from the vocabulary at
    query time. A batch that is run again replaces its own folder.
    """
    placed = tokenize(docs).withColumn("shard", place.shard_of(layout, place.document_disk("doc_id", topo), topo))

    def write(batch: DataFrame, number: int) -> None:
        batch.sortWithinPartitions("shard", "word", "doc_id", "pos").write.mode("overwrite").partitionBy("shard").parquet(f"{path}/batch={number}")

    return placed.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def read_index(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.option("basePath", path).parquet(f"{path}/batch=*").drop("batch")


def running_counts(docs: DataFrame) -> DataFrame:
    """``word, cf, df`` so far; for update or complete mode."""
    rows = docs.select(F.array_sort(_words()).alias("w"))  # in order, a change marks a word's first occurrence in its document
    seen = rows.select(F.inline(F.transform("w", lambda x, i: F.struct(x.alias("word"), ((i == 0) | (F.get("w", i - 1) != x)).cast("long").alias("first")))))
    return seen.groupBy("word").agg(F.count("*").alias("cf"), F.sum("first").alias("df"))


def _words():
    from ..functions.text import words

    return words("text")


def timed(events: DataFrame, late: str | None = "2 hours") -> DataFrame:
    """Events with ``ts`` as an instant, and a watermark if wanted."""
    e = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return e.withWatermark("ts", late) if late else e


def arrivals(events: DataFrame, kind: str = "tumbling", width: str = "1 hour", step: str = "15 minutes", gap: str = "30 minutes") -> DataFrame:
    """Query arrivals by window (``begin, n``), the offered load of an open system; sessions go by user."""
    if kind == "session":
        w = events.groupBy(F.session_window("ts", gap).alias("w"), "user_id")
        return w.agg(F.count("*").alias("n")).select(F.col("w.start").alias("begin"), F.col("w.end").alias("until"), "user_id", "n")
    window = F.window("ts", width) if kind == "tumbling" else F.window("ts", width, step)
    return events.groupBy(window.alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("begin"), "n")


def unique(docs: DataFrame, by: list[str], late: str = "2 hours", ts: str = "ts") -> DataFrame:
    """First copy of repeated documents within the watermark."""
    return docs.withWatermark(ts, late).dropDuplicatesWithinWatermark(by)


def enrich(queries: DataFrame, index: DataFrame, on: str = "word") -> DataFrame:
    """Arriving keywords joined with a static index."""
    return queries.join(index, on)


def fcfs_stream(jobs: DataFrame, station: str = "station", arrival: str = "arrival_us", service: str = "service_us") -> DataFrame:
    """First-come, first-served servers over a stream: the state is the time each becomes free."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        free = state.get[0] if state.exists else 0
        rows = pd.concat(list(frames)).sort_values([arrival, "job_id"])
        starts = []
        for a, s in zip(rows[arrival], rows[service]):
            start = max(int(a), free)
            free = start + int(s)
            starts.append(start)
        state.update((free,))
        yield pd.DataFrame({"station": key[0], "job_id": rows["job_id"].to_numpy(), "start": starts, "finish": [x + int(s) for x, s in zip(starts, rows[service])]})

    return jobs.groupBy(station).applyInPandasWithState(step, "station string, job_id long, start long, finish long", "free long", "append", GroupStateTimeout.NoTimeout)
