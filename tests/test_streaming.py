"""Streams give what batches give."""

from pyspark.sql import functions as F

from distindex.functions.text import tokenize
from distindex.params import Layout, Topology
from distindex.streaming import ingest

DATA = "/root/testdata/sf0.001"


def _run(df, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return q


def test_streamed_index_equals_batch(spark, tmp_path):
    docs = spark.read.parquet(f"{DATA}/documents.parquet").select("doc_id", "text")
    docs.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = ingest.read_documents(spark, str(tmp_path / "in"))
    ingest.index_stream(stream, Layout.PER_HOST, Topology(), str(tmp_path / "index"), str(tmp_path / "check")).awaitTermination(120)
    got = ingest.read_index(spark, str(tmp_path / "index")).select("doc_id", "pos", "word")
    want = tokenize(docs)
    assert got.count() == want.count() == 78403 and got.exceptAll(want).count() == 0


def test_running_counts(spark, tmp_path):
    d = spark.createDataFrame([(0, "a b a"), (1, "b")], "doc_id long, text string")
    d.repartition(2).write.parquet(str(tmp_path / "d"))
    _run(ingest.running_counts(ingest.read_documents(spark, str(tmp_path / "d"))), "counts", "complete")
    assert {tuple(r) for r in spark.table("counts").collect()} == {("a", 2, 1), ("b", 2, 2)}


def test_arrivals_and_late_events(spark, tmp_path):
    e = spark.createDataFrame([("2024-01-01 00:10:00",), ("2024-01-01 00:50:00",), ("2024-01-01 09:00:00",)], "ts string").select(F.col("ts").cast("timestamp_ntz").alias("ts"))
    late = spark.createDataFrame([("2024-01-01 00:20:00",), ("2024-01-01 09:30:00",)], "ts string").select(F.col("ts").cast("timestamp_ntz").alias("ts"))
    e.coalesce(1).write.parquet(str(tmp_path / "e"))
    stream = ingest.timed(spark.readStream.schema("ts timestamp_ntz").parquet(str(tmp_path / "e")))
    q = ingest.arrivals(stream).writeStream.format("memory").queryName("arrivals").outputMode("append").option("checkpointLocation", str(tmp_path / "c")).start()
    q.processAllAvailable()
    late.coalesce(1).write.mode("append").parquet(str(tmp_path / "e"))
    q.processAllAvailable()
    q.stop()
    assert [r["n"] for r in spark.table("arrivals").collect()] == [2]  # the event of 00:20 came too late


def test_servers_keep_their_state(spark, tmp_path):
    rows = [(1, "x", 0, 3), (2, "x", 1, 1), (3, "x", 5, 1), (4, "y", 2, 2)]
    spark.createDataFrame(rows, "job_id long, station string, arrival_us long, service_us long").coalesce(1).write.parquet(str(tmp_path / "j"))
    s = spark.readStream.schema("job_id long, station string, arrival_us long, service_us long").parquet(str(tmp_path / "j"))
    _run(ingest.fcfs_stream(s), "served")
    assert {(r["job_id"], r["finish"]) for r in spark.table("served").collect()} == {(1, 3), (2, 4), (3, 6), (4, 4)}


def test_static_join_and_dedup(spark, tmp_path):
    spark.createDataFrame([(0, "a"), (1, "zz")], "query_id long, word string").write.parquet(str(tmp_path / "q"))
    index = spark.createDataFrame([("a", 7), ("b", 8)], "word string, doc_id long")
    s = spark.readStream.schema("query_id long, word string").parquet(str(tmp_path / "q"))
    _run(ingest.enrich(s, index), "hits")
    assert [(r["query_id"], r["doc_id"]) for r in spark.table("hits").collect()] == [(0, 7)]
    d = spark.createDataFrame([(1, "a"), (1, "a"), (2, "b")], "doc_id long, text string").withColumn("ts", F.lit("2024-01-01 00:00:00").cast("timestamp"))
    d.coalesce(1).write.parquet(str(tmp_path / "u"))
    _run(ingest.unique(spark.readStream.schema(d.schema).parquet(str(tmp_path / "u")), ["doc_id"]), "unique")
    assert spark.table("unique").count() == 2
