"""The facade, the SQL surface, and the registered queries against their SQL at the smallest size."""

from collections import Counter

import duckdb
import pytest

from distindex import engine, registry
from distindex.params import Layout, Topology
from distindex.plans import experiments

DATA = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def _rounded(x):
    return round(x, 4) if isinstance(x, float) else x


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from read_parquet('{DATA}/{t}.parquet')")
    return c


@pytest.mark.parametrize("name", sorted(registry.oracles()))
def test_registered(spark, con, name):
    df = registry.queries()[name](spark, DATA)
    rel = con.sql(registry.oracles()[name])
    columns = sorted(df.columns)
    assert sorted(rel.columns) == columns
    at = [rel.columns.index(c) for c in columns]
    want = Counter(tuple(_rounded(r[i]) for i in at) for r in rel.fetchall())
    assert Counter(tuple(_rounded(r[c]) for c in columns) for r in df.collect()) == want


def test_facade(spark):
    index = engine.open(spark, DATA, layout=Layout.GLOBAL)
    words = ["the", "of", index.corpus.vocab.where("rank = 400").first()["word"]]
    a = {r["doc_id"] for r in index.search(f"{words[0]} AND {words[1]}").answers.collect()}
    b = {r["doc_id"] for r in engine.Index(index.corpus, Layout.PER_DISK).search(" ".join(words[:2])).answers.collect()}
    assert a == b and a
    assert {r["doc_id"] for r in index.search([f"({words[0]} AND {words[1]}) OR {words[2]}"]).answers.collect()} >= a
    assert index.search("nosuchword AND " + words[0]).answers.count() == 0
    assert index.explain(words[2]).first()["rank"] == 400
    assert index.fragmentation().first()["wasted_bytes"] > 0 and index.skew().count() == index.corpus.words
    assert engine.recommended(index.corpus).blocks().where("shard < 0").count() == 0
    m = engine.Model.fit(index.corpus, 200)
    assert m.lists(Layout.PER_HOST).count() == m.corpus.query_words
    assert engine.Model.published(spark).choose_share(150.0, 5, [0.005, 0.01]).first()["u"] == 0.01


def test_sql_views(spark):
    engine.open(spark, DATA).views()
    got = spark.sql("""
        SELECT doc_id FROM lists JOIN vocab USING (rank)
        JOIN (SELECT word FROM parse_query('the AND of')) USING (word)
        GROUP BY doc_id HAVING count(*) = 2""")
    want = engine.open(spark, DATA).search("the AND of").answers
    assert got.exceptAll(want.select("doc_id")).count() == 0 and got.count() == want.count() > 0
    assert spark.sql("SELECT count(DISTINCT host) FROM topology").first()[0] == 4


def test_workloads_run_from_both_sources(spark):
    m = experiments.run(spark, "load", sweep=(1, 4), most_queries=200)
    assert m.select("layout").distinct().count() == 5 and m.where("metric = 'throughput' and value <= 0").count() == 0
    t = experiments.run(spark, "base", "documents", DATA, n=20)
    assert t.select("layout").distinct().count() == 7 and t.where("x_max <= 0").count() == 0
    x = {r["layout"]: r["x_max"] for r in t.collect()}
    assert x["per_host"] > 0


def test_sweeps_reproduce_what_is_reported(spark):
    load = experiments.model_run(spark, "load", sweep=(4, 32), most_queries=1500)
    r = {(x["sweep_value"], x["layout"]): x["value"] for x in load.where("metric = 'response_s'").collect()}
    assert r[("32", "per_host")] < r[("32", "per_disk")] < r[("32", "global")]
    x = {(y["sweep_value"], y["layout"]): y["value"] for y in load.where("metric = 'throughput'").collect()}
    assert x[("32", "global")] < 1.25 * x[("4", "global")]
    seek = experiments.model_run(spark, "seek", sweep=(6, 40), most_queries=1200)
    r = {(y["sweep_value"], y["layout"]): y["value"] for y in seek.where("metric = 'response_s'").collect()}
    rise = {k: r[("40", k)] / r[("6", k)] for k in ("per_disk", "per_bus", "per_host")}
    assert rise["per_disk"] > rise["per_bus"] > rise["per_host"]
    words = experiments.model_run(spark, "keywords", sweep=(3, 20), most_queries=800)
    r = {(y["sweep_value"], y["layout"]): y["value"] for y in words.where("metric = 'response_s'").collect()}
    assert r[("3", "rarest_first")] < r[("3", "global")] and r[("20", "rarest_first")] > r[("20", "global")]
    far = experiments.model_run(spark, "hosts16", sweep=(80,), most_queries=1200)
    r = {y["layout"]: y["value"] for y in far.where("metric = 'response_s'").collect()}
    assert r["rarest_first"] < r["per_host"] < r["per_disk"]
    assert Topology(16, 1, 2).disks == 32
