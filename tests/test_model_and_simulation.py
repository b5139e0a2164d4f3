"""Golden values of the model, queueing identities, and the published orderings."""

import math

import pytest
from pyspark.sql import functions as F

from distindex.functions import model
from distindex.functions.stats import t_quantile
from distindex.operators import cost as costs
from distindex.params import CorpusParams, CostParams, Exec, Layout, Topology
from distindex.plans import experiments
from distindex.simulate import Config, Run, simulate


def test_word_shares(spark):
    r = spark.range(1_815_322).agg(F.sum(model.word_share("id")), *[F.max(F.when(F.col("id") == k, model.word_share("id"))) for k in range(3)]).first()
    assert abs(r[0] - 1.000000441) < 1e-8
    assert all(abs(a - b) < 5e-9 for a, b in zip(r[1:], (0.01419515, 0.01233338, 0.01098518)))
    c = model.coverage(spark.range(1_815_322).select(F.col("id").alias("rank"), model.word_share("id").alias("share")), 1_815_322, [0.01]).first()
    assert abs(c["share"] - 0.946809) < 1e-5


def test_expected_answers_and_lists(spark):
    got = {(r["u"], r["k"]): r["expected"] for r in model.expected_answers_average(spark, [0.005, 0.01, 0.02, 0.05], [1, 2, 5]).collect()}
    for key, want in {(0.005, 1): 219441, (0.01, 2): 23524, (0.01, 5): 155.7, (0.02, 5): 7.2, (0.05, 2): 1229}.items():
        assert abs(got[key] - want) <= max(0.05, want * 2e-3)
    p, t = CorpusParams(), Topology()
    for layout, want in ((Layout.GLOBAL, (138748, 65809, 14054, 1352)), (Layout.PER_HOST, (34687, 16453, 3514, 338)), (Layout.PER_DISK, (4336, 2057, 440, 43))):
        rows = model.expected_lists(spark, layout, p, t, CostParams()).where("rank in (0, 9, 99, 999)").orderBy("rank").collect()
        assert tuple(r["blocks"] for r in rows) == want
    assert model.choose_share(spark, 150.0, 5, [0.005, 0.01, 0.02]).first()["u"] == 0.01
    diff = spark.range(p.query_words).select(F.max(F.abs(model.presence(model.word_share("id"), 12000) / model.presence(model.word_share("id"), 12000, True) - 1))).first()[0]
    assert diff < 3e-5
    assert abs(model.singleton_hosts(5, 4) - 1.582) < 1e-3
    with pytest.raises(ValueError):
        CorpusParams(vocabulary=10, query_vocab_frac=0.01).query_words


def test_stripe_bounds(spark):
    x = spark.range(1).select(model.stripe_bounds(F.lit(6.0), F.lit(40.0), F.lit(4)).alias("x")).first()["x"]
    assert (x["unstriped"], x["best"], x["worst"], x["extra_work"], x["gains"]) == (46.0, 16.0, 64.0, 18.0, True)


def test_quadratic_fit_is_exact_on_a_quadratic(spark):
    v = spark.range(500).select(F.col("id").alias("rank"), F.exp(9 - 0.5 * F.ln(F.col("id") + 1.0) - 0.05 * F.pow(F.ln(F.col("id") + 1.0), F.lit(2.0))).alias("cf"))
    f = model.fit_rank_curve(v).first()
    assert all(abs(a - b) < 1e-6 for a, b in zip((f["c0"], f["c1"], f["c2"], f["r2"]), (9, -0.5, -0.05, 1)))
    assert model.fit_rank_curve(v, 1).first()["r2"] < f["r2"]


def test_rank_curve_of_parts_takes_all_of_them(spark, tmp_path):
    import duckdb

    from distindex import registry

    con = duckdb.connect()
    con.sql("CREATE TABLE lineitem AS SELECT p AS l_partkey FROM range(120000) a(p), range(30) b(i) WHERE i <= hash(p) % 7 OR p % 1000 = i")
    con.sql(f"COPY lineitem TO '{tmp_path}/lineitem.parquet' (FORMAT parquet)")
    got = registry.queries()["rank_curve_lineitem"](spark, str(tmp_path)).first()
    want = con.sql(registry.oracles()["rank_curve_lineitem"]).fetchall()[0]
    assert got["n"] == 120_000 and tuple(got) == pytest.approx(want, abs=2e-6)


def test_t_quantiles():
    assert abs(t_quantile(2) - 2.91999) < 1e-4 and abs(t_quantile(10) - 1.81246) < 1e-4 and abs(t_quantile(1) - 6.31375) < 1e-4 and abs(t_quantile(5, 0.95) - 2.57058) < 1e-4


def test_fcfs_and_batches(spark):
    j = spark.createDataFrame([(1, 0, 3), (2, 1, 1), (3, 5, 1)], "job long, a long, s long").withColumn("station", F.lit("x"))
    for per_range in (1, 3, 100):
        assert [r["finish"] for r in costs.fcfs(j, "station", "a", "s", ["job"], per_range).orderBy("job").collect()] == [3, 4, 6]
    import random

    rnd = random.Random(2)
    rows, free, want, at = [], {}, {}, 0
    for i in range(300):
        at += rnd.randint(0, 4)
        st, s = rnd.choice("ab"), rnd.randint(0, 6)
        rows.append((i, at, s, st))
        free[st] = max(at, free.get(st, 0)) + s
        want[i] = free[st]
    j = spark.createDataFrame(rows, "job long, a long, s long, station string")
    assert {r["job"]: r["finish"] for r in costs.fcfs(j, "station", "a", "s", ["job"], 50).collect()} == want
    b = spark.createDataFrame([("r", i + 1, float(i // 2 + 1)) for i in range(6)], "run string, n long, response double")
    r = costs.batch_ci(b, 2).first()
    assert r["batches"] == 3 and r["mean"] == 2 and abs(r["half_width"] - 1.686) < 1e-3


def test_one_query_follows_the_critical_path():
    cost = CostParams()
    c = Config("x", Layout.GLOBAL, Exec.SPLIT_AND)
    run = Run(c, 1, population=1, queries=[[8]]).run()  # word 8 is on host 1; the query arrives at host 0
    size = int(run.lists.blocks[8]) * 512
    hold = 6 + math.ceil(size / 32768) * 4 + cost.transmit(10.4, size)
    answer = run.lists.answers([8], 667260) * 4
    want = cost.cpu(50_000) + cost.transmit(10, 1024) + 0.1 + cost.cpu(15_000) + hold + cost.cpu(10 * size) + cost.transmit(10, answer) + 0.1 + cost.cpu(answer)
    assert abs(run.responses[0] - want) < 1e-6


@pytest.fixture(scope="module")
def base(spark):
    return experiments.model_run(spark, "base", seeds=2, most_queries=2000).cache()


def test_operational_laws(base):
    p = base.groupBy("layout", "seed").pivot("metric").agg(F.first("value")).collect()
    for r in p:
        ended = r["throughput"] * r["mean_response_s"]
        assert abs(r["jobs"] - 16) < 1e-6  # a closed system of 16, with the time of queries under way at the end
        assert abs(ended + r["jobs_under_way"] - 16) < 1e-6 and r["jobs_under_way"] >= 0
        assert max(r["disk_util"], r["bus_util"], r["cpu_util"], r["lan_util"]) <= 100.0001


def test_published_orderings(base):
    holds = {r["claim"]: r["holds"] for r in experiments.shape_report(base).collect()}
    for claim in ("the plain global layout answers slowest", "the plain global layout is bound by the LAN", "the LAN is used less from plain over rarest to widest and widest-rarest first"):
        assert holds[claim], claim


def test_seeds_repeat(spark):
    c = [Config("a", most_queries=200)]
    assert simulate(spark, c, 1).collect() == simulate(spark, c, 1).collect()


def test_keywords_and_striping(spark):
    run = lambda **k: Run(Config("x", most_queries=600, **k), 1).run().measure()
    r = [run(layout=Layout.PER_HOST, corpus=CorpusParams(keywords=k))["response_s"] for k in (1, 2, 10)]
    assert r[0] > r[1] and r[2] > r[1]
    flat = [run(layout=Layout.PER_DISK, cost=CostParams(stripe_frac=s))["throughput"] for s in (0, 1)]
    assert flat[0] == flat[1]
    fast = [run(layout=Layout.GLOBAL, exec=Exec.SPLIT_AND, cost=CostParams(lan_mbits=100.0, stripe_frac=s))["throughput"] for s in (0, 0.01)]
    assert fast[1] > 1.2 * fast[0]
    one = Topology(16, 1, 2)
    bus, host = (run(layout=x, topo=one)["response_s"] for x in (Layout.PER_BUS, Layout.PER_HOST))
    assert bus == host


def _ended(**k):
    r = Run(Config("x", **k), 1).run()
    assert r.stopped == "interval"
    return r.measure()


def test_striping_against_published_gains():
    """1 % of the query words striped lifts the per-host layout by about 60 %; as all are, layouts approach the per-disk one."""
    thr = lambda layout, frac, lan=10.0: _ended(layout=layout, exec=Exec.SPLIT_AND if layout is Layout.GLOBAL else Exec.LOCAL_AND, cost=CostParams(stripe_frac=frac, lan_mbits=lan))["throughput"]
    assert 1.4 < thr(Layout.PER_HOST, 0.01) / thr(Layout.PER_HOST, 0) < 1.75
    assert 1.4 < thr(Layout.GLOBAL, 0.01, 100.0) / thr(Layout.GLOBAL, 0, 100.0) < 1.9
    assert thr(Layout.GLOBAL, 0.01) / thr(Layout.GLOBAL, 0) < 1.2
    limit = thr(Layout.PER_DISK, 1.0)
    assert all(abs(thr(x, 1.0) / limit - 1) < 0.05 for x in (Layout.PER_BUS, Layout.PER_HOST))


def test_slow_seeks_on_sixteen_hosts_against_published_responses():
    cost, topo = CostParams(lan_mbits=100.0, seek_ms=80.0), Topology(16, 1, 2)
    want = {"per_disk": 27.1, "per_bus": 15.0, "per_host": 15.0, "global": 10.8, "rarest_first": 10.2}
    for name, published in want.items():
        layout, how = experiments.COLUMNS[name]
        m = _ended(layout=layout, exec=how, topo=topo, cost=cost)
        assert abs(m["response_s"] / published - 1) < 0.15 and m["hosts_touched"] <= 16, name
        assert max(m[f"{d}_util"] for d in ("disk", "bus", "cpu", "lan")) <= 100.0001


def test_open_system():
    m = Run(Config("x", Layout.PER_HOST, most_queries=2000, cost=CostParams(open_rate=1.0)), 1).run().measure()
    assert 0.8 < m["throughput"] < 1.2 and m["response_s"] < 2  # far from saturation: what arrives is answered
