"""The experiment workloads: model runs and runs on the given tables."""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import cost as costs
from ..operators import search
from ..operators.index import Corpus, fragmentation, list_stats, union_layouts
from ..params import CorpusParams, CostParams, Exec, Layout, Topology
from ..simulate import Config, Measured, simulate
from ..sources import tables
from . import query as lang

#: The columns of the comparison: layout and way to run.
COLUMNS = {
    "per_disk": (Layout.PER_DISK, Exec.LOCAL_AND),
    "per_bus": (Layout.PER_BUS, Exec.LOCAL_AND),
    "per_host": (Layout.PER_HOST, Exec.LOCAL_AND),
    "global": (Layout.GLOBAL, Exec.SPLIT_AND),
    "rarest_first": (Layout.GLOBAL, Exec.RAREST_FIRST),
    "widest_first": (Layout.GLOBAL, Exec.WIDEST_FIRST),
    "widest_rarest": (Layout.GLOBAL, Exec.WIDEST_RAREST),
}
MAIN = ("per_disk", "per_bus", "per_host", "global", "rarest_first")


@dataclass(frozen=True)
class Workload:
    sweep_name: str
    sweep: tuple
    columns: tuple[str, ...] = MAIN
    topo: Topology = Topology()
    cost: CostParams = CostParams()
    extra: tuple = ({},)  # further changes of the cost parameters, each a curve of its own


WORKLOADS: dict[str, Workload] = {
    "base": Workload("base", ("base",), tuple(COLUMNS)),
    "vocabulary": Workload("query_vocab_frac", (0.0025, 0.005, 0.01, 0.02, 0.04)),
    "seek": Workload("seek_ms", (2, 6, 10, 20, 40, 60, 80, 100)),
    "load": Workload("multiprogram", (1, 2, 4, 8, 16, 32)),
    "stripe": Workload("stripe_frac", (0.0, 0.001, 0.01, 0.1, 0.5, 1.0), ("per_disk", "per_bus", "per_host", "global", "rarest_first"), extra=({}, {"lan_mbits": 100.0})),
    "keywords": Workload("keywords", (1, 2, 3, 5, 8, 10, 15, 20), (*MAIN, "adaptive")),
    "hosts16": Workload("seek_ms", (2, 6, 20, 40, 60, 80), MAIN, Topology(16, 1, 2), CostParams(lan_mbits=100.0)),
    "caveats": Workload("option", ("none", "documents", "pipeline", "early_stop", "broadcast", "open"), ("per_host", "global", "rarest_first")),
}


def configs(name: str, cost: CostParams | None = None, corpus: CorpusParams = CorpusParams(), most_queries: int | None = None, sweep: tuple | None = None) -> list[tuple[str, str, str, Config]]:
    """``(sweep value, column, variant, configuration)`` of a workload."""
    w = WORKLOADS[name]
    out = []
    for value in sweep or w.sweep:
        for column in w.columns:
            layout, how = COLUMNS.get(column, (Layout.GLOBAL, Exec.ADAPTIVE))
            for changes in w.extra:
                c, k = (cost or w.cost).with_(**changes), corpus
                if w.sweep_name == "query_vocab_frac":
                    k = replace(k, query_vocab_frac=value)
                elif w.sweep_name == "keywords":
                    k = replace(k, keywords=value)
                elif w.sweep_name == "option":
                    c = c.with_(**{"none": {}, "documents": {"doc_fetch_bytes": 4096}, "pipeline": {"pipeline": True}, "early_stop": {"early_stop_frac": 0.5}, "broadcast": {"broadcast": True}, "open": {"open_rate": 1.0}}[value])
                elif w.sweep_name != "base":
                    c = c.with_(**{w.sweep_name: value})
                variant = ",".join(f"{a}={b:g}" for a, b in changes.items())
                out.append((str(value), column, variant, Config(f"{value}|{column}|{variant}", layout, how, w.topo, c, k, most_queries=most_queries)))
    return out


def model_run(spark: SparkSession, name: str, seeds: int = 1, **options) -> DataFrame:
    """``workload, sweep_name, sweep_value, layout, variant, seed, metric, value`` by simulation."""
    rows = configs(name, **options)
    found = simulate(spark, [c for *_, c in rows], seeds)
    part = F.split("config_id", r"\|")
    return found.select(F.lit(name).alias("workload"), F.lit(WORKLOADS[name].sweep_name).alias("sweep_name"), part[0].alias("sweep_value"), part[1].alias("layout"), part[2].alias("variant"), "seed", "metric", "value")


def traces(corpus: Corpus, queries: DataFrame, topo: Topology = Topology(), cost: CostParams = CostParams()) -> dict[str, search.Result]:
    """Results of all columns of the comparison on a real corpus."""
    out = {}
    for name, (layout, how) in COLUMNS.items():
        out[name] = search.run(how, corpus.index(layout, topo), queries, corpus.vocab, layout, topo, cost)
    return out


def table_run(corpus: Corpus, u: float = 0.0025, n: int = 200, k: int = 5, topo: Topology = Topology(), cost: CostParams = CostParams(), columns: tuple[str, ...] = tuple(COLUMNS)) -> DataFrame:
    """``layout, device, ms_per_query, x_max, r_min, bottleneck``: measured demands and closed-system bounds on real lists."""
    queries = lang.portable_queries(corpus.spark, n, k, corpus.query_words(u))
    out = None
    for name in columns:
        layout, how = COLUMNS[name]
        result = search.run(how, corpus.index(layout, topo), queries, corpus.vocab, layout, topo, cost)
        reads = costs.fetches(queries, list_stats(corpus.index(layout, topo), cost), layout, topo, cost, corpus.query_words(u))
        d = costs.demand(reads, result.trace, topo, cost)
        bounds = costs.operational_bounds(d, topo.hosts * cost.multiprogram, topo)
        per = d.groupBy("device").agg((F.sum("ms") / n).alias("ms_per_query")).join(F.broadcast(bounds)).withColumn("layout", F.lit(name))
        out = per if out is None else out.unionByName(per)
    return out


def measured_lists(corpus: Corpus, layout: Layout, u: float, topo: Topology = Topology(), cost: CostParams = CostParams()) -> Measured:
    """What the simulator needs of real lists: the query words are a bounded share of the vocabulary."""
    n, shards = corpus.query_words(u), layout.shards(topo)
    rows = list_stats(corpus.index(layout, topo).where(F.col("rank") < n), cost).select("shard", "rank", "blocks").toArrow()
    blocks = np.zeros((shards, n), np.int64)
    blocks[rows.column("shard").to_numpy(), rows.column("rank").to_numpy()] = rows.column("blocks").to_numpy()
    df = corpus.vocab.where(F.col("rank") < n).orderBy("rank").select("df").toArrow().column("df").to_numpy()
    return Measured(tuple(map(tuple, blocks.tolist())), tuple((df / corpus.documents).tolist()), corpus.documents)


def measured_run(corpus: Corpus, u: float = 0.0025, k: int = 5, seeds: int = 1, topo: Topology = Topology(), cost: CostParams = CostParams(), columns: tuple[str, ...] = tuple(COLUMNS)) -> DataFrame:
    """The closed simulation on the lists of a real corpus: ``layout, seed, metric, value``."""
    shape = CorpusParams(corpus.documents, max(1, corpus.tokens // max(1, corpus.documents)), corpus.words, k, corpus.query_words(u) / corpus.words)
    lists = {x: measured_lists(corpus, x, u, topo, cost) for x in {COLUMNS[c][0] for c in columns}}
    found = simulate(corpus.spark, [Config(c, *COLUMNS[c], topo, cost, shape, measured=lists[COLUMNS[c][0]]) for c in columns], seeds)
    return found.withColumnRenamed("config_id", "layout")


def conservation(corpus: Corpus, topo: Topology = Topology(), cost: CostParams = CostParams()) -> DataFrame:
    """``layout, entries, lists, blocks, wasted_bytes``: equal entries, waste growing with the number of shards."""

    def one(layout: Layout) -> DataFrame:
        s = list_stats(corpus.index(layout, topo), cost)
        return fragmentation(s, cost).join(F.broadcast(s.agg(F.sum("entries").alias("entries"))))

    return union_layouts(one)


def run(spark: SparkSession, workload: str, source: str = "model", sf_dir: str | None = None, **options) -> DataFrame:
    """A workload by simulation of the published corpus (``model``), or measured on ``documents`` or ``lineitem``."""
    if source == "model":
        return model_run(spark, workload, **options)
    if source == "lineitem":
        corpus = Corpus.from_postings(tables.basket_postings(tables.table(spark, sf_dir, "lineitem")))
    else:
        corpus = Corpus.from_table(spark, sf_dir, source)
    w = WORKLOADS[workload]
    columns = tuple(c for c in w.columns if c in COLUMNS)
    out = None
    for value in w.sweep:
        more = dict(options)
        if w.sweep_name == "query_vocab_frac":
            more["u"] = value
        elif w.sweep_name == "keywords":
            more["k"] = value
        elif w.sweep_name not in ("base", "option"):
            more["cost"] = w.cost.with_(**{w.sweep_name: value})
        rows = table_run(corpus, topo=w.topo, columns=columns, **more).withColumn("sweep_value", F.lit(str(value)))
        out = rows if out is None else out.unionByName(rows)
    return out.select(F.lit(workload).alias("workload"), F.lit(w.sweep_name).alias("sweep_name"), "sweep_value", "layout", "device", "ms_per_query", "x_max", "r_min", "bottleneck")


def answers_by_length(corpus: Corpus, lengths: tuple[int, ...] = (1, 2, 3, 5, 8), shares: tuple[float, ...] = (0.0025,), n: int = 200) -> DataFrame:
    """``u, k, queries, empty, mean_docs``: how answers shrink with more keywords, for several query vocabularies.

    One plan for the whole grid: a cell's queries are rows of one table.
    """
    cells = [(u, k) for u in shares for k in lengths]
    q = None
    for i, (u, k) in enumerate(cells):
        mine = lang.portable_queries(corpus.spark, n, k, corpus.query_words(u)).select((F.col("query_id") + i * n).alias("query_id"), "rank")
        q = mine if q is None else q.unionByName(mine)
    docs = corpus.conjunction(q).groupBy("query_id").agg(F.count("*").alias("docs"))
    grid = corpus.spark.createDataFrame([(i, u, k) for i, (u, k) in enumerate(cells)], "cell long, u double, k int")
    per = docs.groupBy(F.floor(F.col("query_id") / n).alias("cell")).agg(F.count("*").alias("met"), F.sum("docs").alias("docs"))
    met, found = F.coalesce("met", F.lit(0)), F.coalesce("docs", F.lit(0))
    return grid.join(per, "cell", "left").select("u", "k", F.lit(n).cast("long").alias("queries"), (n - met).cast("long").alias("empty"), (found / n).alias("mean_docs"))


def open_replay(corpus: Corpus, arrivals: DataFrame, layout: Layout = Layout.PER_HOST, u: float = 0.0025, topo: Topology = Topology(), cost: CostParams = CostParams(), k: int = 5) -> DataFrame:
    """Open system: each arrival ``(query_id, arrival_us)`` is a query; its reads queue at the disks.

    ``query_id, response_us``: when the last of its reads is done, after the arrival.
    """
    n = corpus.query_words(u)
    word = F.conv(F.substring(F.md5(F.concat_ws(":", F.col("query_id").cast("string"), F.col("i").cast("string")).cast("binary")), 1, 8), 16, 10).cast("long")
    q = arrivals.select("query_id", F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("i")).select("query_id", F.pmod(word, F.lit(n)).alias("rank")).distinct()
    reads = costs.fetch_times(costs.fetches(q, list_stats(corpus.index(layout, topo), cost), layout, topo, cost), cost)
    jobs = reads.join(arrivals, "query_id").withColumn("service_us", F.round(F.col("disk_ms") * 1000).cast("long"))
    done = costs.fcfs(jobs, "disk", "arrival_us", "service_us", ["query_id", "rank"])
    return done.groupBy("query_id").agg(F.max(F.col("finish") - F.col("arrival_us")).alias("response_us"))


def shape_report(base: DataFrame) -> DataFrame:
    """Which published orderings hold in a base-case run: ``claim, holds``."""
    p = base.groupBy("layout").pivot("metric", ["response_s", "throughput", "lan_util", "disk_util"]).agg(F.avg("value"))
    v = {r["layout"]: r for r in p.collect()}
    r, lan, disk = ({k: x[m] for k, x in v.items()} for m in ("response_s", "lan_util", "disk_util"))
    claims = [
        ("the plain global layout answers slowest", r["global"] == max(r.values())),
        ("the plain global layout is bound by the LAN", lan["global"] > 80),
        ("the LAN is used less from plain over rarest to widest and widest-rarest first", lan["global"] > lan["rarest_first"] > lan["widest_first"] > lan["widest_rarest"]),
        ("two phases answer faster than the plain split and slower than document partitioning", max(r["per_disk"], r["per_bus"], r["per_host"]) < r["rarest_first"] < r["global"]),
        ("per-bus answers fastest", r["per_bus"] == min(r.values())),
        ("disks are used most per-disk, then per-bus, per-host and globally", disk["per_disk"] > disk["per_bus"] > disk["per_host"] > disk["global"]),
    ]
    return base.sparkSession.createDataFrame([(a, bool(b)) for a, b in claims], "claim string, holds boolean")
