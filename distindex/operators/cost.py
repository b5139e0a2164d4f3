"""What queries ask of CPUs, disks, buses and the LAN, without and with queues."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.stats import t_quantile_column
from ..params import CostParams, Layout, Topology
from ..plans import layout as place
from ..plans import router


def fetches(queries: DataFrame, stats: DataFrame, layout: Layout, topo: Topology = Topology(), cost: CostParams = CostParams(), query_words: float = 0) -> DataFrame:
    """``query_id, rank, disk, bus, host, bytes``: one row per read.

    ``stats(shard, list_disk, rank, blocks)`` are measured or expected lists. An absent list
    is still asked for in its shard. A striped list is read from each disk that holds a block of it.
    """
    asked = queries.select("query_id", "rank").distinct().withColumn("shard", F.explode(F.sequence(F.lit(0), F.lit(layout.shards(topo) - 1))))
    lists = asked.join(stats.select("shard", "rank", "blocks"), ["shard", "rank"], "left").withColumn("blocks", F.coalesce("blocks", F.lit(0)))
    lists = lists.withColumn("home", place.list_disk(layout, "shard", "rank", topo))
    if cost.stripe_frac > 0:
        k = layout.stripe_span(topo)
        striped = place.is_striped("rank", cost.stripe_frac, query_words) & (F.col("blocks") > 1)
        parts = F.when(striped, F.least(F.lit(k), F.col("blocks")).cast("int")).otherwise(1)
        lists = lists.withColumn("part", F.explode(F.sequence(F.lit(0), parts - 1)))
        disk = F.when(striped, place.block_disk(layout, "home", "part", topo)).otherwise(F.col("home"))
        own = F.when(striped, F.floor((F.col("blocks") - F.col("part") + k - 1) / k)).otherwise(F.col("blocks"))
    else:
        disk, own = F.col("home"), F.col("blocks")
    lists = lists.select("query_id", "rank", disk.alias("disk"), (own * F.lit(cost.block_size * cost.early_stop_frac)).alias("bytes"))
    return lists.select("query_id", "rank", "disk", place.bus_of("disk", topo).alias("bus"), place.host_of("disk", topo).alias("host"), "bytes")


def fetch_times(reads: DataFrame, cost: CostParams = CostParams()) -> DataFrame:
    """``reads`` with ``overhead_ms, request_delay_ms, disk_ms, bus_ms``; waiting for the bus is not in it."""
    loads = F.col("bytes") / cost.disk_buffer
    a = F.col("bytes") * F.lit(8 / (cost.disk_mbits * 1000))
    b = F.col("bytes") * F.lit(8 / (cost.bus_mbits * 1000)) + F.lit(cost.bus_ms)
    delay = F.greatest(F.lit(0.0), a - b) if cost.overlap else a
    t = reads.withColumn("overhead_ms", F.lit(cost.seek_ms) + (F.ceil(loads) if cost.whole_buffers else loads) * F.lit(cost.buffer_ms))
    t = t.withColumn("request_delay_ms", delay).withColumn("bus_ms", b)
    return t.withColumn("disk_ms", F.col("overhead_ms") + F.col("request_delay_ms") + F.col("bus_ms"))


def cpu_demand(reads: DataFrame, trace: DataFrame, topo: Topology = Topology(), cost: CostParams = CostParams()) -> DataFrame:
    """``query_id, host, kind, instr, ms``: start, subquery starts, fetch starts, merging and union."""
    per_byte = cost.merge_instr / cost.compress + cost.decompress_instr if cost.split_decompress else cost.merge_instr
    merge = reads.groupBy("query_id", "host").agg((F.count("*") * cost.fetch_instr).cast("double").alias("fetch"), (F.sum("bytes") * float(per_byte)).alias("merge"))
    merge = merge.select("query_id", "host", F.explode(F.map_from_arrays(F.array(F.lit("fetch"), F.lit("merge")), F.array("fetch", "merge"))).alias("kind", "instr"))
    asked = trace.where("kind = 'subquery'").select("query_id", F.col("dst_host").alias("host"), F.lit("subquery").alias("kind"), F.lit(float(cost.subquery_instr)).alias("instr"))
    home = trace.groupBy("query_id").agg((F.sum(F.when(F.col("kind") == "answer", F.col("docs")).otherwise(0)) * cost.answer_bytes * cost.union_instr + cost.query_instr).cast("double").alias("instr"))
    home = home.select("query_id", router.home_site("query_id", topo).alias("host"), F.lit("home").alias("kind"), "instr")
    return merge.unionByName(asked).unionByName(home).withColumn("ms", F.col("instr") / F.lit(cost.instr_per_ms * cost.cpu_speed))


def lan_demand(trace: DataFrame, cost: CostParams = CostParams()) -> DataFrame:
    """``query_id, kind, bytes, ms`` of the messages that leave their host."""
    sent = trace.where("src_host <> dst_host")
    return sent.select("query_id", "kind", "bytes", (F.col("bytes") * F.lit(8 / (cost.lan_mbits * 1000)) + F.lit(cost.lan_ms)).alias("ms"))


def demand(reads: DataFrame, trace: DataFrame, topo: Topology = Topology(), cost: CostParams = CostParams()) -> DataFrame:
    """``query_id, device, device_id, ms`` summed over a query's work on each device."""
    t = fetch_times(reads, cost)
    rows = t.select("query_id", F.lit("disk").alias("device"), F.col("disk").alias("device_id"), F.col("disk_ms").alias("ms"))
    rows = rows.unionByName(t.select("query_id", F.lit("bus").alias("device"), F.col("bus").alias("device_id"), F.col("bus_ms").alias("ms")))
    rows = rows.unionByName(cpu_demand(reads, trace, topo, cost).select("query_id", F.lit("cpu").alias("device"), F.col("host").alias("device_id"), "ms"))
    rows = rows.unionByName(lan_demand(trace, cost).select("query_id", F.lit("lan").alias("device"), F.lit(0).alias("device_id"), "ms"))
    return rows.groupBy("query_id", "device", "device_id").agg(F.sum("ms").alias("ms"))


def operational_bounds(demands: DataFrame, population: int, topo: Topology = Topology()) -> DataFrame:
    """``x_max, r_min, bottleneck`` (queries/s, s) of a closed system with so many jobs and these mean demands."""
    n = demands.select(F.countDistinct("query_id").alias("n"))
    count = F.expr(f"CASE device WHEN 'disk' THEN {topo.disks} WHEN 'bus' THEN {topo.buses} WHEN 'cpu' THEN {topo.hosts} ELSE 1 END")
    per = demands.groupBy("device").agg(F.sum("ms").alias("ms")).join(F.broadcast(n)).withColumn("each", F.col("ms") / F.col("n") / count).withColumn("whole", F.col("ms") / F.col("n"))
    top = per.agg(F.max("each").alias("most"), F.max_by("device", "each").alias("bottleneck"), F.sum("whole").alias("alone"))
    return top.select((1000 / F.col("most")).alias("x_max"), (F.col("most") * population / 1000).alias("r_min"), "bottleneck")


def utilization(busy: DataFrame, elapsed_ms: float, devices: dict[str, int]) -> DataFrame:
    """``device, util_pct, spread`` from ``busy(device, device_id, busy_ms)``; idle devices count."""
    n = F.coalesce(*[F.when(F.col("device") == k, F.lit(v)) for k, v in devices.items()])
    s = busy.groupBy("device").agg(F.sum("busy_ms").alias("s"), F.sum(F.col("busy_ms") * F.col("busy_ms")).alias("s2")).withColumn("n", n)
    mean = F.col("s") / F.col("n")
    return s.select("device", (100 * mean / elapsed_ms).alias("util_pct"), (100 * F.sqrt(F.greatest(F.lit(0.0), F.col("s2") / F.col("n") - mean * mean)) / elapsed_ms).alias("spread"))


def fcfs(jobs: DataFrame, station: str, arrival: str, service: str, order: list[str], per_range: int = 3_600_000_000) -> DataFrame:
    """``jobs`` with ``start, finish, wait`` of first-come, first-served stations.

    finish_i = C_i + max over j <= i of (arrival_j - C_(j-1)), with C the running sum of services.
    Both prefixes are built inside ranges of arrival time and combined from range totals, so a
    busy station is not one task. Times are integers.
    """
    j = jobs.withColumn("__r", F.floor(F.col(arrival) / per_range))
    local = Window.partitionBy(station, "__r").orderBy(arrival, *order)
    upto = local.rowsBetween(Window.unboundedPreceding, 0)
    j = j.withColumn("__c", F.sum(service).over(upto))
    j = j.withColumn("__m", F.max(F.col(arrival) - (F.col("__c") - F.col(service))).over(upto))
    ranges = j.groupBy(station, "__r").agg(F.max("__c").alias("__s"), F.max("__m").alias("__top"))
    w = Window.partitionBy(station).orderBy("__r")
    before = w.rowsBetween(Window.unboundedPreceding, -1)
    ranges = ranges.withColumn("__off", F.coalesce(F.sum("__s").over(before), F.lit(0)))
    ranges = ranges.withColumn("__carry", F.max(F.col("__top") - F.col("__off")).over(before)).drop("__s", "__top")
    out = j.join(ranges, [station, "__r"])
    best = F.greatest(F.col("__m") - F.col("__off"), F.coalesce("__carry", F.col("__m") - F.col("__off")))
    out = out.withColumn("finish", F.col("__c") + F.col("__off") + best)
    out = out.withColumn("start", F.col("finish") - F.col(service)).withColumn("wait", F.col("finish") - F.col(service) - F.col(arrival))
    return out.drop("__r", "__c", "__m", "__off", "__carry")


def bus_wait(times: DataFrame, arrival: str = "arrival_us") -> DataFrame:
    """Open form of bus contention: ``times`` (with an arrival in whole microseconds) and ``granted_us``."""
    t = times.withColumn("__ask", (F.col(arrival) + F.round((F.col("overhead_ms") + F.col("request_delay_ms")) * 1000)).cast("long")).withColumn("__use", F.round(F.col("bus_ms") * 1000).cast("long"))
    return fcfs(t, "bus", "__ask", "__use", ["query_id", "rank", "disk"]).withColumnRenamed("start", "granted_us").drop("finish", "wait", "__ask", "__use")


def batch_ci(runs: DataFrame, batch: int = 100, level: float = 0.90) -> DataFrame:
    """``run, batches, mean, half_width`` from ``runs(run, n, response)``, n counted from 1; a last short batch is left out."""
    b = runs.withColumn("batch", F.floor((F.col("n") - 1) / batch)).groupBy("run", "batch").agg(F.avg("response").alias("m"), F.count("*").alias("c")).where(F.col("c") == batch)
    s = b.groupBy("run").agg(F.count("*").alias("batches"), F.avg("m").alias("mean"), F.stddev_samp("m").alias("sd"))
    return s.select("run", "batches", "mean", (t_quantile_column(F.col("batches") - 1, level) * F.col("sd") / F.sqrt("batches")).alias("half_width"))


def lan_bytes(trace: DataFrame) -> DataFrame:
    return trace.groupBy("kind").agg(F.sum("bytes").alias("bytes"), F.sum((F.col("src_host") != F.col("dst_host")).cast("long")).alias("messages"))


def parallelism(reads: DataFrame) -> DataFrame:
    """``query_id, fetches, disks, hosts`` touched."""
    return reads.groupBy("query_id").agg(F.count("*").alias("fetches"), F.countDistinct("disk").alias("disks"), F.countDistinct("host").alias("hosts"))
