"""Search strategies over document- and term-partitioned indexes.

Every strategy takes a table of queries ``query_id, rank`` and gives the same answers
``query_id, doc_id``, and a trace of what crossed the LAN and what was fetched. A batch of queries up to
``MOST`` keywords is settled as local rows: its ranks are pushed to the files, and joins with it need no
exchange. A larger batch runs the same plans on tables. Small sides are left for Spark to broadcast by their measured size.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..params import CostParams, Exec, Layout, Topology
from ..plans import layout as place
from ..plans import router
from ..storage import keep, settled
from .index import pruned

MOST = 20_000
HITS = 5_000_000  # rows of keyword lists that a batch may meet before it goes rarest first


@dataclass
class Result:
    answers: DataFrame  # query_id, doc_id
    trace: DataFrame  # query_id, phase, src_host, dst_host, kind, keywords, docs, bytes, fetches


def _settled(queries: DataFrame) -> tuple[DataFrame, list[int] | None]:
    """Distinct keywords of the queries, and their ranks if they are few."""
    columns = [c for c in ("query_id", "clause_id", "rank", "k") if c in queries.columns]
    q, rows = settled(queries.select(*columns).distinct(), MOST)
    return q, None if rows is None else [r["rank"] for r in rows if r["rank"] is not None]


def _needed(queries: DataFrame) -> DataFrame:
    """``query_id, k``: distinct keywords asked for, known or not."""
    if "k" in queries.columns:
        return queries.groupBy("query_id").agg(F.max("k").cast("long").alias("k"))
    return queries.groupBy("query_id").agg(F.countDistinct("rank").alias("k"))


def _hits(lists: DataFrame, queries: DataFrame, ranks: list[int] | None, layout: Layout | None = None, topo: Topology | None = None) -> DataFrame:
    return pruned(lists, ranks, layout, topo).join(queries.where("rank is not null").select("query_id", "rank"), "rank")


def conjunction(lists: DataFrame, queries: DataFrame, vocab: DataFrame | None = None) -> DataFrame:
    """Plain AND over ``rank, doc_id`` rows: documents met by as many keywords as asked.

    With ``vocab(rank, df)`` the rows that the keywords would meet are known beforehand, and a batch that
    would meet more than ``HITS`` goes rarest first.
    """
    q, ranks = _settled(queries)
    if vocab is not None:
        asked = keep(_by_length(q, pruned(vocab, ranks)), "asked")
        rows = F.aggregate("ranks", F.lit(0).cast("long"), lambda n, x: n + x["df"])
        hits, many = asked.agg(F.sum(rows), F.max(F.size("ranks") > F.col("k"))).first()
        if hits and hits > HITS and not many:
            return _rarest_lists(pruned(lists, ranks).select("rank", "doc_id"), asked)
    need = settled(_needed(q), MOST)[0]
    met = _hits(lists, q, ranks).groupBy("query_id", "doc_id").agg(F.count("*").alias("c"))
    return met.join(need, "query_id").where("c = k").select("query_id", "doc_id")


def _by_length(queries: DataFrame, vocab: DataFrame) -> DataFrame:
    """``query_id, k, ranks(df, rank)``: the known keywords of every query, shortest list first."""
    sized = queries.join(vocab.select("rank", "df"), "rank", "left")
    known = F.array_sort(F.collect_set(F.when(F.col("df").isNotNull(), F.struct("df", "rank"))))
    k = F.max("k") if "k" in queries.columns else F.size(F.collect_set("rank"))
    return sized.groupBy("query_id").agg(k.cast("long").alias("k"), known.alias("ranks"))


def _rarest_lists(lists: DataFrame, asked: DataFrame) -> DataFrame:
    """AND from the shortest list on: its documents are looked up in the second list, and what is left in all others.

    Queries of the same keywords are answered once. A row per document of a shortest list is made, not one per
    document of every list.
    """
    whole = asked.where(F.size("ranks") == F.col("k")).select("query_id", F.transform("ranks", lambda x: x["rank"]).alias("ranks"))
    sets = keep(whole.groupBy("ranks").agg(F.min("query_id").alias("set_id")), "sets")
    begun = lists.join(sets.withColumn("rank", F.get("ranks", F.lit(0))), "rank").select("set_id", "doc_id", "ranks")
    more = begun.where(F.size("ranks") > 1).withColumn("rank", F.get("ranks", F.lit(1)))
    two = keep(more.join(lists, ["rank", "doc_id"], "left_semi").select("set_id", "doc_id", "ranks"), "two")
    others = two.select("set_id", "doc_id", (F.size("ranks") - 2).alias("n"), F.explode(F.slice("ranks", 3, F.size("ranks"))).alias("rank"))
    met = others.join(lists, ["rank", "doc_id"], "left_semi").groupBy("set_id", "doc_id", "n").agg(F.count("*").alias("c"))
    found = [begun.where(F.size("ranks") == 1), two.where(F.size("ranks") == 2), met.where("c = n")]
    found = reduce(DataFrame.unionByName, [x.select("set_id", "doc_id") for x in found])
    members = whole.join(sets, "ranks").select("query_id", "set_id")
    return found.join(members, "set_id").select("query_id", "doc_id")


def _trace(df: DataFrame) -> DataFrame:
    return df.select("query_id", "phase", "src_host", "dst_host", "kind", "keywords", "docs", "bytes", "fetches")


def local_and(lists: DataFrame, queries: DataFrame, layout: Layout, topo: Topology = Topology(), cost: CostParams = CostParams()) -> Result:
    """Every host gets the whole query, intersects in each of its shards and returns what matches.

    ``lists`` is the index of the layout, whose buckets are shards: documents are counted where their shard
    is read, without an exchange. Plain lists are given their shards here and need one.
    """
    q, ranks = _settled(queries)
    need = settled(_needed(q), MOST)[0]
    if "shard" not in lists.columns:
        lists = lists.withColumn("shard", place.shard_of(layout, place.document_disk("doc_id", topo), topo))
    met = _hits(lists, q, ranks, layout, topo).groupBy("query_id", "shard", "doc_id").agg(F.count("*").alias("c"))
    host = F.floor(F.col("shard") / (layout.shards(topo) // topo.hosts)).cast("int").alias("host")
    matched = met.join(need, "query_id").where("c = k").select("query_id", host, "doc_id")
    queries = q
    hosts = F.explode(F.sequence(F.lit(0), F.lit(topo.hosts - 1)))
    asked = _needed(queries).withColumn("host", hosts).withColumn("home", router.home_site("query_id", topo))
    replies = matched.groupBy("query_id", "host").agg(F.count("*").alias("docs"))
    per = asked.join(replies, ["query_id", "host"], "left").withColumn("docs", F.coalesce("docs", F.lit(0)))
    remote = F.col("host") != F.col("home")
    fetches = F.col("k") * F.lit(layout.shards(topo) // topo.hosts)
    ask = per.select("query_id", F.lit(1).alias("phase"), F.col("home").alias("src_host"), F.col("host").alias("dst_host"), F.lit("subquery").alias("kind"), F.col("k").alias("keywords"), F.lit(0).cast("long").alias("docs"), F.when(remote, cost.subquery_bytes).otherwise(0).cast("long").alias("bytes"), fetches.cast("long").alias("fetches"))
    reply = per.select("query_id", F.lit(1).alias("phase"), F.col("host").alias("src_host"), F.col("home").alias("dst_host"), F.lit("answer").alias("kind"), F.lit(0).cast("long").alias("keywords"), "docs", F.when(remote, F.col("docs") * cost.answer_bytes).otherwise(0).cast("long").alias("bytes"), F.lit(0).cast("long").alias("fetches"))
    return Result(matched.select("query_id", "doc_id"), _trace(ask.unionByName(reply)))


def _partials(lists: DataFrame, routes: DataFrame, ranks: list[int] | None, topo: Topology, within: DataFrame | None = None) -> DataFrame:
    """``query_id, host, phase, doc_id``: what each owner's intersection of its keywords gives.

    ``within(query_id, doc_id)`` cuts the lists down before they are counted.
    """
    need = settled(routes.groupBy("query_id", "host", "phase").agg(F.count("*").alias("n_kw")), MOST)[0]
    hits = pruned(lists, ranks, Layout.GLOBAL, topo).select("rank", "doc_id").join(routes.select("query_id", "rank", "host", "phase"), "rank")
    if within is not None:
        hits = hits.join(within, ["query_id", "doc_id"], "left_semi")
    met = hits.groupBy("query_id", "host", "phase", "doc_id").agg(F.count("*").alias("c"))
    return met.join(need, ["query_id", "host", "phase"]).where("c = n_kw").select("query_id", "host", "phase", "doc_id")


def _routes(queries: DataFrame, vocab: DataFrame, topo: Topology) -> tuple[DataFrame, list[int] | None]:
    """The keywords with their owners, as local rows where they are few."""
    q, ranks = _settled(queries)
    routes, rows = settled(router.route(q, pruned(vocab, ranks), topo), MOST)
    return routes, None if rows is None else ranks


def _phase(routes: DataFrame, phase: int) -> tuple[DataFrame, list[int] | None]:
    part, rows = settled(routes.where(F.col("phase") == phase), MOST)
    return part, None if rows is None else [r["rank"] for r in rows if r["rank"] is not None]


def _owner_trace(routes: DataFrame, partials: DataFrame, first: DataFrame | None, topo: Topology, cost: CostParams) -> DataFrame:
    """Messages of subqueries (with phase-1 results attached) and replies."""
    per = routes.groupBy("query_id", "host", "phase").agg(F.count("*").alias("keywords"))
    sizes = partials.groupBy("query_id", "host", "phase").agg(F.count("*").alias("docs"))
    per = per.join(sizes, ["query_id", "host", "phase"], "left").withColumn("docs", F.coalesce("docs", F.lit(0))).withColumn("home", router.home_site("query_id", topo))
    if first is not None:
        p1 = first.groupBy("query_id").agg(F.count("*").alias("attached"))
        per = per.join(p1, "query_id", "left").withColumn("attached", F.when(F.col("phase") == 2, F.coalesce("attached", F.lit(0))).otherwise(0))
        if cost.broadcast:  # the attached result crosses once: it is charged to the first remote host
            remote_rank = F.min(F.when((F.col("host") != F.col("home")) & (F.col("phase") == 2), F.col("host")))
            once = per.groupBy("query_id").agg(remote_rank.alias("payer"))
            per = per.join(once, "query_id").withColumn("attached", F.when(F.col("host") == F.col("payer"), F.col("attached")).otherwise(0))
    else:
        per = per.withColumn("attached", F.lit(0))
    remote = F.col("host") != F.col("home")
    ask = per.select("query_id", "phase", F.col("home").alias("src_host"), F.col("host").alias("dst_host"), F.lit("subquery").alias("kind"), "keywords", F.col("attached").cast("long").alias("docs"), F.when(remote, cost.subquery_bytes + F.col("attached") * cost.answer_bytes).otherwise(0).cast("long").alias("bytes"), F.col("keywords").alias("fetches"))
    reply = per.select("query_id", "phase", F.col("host").alias("src_host"), F.col("home").alias("dst_host"), F.lit("answer").alias("kind"), F.lit(0).cast("long").alias("keywords"), "docs", F.when(remote, F.col("docs") * cost.answer_bytes).otherwise(0).cast("long").alias("bytes"), F.lit(0).cast("long").alias("fetches"))
    return _trace(ask.unionByName(reply))


def _home_intersect(partials: DataFrame, routes: DataFrame) -> DataFrame:
    need = routes.select("query_id", "host", "phase").distinct().groupBy("query_id").agg(F.count("*").alias("n"))
    met = partials.groupBy("query_id", "doc_id").agg(F.count("*").alias("c"))
    return met.join(need, "query_id").where("c = n").select("query_id", "doc_id")


def split_and(lists: DataFrame, queries: DataFrame, vocab: DataFrame, topo: Topology = Topology(), cost: CostParams = CostParams()) -> Result:
    """Keywords go to the hosts that own their lists; home intersects the partial answers."""
    routes, ranks = _routes(queries, vocab, topo)
    routes = routes.withColumn("phase", F.lit(1))
    partials = _partials(lists, routes, ranks, topo)
    return Result(_home_intersect(partials, routes), _owner_trace(routes, partials, None, topo, cost))


def two_phase_and(lists: DataFrame, queries: DataFrame, vocab: DataFrame, pick: Exec = Exec.RAREST_FIRST, topo: Topology = Topology(), cost: CostParams = CostParams(), tie: str = "hash", seed: int = 0) -> Result:
    """One subquery goes first and its result travels with the others, whose replies it bounds.

    The first result is written; its measured size decides how the second phase meets it, and the lists of the
    second phase are cut down to its documents before they are counted.
    """
    routes, _ = _routes(queries, vocab, topo)
    routes, _ = settled(router.pick_phase1(routes, pick, tie, seed), MOST)
    one, ranks = _phase(routes, 1)
    first = keep(_partials(lists, one, ranks, topo), "first")
    two, ranks = _phase(routes, 2)
    second = _partials(lists, two, ranks, topo, first.select("query_id", "doc_id"))
    partials = first.unionByName(second)
    return Result(_home_intersect(partials, routes), _owner_trace(routes, partials, first, topo, cost))


def adaptive_and(lists: DataFrame, queries: DataFrame, vocab: DataFrame, words: float, documents: float, tokens: float, threshold_docs: float = 1000.0, topo: Topology = Topology(), cost: CostParams = CostParams()) -> Result:
    """Per query the plain split where few answers are expected, else rarest first. A way that no query takes is not run."""
    q, ranks = _settled(queries)
    shares = pruned(vocab, ranks).select("rank", (F.col("cf") / F.lit(float(tokens))).alias("share"))
    chosen, rows = settled(router.choose_exec(q, shares, words, documents, threshold_docs), MOST)
    pick = lambda x: q.join(chosen.where(F.col("exec") == x.value).select("query_id"), "query_id", "left_semi")
    ways = {Exec.SPLIT_AND, Exec.RAREST_FIRST} if rows is None else {Exec(r["exec"]) for r in rows} or {Exec.SPLIT_AND}
    found = []
    if Exec.SPLIT_AND in ways:
        found.append(split_and(lists, pick(Exec.SPLIT_AND), vocab, topo, cost))
    if Exec.RAREST_FIRST in ways:
        found.append(two_phase_and(lists, pick(Exec.RAREST_FIRST), vocab, Exec.RAREST_FIRST, topo, cost))
    if len(found) == 1:
        return found[0]
    return Result(found[0].answers.unionByName(found[1].answers), found[0].trace.unionByName(found[1].trace))


def run(exec_: Exec, lists: DataFrame, queries: DataFrame, vocab: DataFrame, layout: Layout = Layout.PER_HOST, topo: Topology = Topology(), cost: CostParams = CostParams(), **model) -> Result:
    if exec_ is Exec.LOCAL_AND:
        return local_and(lists, queries, layout, topo, cost)
    if exec_ is Exec.SPLIT_AND:
        return split_and(lists, queries, vocab, topo, cost)
    if exec_ is Exec.ADAPTIVE:
        return adaptive_and(lists, queries, vocab, topo=topo, cost=cost, **model)
    return two_phase_and(lists, queries, vocab, exec_, topo, cost)


def pair_and(a: DataFrame, b: DataFrame, host_a: int, host_b: int, cost: CostParams = CostParams()) -> tuple[DataFrame, DataFrame]:
    """Two lists on two hosts: the shorter one moves. Answers, and one row ``moved_from, moved_to, bytes``."""
    sizes = a.agg(F.countDistinct("doc_id").alias("na")).join(F.broadcast(b.agg(F.countDistinct("doc_id").alias("nb"))))
    a_moves = F.col("na") <= F.col("nb")
    moved = sizes.select(F.when(a_moves, host_a).otherwise(host_b).alias("moved_from"), F.when(a_moves, host_b).otherwise(host_a).alias("moved_to"), (F.least("na", "nb") * (0 if host_a == host_b else cost.answer_bytes)).alias("bytes"))
    return a.select("doc_id").distinct().join(b.select("doc_id").distinct(), "doc_id"), moved


def scan_and(docs: DataFrame, queries: DataFrame, vocab: DataFrame) -> DataFrame:
    """Baseline without an index: every document's words are held against every query.

    The queries go to every task, so a batch is bounded: at most ``MOST`` keywords.
    """
    from ..functions.text import words

    asked = queries.join(vocab.select("rank", "word"), "rank", "left").groupBy("query_id").agg(F.collect_set("word").alias("need"), F.countDistinct("rank").alias("k"))
    asked, rows = settled(asked.where(F.size("need") == F.col("k")), MOST)
    if rows is None:
        raise ValueError(f"a scan takes at most {MOST} queries at a time")
    have = docs.select("doc_id", F.array_distinct(words("text")).alias("have"))
    return have.join(asked, F.forall("need", lambda w: F.array_contains(F.col("have"), w))).select("query_id", "doc_id")


def or_of_ands(lists: DataFrame, clauses: DataFrame) -> DataFrame:
    """``clauses(query_id, clause_id, rank)``: documents that meet all keywords of some clause."""
    need = clauses.groupBy("query_id", "clause_id").agg(F.countDistinct("rank").alias("k"))
    clauses, ranks = _settled(clauses)
    met = pruned(lists, ranks).join(clauses, "rank").groupBy("query_id", "clause_id", "doc_id").agg(F.count("*").alias("c"))
    return met.join(need, ["query_id", "clause_id"]).where("c = k").select("query_id", "doc_id").distinct()


def and_not(lists: DataFrame, queries: DataFrame, excluded: DataFrame) -> DataFrame:
    """AND answers less the documents that hold an excluded keyword of the query."""
    out, ranks = _settled(excluded)
    bad = pruned(lists, ranks).join(out.select("query_id", "rank"), "rank").select("query_id", "doc_id")
    return conjunction(lists, queries).join(bad, ["query_id", "doc_id"], "left_anti")


def near(flat: DataFrame, pairs: DataFrame) -> DataFrame:
    """``pairs(query_id, rank_a, rank_b, distance)``: documents with both words at most so far apart.

    Positions are compared only in documents that hold both words.
    """
    pairs, rows = settled(pairs, MOST)
    flat = pruned(flat, None if rows is None else [r[c] for r in rows for c in ("rank_a", "rank_b")])
    asked = pairs.select("query_id", F.explode(F.array("rank_a", "rank_b")).alias("rank")).distinct()
    both = conjunction(flat.select("rank", "doc_id").distinct(), asked)
    a = flat.join(pairs, flat["rank"] == pairs["rank_a"]).select("query_id", "doc_id", F.col("pos").alias("pa"), "distance")
    b = flat.join(pairs, flat["rank"] == pairs["rank_b"]).select("query_id", "doc_id", F.col("pos").alias("pb"))
    a = a.join(both, ["query_id", "doc_id"], "left_semi")
    close = F.abs(F.col("pa") - F.col("pb")) <= F.col("distance")
    return a.join(b, ["query_id", "doc_id"]).where(close).select("query_id", "doc_id").distinct()


def phrase(flat: DataFrame, phrases: DataFrame) -> DataFrame:
    """``phrases(query_id, i, rank)``: documents where the words follow one another in order."""
    phrases, rows = settled(phrases, MOST)
    flat = pruned(flat, None if rows is None else [r["rank"] for r in rows])
    need = phrases.groupBy("query_id").agg(F.count("*").alias("k"))
    at = flat.join(phrases, "rank").select("query_id", "doc_id", (F.col("pos") - F.col("i")).alias("begin"), "i").distinct()
    met = at.groupBy("query_id", "doc_id", "begin").agg(F.count("*").alias("c"))
    return met.join(need, "query_id").where("c = k").select("query_id", "doc_id").distinct()


def block_and(directory: DataFrame, lists: DataFrame, queries: DataFrame, early_stop: bool = True) -> tuple[DataFrame, DataFrame]:
    """AND by blocks: only blocks inside the documents that all lists of a shard share are read.

    Returns the answers and ``query_id, blocks_read``.
    """
    q, ranks = _settled(queries.select("query_id", "rank"))
    directory, lists = pruned(directory, ranks), pruned(lists, ranks)
    asked = directory.join(q, "rank")
    if early_stop:
        per_list = asked.groupBy("query_id", "shard", "rank").agg(F.min("first_doc").alias("lo"), F.max("last_doc").alias("hi"))
        window = per_list.groupBy("query_id", "shard").agg(F.max("lo").alias("lo"), F.min("hi").alias("hi"), F.count("*").alias("n"))
        window = window.join(_needed(q), "query_id").where("n = k").select("query_id", "shard", "lo", "hi")
        asked = asked.join(window, ["query_id", "shard"]).where("last_doc >= lo and first_doc <= hi")
        kept = lists.join(q, "rank").join(window, ["query_id", "shard"]).where("doc_id between lo and hi")
    else:
        kept = lists.join(q, "rank")
    met = kept.groupBy("query_id", "doc_id").agg(F.countDistinct("rank").alias("c"))
    answers = met.join(_needed(q), "query_id").where("c = k").select("query_id", "doc_id")
    return answers, asked.groupBy("query_id").agg(F.count("*").alias("blocks_read"))


def compare(results: dict[str, Result]) -> DataFrame:
    """``exec, lan_bytes, fetches, phase1_docs, phase2_docs`` of several strategies."""
    out = None
    for name, r in results.items():
        answer = F.col("kind") == "answer"
        row = r.trace.agg(F.sum("bytes").alias("lan_bytes"), F.sum("fetches").alias("fetches"), F.sum(F.when(answer & (F.col("phase") == 1), F.col("docs")).otherwise(0)).alias("phase1_docs"), F.sum(F.when(answer & (F.col("phase") == 2), F.col("docs")).otherwise(0)).alias("phase2_docs")).withColumn("exec", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out.select("exec", "lan_bytes", "fetches", "phase1_docs", "phase2_docs")
