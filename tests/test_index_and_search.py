"""Worked examples, equal answers of all strategies, and invariants of the index."""

import pytest
from pyspark.sql import functions as F

from distindex.functions.text import html_text, tokenize
from distindex.operators import index as ix
from distindex.operators import search
from distindex.operators.index import Corpus
from distindex.params import CostParams, Exec, Layout, Topology
from distindex.plans import experiments, router
from distindex.plans import layout as place
from distindex.plans import query as lang
from distindex.sources import generate, tables

DATA = "/root/testdata/sf0.001"
SMALL = Topology(2, 1, 2)


@pytest.fixture(scope="module")
def toy(spark):
    docs = spark.createDataFrame([(0, "a b"), (1, "a"), (2, "a b"), (3, "a b c d")], "doc_id long, text string")
    return Corpus.build(docs)


@pytest.fixture(scope="module")
def real(spark):
    return Corpus.from_table(spark, DATA)


def _lists(toy, layout):
    rows = ix.as_lists(toy.index(layout, SMALL, positions=True), toy.vocab).collect()
    return {(r["list_disk"], r["word"]): [tuple(e) for e in r["entries"]] for r in rows}


def test_toy_vocabulary(toy):
    assert [(r["word"], r["cf"], r["df"]) for r in toy.vocab.orderBy("rank").collect()] == [("a", 4, 4), ("b", 3, 3), ("c", 1, 1), ("d", 1, 1)]


def test_toy_layouts(toy):
    assert _lists(toy, Layout.PER_DISK) == {
        (0, "a"): [(0, 0)], (0, "b"): [(0, 1)], (1, "a"): [(1, 0)], (2, "a"): [(2, 0)], (2, "b"): [(2, 1)],
        (3, "a"): [(3, 0)], (3, "b"): [(3, 1)], (3, "c"): [(3, 2)], (3, "d"): [(3, 3)],
    }
    host = {(0, "a"): [(0, 0), (1, 0)], (1, "b"): [(0, 1)], (2, "a"): [(2, 0), (3, 0)], (3, "b"): [(2, 1), (3, 1)], (2, "c"): [(3, 2)], (3, "d"): [(3, 3)]}
    assert _lists(toy, Layout.PER_BUS) == _lists(toy, Layout.PER_HOST) == host
    whole = _lists(toy, Layout.GLOBAL)
    assert {d: w for d, w in whole} == {0: "a", 1: "b", 2: "c", 3: "d"} and len(whole[(0, "a")]) == 4


def test_striping(spark, toy):
    one = Topology(1, 1, 3)
    d = spark.createDataFrame([(0, 1, 0, b) for b in range(4)], "shard int, list_disk int, rank long, block_no long")
    got = ix.allocate(d, Layout.PER_HOST, one, 1.0, 4).orderBy("block_no").select("disk").collect()
    assert [r["disk"] for r in got] == [1, 2, 0, 1]
    assert ix.allocate(d, Layout.PER_DISK, one, 0.0, 4).where("disk <> 1").count() == 0
    tiny = CostParams(block_size=1, entry_bits=8, compress=1.0)  # an entry to a block
    a = ix.pack_blocks(toy.index(Layout.PER_HOST, SMALL).where("rank = 0").select("shard", "list_disk", "rank", "doc_id"), tiny)
    host = {r["first_doc"]: r["disk"] for r in ix.allocate(a, Layout.PER_HOST, SMALL, 1.0, 4).collect()}
    assert host == {0: 0, 1: 1, 2: 2, 3: 3}
    g = ix.pack_blocks(toy.index(Layout.GLOBAL, SMALL).where("rank = 0").select("shard", "list_disk", "rank", "doc_id"), tiny)
    assert {r["first_doc"]: r["disk"] for r in ix.allocate(g, Layout.GLOBAL, SMALL, 1.0, 4).collect()} == {0: 0, 1: 1, 2: 0, 3: 1}


def _ask(spark, *ranks):
    return spark.createDataFrame([(0, r) for r in ranks], "query_id long, rank long")


def test_toy_routes(spark, toy):
    q = _ask(spark, 0, 1, 2, 3)
    route = lambda pick: {(r["rank"], r["host"], r["phase"]) for r in router.pick_phase1(router.route(q, toy.vocab, SMALL), pick).collect()}
    assert route(Exec.RAREST_FIRST) == {(0, 0, 2), (1, 0, 2), (2, 1, 2), (3, 1, 1)}
    assert route(Exec.WIDEST_RAREST) == {(0, 0, 2), (1, 0, 2), (2, 1, 1), (3, 1, 1)}
    assert route(Exec.WIDEST_FIRST) in ({(0, 0, 1), (1, 0, 1), (2, 1, 2), (3, 1, 2)}, {(0, 0, 2), (1, 0, 2), (2, 1, 1), (3, 1, 1)})
    r = search.split_and(toy.lists, _ask(spark, 0, 1), toy.vocab, SMALL)
    assert r.trace.agg(F.sum("bytes")).first()[0] == 0  # both words are at home


def test_toy_queries(spark, toy):
    for want, ranks in (({3}, (0, 2)), ({0, 2, 3}, (0, 1)), ({0, 2, 3}, (1,)), (set(), (0, 99)), ({0, 1, 2, 3}, (0, 0))):
        assert {r["doc_id"] for r in search.conjunction(toy.lists, _ask(spark, *ranks)).collect()} == want
    near = lambda a, b, x: {r["doc_id"] for r in search.near(toy.flat, spark.createDataFrame([(0, a, b, x)], "query_id long, rank_a long, rank_b long, distance int")).collect()}
    assert near(0, 1, 1) == {0, 2, 3} and near(0, 2, 1) == set() and near(0, 2, 2) == {3}
    ph = spark.createDataFrame([(0, 0, 1), (0, 1, 2)], "query_id long, i int, rank long")
    assert {r["doc_id"] for r in search.phrase(toy.flat, ph).collect()} == {3}
    answers, moved = search.pair_and(toy.lists.where("rank = 0"), toy.lists.where("rank = 2"), 0, 1)
    assert [r["doc_id"] for r in answers.collect()] == [3] and tuple(moved.first()) == (1, 0, 4)


@pytest.mark.parametrize("k", [1, 3, 20])
def test_strategies_agree(spark, real, k):
    q = lang.portable_queries(spark, 40, k, real.query_words(0.01))
    want = {tuple(r) for r in search.scan_and(tables.table(spark, DATA, "documents"), q, real.vocab).collect()}
    assert k == 20 or want
    for layout, how in experiments.COLUMNS.values():
        assert {tuple(r) for r in search.run(how, real.lists, q, real.vocab, layout).answers.collect()} == want
    got, tokens = search.adaptive_and(real.lists, q, real.vocab, 392, 200, 78403, 5.0), None
    assert {tuple(r) for r in got.answers.collect()} == want
    i = real.index(Layout.PER_HOST)
    d = ix.pack_blocks(i.join(q.select("rank").distinct(), "rank", "left_semi"), CostParams(block_size=16))
    for early in (True, False):
        answers, read = search.block_and(d, i, q, early)
        assert {tuple(r) for r in answers.collect()} == want
    assert tokens is None and read.count() <= 40


def test_counts_of_fetches_and_messages(spark, real):
    from distindex.operators import cost

    q = lang.portable_queries(spark, 1, 5, real.query_words(0.05))
    k = q.count()
    for name, per in (("per_disk", 32), ("per_bus", 16), ("per_host", 4), ("global", 1)):
        layout, how = experiments.COLUMNS[name]
        r = search.run(how, real.lists, q, real.vocab, layout)
        assert r.trace.agg(F.sum("fetches")).first()[0] == per * k
        reads = cost.fetches(q, ix.list_stats(real.index(layout)), layout)
        assert reads.count() == per * k
    plain = search.two_phase_and(real.lists, q, real.vocab, Exec.RAREST_FIRST)
    once = search.two_phase_and(real.lists, q, real.vocab, Exec.RAREST_FIRST, cost=CostParams(broadcast=True))
    total = lambda r: r.trace.agg(F.sum("bytes")).first()[0]
    assert total(once) <= total(plain)
    p = {r["phase"]: r["docs"] for r in plain.trace.where("kind = 'answer'").groupBy("phase").agg(F.max("docs").alias("docs")).collect()}
    assert p.get(2, 0) <= p[1]


def test_conservation_and_waste(real):
    rows = {r["layout"]: r for r in experiments.conservation(real).collect()}
    assert len({r["entries"] for r in rows.values()}) == 1
    assert rows["per_disk"]["wasted_bytes"] > rows["per_bus"]["wasted_bytes"] > rows["per_host"]["wasted_bytes"] > rows["global"]["wasted_bytes"]
    a, b = real.index(Layout.PER_DISK), real.index(Layout.GLOBAL)
    assert ix.conserved(a, b).first()[0] and not ix.conserved(a.where("doc_id > 3"), b).first()[0]


def test_one_bus_per_host_makes_bus_and_host_layouts_equal(real):
    topo = Topology(16, 1, 2)
    a, b = real.index(Layout.PER_BUS, topo), real.index(Layout.PER_HOST, topo)
    assert a.exceptAll(b).count() == b.exceptAll(a).count() == 0


def _plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_index_files_are_read_by_disk_and_rank(real):
    for layout in Layout:
        i = real.index(layout)
        assert i.count() == real.lists.count()
        plan = _plan(ix.pruned(i, [7], layout, Topology()).select("doc_id"))
        assert "list_disk" in plan.split("PartitionFilters")[1].split("]")[0] or layout is Layout.PER_DISK
        assert "rank,7" in plan.split("PushedFilters")[1] or "rank, [7]" in plan.split("PushedFilters")[1]


def test_local_search_needs_no_exchange(spark, real):
    q = lang.portable_queries(spark, 20, 3, real.query_words(0.01))
    for layout in (Layout.PER_DISK, Layout.PER_BUS, Layout.PER_HOST):
        r = search.local_and(real.index(layout), q, layout)
        plan = _plan(r.answers)
        assert "Exchange" not in plan.replace("BroadcastExchange", "") and "HashAggregate" in plan, plan
    split = search.split_and(real.index(Layout.GLOBAL), q, real.vocab)
    assert "Exchange hashpartitioning" in _plan(split.answers)  # lists of several owners must meet


def test_many_queries_are_not_settled(spark, real, monkeypatch):
    q = lang.portable_queries(spark, 30, 3, real.query_words(0.01))
    want = {tuple(r) for r in search.conjunction(real.lists, q).collect()}
    monkeypatch.setattr(search, "MOST", 3)
    for layout, how in experiments.COLUMNS.values():
        assert {tuple(r) for r in search.run(how, real.index(layout), q, real.vocab, layout).answers.collect()} == want


def test_gaps_across_ranges_of_documents(spark):
    rows = [(0, 0, 5, d, 1) for d in (3, 65_535, 65_536, 200_000)] + [(0, 0, 6, 70_000, 1)]
    got = ix.gaps(spark.createDataFrame(rows, "shard int, list_disk int, rank long, doc_id long, tf long"))
    assert {(r["rank"], r["doc_id"]): r["gap"] for r in got.collect()} == {(5, 3): 4, (5, 65_535): 65_532, (5, 65_536): 1, (5, 200_000): 134_464, (6, 70_000): 70_001}


def test_tokens(spark):
    d = spark.createDataFrame([(0, "É a1, b-c"), (1, ""), (2, None), (3, "...")], "doc_id long, text string")
    assert [tuple(r) for r in tokenize(d).collect()] == [(0, 0, "é"), (0, 1, "a1"), (0, 2, "b"), (0, 3, "c")]
    assert [r["pos"] for r in tokenize(d, position="byte").collect()] == [0, 3, 7, 9]
    stop = spark.createDataFrame([("b",)], "word string")
    assert {r["pos"] for r in tokenize(d, stop=stop).collect()} == {0, 1, 3}
    assert spark.createDataFrame([("<p>x</p><script>y</script><!-- z -->w",)], "h string").select(html_text("h")).first()[0].split() == ["x", "w"]


def test_rarest_lists_give_the_answers_of_all_lists(spark, real, monkeypatch):
    t = tables.table(spark, DATA, "conversations").where("role = 'user'").withColumn("q", F.expr("conv_id * 1000 + turn"))
    again = t.withColumn("q", F.col("q") + 10**9)  # the same keywords asked twice
    short = spark.createDataFrame([(-1, "the"), (-2, "The of"), (-3, "the nosuchword"), (-4, ""), (-5, "the of and")], "q long, text string")
    asked = t.select("q", "text").unionByName(again.select("q", "text")).unionByName(short)
    for most in (1, 5, 12):
        q = lang.text_queries(asked, real.vocab, "q", "text", most)
        want = sorted(tuple(r) for r in search.conjunction(real.lists, q).collect())
        monkeypatch.setattr(search, "HITS", 0)
        got = sorted(tuple(r) for r in search.conjunction(real.lists, q, real.vocab).collect())
        assert got == want and {x for x, _ in got} >= {-1, -2, -5} - ({-5} if most < 3 else set())
        monkeypatch.undo()


def test_many_questions_with_frequent_words(spark, tmp_path):
    """Rows met follow the rarest word of a question; all lists of its words would be 288 million here."""
    import time

    from distindex import registry

    text = lambda i: F.concat(F.lit("alpha beta gamma delta w"), i.cast("string"))
    spark.range(6000).select(F.col("id").alias("doc_id"), text(F.col("id")).alias("text")).write.parquet(f"{tmp_path}/documents.parquet")
    turns = spark.range(12_000).select(F.col("id").alias("conv_id"), F.lit(0).cast("long").alias("turn"), F.lit("user").alias("role"), text(F.col("id") % 6000).alias("text"))
    turns.write.parquet(f"{tmp_path}/conversations.parquet")
    began = time.time()
    got = registry.queries()["conversation_search"](spark, str(tmp_path)).toArrow()
    assert time.time() - began < 60
    rows = set(zip(got["query_id"].to_pylist(), got["doc_id"].to_pylist()))
    assert got.num_rows == 12_000 and rows == {(1000 * i, i % 6000) for i in range(12_000)}


def test_byte_positions_of_long_and_empty_texts(spark):
    """A text of n words takes n steps, not n squared."""
    import time

    gaps = [" ", ", ", "\u2014", " \u20ac ", "\n"]
    long = "".join(f"{gaps[i % 5]}{'\u00c9' * (i % 3)}w{i}" for i in range(200_000))
    texts = [long, "", None, " ,", "a", "ende.", "  \u00e9t\u00e9 x"]
    want, at = [], 0
    for i in range(200_000):
        at += len(gaps[i % 5].encode())
        want.append((0, at, "\u00e9" * (i % 3) + f"w{i}"))
        at += len(want[-1][2].encode())
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1)
    began = time.time()
    got = tokenize(d, position="byte").toArrow()
    assert time.time() - began < 20
    rows = sorted(zip(*(got.column(c).to_pylist() for c in ("doc_id", "pos", "word"))))
    assert rows == want + [(4, 0, "a"), (5, 0, "ende"), (6, 2, "\u00e9t\u00e9"), (6, 8, "x")]


def test_parser(spark):
    assert lang.parse("A and b AND a".replace("and", "AND")) == lang.And(("a", "b"))
    assert lang.parse("(a AND b) OR c") == lang.Or((lang.And(("a", "b")), lang.And(("c",))))
    assert lang.parse("a NEAR/5 b") == lang.Near("a", "b", 5)
    assert lang.parse('"x y z"') == lang.Phrase(("x", "y", "z"))
    assert lang.parse("a AND NOT b") == lang.And(("a",), ("b",))
    for bad in ("", "(a", "a)", "(a OR b) AND c", "NOT a"):
        with pytest.raises(ValueError):
            lang.parse(bad)
    lang.register(spark)
    got = spark.sql("SELECT * FROM parse_query('(a AND b) OR c')").collect()
    assert {tuple(r) for r in got} == {(0, "a", False), (0, "b", False), (1, "c", False)}


def test_codes_and_gaps(spark):
    g = spark.createDataFrame([(0,), (1,), (5,), (127,), (128,)], "gap long")
    f = lambda code: [r[0] for r in g.select(ix.code_bits("gap", code)).collect()]
    assert f("gamma") == [1, 3, 5, 15, 15] and f("vbyte") == [8, 8, 8, 8, 16] and f("unary") == [1, 2, 6, 128, 129] and f("binary") == [1, 1, 3, 7, 8]


def test_global_ranks_in_ranges(real):
    rows = real.vocab.orderBy("rank").collect()
    assert [r["rank"] for r in rows] == list(range(len(rows)))
    assert all((-a["cf"], a["word"]) < (-b["cf"], b["word"]) for a, b in zip(rows, rows[1:]))
    assert len(rows) == 22689 and sum(r["cf"] for r in rows) == 78403


def test_synthetic_sources(spark):
    d = generate.synthetic_documents(spark, 50, 400, 1000, seed=1)
    top = d.groupBy("rank").count().orderBy(F.desc("count")).first()
    assert d.count() == 20000 and top["rank"] < 5
    generate.register(spark)
    c = spark.read.format("synthetic_corpus").option("documents", 30).option("words", 20).option("partitions", 4).load()
    assert c.count() == 30 and c.exceptAll(spark.read.format("synthetic_corpus").option("documents", 30).option("words", 20).option("partitions", 7).load()).count() == 0
    assert generate.synthetic_queries(spark, 10, 3, 50, 2).select("query_id").distinct().count() == 10
    b = tables.basket_postings(tables.table(spark, DATA, "lineitem"))
    assert Corpus.from_postings(b).vocab.count() == b.select("word").distinct().count()


def test_placement(spark):
    d = spark.range(64).select(F.col("id").alias("doc_id"))
    for how in ("round_robin", "hash", "range"):
        p = place.place_documents(d, Topology(), how, 64)
        assert p.where("disk < 0 or disk > 31 or bus <> disk div 2 or host <> disk div 8").count() == 0
    assert place.disks(spark, Topology()).count() == 32
