"""Registered queries of the engine and the SQL that gives the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import model
from .functions.text import tokenize, words
from .engine import Index, merge_levels, recommended
from .operators import accuracy
from .operators import cost as costs
from .operators import index as ix
from .operators import search
from .operators import temporal
from .operators.index import Corpus
from .params import CostParams, Exec, Layout, Topology
from .plans import experiments
from .plans import layout as place
from .plans import query as lang
from .sources import generate, tables
from .storage import spread
from .streaming import ingest

TOPO, COST = Topology(), CostParams()
U, QUERIES, KEYWORDS = 0.0025, 200, 5
Query = Callable[[SparkSession, str], DataFrame]
_queries: dict[str, Query] = {}
_oracles: dict[str, str] = {}


def register(name: str, oracle: str | None = None):
    def add(f: Query) -> Query:
        _queries[name] = f
        if oracle is not None:
            _oracles[name] = oracle
        return f

    return add


def queries() -> dict[str, Query]:
    return dict(_queries)


def oracles() -> dict[str, str]:
    return dict(_oracles)


# Common table expressions of the SQL forms.
_TOK = r"""tok AS (SELECT doc_id, unnest(w) AS word, unnest(range(len(w))) AS pos
  FROM (SELECT doc_id, regexp_extract_all(lower(text), '[\p{L}\p{N}]+') AS w FROM documents))"""
_VOC = """voc AS (SELECT word, cf, df, row_number() OVER (ORDER BY cf DESC, word) - 1 AS rank
  FROM (SELECT word, count(*) AS cf, count(DISTINCT doc_id) AS df FROM tok GROUP BY word))"""
_LIST = "lst AS (SELECT rank, doc_id, count(*) AS tf FROM tok JOIN voc USING (word) GROUP BY rank, doc_id)"


def _q(k: int = KEYWORDS, n: int = QUERIES, u: float = U) -> str:
    return f"""q AS (SELECT DISTINCT query_id, rank FROM (SELECT a AS query_id, ('0x' || substr(md5(a || ':' || i), 1, 8))::BIGINT
      % (SELECT greatest(1, floor(count(*) * {u} + 1e-9)::BIGINT) FROM voc) AS rank FROM range({n}) x(a), range({k}) y(i)))"""


_NEED = "need AS (SELECT query_id, count(*) AS k FROM q GROUP BY query_id)"
_ANS = "ans AS (SELECT query_id, doc_id FROM (SELECT query_id, doc_id, count(*) AS c FROM q JOIN lst USING (rank) GROUP BY query_id, doc_id) JOIN need USING (query_id) WHERE c = k)"


def _with(*parts: str) -> str:
    return "WITH " + ",\n".join(parts) + "\n"


_BASE = (_TOK, _VOC, _LIST, _q(), _NEED, _ANS)


def corpus(spark: SparkSession, sf_dir: str) -> Corpus:
    return Corpus.from_table(spark, sf_dir)


def asked(c: Corpus, k: int = KEYWORDS, n: int = QUERIES, u: float = U) -> DataFrame:
    return lang.portable_queries(c.spark, n, k, c.query_words(u))


def _docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.table(spark, sf_dir, "documents")


# Text and vocabulary


@register("tokens_by_lang", _with(_TOK) + "SELECT lang, count(*)::BIGINT AS tokens, count(DISTINCT word)::BIGINT AS words FROM tok JOIN documents USING (doc_id) GROUP BY lang")
def _(spark, sf_dir):
    d = _docs(spark, sf_dir).select("lang", F.explode(words("text")).alias("word"))
    return d.groupBy("lang", "word").agg(F.count("*").alias("n")).groupBy("lang").agg(F.sum("n").alias("tokens"), F.count("*").alias("words"))


@register("tokens_rollup", _with(_TOK) + "SELECT lang, source, count(*)::BIGINT AS tokens, grouping(lang) + grouping(source) AS level FROM tok JOIN documents USING (doc_id) GROUP BY ROLLUP (lang, source)")
def _(spark, sf_dir):
    d = _docs(spark, sf_dir).select("lang", "source", F.size(words("text")).alias("n"))
    return d.rollup("lang", "source").agg(F.sum("n").alias("tokens"), (F.grouping("lang") + F.grouping("source")).cast("long").alias("level"))


@register("vocab_top", _with(_TOK, _VOC) + "SELECT word, rank, cf, df FROM voc WHERE rank < 1000")
def _(spark, sf_dir):
    return corpus(spark, sf_dir).vocab.where("rank < 1000").select("word", "rank", "cf", "df")


@register("vocab_df", _with(_TOK, _VOC) + "SELECT df, count(*)::BIGINT AS words, sum(cf)::BIGINT AS occurrences FROM voc GROUP BY df")
def _(spark, sf_dir):
    return corpus(spark, sf_dir).vocab.groupBy("df").agg(F.count("*").alias("words"), F.sum("cf").alias("occurrences"))


@register("byte_positions", r"""WITH t AS (SELECT doc_id, lower(text) AS t FROM documents),
 p AS (SELECT doc_id, unnest(regexp_extract_all(t, '[\p{L}\p{N}]+')) AS word, unnest(regexp_extract_all(t, '[^\p{L}\p{N}]*[\p{L}\p{N}]+')) AS part, unnest(range(len(regexp_extract_all(t, '[\p{L}\p{N}]+')))) AS i FROM t),
 o AS (SELECT doc_id, word, sum(strlen(part)) OVER (PARTITION BY doc_id ORDER BY i) - strlen(word) AS pos FROM p)
 SELECT doc_id, count(*)::BIGINT AS tokens, sum(pos)::BIGINT AS positions, max(pos)::BIGINT AS last FROM o GROUP BY doc_id""")
def _(spark, sf_dir):
    t = tokenize(spread(_docs(spark, sf_dir).select("doc_id", "text")), position="byte")
    return t.groupBy("doc_id").agg(F.count("*").alias("tokens"), F.sum("pos").alias("positions"), F.max("pos").cast("long").alias("last"))


@register("stop_words", _with(_TOK, _VOC) + "SELECT doc_id, count(*)::BIGINT AS tokens FROM tok WHERE word NOT IN (SELECT word FROM voc WHERE rank < 50) GROUP BY doc_id")
def _(spark, sf_dir):
    stop = corpus(spark, sf_dir).vocab.where("rank < 50").select("word")
    return tokenize(_docs(spark, sf_dir), stop=stop).groupBy("doc_id").agg(F.count("*").alias("tokens"))


# Placement and index


@register("doc_placement", "SELECT doc_id, (doc_id % 32)::INT AS disk, (doc_id % 32 // 2)::INT AS bus, (doc_id % 32 // 8)::INT AS host FROM documents")
def _(spark, sf_dir):
    return place.place_documents(_docs(spark, sf_dir), TOPO)


def _layout_sql(layout: Layout) -> str:
    x = layout.span(TOPO)
    return f"idx AS (SELECT (doc_id % 32 // {x})::INT AS shard, ((doc_id % 32 // {x}) * {x} + rank % {x})::INT AS list_disk, rank, doc_id, tf FROM lst)"


def _index_query(layout: Layout):
    def f(spark, sf_dir):
        s = ix.list_stats(corpus(spark, sf_dir).index(layout), COST)
        return s.groupBy("list_disk").agg(F.count("*").alias("lists"), F.sum("entries").alias("entries"), F.sum("docs").alias("docs"), F.sum("blocks").alias("blocks"), F.sum(F.col("rank") * F.col("entries")).alias("places"))

    return f


def _band():
    """Ranks 0, 1-2, 3-6 .."""
    return (F.length(F.bin(F.col("rank") + 1)) - 1).alias("band")


_STATS = "st AS (SELECT shard, list_disk, rank, sum(tf)::BIGINT AS entries, count(*)::BIGINT AS docs, ceil(sum(tf) * 0.625 / 512)::BIGINT AS blocks FROM idx GROUP BY ALL)"
for _l in Layout:
    register(f"index_{_l.value}", _with(_TOK, _VOC, _LIST, _layout_sql(_l), _STATS) + "SELECT list_disk, count(*)::BIGINT AS lists, sum(entries)::BIGINT AS entries, sum(docs)::BIGINT AS docs, sum(blocks)::BIGINT AS blocks, sum(rank * entries)::BIGINT AS places FROM st GROUP BY list_disk")(_index_query(_l))

_ALL = [f"SELECT '{x.value}' AS layout, (doc_id % 32 // {x.span(TOPO)})::INT AS shard, rank, tf, doc_id FROM lst" for x in Layout]
_EVERY = "ev AS (SELECT layout, shard, rank, sum(tf)::BIGINT AS entries, ceil(sum(tf) * 0.625 / 512)::BIGINT AS blocks FROM (" + " UNION ALL ".join(_ALL) + ") GROUP BY ALL)"


@register("list_blocks_by_layout", _with(_TOK, _VOC, _LIST, _EVERY) + "SELECT layout, (length(bin(rank + 1)) - 1)::INT AS band, count(*)::BIGINT AS lists, sum(blocks)::BIGINT AS blocks FROM ev GROUP BY ALL")
def _(spark, sf_dir):
    c = corpus(spark, sf_dir)
    return ix.union_layouts(lambda x: ix.list_stats(c.index(x), COST).groupBy(_band()).agg(F.count("*").alias("lists"), F.sum("blocks").alias("blocks")))


@register("fragmentation_by_layout", _with(_TOK, _VOC, _LIST, _EVERY) + "SELECT layout, sum(entries)::BIGINT AS entries, count(*)::BIGINT AS lists, sum(blocks)::BIGINT AS blocks, sum(blocks * 512 - entries * 0.625)::DOUBLE AS wasted_bytes FROM ev GROUP BY layout")
def _(spark, sf_dir):
    return experiments.conservation(corpus(spark, sf_dir))


@register("conservation", _with(_TOK, _VOC, "fl AS (SELECT rank, doc_id, pos FROM tok JOIN voc USING (word))") + "SELECT layout, sum(n) = (SELECT count(*) FROM tok) AND sum(p) = (SELECT sum(pos) FROM tok) AND sum(r) = (SELECT sum(rank * cf) FROM voc) AS same FROM (" + " UNION ALL ".join(f"SELECT '{x.value}' AS layout, doc_id % 32 // {x.span(TOPO)} AS shard, count(*) AS n, sum(pos) AS p, sum(rank) AS r FROM fl GROUP BY ALL" for x in (Layout.PER_DISK, Layout.PER_BUS, Layout.PER_HOST)) + ") GROUP BY layout")
def _(spark, sf_dir):
    c = corpus(spark, sf_dir)
    whole = c.index(Layout.GLOBAL, positions=True)
    return ix.union_layouts(lambda x: ix.conserved(c.index(x, positions=True), whole), (Layout.PER_DISK, Layout.PER_BUS, Layout.PER_HOST))


_GAP = _with(_TOK, _VOC, _LIST) + "SELECT rank, sum({0})::BIGINT AS bits FROM (SELECT rank, doc_id - coalesce(lag(doc_id) OVER (PARTITION BY rank ORDER BY doc_id), -1) AS gap FROM lst) GROUP BY rank"


def _bits(code: str):
    return lambda spark, sf_dir: ix.gaps(corpus(spark, sf_dir).index(Layout.GLOBAL)).groupBy("rank").agg(F.sum(ix.code_bits("gap", code)).cast("long").alias("bits"))


register("delta_bits_top_words", _GAP.replace("{0}", "length(bin(gap))"))(_bits("binary"))
register("gamma_bits", _GAP.replace("{0}", "2 * (length(bin(gap + 1)) - 1) + 1"))(_bits("gamma"))
register("vbyte_bits", _GAP.replace("{0}", "ceil(length(bin(gap)) / 7.0) * 8"))(_bits("vbyte"))
register("unary_bits", _GAP.replace("{0}", "gap + 1"))(_bits("unary"))


@register("block_directory", _with(_TOK, _VOC, _LIST, _layout_sql(Layout.PER_HOST)) + "SELECT shard, list_disk, rank, block_no::BIGINT AS block_no, count(*)::BIGINT AS n, min(doc_id) AS first_doc, max(doc_id) AS last_doc FROM (SELECT *, (row_number() OVER (PARTITION BY shard, rank ORDER BY doc_id) - 1) // 819 AS block_no FROM idx) GROUP BY ALL")
def _(spark, sf_dir):
    return corpus(spark, sf_dir).blocks(Layout.PER_HOST).select("shard", "list_disk", "rank", "block_no", "n", "first_doc", "last_doc")


@register("stripe_allocation", _with(_TOK, _VOC, _LIST, _layout_sql(Layout.PER_HOST)) + f"""SELECT disk, count(*)::BIGINT AS blocks, sum(n)::BIGINT AS entries FROM (SELECT n,
  CASE WHEN rank + 1 < 0.1 * (SELECT floor(count(*) * {U} + 1e-9) FROM voc) THEN list_disk // 8 * 8 + (list_disk % 8 + block_no) % 8 ELSE list_disk END::INT AS disk
  FROM (SELECT shard, list_disk, rank, block_no, count(*) AS n FROM (SELECT *, (row_number() OVER (PARTITION BY shard, rank ORDER BY doc_id) - 1) // 102 AS block_no FROM idx) GROUP BY ALL)) GROUP BY disk""")
def _(spark, sf_dir):
    c = corpus(spark, sf_dir)
    d = c.blocks(Layout.PER_HOST, TOPO, COST.with_(block_size=64))
    return ix.allocate(d, Layout.PER_HOST, TOPO, 0.1, c.query_words(U)).groupBy("disk").agg(F.count("*").alias("blocks"), F.sum("n").alias("entries"))


@register("shard_skew", _with(_TOK, _VOC, _LIST, _layout_sql(Layout.PER_DISK), _STATS) + "SELECT rank, round(sum(entries) / 32, 6) AS mean, round(sqrt(greatest(0, (sum(entries * entries) - sum(entries) * sum(entries) / 32) / 31)), 6) AS stddev, round(max(entries) / (sum(entries) / 32), 6) AS peak FROM st GROUP BY rank")
def _(spark, sf_dir):
    s = ix.shard_skew(ix.list_stats(corpus(spark, sf_dir).index(Layout.PER_DISK), COST), 32)
    return s.select("rank", *[F.round(c, 6).alias(c) for c in ("mean", "stddev", "peak")])


# AND queries by every layout and strategy: one definition of the answer for all


def _and_query(name: str):
    def f(spark, sf_dir):
        c = corpus(spark, sf_dir)
        if name == "adaptive":
            return search.adaptive_and(c.index(Layout.GLOBAL), asked(c), c.vocab, c.tokens / c.documents, c.documents, c.tokens, 20.0).answers
        layout, how = experiments.COLUMNS[name]
        return search.run(how, c.index(layout), asked(c), c.vocab, layout).answers

    return f


_ANSWERS = _with(*_BASE) + "SELECT query_id, doc_id FROM ans"
for _n in (*experiments.COLUMNS, "adaptive"):
    register(f"and_{_n}", _ANSWERS)(_and_query(_n))


@register("and_scan", _ANSWERS)
def _(spark, sf_dir):
    c = corpus(spark, sf_dir)
    return search.scan_and(_docs(spark, sf_dir), asked(c), c.vocab)


@register("and_by_blocks", _ANSWERS)
def _(spark, sf_dir):
    c = corpus(spark, sf_dir)
    return search.block_and(c.blocks(Layout.PER_HOST), c.index(Layout.PER_HOST), asked(c))[0]


_BLOCKS = """bl AS (SELECT shard, rank, block_no, min(doc_id) AS lo, max(doc_id) AS hi FROM (SELECT *, (row_number() OVER (PARTITION BY shard, rank ORDER BY doc_id) - 1) // 819 AS block_no FROM idx) GROUP BY ALL),
ends AS (SELECT query_id, shard, rank, min(lo) AS lo, max(hi) AS hi FROM q JOIN bl USING (rank) GROUP BY ALL),
win AS (SELECT query_id, shard, max(lo) AS lo, min(hi) AS hi FROM ends JOIN need USING (query_id) GROUP BY query_id, shard, k HAVING count(*) = k)
SELECT query_id, count(*)::BIGINT AS blocks_read FROM q JOIN bl USING (rank) JOIN win USING (query_id, shard) WHERE bl.hi >= win.lo AND bl.lo <= win.hi GROUP BY query_id"""


@register("blocks_read", _with(*_BASE[:5], _layout_sql(Layout.PER_HOST))[:-1] + ",\n" + _BLOCKS)
def _(spark, sf_dir):
    c = corpus(spark, sf_dir)
    return search.block_and(c.blocks(Layout.PER_HOST), c.index(Layout.PER_HOST), asked(c))[1]


@register("single_keyword", _with(_TOK, _VOC, _LIST, _q(1), _NEED, _ANS) + "SELECT query_id, count(*)::BIGINT AS docs FROM ans GROUP BY query_id")
def _(spark, sf_dir):
    c = corpus(spark, sf_dir)
    return search.conjunction(c.lists, asked(c, 1)).groupBy("query_id").agg(F.count("*").alias("docs"))


@register("unknown_keyword", "SELECT 0::BIGINT AS docs")
def _(spark, sf_dir):
    c = corpus(spark, sf_dir)
    q = spark.createDataFrame([(0, 0), (0, -1)], "query_id long, rank long")
    return search.conjunction(c.lists, q).agg(F.count("*").alias("docs"))


@register("or_of_ands", _with(_TOK, _VOC, _LIST, _q(4)) + """SELECT DISTINCT query_id, doc_id FROM (SELECT c.query_id, c.clause_id, doc_id, count(*) AS n FROM
  (SELECT query_id, rank, rank % 2 AS clause_id FROM q) c JOIN lst USING (rank) GROUP BY ALL) m JOIN (SELECT query_id, rank % 2 AS clause_id, count(*) AS k FROM q GROUP BY ALL) n USING (query_id, clause_id) WHERE m.n = k""")
def _(spark, sf_dir):
    c = corpus(spark, sf_dir)
    return search.or_of_ands(c.lists, asked(c, 4).withColumn("clause_id", F.col("rank") % 2))


@register("and_not", _with(*_BASE[:3], _q(2), _NEED, _ANS) + "SELECT query_id, doc_id FROM ans WHERE (query_id, doc_id) NOT IN (SELECT a.query_id, l.doc_id FROM (SELECT DISTINCT query_id FROM q) a JOIN lst l ON l.rank = a.query_id)")
def _(spark, sf_dir):
    c = corpus(spark, sf_dir)
    return search.and_not(c.lists, asked(c, 2), asked(c, 2).select("query_id", F.col("query_id").alias("rank")))


_PAIRS = "pr AS (SELECT b.item_id AS query_id, va.rank AS rank_a, vb.rank AS rank_b, CASE WHEN b.item_id % 2 = 0 THEN 1 ELSE 5 END AS distance FROM (SELECT item_id, regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+') AS w FROM benchmark) b JOIN voc va ON va.word = w[1] JOIN voc vb ON vb.word = w[2])"
_FLAT = "flat AS MATERIALIZED (SELECT rank, doc_id, pos FROM tok JOIN voc USING (word) WHERE word IN (SELECT unnest(regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+')[1:2]) FROM benchmark))"


def _first_words(spark, sf_dir, c: Corpus, n: int) -> DataFrame:
    w = tables.table(spark, sf_dir, "benchmark").select(F.col("item_id").alias("query_id"), F.posexplode(F.slice(words("text"), 1, n)).alias("i", "word"))
    return w.join(c.vocab.select("word", "rank"), "word").select("query_id", "i", "rank")


@register("near_query", _with(_TOK, _VOC, _FLAT, _PAIRS) + "SELECT DISTINCT query_id, a.doc_id FROM pr JOIN flat a ON a.rank = rank_a JOIN flat b ON b.rank = rank_b AND b.doc_id = a.doc_id WHERE abs(a.pos - b.pos) <= distance")
def _(spark, sf_dir):
    c = corpus(spark, sf_dir)
    w = _first_words(spark, sf_dir, c, 2)
    pairs = w.groupBy("query_id").agg(F.max(F.when(F.col("i") == 0, F.col("rank"))).alias("rank_a"), F.max(F.when(F.col("i") == 1, F.col("rank"))).alias("rank_b")).where("rank_a is not null and rank_b is not null")
    return search.near(c.flat, pairs.withColumn("distance", F.when(F.col("query_id") % 2 == 0, 1).otherwise(5)))


@register("phrase_query", _with(_TOK, _VOC, _FLAT, _PAIRS) + "SELECT DISTINCT query_id, a.doc_id FROM pr JOIN flat a ON a.rank = rank_a JOIN flat b ON b.rank = rank_b AND b.doc_id = a.doc_id AND b.pos = a.pos + 1")
def _(spark, sf_dir):
    c = corpus(spark, sf_dir)
    p = _first_words(spark, sf_dir, c, 2)
    whole = p.groupBy("query_id").count().where("count = 2").select("query_id")
    return search.phrase(c.flat, p.join(whole, "query_id", "left_semi"))


# Traces and demands

_HOME = "home AS (SELECT query_id, query_id % 4 AS home, k FROM need)"
_ROUTE = "rt AS (SELECT query_id, rank, (rank % 32 // 8) AS host, coalesce(df, 0) AS df FROM q LEFT JOIN voc USING (rank))"
_PICKS = {
    "global": "ph AS (SELECT *, 1 AS phase FROM rt)",
    "rarest_first": "ph AS (SELECT query_id, rank, host, CASE WHEN row_number() OVER (PARTITION BY query_id ORDER BY df, rank DESC) = 1 THEN 1 ELSE 2 END AS phase FROM rt)",
    "widest_first": "hs AS (SELECT query_id, host, row_number() OVER (PARTITION BY query_id ORDER BY count(*) DESC, md5(query_id || ':' || host || ':0'), host) AS nr FROM rt GROUP BY query_id, host), ph AS (SELECT rt.*, CASE WHEN nr = 1 THEN 1 ELSE 2 END AS phase FROM rt JOIN hs USING (query_id, host))",
    "widest_rarest": "hs AS (SELECT query_id, host, row_number() OVER (PARTITION BY query_id ORDER BY count(*) DESC, sum(df), host) AS nr FROM rt GROUP BY query_id, host), ph AS (SELECT rt.*, CASE WHEN nr = 1 THEN 1 ELSE 2 END AS phase FROM rt JOIN hs USING (query_id, host))",
}
_PART = """grp AS (SELECT query_id, host, phase, count(*) AS n FROM ph GROUP BY ALL),
raw AS (SELECT query_id, host, phase, doc_id FROM (SELECT query_id, host, phase, doc_id, count(*) AS c FROM ph JOIN lst USING (rank) GROUP BY ALL) JOIN grp USING (query_id, host, phase) WHERE c = n),
par AS (SELECT * FROM raw WHERE phase = 1 UNION ALL SELECT * FROM raw r WHERE phase = 2 AND EXISTS (SELECT 1 FROM raw p WHERE p.phase = 1 AND p.query_id = r.query_id AND p.doc_id = r.doc_id)),
p1 AS (SELECT query_id, count(*) AS attached FROM par WHERE phase = 1 GROUP BY query_id),
siz AS (SELECT query_id, host, phase, n, coalesce(docs, 0) AS docs, CASE WHEN phase = 2 THEN coalesce(attached, 0) ELSE 0 END AS attached, query_id % 4 AS home
  FROM grp LEFT JOIN (SELECT query_id, host, phase, count(*) AS docs FROM par GROUP BY ALL) USING (query_id, host, phase) LEFT JOIN p1 USING (query_id))"""
_TRACE = "SELECT query_id, sum(CASE WHEN host <> home THEN 1024 + 4 * attached + 4 * docs ELSE 0 END)::BIGINT AS lan_bytes, sum(n)::BIGINT AS fetches, sum(docs)::BIGINT AS docs FROM siz GROUP BY query_id"
_LOCAL = "rep AS (SELECT query_id, (doc_id % 32 // 8) AS host, count(*) AS docs FROM ans GROUP BY ALL)"


def _local_trace(layout: Layout) -> str:
    return _with(*_BASE, _HOME, _LOCAL) + f"SELECT query_id, (3 * 1024 + 4 * coalesce((SELECT sum(docs) FROM rep r WHERE r.query_id = h.query_id AND r.host <> h.home), 0))::BIGINT AS lan_bytes, (k * {layout.shards(TOPO)})::BIGINT AS fetches, coalesce((SELECT sum(docs) FROM rep r WHERE r.query_id = h.query_id), 0)::BIGINT AS docs FROM home h"


def _result(c: Corpus, name: str) -> search.Result:
    layout, how = experiments.COLUMNS[name]
    return search.run(how, c.index(layout), asked(c), c.vocab, layout)


def _trace_query(name: str):
    def f(spark, sf_dir):
        t = _result(corpus(spark, sf_dir), name).trace
        return t.groupBy("query_id").agg(F.sum("bytes").alias("lan_bytes"), F.sum("fetches").alias("fetches"), F.sum(F.when(F.col("kind") == "answer", F.col("docs")).otherwise(0)).alias("docs"))

    return f


for _n, (_l, _e) in experiments.COLUMNS.items():
    register(f"trace_{_n}", _local_trace(_l) if _e is Exec.LOCAL_AND else _with(_TOK, _VOC, _LIST, _q(), _ROUTE, _PICKS[_n], _PART) + _TRACE)(_trace_query(_n))


def _demand_sql(name: str, last: str = "SELECT query_id, device, round(sum(ms)::DOUBLE, 6) AS ms FROM dem GROUP BY query_id, device") -> str:
    layout, how = experiments.COLUMNS[name]
    n = layout.shards(TOPO)
    x = layout.span(TOPO)
    if how is Exec.LOCAL_AND:
        msg = "msg AS (SELECT query_id, x.host, home, 0 AS attached, coalesce(docs, 0) AS docs FROM home CROSS JOIN (SELECT range AS host FROM range(4)) x LEFT JOIN rep USING (query_id, host))"
        parts = (*_BASE, _HOME, _LOCAL, msg)
    else:
        parts = (_TOK, _VOC, _LIST, _q(), _ROUTE, _PICKS[name], _PART, "msg AS (SELECT query_id, host, home, attached, docs FROM siz)")
    rd = f"""rd AS (SELECT query_id, (s.shard * {x} + rank % {x}) AS disk, coalesce(blocks, 0) * 512.0 AS bytes FROM q CROSS JOIN (SELECT range AS shard FROM range({n})) s
      LEFT JOIN (SELECT shard, rank, blocks FROM st) USING (shard, rank))"""
    return _with(*parts, _layout_sql(layout), _STATS, rd) + """, dem AS (
SELECT query_id, 'disk' AS device, 6.0 + ceil(bytes / 32768) * 4.0 + greatest(0, bytes * 8 / 10400 - bytes * 8 / 24000) + bytes * 8 / 24000 AS ms FROM rd
UNION ALL SELECT query_id, 'bus', bytes * 8 / 24000 FROM rd
UNION ALL SELECT query_id, 'cpu', (5000 + 10 * bytes) / 50000 FROM rd
UNION ALL SELECT query_id, 'cpu', 10000 / 50000.0 FROM msg
UNION ALL SELECT query_id, 'cpu', (50000 + 4 * sum(docs)) / 50000.0 FROM msg GROUP BY query_id
UNION ALL SELECT query_id, 'lan', (1024 + 4 * attached) * 8 / 10000.0 + 0.1 FROM msg WHERE host <> home
UNION ALL SELECT query_id, 'lan', 4 * docs * 8 / 10000.0 + 0.1 FROM msg WHERE host <> home)
""" + last


def _reads(c: Corpus, name: str) -> DataFrame:
    layout, _ = experiments.COLUMNS[name]
    needed = c.index(layout).join(asked(c).select("rank").distinct(), "rank", "left_semi")
    return costs.fetches(asked(c), ix.list_stats(needed, COST), layout, TOPO, COST)


def _demand_query(name: str):
    def f(spark, sf_dir):
        c = corpus(spark, sf_dir)
        d = costs.demand(_reads(c, name), _result(c, name).trace, TOPO, COST)
        return d.groupBy("query_id", "device").agg(F.round(F.sum("ms"), 6).alias("ms"))

    return f


for _n in experiments.COLUMNS:
    register(f"demand_{_n}", _demand_sql(_n))(_demand_query(_n))


@register("fetch_parallelism", _with(_TOK, _VOC, _q()) + "SELECT query_id, (count(*) * 4)::BIGINT AS fetches, (count(DISTINCT rank % 8) * 4)::BIGINT AS disks, 4::BIGINT AS hosts FROM q GROUP BY query_id")
def _(spark, sf_dir):
    return costs.parallelism(_reads(corpus(spark, sf_dir), "per_host"))


def _bytes_sql(name: str) -> str:
    layout, how = experiments.COLUMNS[name]
    if how is Exec.LOCAL_AND:
        return f"SELECT '{name}' AS exec, sum(lan_bytes)::BIGINT AS lan_bytes, sum(fetches)::BIGINT AS fetches, sum(docs)::BIGINT AS phase1_docs, 0::BIGINT AS phase2_docs FROM ({_local_trace(layout)})"
    sums = f"SELECT '{name}' AS exec, sum(CASE WHEN host <> home THEN 1024 + 4 * attached + 4 * docs ELSE 0 END)::BIGINT AS lan_bytes, sum(n)::BIGINT AS fetches, coalesce(sum(docs) FILTER (WHERE phase = 1), 0)::BIGINT AS phase1_docs, coalesce(sum(docs) FILTER (WHERE phase = 2), 0)::BIGINT AS phase2_docs FROM siz"
    return "SELECT * FROM (" + _with(_TOK, _VOC, _LIST, _q(), _ROUTE, _PICKS[name], _PART) + sums + ")"


@register("lan_bytes_by_strategy", " UNION ALL ".join(_bytes_sql(n) for n in experiments.COLUMNS))
def _(spark, sf_dir):
    c = corpus(spark, sf_dir)
    return search.compare({n: _result(c, n) for n in experiments.COLUMNS})


_EACH = "CASE device WHEN 'disk' THEN 32 WHEN 'bus' THEN 16 WHEN 'cpu' THEN 4 ELSE 1 END"
_BOUND = f"""SELECT '{{0}}' AS layout, device, round(ms, 3) AS ms_per_query, round(1000 / max(ms / {_EACH}) OVER (), 3) AS x_max, round(16 * max(ms / {_EACH}) OVER () / 1000, 3) AS r_min,
 first_value(device) OVER (ORDER BY ms / {_EACH} DESC) AS bottleneck FROM (SELECT device, sum(ms)::DOUBLE / {QUERIES} AS ms FROM dem GROUP BY device)"""


@register("bounds_by_layout", " UNION ALL ".join("SELECT * FROM (" + _demand_sql(n, _BOUND.replace("{0}", n)) + ")" for n in experiments.COLUMNS))
def _(spark, sf_dir):
    t = experiments.table_run(corpus(spark, sf_dir))
    return t.select("layout", "device", *[F.round(c, 3).alias(c) for c in ("ms_per_query", "x_max", "r_min")], "bottleneck")


# Model


@register("rank_curve_linear", _with(_TOK, _VOC) + "SELECT 1 AS degree, round(regr_intercept(ln(cf), ln(rank + 1)), 6) AS c0, round(regr_slope(ln(cf), ln(rank + 1)), 6) AS c1, round(regr_r2(ln(cf), ln(rank + 1)), 6) AS r2, count(*)::BIGINT AS n FROM voc WHERE rank < 100000")
def _(spark, sf_dir):
    f = model.fit_rank_curve(corpus(spark, sf_dir).vocab, 1, model.FITTED)
    return f.select("degree", *[F.round(c, 6).alias(c) for c in ("c0", "c1", "r2")], "n")


@register("rank_curve_quadratic", _with(_TOK, _VOC) + """, v AS (SELECT ln(rank + 1)::DOUBLE AS x, ln(cf)::DOUBLE AS y FROM voc WHERE rank < 100000),
s AS (SELECT count(*)::DOUBLE AS n, sum(x) AS x1, sum(x*x) AS x2, sum(x*x*x) AS x3, sum(x*x*x*x) AS x4, sum(y) AS y0, sum(x*y) AS y1, sum(x*x*y) AS y2 FROM v),
d AS (SELECT *, n*(x2*x4-x3*x3) - x1*(x1*x4-x3*x2) + x2*(x1*x3-x2*x2) AS w FROM s)
SELECT 2 AS degree, round((y0*(x2*x4-x3*x3) - x1*(y1*x4-x3*y2) + x2*(y1*x3-x2*y2)) / w, 3) AS c0, round((n*(y1*x4-x3*y2) - y0*(x1*x4-x3*x2) + x2*(x1*y2-y1*x2)) / w, 3) AS c1,
 round((n*(x2*y2-y1*x3) - x1*(x1*y2-y1*x2) + y0*(x1*x3-x2*x2)) / w, 3) AS c2, n::BIGINT AS n FROM d""")
def _(spark, sf_dir):
    f = model.fit_rank_curve(corpus(spark, sf_dir).vocab, 2, model.FITTED)
    return f.select("degree", *[F.round(c, 3).alias(c) for c in ("c0", "c1", "c2")], "n")


_PMF = "exp(16.3027 + ln(r + 1) * (-0.150669 - 0.0752528 * ln(r + 1))) / 8.47291e8"


@register("word_pmf_grid", f"SELECT r AS rank, round(({_PMF}) * 1e9, 3) AS per_billion FROM range(1000) t(r)")
def _(spark, sf_dir):
    return spark.range(1000).select(F.col("id").alias("rank"), F.round(model.word_share("id") * 1e9, 3).alias("per_billion"))


@register("expected_lists_grid", f"SELECT l AS shards, r AS rank, ceil({_PMF} * 12000 * 667260 / l * 0.625 / 512)::BIGINT AS blocks FROM (SELECT unnest([0, 9, 99, 999, 9999, 18152]) AS r), (SELECT unnest([1, 4, 16, 32]) AS l)")
def _(spark, sf_dir):
    r = spark.createDataFrame([(x, s) for x in (0, 9, 99, 999, 9999, 18152) for s in (1, 4, 16, 32)], "rank int, shards int")
    entries = model.expected_entries(model.word_share("rank"), 12000, F.lit(667260.0) / F.col("shards"))
    return r.select("shards", "rank", model.blocks(entries, COST).alias("blocks"))


@register("expected_answers_grid", f"SELECT u, k, round(667260 * pow(m, k), 4) AS expected FROM (SELECT u, avg(1 - exp(-12000 * ({_PMF}))) AS m FROM (SELECT unnest([0.005, 0.01, 0.02])::DOUBLE AS u), range(36306) t(r) WHERE r < floor(1815322 * u + 1e-9) GROUP BY u), (SELECT unnest([1, 2, 3, 4, 5, 6]) AS k)")
def _(spark, sf_dir):
    t = model.expected_answers_average(spark, [0.005, 0.01, 0.02], [1, 2, 3, 4, 5, 6])
    return t.select("u", "k", F.round("expected", 4).alias("expected"))


@register("choose_query_share", f"SELECT arg_min(u, abs(667260 * pow(m, 5) - 150)) AS u FROM (SELECT u, avg(1 - exp(-12000 * ({_PMF}))) AS m FROM (SELECT unnest([0.0025, 0.005, 0.01, 0.02])::DOUBLE AS u), range(36306) t(r) WHERE r < floor(1815322 * u + 1e-9) GROUP BY u)")
def _(spark, sf_dir):
    return model.choose_share(spark, 150.0, 5, [0.0025, 0.005, 0.01, 0.02]).select("u")


@register("coverage_grid", _with(_TOK, _VOC) + ", g AS (SELECT unnest([0.001, 0.0025, 0.01, 0.1])::DOUBLE AS u) SELECT u, round((SELECT sum(cf) FROM voc WHERE rank < floor(u * (SELECT count(*) FROM voc) + 1e-9)) / (SELECT sum(cf) FROM voc), 6) AS share FROM g")
def _(spark, sf_dir):
    c = corpus(spark, sf_dir)
    return model.coverage(c.vocab.select("rank", F.col("cf").alias("share")), c.words, [0.001, 0.0025, 0.01, 0.1]).select("u", F.round("share", 6).alias("share"))


@register("stripe_bounds_grid", "SELECT s, l, k, (s + l)::DOUBLE AS unstriped, round(s + l / k, 6) AS best, (s * k + l)::DOUBLE AS worst, s + l / k < s + l AS gains FROM (SELECT unnest([2.0, 6.0, 40.0])::DOUBLE AS s), (SELECT unnest([1.0, 60.0, 600.0])::DOUBLE AS l), (SELECT unnest([1, 2, 8]) AS k)")
def _(spark, sf_dir):
    g = spark.createDataFrame([(s, l, k) for s in (2.0, 6.0, 40.0) for l in (1.0, 60.0, 600.0) for k in (1, 2, 8)], "s double, l double, k int")
    x = g.withColumn("x", model.stripe_bounds("s", "l", "k"))
    return x.select("s", "l", "k", "x.unstriped", F.round("x.best", 6).alias("best"), "x.worst", "x.gains")


@register("model_error_by_bucket", _with(_TOK, _VOC, "n AS (SELECT count(*)::DOUBLE AS d FROM documents)", "t AS (SELECT sum(cf)::DOUBLE AS t FROM voc)") + """SELECT CASE WHEN rank < 10 THEN 0 WHEN rank < 100 THEN 1 WHEN rank < 1000 THEN 2 ELSE 3 END AS bucket,
 round(avg(abs(d * (1 - exp(-(cf / t) * (t / d))) - df) / df), 6) AS poisson, round(avg(abs(d * (1 - pow(1 - cf / t, t / d)) - df) / df), 6) AS exact FROM voc, n, t GROUP BY 1""")
def _(spark, sf_dir):
    c = corpus(spark, sf_dir)
    d, t = _docs(spark, sf_dir).count(), c.vocab.agg(F.sum("cf")).first()[0]
    v = c.vocab.withColumn("p", F.col("cf") / F.lit(float(t)))
    err = lambda exact: F.round(F.avg(F.abs(d * model.presence("p", t / d, exact) - F.col("df")) / F.col("df")), 6)
    bucket = F.when(F.col("rank") < 10, 0).when(F.col("rank") < 100, 1).when(F.col("rank") < 1000, 2).otherwise(3).alias("bucket")
    return v.groupBy(bucket).agg(err(False).alias("poisson"), err(True).alias("exact"))


@register("answer_size_model_vs_measured", _with(*_BASE, "n AS (SELECT count(*)::DOUBLE AS d FROM documents)", "t AS (SELECT sum(cf)::DOUBLE AS t FROM voc)") + """SELECT query_id, round(d * exp(sum(ln(1 - exp(-(cf / t) * (t / d))))), 4) AS expected, coalesce(any_value(m), 0)::BIGINT AS measured
 FROM q JOIN voc USING (rank) CROSS JOIN n CROSS JOIN t LEFT JOIN (SELECT query_id, count(*) AS m FROM ans GROUP BY query_id) USING (query_id) GROUP BY query_id, d""")
def _(spark, sf_dir):
    c = corpus(spark, sf_dir)
    d, t = _docs(spark, sf_dir).count(), c.vocab.agg(F.sum("cf")).first()[0]
    e = model.expected_answers(asked(c), c.vocab.select("rank", (F.col("cf") / F.lit(float(t))).alias("share")), t / d, d)
    m = search.conjunction(c.lists, asked(c)).groupBy("query_id").agg(F.count("*").alias("m"))
    return e.join(m, "query_id", "left").select("query_id", F.round("expected", 4).alias("expected"), F.coalesce("m", F.lit(0)).alias("measured"))


_KS = (1, 2, 3, 5, 8, 10, 15, 20)
_SINGLE = ", ".join(f"h{k} AS (SELECT query_id, rank % 32 // 8 AS host, count(*) AS n FROM ({_q(k)[6:-1]}) GROUP BY ALL)" for k in _KS)


@register("singleton_hosts", _with(_TOK, _VOC, _SINGLE) + " UNION ALL ".join(f"SELECT {k} AS k, round({k} * pow(0.75, {k} - 1), 6) AS expected, round((SELECT count(*) FROM h{k} WHERE n = 1) / {QUERIES}.0, 6)::DOUBLE AS measured" for k in _KS))
def _(spark, sf_dir):
    """Hosts that get one keyword alone, by the model and among routed queries."""
    c, out = corpus(spark, sf_dir), None
    owner = place.host_of(place.list_disk(Layout.GLOBAL, F.lit(0), "rank", TOPO), TOPO)
    for k in _KS:
        alone = asked(c, k).groupBy("query_id", owner.alias("host")).count().where("count = 1")
        row = alone.agg(F.lit(k).alias("k"), F.lit(round(model.singleton_hosts(k, 4), 6)).alias("expected"), F.round(F.count("*") / QUERIES, 6).alias("measured"))
        out = row if out is None else out.unionByName(row)
    return out


# Queues


@register("fcfs_open_trace", """WITH j AS (SELECT event_id, event_type AS station, epoch_us(ts) AS a, (1000000 + (user_id % 7) * 60000000)::BIGINT AS s FROM events),
c AS (SELECT *, sum(s) OVER w AS c FROM j WINDOW w AS (PARTITION BY station ORDER BY a, event_id ROWS UNBOUNDED PRECEDING)),
f AS (SELECT *, c + max(a - (c - s)) OVER (PARTITION BY station ORDER BY a, event_id ROWS UNBOUNDED PRECEDING) AS finish FROM c)
SELECT event_id, station, (finish - s)::BIGINT AS start, finish::BIGINT AS finish, (finish - s - a)::BIGINT AS wait FROM f""")
def _(spark, sf_dir):
    e = tables.table(spark, sf_dir, "events")
    j = e.select("event_id", F.col("event_type").alias("station"), F.unix_micros(F.col("ts").cast("timestamp")).alias("a"), (F.lit(1000000) + F.col("user_id") % 7 * 60000000).cast("long").alias("s"))
    return costs.fcfs(j, "station", "a", "s", ["event_id"]).select("event_id", "station", "start", "finish", "wait")


@register("batch_means", """WITH r AS (SELECT event_type AS run, row_number() OVER (PARTITION BY event_type ORDER BY ts, event_id) AS n, value FROM events),
b AS (SELECT run, (n - 1) // 100 AS batch, avg(value) AS m FROM r GROUP BY ALL HAVING count(*) = 100)
SELECT run, count(*)::BIGINT AS batches, round(avg(m), 6) AS mean FROM b GROUP BY run""")
def _(spark, sf_dir):
    w = Window.partitionBy("event_type").orderBy("ts", "event_id")
    r = tables.table(spark, sf_dir, "events").select(F.col("event_type").alias("run"), F.row_number().over(w).alias("n"), F.col("value").alias("response"))
    return costs.batch_ci(r).select("run", "batches", F.round("mean", 6).alias("mean"))


_ERR = r"""WITH tk AS (SELECT doc_id, lang AS stratum, unnest(regexp_extract_all(lower(text), '[\p{L}\p{N}]+')) AS word FROM documents),
w AS (SELECT stratum, word, count(*) AS cf, count(DISTINCT doc_id) AS df FROM tk GROUP BY ALL), ln AS (SELECT stratum, doc_id, count(*) AS n FROM tk GROUP BY ALL),
t AS (SELECT stratum, sum(n)::DOUBLE AS t, count(*)::DOUBLE AS d FROM ln GROUP BY stratum),
r AS (SELECT w.*, rank() OVER (PARTITION BY stratum ORDER BY cf DESC) - 1 AS rank FROM w)
"""


@register("model_error_by_language", _ERR + "SELECT stratum, CASE WHEN rank < 10 THEN 0 WHEN rank < 100 THEN 1 WHEN rank < 1000 THEN 2 ELSE 3 END AS bucket, count(*)::BIGINT AS words, round(avg(abs(d * (1 - exp(-(cf / t) * (t / d))) - df) / df), 6) AS error FROM r JOIN t USING (stratum) GROUP BY ALL")
def _(spark, sf_dir):
    return accuracy.model_error(_docs(spark, sf_dir), "lang").withColumn("error", F.round("error", 6))


@register("model_error_own_lengths", _ERR + ", l AS (SELECT stratum, n, count(*) AS c FROM ln GROUP BY ALL), x AS (SELECT stratum, cf, sum(c * (1 - exp(-n * (cf / t)))) AS e FROM (SELECT DISTINCT stratum, cf FROM w) JOIN t USING (stratum) JOIN l USING (stratum) GROUP BY ALL), e AS (SELECT stratum, df, rank, e FROM r JOIN x USING (stratum, cf)) SELECT stratum, CASE WHEN rank < 10 THEN 0 WHEN rank < 100 THEN 1 WHEN rank < 1000 THEN 2 ELSE 3 END AS bucket, count(*)::BIGINT AS words, round(avg(abs(e - df) / df), 6) AS error FROM e GROUP BY ALL")
def _(spark, sf_dir):
    return accuracy.model_error(_docs(spark, sf_dir), "lang", "actual").withColumn("error", F.round("error", 6))


_SHARES = (0.0005, 0.0025, 0.01)
_PER_K = [_with(_TOK, _VOC, _LIST, _q(k, u=u), _NEED, _ANS) + f"SELECT {u}::DOUBLE AS u, {k} AS k, 200::BIGINT AS queries, (200 - count(DISTINCT query_id))::BIGINT AS empty, round(count(*) / 200.0, 6)::DOUBLE AS mean_docs FROM ans" for u in _SHARES for k in (1, 2, 3, 5, 8)]


@register("answers_by_keywords", " UNION ALL ".join(f"SELECT * FROM ({x})" for x in _PER_K))
def _(spark, sf_dir):
    return experiments.answers_by_length(corpus(spark, sf_dir), shares=_SHARES).withColumn("mean_docs", F.round("mean_docs", 6))


@register("merge_levels", _with(*_BASE) + """SELECT query_id, 'disk' AS level, count(DISTINCT doc_id % 32)::BIGINT AS parts, count(*)::BIGINT AS docs FROM ans GROUP BY query_id
 UNION ALL SELECT query_id, 'host', count(DISTINCT doc_id % 32 // 8)::BIGINT, count(*)::BIGINT FROM ans GROUP BY query_id UNION ALL SELECT query_id, 'system', 1::BIGINT, count(*)::BIGINT FROM ans GROUP BY query_id""")
def _(spark, sf_dir):
    c = corpus(spark, sf_dir)
    return merge_levels(search.conjunction(c.lists, asked(c)))


@register("open_replay_response", _with(_TOK, _VOC, _LIST, _layout_sql(Layout.PER_HOST), _STATS) + f""", a AS (SELECT event_id AS query_id, epoch_us(ts) AS arrival_us FROM events),
q AS (SELECT DISTINCT query_id, ('0x' || substr(md5(query_id || ':' || i), 1, 8))::BIGINT % (SELECT greatest(1, floor(count(*) * {U} + 1e-9)::BIGINT) FROM voc) AS rank FROM a, range(5) y(i)),
rd AS (SELECT query_id, rank, s.shard * 8 + rank % 8 AS disk, coalesce(blocks, 0) * 512.0 AS bytes FROM q CROSS JOIN (SELECT range AS shard FROM range(4)) s LEFT JOIN (SELECT shard, rank, blocks FROM st) USING (shard, rank)),
j AS (SELECT query_id, rank, disk, arrival_us AS a, round((6.0 + ceil(bytes / 32768) * 4.0 + greatest(0, bytes * 8 / 10400 - bytes * 8 / 24000) + bytes * 8 / 24000) * 1000)::BIGINT AS s FROM rd JOIN a USING (query_id)),
c AS (SELECT *, sum(s) OVER (PARTITION BY disk ORDER BY a, query_id, rank ROWS UNBOUNDED PRECEDING) AS c FROM j),
f AS (SELECT query_id, a, c + max(a - (c - s)) OVER (PARTITION BY disk ORDER BY a, query_id, rank ROWS UNBOUNDED PRECEDING) AS finish FROM c)
SELECT query_id, max(finish - a)::BIGINT AS response_us FROM f GROUP BY query_id""")
def _(spark, sf_dir):
    e = tables.table(spark, sf_dir, "events").select(F.col("event_id").alias("query_id"), F.unix_micros(F.col("ts").cast("timestamp")).alias("arrival_us"))
    return experiments.open_replay(corpus(spark, sf_dir), e)


@register("recommended_striped_reads", _with(_TOK, _VOC, _LIST, _q(), _layout_sql(Layout.PER_HOST), _STATS) + f""", rd AS (SELECT query_id, rank, s.shard, coalesce(blocks, 0) AS blocks, rank + 1 < 0.1 * (SELECT floor(count(*) * {U} + 1e-9) FROM voc) AND coalesce(blocks, 0) > 1 AS striped
  FROM q CROSS JOIN (SELECT range AS shard FROM range(4)) s LEFT JOIN (SELECT shard, rank, blocks FROM st) USING (shard, rank)),
ex AS (SELECT query_id, shard, shard * 8 + (rank % 8 + p) % 8 AS disk FROM rd, range(8) x(p) WHERE p < CASE WHEN striped THEN least(8, blocks) ELSE 1 END)
SELECT query_id, count(*)::BIGINT AS fetches, count(DISTINCT disk)::BIGINT AS disks, count(DISTINCT shard)::BIGINT AS hosts FROM ex GROUP BY query_id""")
def _(spark, sf_dir):
    c = corpus(spark, sf_dir)
    best = recommended(c, stripe_frac=0.1)
    reads = costs.fetches(asked(c), best.stats(), best.layout, best.topo, best.cost, c.query_words(U))
    return costs.parallelism(reads)


@register("text_queries", _with(_TOK, _VOC, _LIST) + """, w AS (SELECT word, doc_id FROM lst JOIN voc USING (rank))
SELECT 0::BIGINT AS query_id, doc_id FROM w WHERE word = 'the' AND doc_id IN (SELECT doc_id FROM w WHERE word = 'of') UNION ALL
SELECT 1::BIGINT, doc_id FROM (SELECT doc_id FROM w WHERE word = 'der' UNION SELECT doc_id FROM w WHERE word = 'los') UNION ALL
SELECT 2::BIGINT, doc_id FROM w WHERE word = 'the' AND doc_id NOT IN (SELECT doc_id FROM w WHERE word = 'and')""")
def _(spark, sf_dir):
    return Index(corpus(spark, sf_dir)).search(["the AND of", "der OR los", "the AND NOT and"]).answers


# Other corpora

_BASKET = """p AS (SELECT l_orderkey AS doc_id, l_partkey FROM lineitem), n AS (SELECT count(*) AS n FROM part),
q AS (SELECT a AS query_id, 1 + ('0x' || substr(md5(a || ':0'), 1, 8))::BIGINT % (SELECT n FROM n) AS part_a, 1 + ('0x' || substr(md5(a || ':1'), 1, 8))::BIGINT % (SELECT n FROM n) AS part_b FROM range(2000) x(a)),
ans AS (SELECT DISTINCT query_id, a.doc_id FROM q JOIN p a ON a.l_partkey = part_a JOIN p b ON b.l_partkey = part_b AND b.doc_id = a.doc_id)"""


def _basket(spark, sf_dir) -> DataFrame:
    li = tables.table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("rank"), F.col("l_orderkey").alias("doc_id")).distinct()
    n = tables.table(spark, sf_dir, "part").count()
    return search.conjunction(li, lang.portable_queries(spark, 2000, 2, n).withColumn("rank", F.col("rank") + 1))


@register("basket_and", _with(_BASKET) + "SELECT query_id, doc_id FROM ans")
def _(spark, sf_dir):
    return _basket(spark, sf_dir)


@register("basket_by_segment", _with(_BASKET) + "SELECT c_mktsegment AS segment, count(*)::BIGINT AS orders, round(sum(o_totalprice), 2) AS revenue FROM ans JOIN orders ON o_orderkey = doc_id JOIN customer ON c_custkey = o_custkey GROUP BY 1")
def _(spark, sf_dir):
    o, c = tables.table(spark, sf_dir, "orders"), tables.table(spark, sf_dir, "customer")
    j = _basket(spark, sf_dir).join(o, F.col("o_orderkey") == F.col("doc_id")).join(c, F.col("c_custkey") == F.col("o_custkey"))
    return j.groupBy(F.col("c_mktsegment").alias("segment")).agg(F.count("*").alias("orders"), F.round(F.sum("o_totalprice"), 2).alias("revenue"))


@register("quality_search", _with(*_BASE) + "SELECT query_id, count(*)::BIGINT AS docs FROM ans WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1 AND toxic = 0) GROUP BY query_id")
def _(spark, sf_dir):
    c = corpus(spark, sf_dir)
    good = tables.good_documents(search.conjunction(c.lists, asked(c)), tables.table(spark, sf_dir, "labels"))
    return good.groupBy("query_id").agg(F.count("*").alias("docs"))


def _text_search(name: str, id_col: str, most: int, where: str | None = None) -> tuple[str, Query]:
    cond = f" WHERE {where}" if where else ""
    sql = _with(_TOK, _VOC, _LIST, rf"w AS (SELECT {id_col} AS query_id, list_distinct(regexp_extract_all(lower(text), '[\p{{L}}\p{{N}}]+')) AS u, regexp_extract_all(lower(text), '[\p{{L}}\p{{N}}]+') AS a FROM {name}{cond})", f"x AS (SELECT query_id, word, min(i) AS i FROM (SELECT query_id, unnest(a) AS word, unnest(range(len(a))) AS i FROM w) GROUP BY query_id, word)", f"kw AS (SELECT query_id, word FROM x QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY i) <= {most})", "k AS (SELECT query_id, count(*) AS k FROM kw GROUP BY query_id)") + "SELECT query_id, doc_id FROM (SELECT query_id, doc_id, count(*) AS c FROM kw JOIN voc USING (word) JOIN lst USING (rank) GROUP BY ALL) JOIN k USING (query_id) WHERE c = k"

    def f(spark, sf_dir):
        c = corpus(spark, sf_dir)
        t = tables.table(spark, sf_dir, name)
        t = t.where(where) if where else t
        return search.conjunction(c.lists, lang.text_queries(t.withColumn("__q", F.expr(id_col)), c.vocab, "__q", "text", most), c.vocab)

    return sql, f


for _key, _args in {"benchmark_queries": ("benchmark", "item_id", 5), "benchmark_queries_long": ("benchmark", "item_id", 15), "conversation_search": ("conversations", "conv_id * 1000 + turn", 5, "role = 'user'")}.items():
    _sql, _f = _text_search(*_args)
    register(_key, _sql)(_f)


@register("pages_search", r"""WITH d AS (SELECT page_id AS doc_id, regexp_replace(regexp_replace(html, '(?is)<(script|style)[^>]*>.*?</(script|style)>|<!--.*?-->', ' ', 'g'), '<[^>]*>', ' ', 'g') AS text FROM pages),
t AS (SELECT DISTINCT doc_id, unnest(regexp_extract_all(lower(text), '[\p{L}\p{N}]+')) AS word FROM d)
SELECT a.word, count(*)::BIGINT AS pages FROM t a JOIN t b ON a.doc_id = b.doc_id WHERE b.word = 'the' GROUP BY a.word HAVING count(*) > 5""")
def _(spark, sf_dir):
    t = tokenize(tables.page_texts(tables.table(spark, sf_dir, "pages"))).select("doc_id", "word").distinct()
    with_the = t.where("word = 'the'").select("doc_id")
    return t.join(with_the, "doc_id", "left_semi").groupBy("word").agg(F.count("*").alias("pages")).where("pages > 5")


# Arrivals


@register("arrival_tumbling", "SELECT time_bucket(INTERVAL '1 hour', ts) AS begin, count(*)::BIGINT AS n FROM events GROUP BY 1")
def _(spark, sf_dir):
    e = ingest.timed(tables.table(spark, sf_dir, "events"), None)
    return ingest.arrivals(e).select(F.col("begin").cast("timestamp_ntz").alias("begin"), "n")


@register("arrival_sliding", "SELECT time_bucket(INTERVAL '15 minutes', ts) - INTERVAL '15 minutes' * i AS begin, count(*)::BIGINT AS n FROM events, range(4) t(i) GROUP BY 1")
def _(spark, sf_dir):
    e = ingest.timed(tables.table(spark, sf_dir, "events"), None)
    return ingest.arrivals(e, "sliding").select(F.col("begin").cast("timestamp_ntz").alias("begin"), "n")


@register("arrival_session", """WITH e AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL '30 minutes' THEN 0 ELSE 1 END AS fresh FROM events),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS nr FROM e)
SELECT user_id, min(ts) AS begin, count(*)::BIGINT AS n FROM s GROUP BY user_id, nr""")
def _(spark, sf_dir):
    e = ingest.timed(tables.table(spark, sf_dir, "events"), None)
    return ingest.arrivals(e, "session").select("user_id", F.col("begin").cast("timestamp_ntz").alias("begin"), "n")


@register("tokens_cube", _with(_TOK) + "SELECT lang, source, count(*)::BIGINT AS tokens, grouping(lang) * 2 + grouping(source) AS level FROM tok JOIN documents USING (doc_id) GROUP BY CUBE (lang, source)")
def _(spark, sf_dir):
    d = _docs(spark, sf_dir).select("lang", "source", F.size(words("text")).alias("n"))
    return d.cube("lang", "source").agg(F.sum("n").alias("tokens"), (F.grouping("lang") * 2 + F.grouping("source")).cast("long").alias("level"))


@register("index_version_asof", """WITH v AS (SELECT event_type, epoch_us(ts) AS at, max(event_id) AS version FROM events WHERE event_id % 10 = 0 GROUP BY ALL), e AS (SELECT event_id, event_type, epoch_us(ts) AS at FROM events)
SELECT e.event_id, e.event_type, e.at, v.version FROM e ASOF LEFT JOIN v ON e.event_type = v.event_type AND e.at >= v.at""")
def _(spark, sf_dir):
    e = tables.table(spark, sf_dir, "events").select("event_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))
    v = e.where("event_id % 10 = 0").groupBy("event_type", "at").agg(F.max("event_id").alias("version"))
    return temporal.asof(e, v, "at", "event_type", "version")


@register("open_replay_percentiles", "SELECT round(quantile_cont(response_us, 0.5), 3) AS p50, round(quantile_cont(response_us, 0.9), 3) AS p90, round(quantile_cont(response_us, 0.99), 3) AS p99 FROM (" + _oracles["open_replay_response"] + ")")
def _(spark, sf_dir):
    r = _queries["open_replay_response"](spark, sf_dir)
    return r.agg(*[F.round(F.percentile("response_us", F.lit(p)), 3).alias(n) for n, p in (("p50", 0.5), ("p90", 0.9), ("p99", 0.99))])


@register("rank_curve_lineitem", "SELECT 1 AS degree, round(regr_intercept(y, x), 6) AS c0, round(regr_slope(y, x), 6) AS c1, count(*)::BIGINT AS n FROM (SELECT ln(cf) AS y, ln(row_number() OVER (ORDER BY cf DESC, p)) AS x FROM (SELECT l_partkey AS p, count(*) AS cf FROM lineitem GROUP BY 1))")
def _(spark, sf_dir):
    counts = tables.table(spark, sf_dir, "lineitem").groupBy(F.col("l_partkey").alias("p")).agg(F.count("*").alias("cf"))
    v = ix.ranked(counts, [F.desc("cf"), F.asc("p")])
    return model.fit_rank_curve(v, 1).select("degree", F.round("c0", 6).alias("c0"), F.round("c1", 6).alias("c1"), "n")


@register("bus_wait_open", """WITH j AS (SELECT event_id AS query_id, event_id % 16 AS bus, epoch_us(ts) AS arrival_us, (event_id * 7919 % 200000)::DOUBLE AS bytes FROM events),
t AS (SELECT *, arrival_us + round((6.0 + ceil(bytes / 32768) * 4.0 + greatest(0, bytes * 8 / 10400 - bytes * 8 / 24000)) * 1000)::BIGINT AS ask, round(bytes * 8 / 24000 * 1000)::BIGINT AS use FROM j),
c AS (SELECT *, sum(use) OVER (PARTITION BY bus ORDER BY ask, query_id ROWS UNBOUNDED PRECEDING) AS c FROM t)
SELECT query_id, (c + max(ask - (c - use)) OVER (PARTITION BY bus ORDER BY ask, query_id ROWS UNBOUNDED PRECEDING) - use)::BIGINT AS granted_us FROM c""")
def _(spark, sf_dir):
    e = tables.table(spark, sf_dir, "events").select(F.col("event_id").alias("query_id"), F.lit(0).alias("rank"), F.lit(0).alias("disk"), (F.col("event_id") % 16).alias("bus"), F.unix_micros(F.col("ts").cast("timestamp")).alias("arrival_us"), (F.col("event_id") * 7919 % 200000).cast("double").alias("bytes"))
    return costs.bus_wait(costs.fetch_times(e, COST)).select("query_id", "granted_us")


@register("utilization_by_device", """WITH b AS (SELECT event_type AS device, user_id % 5 AS device_id, sum(value) AS v FROM events GROUP BY ALL)
SELECT device, round(100 * (sum(v) / 5) / 1000000, 6) AS util_pct, round(100 * sqrt(greatest(0, sum(v * v) / 5 - (sum(v) / 5) * (sum(v) / 5))) / 1000000, 6) AS spread FROM b GROUP BY device""")
def _(spark, sf_dir):
    e = tables.table(spark, sf_dir, "events")
    kinds = {r[0]: 5 for r in e.select("event_type").distinct().collect()}
    b = e.groupBy(F.col("event_type").alias("device"), (F.col("user_id") % 5).alias("device_id")).agg(F.sum("value").alias("busy_ms"))
    return costs.utilization(b, 1_000_000, kinds).select("device", F.round("util_pct", 6).alias("util_pct"), F.round("spread", 6).alias("spread"))


@register("vocab_growth", _with(_TOK) + "SELECT lang, count(DISTINCT word)::BIGINT AS words, count(*)::BIGINT AS tokens, count(DISTINCT doc_id)::BIGINT AS docs FROM tok JOIN documents USING (doc_id) GROUP BY lang")
def _(spark, sf_dir):
    t = tokenize(_docs(spark, sf_dir)).join(_docs(spark, sf_dir).select("doc_id", "lang"), "doc_id")
    per = t.groupBy("lang", "word").agg(F.count("*").alias("n"))
    docs = t.select("lang", "doc_id").distinct().groupBy("lang").agg(F.count("*").alias("docs"))
    return per.groupBy("lang").agg(F.count("*").alias("words"), F.sum("n").alias("tokens")).join(docs, "lang")


# Simulations and synthetic corpora: rows only


def _sim(name: str):
    return lambda spark, sf_dir: experiments.model_run(spark, name)


for _key, _w in {"sim_base_case": "base", "sim_seek": "seek", "sim_load": "load", "sim_stripe": "stripe", "sim_keywords": "keywords", "sim_hosts16": "hosts16", "sim_uT": "vocabulary", "sim_caveats": "caveats"}.items():
    register(_key)(_sim(_w))


@register("sim_measured_lists")
def _(spark, sf_dir):
    return experiments.measured_run(corpus(spark, sf_dir))


@register("search_docs_sql", _with(_TOK, _VOC, _LIST) + """, w AS (SELECT word, doc_id FROM lst JOIN voc USING (rank))
SELECT doc_id FROM w WHERE word = 'the' AND doc_id NOT IN (SELECT doc_id FROM w WHERE word = 'and') UNION SELECT doc_id FROM w WHERE word = 'der' AND doc_id IN (SELECT doc_id FROM w WHERE word = 'die')""")
def _(spark, sf_dir):
    Index(corpus(spark, sf_dir)).views()
    return spark.sql("SELECT doc_id FROM search_docs('(the AND NOT and) OR (der AND die)')")


@register("plan_subqueries_sql", _with(_TOK, _VOC) + "SELECT 0 AS clause, (rank % 32 // 8)::INT AS host, word, df FROM voc WHERE word IN ('the', 'of', 'der')")
def _(spark, sf_dir):
    Index(corpus(spark, sf_dir)).views()
    return spark.sql("SELECT clause, host, word, df FROM plan_subqueries('the of der')")


@register("synth_docs_stats")
def _(spark, sf_dir):
    d = generate.synthetic_documents(spark, 500, 200, 10_000)
    return d.groupBy("rank").agg(F.count("*").alias("cf"), F.countDistinct("doc_id").alias("df"))
