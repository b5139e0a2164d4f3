"""The way in: corpora, indexes and searches by text, and the tables as SQL views."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import model
from .operators import index as ix
from .operators import search
from .operators.index import Corpus
from .params import CorpusParams, CostParams, Exec, Layout, Topology
from .plans import layout as place
from .plans import query as lang


@dataclass
class Index:
    """A corpus laid out on a topology."""

    corpus: Corpus
    layout: Layout = Layout.PER_HOST
    topo: Topology = Topology()
    cost: CostParams = CostParams()
    query_vocab_frac: float = 0.01

    @property
    def postings(self) -> DataFrame:
        return self.corpus.index(self.layout, self.topo, positions=True)

    def stats(self) -> DataFrame:
        return ix.list_stats(self.corpus.index(self.layout, self.topo), self.cost)

    def blocks(self) -> DataFrame:
        """The block directory with the disk of every block."""
        d = ix.pack_blocks(self.corpus.index(self.layout, self.topo), self.cost)
        return ix.allocate(d, self.layout, self.topo, self.cost.stripe_frac, self.corpus.query_words(self.query_vocab_frac))

    def fragmentation(self) -> DataFrame:
        return ix.fragmentation(self.stats(), self.cost)

    def skew(self) -> DataFrame:
        return ix.shard_skew(self.stats(), self.layout.shards(self.topo))

    def search(self, queries: DataFrame | str | list[str], exec: Exec | str = "auto") -> search.Result:
        """Answers and trace of ``(query_id, rank)`` rows, or of texts in the query language.

        Automatic choice: local search on document-partitioned layouts, the adaptive switch on the global one.
        """
        if isinstance(queries, (str, list)):
            return self._search_texts([queries] if isinstance(queries, str) else queries)
        c = self.corpus
        how = Exec(exec) if exec != "auto" else Exec.ADAPTIVE if self.layout is Layout.GLOBAL else Exec.LOCAL_AND
        more = {}
        if how is Exec.ADAPTIVE:
            more = {"words": c.tokens / max(1, c.documents), "documents": c.documents, "tokens": c.tokens}
        return search.run(how, c.index(self.layout, self.topo), queries, c.vocab, self.layout, self.topo, self.cost, **more)

    def _ranks(self, words: set[str]) -> dict[str, int]:
        rows = self.corpus.vocab.where(F.col("word").isin(sorted(words))).select("word", "rank").collect()
        return {r["word"]: r["rank"] for r in rows}

    def _search_texts(self, texts: list[str]) -> search.Result:
        """All clauses of a kind run as one table of queries, whatever the number of texts."""
        trees = [lang.parse(t) for t in texts]
        clauses = [(i, c) for i, t in enumerate(trees) for c in (t.clauses if isinstance(t, lang.Or) else (t,))]
        words = {w for _, c in clauses for w in ((c.a, c.b) if isinstance(c, lang.Near) else (*c.words, *getattr(c, "without", ())))}
        rank, spark, c = self._ranks(words), self.corpus.spark, self.corpus
        kinds = lambda kind: [(n, x) for n, (_, x) in enumerate(clauses) if isinstance(x, kind)]
        table = lambda rows, schema: spark.createDataFrame(rows, schema)
        keys = lambda ws: [rank.get(w, -1 - k) for k, w in enumerate(ws)]
        r = self.search(table([(n, k) for n, x in kinds(lang.And) for k in keys(x.words)], "query_id long, rank long"))
        parts = [r.answers]
        without = [(n, k) for n, x in kinds(lang.And) for k in keys(x.without)]
        if without:
            bad = c.lists.join(table(without, "query_id long, rank long"), "rank").select("query_id", "doc_id")
            parts[0] = parts[0].join(bad, ["query_id", "doc_id"], "left_anti")
        if kinds(lang.Near):
            parts.append(search.near(c.flat, table([(n, rank.get(x.a, -1), rank.get(x.b, -2), x.distance) for n, x in kinds(lang.Near)], "query_id long, rank_a long, rank_b long, distance int")))
        if kinds(lang.Phrase):
            parts.append(search.phrase(c.flat, table([(n, i, k) for n, x in kinds(lang.Phrase) for i, k in enumerate(keys(x.words))], "query_id long, i int, rank long")))
        answers = parts[0]
        for part in parts[1:]:
            answers = answers.unionByName(part)
        owner = table([(n, i) for n, (i, _) in enumerate(clauses)], "clause long, of long")
        named = lambda df: df.join(owner, F.col("query_id") == F.col("clause")).withColumn("query_id", F.col("of")).drop("clause", "of")
        return search.Result(named(answers).distinct(), named(r.trace))

    def explain(self, query: str) -> DataFrame:
        """Where a text's keywords live: ``word, rank, cf, df, host, list_disk`` in the global layout."""
        tree = lang.parse(query)
        words = {w for c in (tree.clauses if isinstance(tree, lang.Or) else (tree,)) for w in ((c.a, c.b) if isinstance(c, lang.Near) else c.words)}
        v = self.corpus.vocab.where(F.col("word").isin(sorted(words)))
        disk = place.list_disk(Layout.GLOBAL, F.lit(0), "rank", self.topo)
        return v.select("word", "rank", "cf", "df", place.host_of(disk, self.topo).alias("host"), disk.alias("list_disk"))

    def views(self) -> None:
        """``postings, lists, vocab, owners, topology`` as temporary views, and ``parse_query``, ``search_docs`` and ``plan_subqueries`` for SQL."""
        self.postings.createOrReplaceTempView("postings")
        self.corpus.index(self.layout, self.topo).createOrReplaceTempView("lists")
        self.corpus.vocab.createOrReplaceTempView("vocab")
        disk = place.list_disk(Layout.GLOBAL, F.lit(0), "rank", self.topo)
        self.corpus.vocab.select("word", "rank", "df", place.host_of(disk, self.topo).alias("host")).createOrReplaceTempView("owners")
        place.disks(self.corpus.spark, self.topo).createOrReplaceTempView("topology")
        lang.register(self.corpus.spark)
        lang.register_search(self.corpus.spark)


def recommended(corpus: Corpus, topo: Topology = Topology(), stripe_frac: float = 0.01) -> Index:
    """An index per host with the longest lists striped: the most balanced choice of those compared."""
    return Index(corpus, Layout.PER_HOST, topo, CostParams(stripe_frac=stripe_frac))


def open(spark: SparkSession, sf_dir: str, table: str = "documents", layout: Layout = Layout.PER_HOST, topo: Topology = Topology()) -> Index:
    return Index(Corpus.from_table(spark, sf_dir, table), layout, topo)


@dataclass(frozen=True)
class Model:
    """The word model with its corpus numbers."""

    spark: SparkSession
    corpus: CorpusParams
    curve: model.Curve

    @classmethod
    def published(cls, spark: SparkSession) -> "Model":
        return cls(spark, CorpusParams(), model.PUBLISHED)

    @classmethod
    def fit(cls, corpus: Corpus, documents: int, u: float = 0.01, degree: int = 2) -> "Model":
        row = model.fit_rank_curve(corpus.vocab, degree, model.FITTED).first()
        tokens = corpus.vocab.agg(F.sum("cf")).first()[0]
        p = CorpusParams(documents, max(1, round(tokens / documents)), corpus.words, 5, u)
        return cls(corpus.spark, p, model.curve_of(row, corpus.words, corpus.spark))

    def lists(self, layout: Layout, topo: Topology = Topology(), cost: CostParams = CostParams()) -> DataFrame:
        return model.expected_lists(self.spark, layout, self.corpus, topo, cost, self.curve)

    def answers(self, shares: list[float], lengths: list[int]) -> DataFrame:
        return model.expected_answers_average(self.spark, shares, lengths, self.corpus, self.curve)

    def choose_share(self, target: float, k: int, grid: list[float]) -> DataFrame:
        return model.choose_share(self.spark, target, k, grid, self.corpus, self.curve)


def merge_levels(answers: DataFrame, topo: Topology = Topology()) -> DataFrame:
    """``query_id, level, parts, docs``: how many partial answers each level of the tree merges."""
    placed = answers.withColumn("disk", place.document_disk("doc_id", topo))
    per = placed.select("query_id", F.explode(F.array(F.struct(F.lit("disk").alias("level"), F.col("disk").alias("part")), F.struct(F.lit("host").alias("level"), place.host_of("disk", topo).alias("part")), F.struct(F.lit("system").alias("level"), F.lit(0).alias("part")))).alias("x"))
    sums = per.groupBy("query_id", "x.level", "x.part").agg(F.count("*").alias("docs"))
    return sums.groupBy("query_id", "level").agg(F.count("*").alias("parts"), F.sum("docs").alias("docs"))


