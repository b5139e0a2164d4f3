"""The probabilistic model of words, lists and answers as column expressions.

Ranks are 0-based in tables; the formulas count from 1.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..params import CorpusParams, CostParams, Layout, Topology


@dataclass(frozen=True)
class Curve:
    """ln(count) as a polynomial of ln(rank + 1), and the norm that makes it a distribution."""

    c0: float
    c1: float
    c2: float
    norm: float


# The quadratic fit of the published corpus statistics.
PUBLISHED = Curve(16.3027, -0.150669, -0.0752528, 8.47291e8)
FITTED = 100_000  # the most frequent words, which curves of a vocabulary are fitted to


def _col(c) -> Column:
    return F.col(c) if isinstance(c, str) else c


def word_share(rank, curve: Curve = PUBLISHED) -> Column:
    """Probability that a word occurrence is the word of this rank."""
    x = F.ln(_col(rank) + 1.0)
    return F.exp(F.lit(curve.c0) + x * (F.lit(curve.c1) + F.lit(curve.c2) * x)) / F.lit(curve.norm)


def query_share(rank, u: float, vocabulary: int) -> Column:
    """Uniform over the top ``u`` of the vocabulary."""
    n = CorpusParams(vocabulary=vocabulary, query_vocab_frac=u).query_words
    return F.when(_col(rank) < n, F.lit(1.0 / n)).otherwise(F.lit(0.0))


def presence(share, words, exact: bool = False) -> Column:
    """Probability that a document of so many words holds the word: Poisson, or of independent draws."""
    p, w = _col(share), _col(words) if isinstance(words, (str, Column)) else F.lit(float(words))
    return 1.0 - (F.pow(1.0 - p, w) if exact else F.exp(-w * p))


def expected_entries(share, words, documents) -> Column:
    d = _col(documents) if isinstance(documents, (str, Column)) else F.lit(float(documents))
    return _col(share) * F.lit(float(words)) * d


def blocks(entries, cost: CostParams) -> Column:
    """Blocks of a list; a list with entries takes at least one."""
    return F.ceil(_col(entries) * F.lit(cost.entry_bits * cost.compress / 8) / F.lit(cost.block_size)).cast("long")


def shard_docs(layout: Layout, documents: int, topo: Topology) -> float:
    return documents / layout.shards(topo)


def expected_lists(spark: SparkSession, layout: Layout, corpus: CorpusParams, topo: Topology, cost: CostParams, curve: Curve = PUBLISHED) -> DataFrame:
    """``rank, entries, blocks, bytes`` of one shard's lists for every query word: used in place of a generated corpus."""
    docs = shard_docs(layout, corpus.documents, topo)
    r = spark.range(corpus.query_words).withColumnRenamed("id", "rank")
    r = r.withColumn("entries", expected_entries(word_share("rank", curve), corpus.words, docs))
    return r.withColumn("blocks", blocks("entries", cost)).withColumn("bytes", F.col("blocks") * cost.block_size)


def expected_answers(queries: DataFrame, shares: DataFrame, words: float, documents: float) -> DataFrame:
    """``query_id, expected``: documents times the product of the distinct keywords' presence."""
    q = queries.select("query_id", "rank").distinct().join(shares.select("rank", "share"), "rank", "left")
    p = presence(F.coalesce("share", F.lit(0.0)), words)
    none = F.max((p <= 0).cast("int")) == 1
    product = F.exp(F.sum(F.ln(F.when(p > 0, p))))
    return q.groupBy("query_id").agg((F.when(none, 0.0).otherwise(product) * F.lit(float(documents))).alias("expected"))


def expected_answers_average(spark: SparkSession, shares: list[float], lengths: list[int], corpus: CorpusParams = CorpusParams(), curve: Curve = PUBLISHED) -> DataFrame:
    """``u, k, expected``: the mean over all queries of k independent keywords among the top ``u``."""
    limits = [(u, CorpusParams(vocabulary=corpus.vocabulary, query_vocab_frac=u).query_words) for u in shares]
    r = spark.range(max(n for _, n in limits)).select(F.col("id").alias("rank"), presence(word_share("id", curve), corpus.words).alias("p"))
    means = r.agg(*[F.avg(F.when(F.col("rank") < n, F.col("p"))).alias(f"m{i}") for i, (_, n) in enumerate(limits)])
    table = F.array(*[F.struct(F.lit(u).alias("u"), F.col(f"m{i}").alias("m")) for i, (u, _) in enumerate(limits)])
    rows = means.select(F.explode(table).alias("x")).select("x.u", "x.m", F.explode(F.array(*[F.lit(k) for k in lengths])).alias("k"))
    return rows.select("u", "k", (F.lit(float(corpus.documents)) * F.pow("m", F.col("k"))).alias("expected"))


def choose_share(spark: SparkSession, target: float, k: int, grid: list[float], corpus: CorpusParams = CorpusParams(), curve: Curve = PUBLISHED) -> DataFrame:
    """The share of query words whose mean answer at k keywords is nearest to ``target``: ``u, expected``."""
    t = expected_answers_average(spark, grid, [k], corpus, curve)
    return t.agg(F.min_by(F.struct("u", "expected"), F.abs(F.col("expected") - target)).alias("x")).select("x.u", "x.expected")


def coverage(shares: DataFrame, vocabulary: int, grid: list[float]) -> DataFrame:
    """``u, share``: part of all occurrences that the top ``u`` of the words make, from ``shares(rank, share)``."""
    cut = [(u, int(u * vocabulary + 1e-9)) for u in grid]
    sums = shares.agg(*[F.sum(F.when(F.col("rank") < n, F.col("share"))).alias(f"s{i}") for i, (_, n) in enumerate(cut)], F.sum("share").alias("all"))
    rows = F.array(*[F.struct(F.lit(u).alias("u"), (F.coalesce(F.col(f"s{i}"), F.lit(0.0)) / F.col("all")).alias("share")) for i, (u, _) in enumerate(cut)])
    return sums.select(F.explode(rows).alias("x")).select("x.u", "x.share")


def stripe_bounds(seek, load, k) -> Column:
    """A read of ``load`` ms behind a seek, alone and dealt over k disks: best case, worst case, extra work, gain."""
    s, l, k = _col(seek), _col(load), _col(k)
    alone, best, worst = s + l, s + l / k, s * k + l
    return F.struct(alone.alias("unstriped"), best.alias("best"), worst.alias("worst"), (s * (k - 1)).alias("extra_work"), (best < alone).alias("gains"))


def fit_rank_curve(vocab: DataFrame, degree: int = 2, top: int | None = None) -> DataFrame:
    """``degree, c0, c1, c2, r2, n``: least squares of ln(cf) on ln(rank + 1) over all words, or the ``top`` ones.

    One pass of power sums; the normal equations are solved in closed form. Sums are
    centred on the mean of x first, which keeps them well conditioned.
    """
    v = vocab if top is None else vocab.where(F.col("rank") < top)
    v = v.select(F.ln(F.col("rank") + 1.0).alias("x"), F.ln(F.col("cf").cast("double")).alias("y"))
    if degree == 1:
        return v.agg(F.lit(1).alias("degree"), F.regr_intercept("y", "x").alias("c0"), F.regr_slope("y", "x").alias("c1"), F.lit(0.0).alias("c2"), F.regr_r2("y", "x").alias("r2"), F.count("*").alias("n"))
    sums = v.agg(F.count("*").alias("n"), *[F.sum(F.pow("x", F.lit(float(k)))).alias(f"x{k}") for k in range(1, 5)], *[F.sum(F.pow("x", F.lit(float(k))) * F.col("y")).alias(f"y{k}") for k in range(3)], F.sum(F.col("y") * F.col("y")).alias("yy"))
    n, x1, x2, x3, x4, y0, y1, y2 = (F.col(c) for c in ("n", "x1", "x2", "x3", "x4", "y0", "y1", "y2"))

    def det(a, b, c, d, e, f, g, h, i):
        return a * (e * i - f * h) - b * (d * i - f * g) + c * (d * h - e * g)

    whole = det(n, x1, x2, x1, x2, x3, x2, x3, x4)
    fitted = sums.withColumns({"c0": det(y0, x1, x2, y1, x2, x3, y2, x3, x4) / whole, "c1": det(n, y0, x2, x1, y1, x3, x2, y2, x4) / whole, "c2": det(n, x1, y0, x1, x2, y1, x2, x3, y2) / whole})
    left = F.col("yy") - F.col("c0") * y0 - F.col("c1") * y1 - F.col("c2") * y2
    return fitted.select(F.lit(2).alias("degree"), "c0", "c1", "c2", (1.0 - left / (F.col("yy") - y0 * y0 / n)).alias("r2"), "n")


def curve_of(row, vocabulary: int, spark: SparkSession) -> Curve:
    """A fitted row as a normalised curve over the whole vocabulary."""
    raw = Curve(row["c0"], row["c1"], row["c2"], 1.0)
    norm = spark.range(vocabulary).agg(F.sum(word_share("id", raw))).first()[0]
    return Curve(raw.c0, raw.c1, raw.c2, norm)


def singleton_hosts(keywords: int, hosts: int) -> float:
    """Expected hosts that get exactly one of the keywords when words fall on hosts evenly."""
    return keywords * ((hosts - 1) / hosts) ** (keywords - 1)


