"""Query language: AND, OR of ANDs, distances, phrases and exclusions."""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class And:
    words: tuple[str, ...]
    without: tuple[str, ...] = ()


@dataclass(frozen=True)
class Near:
    a: str
    b: str
    distance: int


@dataclass(frozen=True)
class Phrase:
    words: tuple[str, ...]


@dataclass(frozen=True)
class Or:
    clauses: tuple


_TOKEN = re.compile(r'"[^"]*"|\(|\)|[^\s()"]+')


def parse(text: str):
    """``a AND b``, ``a AND NOT b``, ``a NEAR/5 b``, ``"a b c"``, ``(a AND b) OR c``; words alone are joined by AND."""
    clauses, depth, part = [], 0, []
    for token in _TOKEN.findall(text):
        depth += (token == "(") - (token == ")")
        if depth < 0:
            raise ValueError(f"a parenthesis closes too early: {text}")
        if token == "OR" and depth == 0:
            clauses.append(_clause(part, text))
            part = []
        else:
            part.append(token)
    if depth:
        raise ValueError(f"a parenthesis stays open: {text}")
    clauses.append(_clause(part, text))
    return clauses[0] if len(clauses) == 1 else Or(tuple(clauses))


def _clause(tokens: list[str], text: str):
    while tokens[:1] == ["("] and tokens[-1:] == [")"]:
        tokens = tokens[1:-1]
    if not tokens or "(" in tokens or "OR" in tokens:
        raise ValueError(f"only ORs of ANDs are known: {text}")
    if len(tokens) == 1 and tokens[0].startswith('"'):
        return Phrase(tuple(tokens[0].strip('"').lower().split()))
    if len(tokens) == 3 and (m := re.fullmatch(r"NEAR/(\d+)", tokens[1])):
        return Near(tokens[0].lower(), tokens[2].lower(), int(m[1]))
    words, without, negated = [], [], False
    for t in tokens:
        if t == "NOT":
            negated = True
        elif t != "AND":
            (without if negated else words).append(t.lower())
            negated = False
    if not words:
        raise ValueError(f"a clause needs a word: {text}")
    return And(tuple(dict.fromkeys(words)), tuple(dict.fromkeys(without)))


class ParseQuery:
    """SQL table function ``parse_query(text)``: clause, word and whether the word is excluded."""

    def eval(self, text: str):
        tree = parse(text)
        for nr, clause in enumerate(tree.clauses if isinstance(tree, Or) else (tree,)):
            if isinstance(clause, And):
                yield from ((nr, w, False) for w in clause.words)
                yield from ((nr, w, True) for w in clause.without)
            else:
                yield from ((nr, w, False) for w in dict.fromkeys((clause.a, clause.b) if isinstance(clause, Near) else clause.words))


def register(spark: SparkSession) -> None:
    """Make ``parse_query`` known to SQL; joined with the index views it answers queries there."""
    schema = T.StructType([T.StructField("clause", T.IntegerType()), T.StructField("word", T.StringType()), T.StructField("excluded", T.BooleanType())])
    spark.udtf.register("parse_query", F.udtf(ParseQuery, returnType=schema))


def register_search(spark: SparkSession) -> None:
    """On the views ``vocab``, ``lists`` and ``owners``: the table functions ``search_docs(text)`` (documents that meet
    some clause; AND, OR and NOT) and ``plan_subqueries(text)`` (the host that owns each keyword).
    """
    met = "SELECT p.clause, l.doc_id, count_if(NOT p.excluded) AS met, max(p.excluded) AS bad FROM parse_query(search_docs.q) p JOIN vocab v ON v.word = p.word JOIN lists l ON l.rank = v.rank GROUP BY p.clause, l.doc_id"
    need = "SELECT clause, count_if(NOT excluded) AS n FROM parse_query(search_docs.q) GROUP BY clause"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION search_docs(q STRING) RETURNS TABLE (doc_id BIGINT) RETURN SELECT DISTINCT m.doc_id FROM ({met}) m JOIN ({need}) n ON m.clause = n.clause WHERE m.met = n.n AND NOT m.bad")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION plan_subqueries(q STRING) RETURNS TABLE (clause INT, host INT, word STRING, df BIGINT) RETURN SELECT p.clause, o.host, p.word, o.df FROM parse_query(plan_subqueries.q) p JOIN owners o ON o.word = p.word")


def portable_queries(spark: SparkSession, n: int, k: int, query_words: int) -> DataFrame:
    """``query_id, rank``: n queries of k keywords drawn from md5, the same on any engine; repeats drop out."""
    q = spark.range(n).select(F.col("id").alias("query_id"), F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("i"))
    word = F.conv(F.substring(F.md5(F.concat_ws(":", F.col("query_id").cast("string"), F.col("i").cast("string")).cast("binary")), 1, 8), 16, 10).cast("long")
    return q.select("query_id", F.pmod(word, F.lit(query_words)).alias("rank")).distinct()


def text_queries(texts: DataFrame, vocab: DataFrame, query_id: str, text: str, most: int = 5) -> DataFrame:
    """``query_id, rank, k``: the first distinct words of texts; unknown words count in k and match nothing."""
    from ..functions.text import words

    w = F.slice(F.array_distinct(words(text)), 1, most)
    q = texts.select(F.col(query_id).alias("query_id"), F.size(w).alias("k"), F.explode(w).alias("word"))
    return q.join(vocab.select("word", "rank"), "word", "left").select("query_id", "rank", "k")
