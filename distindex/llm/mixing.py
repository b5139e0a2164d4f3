"""Mixing of sources to target weights by hash-random order and exact word budgets.

DataFrame functions only. Random keys are hashes of the ids; equal ranges of the key space
are the sort ranges, so a source of any size is spread over many tasks and prefix sums are
built from range totals. They lead to the one range of a source in which its budget ends; only
that range is ordered, and gives the row at the cut. What any row adds then follows from its place before or after that
row, so whole rows are neither shuffled nor sorted.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, fresh, save


def random_key(id_col: str, seed: int = 0):
    return F.md5(F.concat(F.coalesce(F.col(id_col).cast("string"), F.lit("")), F.lit(f":{seed}")).cast("binary"))


def targets(sizes: DataFrame, weights: Sequence[int] = (3, 1, 2), share: float = 1.5, most: float = 2.0) -> DataFrame:
    """``source, source_size, target`` for ``sizes(source, source_size)``.

    Sources take weights in turn by code point, null last. A target is
    ``min(most * size, level * weight)`` with the one level at which the targets add up to
    ``share`` of all words: what sharing excess again and again by weight ends in. The table has a row per source and is
    ordered in one task: sources may number millions, not billions.
    """
    turn = F.pmod(F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1, F.lit(len(weights)))
    s = sizes.withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (turn + 1).cast("int")))
    s = s.withColumn("cap", F.col("source_size") * F.lit(float(most)))
    order = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last())
    ahead = order.rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy()
    s = s.withColumn("goal", F.sum("source_size").over(everything) * F.lit(float(share)))
    s = s.withColumn("level", (F.col("goal") - F.coalesce(F.sum("cap").over(ahead), F.lit(0.0))) / (F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(ahead), F.lit(0.0))))
    # the first source, in order of cap / weight, that the level does not lift above its cap fixes the level
    fits = F.when(F.col("level") * F.col("weight") <= F.col("cap"), F.col("level"))
    s = s.withColumn("level", F.max(fits).over(everything))
    target = F.least(F.col("cap"), F.coalesce(F.col("level") * F.col("weight"), F.col("cap")))
    return s.select("source", "source_size", target.alias("target"))


def mix(docs: DataFrame, weights: Sequence[int] = (3, 1, 2), share: float = 1.5, most: float = 2.0, seed: int = 0, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """Per row ``doc_id, size, source_size, target, taken`` (words, repeats counted).

    Whole epochs of a source are taken as long as its target allows; the rest is cut off the
    source's random order at the exact word. Null texts have size 0, a null source is a
    source of its own, null ids share a key. Rows are ordered by key, id and size; rows equal in these count once
    each, and if the cut falls among them they share what is left evenly, in whole words. Extra columns are
    ignored; an empty table gives no rows.
    """
    rows = save(docs.select(F.col(id_col).alias("id"), F.col(source_col).alias("source"), _size(text_col).alias("size"), random_key(id_col, seed).alias("key")), "sizes")
    names = fresh(rows, "source_size", "target", "taken")
    taken = _taken(rows, {n: F.col(n) for n in ("id", "source", "size", "key")}, _cuts(rows, weights, share, most), names)
    return taken.select(F.col("id").alias("doc_id"), "size", *names)


def mixed(docs: DataFrame, weights: Sequence[int] = (3, 1, 2), share: float = 1.5, most: float = 2.0, seed: int = 0, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """The mixture itself: each row once per epoch that takes it, with its own columns.

    A row at a source's cut ends after the last word taken (its words are then joined by single
    spaces); rows of which nothing is taken, such as empty texts, are left out. Otherwise as :func:`mix`.
    """
    own = {"id": F.col(id_col), "source": F.col(source_col), "size": _size(text_col), "key": random_key(id_col, seed)}
    cuts = _cuts(save(docs.select(*[c.alias(n) for n, c in own.items()]), "sizes"), weights, share, most)
    size, taken, epoch, *more = fresh(docs, "size", "taken", "epoch", "source_size", "target")
    wide = docs.withColumn(size, own["size"])
    wide = _taken(wide, own | {"size": F.col(size)}, cuts, [*more, taken]).where(F.col(taken) > 0)
    epochs = wide.withColumn(epoch, F.explode(F.sequence(F.lit(1).cast("long"), F.ceil(F.col(taken) / F.col(size)))))
    rest = F.col(taken) - (F.col(epoch) - 1) * F.col(size)
    head = F.array_join(F.slice(F.regexp_extract_all(F.col(text_col), F.lit(WORD), F.lit(0)), F.lit(1), rest.cast("int")), " ")
    text = F.when(rest < F.col(size), head).otherwise(F.col(text_col))
    return epochs.withColumn(text_col, text).select(*docs.columns)


def _size(text_col: str):
    return F.coalesce(F.regexp_count(F.col(text_col), F.lit(WORD)), F.lit(0)).cast("long")


def _cuts(rows: DataFrame, weights, share, most) -> DataFrame:
    """By source of ``rows(id, source, size, key)``: ``__of, __total, __goal, __epochs`` and the row at the cut, ``__key, __id, __size``, with the words left for each of the rows equal to it."""
    n = rows.count()
    ranges = max(1, math.isqrt(n))  # as many ranges as rows in one
    rows = rows.withColumn("range", F.expr(f"cast(conv(substr(key, 1, 8), 16, 10) as long) * {ranges}L div 4294967296L"))
    sums = save(rows.groupBy("source", "range").agg(F.sum("size").alias("words")), "ranges")
    want = targets(sums.groupBy("source").agg(F.sum("words").alias("source_size")), weights, share, most)
    budget = F.floor("target")
    epochs = F.when(F.col("source_size") > 0, F.floor(budget / F.col("source_size"))).otherwise(0)
    want = save(want.select(F.col("source").alias("__of"), F.col("source_size").alias("__total"), F.col("target").alias("__goal"), epochs.alias("__epochs"), (budget - epochs * F.col("source_size")).alias("rest")), "targets")
    before = lambda w: F.coalesce(F.sum("words").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    holds = (F.col("ahead") <= F.col("rest")) & (F.col("rest") < F.col("ahead") + F.col("words"))
    at = sums.withColumn("ahead", before(Window.partitionBy("source").orderBy("range"))).join(want, F.col("source").eqNullSafe(F.col("__of"))).where(holds)
    at = at.select("__of", F.col("range").alias("at_range"), (F.col("rest") - F.col("ahead")).alias("rest"))
    inside = rows.join(at, F.col("source").eqNullSafe(F.col("__of")) & (F.col("range") == F.col("at_range")))
    inside = inside.groupBy("__of", "rest", "key", "id", "size").agg(F.count("*").alias("many")).withColumn("words", F.col("size") * F.col("many"))
    inside = inside.withColumn("ahead", before(Window.partitionBy("__of").orderBy("key", "id", "size"))).where(holds)
    cut = inside.select(F.col("__of").alias("cut_of"), F.col("key").alias("__key"), F.col("id").alias("__id"), F.col("size").alias("__size"), F.floor((F.col("rest") - F.col("ahead")) / F.col("many")).alias("__left"))
    return save(want.join(cut, F.col("__of").eqNullSafe(F.col("cut_of")), "left").drop("cut_of", "rest"), "cuts")


def _taken(rows: DataFrame, own: dict, cuts: DataFrame, names: list[str]) -> DataFrame:
    """``rows`` with the size of their source, its target and the words taken, under the given names."""
    plan = cuts.select(F.struct(*cuts.columns).alias(fresh(rows, "plan")[0]))
    p = F.col(plan.columns[0])
    both = rows.join(plan, own["source"].eqNullSafe(p["__of"]))
    me, cut = F.struct(own["key"], own["id"], own["size"]), F.struct(p["__key"], p["__id"], p["__size"])
    more = F.when(p["__key"].isNull(), 0).when(me < cut, own["size"]).when(me == cut, p["__left"]).otherwise(0)
    taken = (p["__epochs"] * own["size"] + more).cast("long")
    both = both.withColumn(names[2], taken).withColumn(names[0], p["__total"]).withColumn(names[1], p["__goal"])
    return both.drop(plan.columns[0])


ORACLE = """
WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))::BIGINT AS size,
                  md5(coalesce(doc_id::VARCHAR, '') || ':0') AS key FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
w AS (SELECT *, [3.0, 1.0, 2.0][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT]::DOUBLE AS weight,
             source_size * 2.0::DOUBLE AS cap, (sum(source_size) OVER ())::DOUBLE * 1.5::DOUBLE AS goal FROM s),
l AS (SELECT *, (goal - coalesce(sum(cap) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
              / (sum(weight) OVER () - coalesce(sum(weight) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) AS level FROM w),
t AS (SELECT source, source_size, least(cap, coalesce(weight * max(CASE WHEN level * weight <= cap THEN level END) OVER (), cap)) AS target FROM l),
p AS (SELECT d.*, source_size, target, floor(target)::BIGINT AS budget,
             coalesce(sum(size) OVER (PARTITION BY d.source ORDER BY key, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS ahead
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target,
       (CASE WHEN source_size > 0 THEN budget // source_size ELSE 0 END * size
        + least(greatest(budget - CASE WHEN source_size > 0 THEN budget // source_size ELSE 0 END * source_size - ahead, 0), size))::BIGINT AS taken
FROM p
"""
