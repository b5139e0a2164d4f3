"""Nearest neighbours by vantage-point trees, one per shard.

Largest inner product becomes least distance by one more coordinate: data vectors are filled up to
the greatest norm, queries get zero. A subtree is skipped when the triangle
inequality, relaxed by ``factor``, says that nothing in it beats the worst of the k found:
``factor * bound > worst``. At factor 1 that is exact.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import finite_vector, flat_matrix, save, small_batches, tasks_for


class Tree:
    """Nodes split the rows at the median distance from a vantage point; leaves are row ranges."""

    def __init__(self, x: np.ndarray, leaf: int, seed: int = 1):
        self.order, self.rows = np.arange(len(x)), None
        self.nodes: list[tuple] = []  # (vantage vector, inner lo, inner hi, outer lo, outer hi, inner node, outer node) or (begin, end)
        rnd = np.random.default_rng(seed)
        self.root = self._build(x, 0, len(x), leaf, rnd)
        self.rows = x[self.order]

    def _build(self, x, begin, end, leaf, rnd):
        me = len(self.nodes)
        if end - begin <= leaf:
            self.nodes.append((begin, end))
            return me
        self.nodes.append(())
        rows = self.order[begin:end]
        # of a few candidates, the one whose distances spread most
        best = None
        probe = x[rows[rnd.integers(0, len(rows), 64)]]
        for c in rnd.integers(0, len(rows), 4):
            spread = np.sqrt(((probe - x[rows[c]]) ** 2).sum(1)).var()
            if best is None or spread > best[0]:
                best = (spread, rows[c])
        v = x[best[1]]
        d = np.sqrt(np.maximum(((x[rows] - v) ** 2).sum(1), 0))
        by = np.argsort(d, kind="stable")
        self.order[begin:end], d = rows[by], d[by]
        mid = len(rows) // 2
        a = self._build(x, begin, begin + mid, leaf, rnd)
        b = self._build(x, begin + mid, end, leaf, rnd)
        self.nodes[me] = (v, d[0], d[mid - 1], d[mid], d[-1], a, b)
        return me

    def search(self, x, q, k: int, factor: float, most_ties: int | None = None):
        """By query, the rows of at least the k nearest found, ties at the worst included.

        Of rows at one distance the ``most_ties`` (4 k) of least row number are enough: rows
        are in the order that breaks ties. What is kept is held in arrays and cut down whenever it doubles.
        """
        most_ties = 4 * k if most_ties is None else most_ties
        worst = np.full(len(q), np.inf)
        best = np.full((len(q), k), np.inf)
        kept: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []  # query, distance, row: arrays, one entry a leaf
        size = pruned = 0
        xs = self.rows if self.rows is not None else x[self.order]
        sq = (xs * xs).sum(1)
        qq = (q * q).sum(1)
        self._seen = 0

        def leaf(begin, end, who):
            nonlocal size
            d = qq[who][:, None] + sq[begin:end] - 2 * (q[who] @ xs[begin:end].T)
            np.sqrt(np.maximum(d, 0, out=d), out=d)
            self._seen += d.size
            merged = np.concatenate([best[who], d], 1)
            part = np.partition(merged, k - 1, axis=1)[:, :k]
            part.sort(1)
            best[who], worst[who] = part, part[:, -1]
            row, c = np.nonzero(d <= worst[who][:, None] + 1e-9)
            kept.append((who[row], d[row, c], begin + c))
            size += len(row)

        def prune():
            """Of what was kept, the rows still within the worst; of equal distances, ``most_ties`` of least row number."""
            nonlocal kept, size, pruned
            who, d, at = (np.concatenate([x[i] for x in kept]) for i in range(3)) if kept else (np.zeros(0, np.int64), np.zeros(0), np.zeros(0, np.int64))
            ok = d <= worst[who] + 1e-9
            who, d, at = who[ok], d[ok], at[ok]
            by = np.lexsort((self.order[at], d, who))
            who, d, at = who[by], d[by], at[by]
            begin = np.flatnonzero(np.r_[True, (who[1:] != who[:-1]) | (d[1:] != d[:-1])]) if len(who) else np.zeros(0, np.int64)
            place = np.arange(len(who)) - np.repeat(begin, np.diff(np.r_[begin, len(who)]))
            ok = place < most_ties
            kept = [(who[ok], d[ok], at[ok])]
            size = pruned = int(ok.sum())

        stack = [(self.root, np.arange(len(q)), np.zeros(len(q)))]
        while stack:
            node, who, bound = stack.pop()
            live = factor * bound <= worst[who] + 1e-9
            who = who[live]
            if not len(who):
                continue
            n = self.nodes[node]
            if len(n) == 2:
                leaf(n[0], n[1], who)
                if size > 2 * pruned + 64 * len(q) + 100_000:
                    prune()
                continue
            v, ilo, ihi, olo, ohi, a, b = n
            d = np.sqrt(np.maximum(((q[who] - v) ** 2).sum(1), 0))
            bound = bound[live]
            inner = np.maximum(bound, np.maximum(d - ihi, ilo - d))
            outer = np.maximum(bound, np.maximum(olo - d, d - ohi))
            first = inner <= outer
            # the nearer side of each query is taken first: it is pushed last
            for near in (False, True):
                for side, bounds, pick in ((a, inner, first == near), (b, outer, first != near)):
                    if pick.any():
                        stack.append((side, who[pick], bounds[pick]))
        prune()
        who, _, at = kept[0]
        by = np.argsort(who, kind="stable")
        return np.split(self.order[at[by]], np.searchsorted(who[by], np.arange(1, len(q))))


def nearest(vectors: DataFrame, queries: DataFrame, k: int = 20, factor: float = 1.1, id_col: str = "vec_id", vec_col: str = "embedding", shard: int = 16384, block: int = 2048, leaf: int = 128) -> DataFrame:
    """``query_id, rank, vec_id, score``: the k largest inner products found for every query, its own row left out.

    ``vectors`` and ``queries`` have the same columns. A shard of the vectors is one task that builds its tree once;
    the queries of a length, in blocks stored as one row each, stream past it. Vectors that
    are null, empty, zero or hold null or non-finite parts, and rows without id, take no part; only
    vectors of equal length are compared. Scores are sums over the original values in double
    precision; ties go to the smaller id. Equal rows are candidates once each; extra columns are ignored.
    """
    spark = vectors.sparkSession
    pick = lambda df, name: df.where(finite_vector(vec_col) & F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias(name), F.col(vec_col).cast("array<double>").alias("vec"), F.size(vec_col).alias("dim"))
    data, asked = pick(vectors, "id"), pick(queries, "id")
    lengths = data.groupBy("dim").agg(F.count("*").alias("n"), F.max(F.aggregate("vec", F.lit(0.0), lambda s, v: s + v * v)).alias("top")).collect()
    tops = {r["dim"]: float(r["top"]) for r in lengths}
    shards = max([1, *(-(-r["n"] // shard) for r in lengths)])
    blocks = max(1, -(-asked.count() // block))

    def bundle(t: pa.Table) -> pa.Table:
        by = np.argsort(t.column("id").to_numpy(), kind="stable")
        ids = t.column("id").to_numpy()[by]
        q = flat_matrix(t.column("vec").combine_chunks())[by]
        return pa.table({"dim": pa.array([t.column("dim")[0].as_py()], pa.int32()), "ids": pa.array([ids.tobytes()], pa.binary()), "matrix": pa.array([q.tobytes()], pa.binary())})

    asked = asked.withColumn("block", F.pmod(F.xxhash64("id", F.lit(2)), F.lit(blocks)))
    asked = save(asked.groupBy("dim", "block").applyInArrow(bundle, "dim int, ids binary, matrix binary"), "queries")
    asked = asked.withColumn("shard", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(shards - 1).cast("long"))))
    sided = data.select("dim", F.pmod(F.xxhash64("id", F.lit(1)), F.lit(shards)).alias("shard"), F.lit(0).alias("side"), "id", "vec", F.lit(None).cast("binary").alias("ids"), F.lit(None).cast("binary").alias("matrix"))
    sided = sided.unionByName(asked.select("dim", "shard", F.lit(1).alias("side"), F.lit(0).cast("long").alias("id"), F.lit(None).cast("array<double>").alias("vec"), "ids", "matrix"))
    tasks = tasks_for(spark, shards * max(1, len(tops)), 1)
    sided = sided.repartition(tasks, "dim", "shard").sortWithinPartitions("dim", "shard", "side", "id")
    small_batches(spark)

    def kernel(batches):
        now, parts, tree = None, [], None
        for b in batches:
            dims, at_shard, side = (b.column(n).to_numpy() for n in ("dim", "shard", "side"))
            cuts = np.flatnonzero(np.r_[True, (dims[1:] != dims[:-1]) | (at_shard[1:] != at_shard[:-1]) | (side[1:] != side[:-1])]) if len(dims) else []
            for begin, end in zip(cuts, np.r_[cuts[1:], len(dims)] if len(cuts) else []):
                here = (int(dims[begin]), int(at_shard[begin]))
                if here != now:
                    now, parts, tree = here, [], None
                rows = b.slice(begin, end - begin)
                if side[begin] == 0:
                    parts.append((rows.column("id").to_numpy(), flat_matrix(rows.column("vec"))))
                elif parts or tree is not None:
                    if tree is None:
                        tree, parts = _Shard(parts, tops[now[0]], leaf), []
                    for i in range(rows.num_rows):
                        ids = np.frombuffer(rows.column("ids")[i].as_py(), np.int64)
                        yield tree.answer(ids, np.frombuffer(rows.column("matrix")[i].as_py()).reshape(-1, now[0]), k, factor)

    found = sided.mapInArrow(kernel, "query_id long, vec_id long, score double")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


class _Shard:
    """The tree of one shard, and the ball around it."""

    def __init__(self, parts, top: float, leaf: int):
        self.ids, x = (np.concatenate([p[i] for p in parts]) for i in (0, 1))
        fill = np.sqrt(np.maximum(top - (x * x).sum(1), 0))
        self.x, self.top = np.c_[x, fill], top
        self.tree = Tree(self.x, leaf)

    def answer(self, ids: np.ndarray, q: np.ndarray, k: int, factor: float) -> pa.RecordBatch:
        scale = np.sqrt((q * q).sum(1))
        # queries are scaled to the common norm, which keeps their order of inner products
        unit = np.c_[q * (np.sqrt(self.top) / scale)[:, None], np.zeros(len(q))]
        rows, query, score = [], [], []
        for i, at in enumerate(self.tree.search(self.x, unit, k + 1, factor)):
            at = at[self.ids[at] != ids[i]]
            s = (self.x[at, :-1] * q[i]).sum(1)
            best = np.lexsort((self.ids[at], -s))[:k]
            rows.append(self.ids[at][best])
            score.append(s[best])
            query.append(np.full(len(best), ids[i]))
        join = lambda parts, kind: pa.array(np.concatenate(parts).astype(kind) if parts else np.zeros(0, kind))
        return pa.RecordBatch.from_arrays([join(query, np.int64), join(rows, np.int64), join(score, np.float64)], names=["query_id", "vec_id", "score"])
