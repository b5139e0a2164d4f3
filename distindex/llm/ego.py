"""Epsilon grid order join of vectors within groups of equal label.

Unit vectors are projected on leading principal dimensions and sorted by grid cells of side
epsilon. The sorted sequence is cut into intervals of three levels (runs of partitions,
partitions, blocks); a level's pairs of intervals are joined only where their boxes come
within epsilon, and inside a pair of blocks the recursion goes on down to small intervals.
Block pairs are dealt to squares of the grid of blocks, and a block is sent once to each square
that has a pair of it.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import finite_vector, flat_matrix, forget, save, tasks_for
from .components import components

SLACK = 1e-7  # boxes are in double precision; nearer than this to epsilon still counts as near


def _unit(x: np.ndarray) -> np.ndarray:
    x = x / np.abs(x).max(1, keepdims=True)  # the squares of very large or small parts stay in range
    return x / np.sqrt((x * x).sum(1, keepdims=True))


def principal(classes: DataFrame, dims: int) -> dict[int, np.ndarray]:
    """By vector length: the leading principal directions of all unit vectors of that length.

    Only sums of outer products (length squared numbers) reach the driver.
    """

    def kernel(batches):
        sums = {}
        for b in batches:
            dim = b.column(1).to_numpy()
            for d in np.unique(dim).tolist():
                x = _unit(flat_matrix(b.column(0).take(pa.array(np.flatnonzero(dim == d)))))
                sums[d] = sums.get(d, 0) + np.concatenate([(x.T @ x).ravel(), x.sum(0), [len(x)]])
        for d, flat in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(flat), d)), pa.array(np.arange(len(flat))), pa.array(flat)], names=["d", "at", "v"])

    rows = classes.select("vec", "dim").mapInArrow(kernel, "d long, at long, v double").groupBy("d", "at").agg(F.sum("v").alias("v")).toArrow()
    which, at, v = (rows.column(k).to_numpy() for k in range(3))
    out = {}
    for d in np.unique(which).tolist():
        flat = np.zeros(d * d + d + 1)
        flat[at[which == d]] = v[which == d]
        n, mean = flat[-1], flat[-1 - d : -1] / flat[-1]
        _, axes = np.linalg.eigh(flat[: d * d].reshape(d, d) / n - np.outer(mean, mean))
        out[d] = np.ascontiguousarray(axes[:, ::-1][:, : min(dims, d)])
    return out


def _far(a, b, dims: int, eps: float):
    """Condition: the boxes of two interval rows come within epsilon."""
    total = F.lit(0.0)
    for k in range(dims):
        gap = F.greatest(F.lit(0.0), a["lo"][k] - b["hi"][k], b["lo"][k] - a["hi"][k])
        total = total + gap * gap
    return total <= (eps + SLACK) ** 2


def _boxes(df: DataFrame, keys: list[str], dims: int) -> DataFrame:
    lows = F.array(*[F.min(F.col("lo")[k]) for k in range(dims)])
    highs = F.array(*[F.max(F.col("hi")[k]) for k in range(dims)])
    return df.groupBy(*keys).agg(lows.alias("lo"), highs.alias("hi"))


def _block_kernel(block: int, dims: int):
    """Rows sorted by label and cell to one row per block; blocks never mix labels or lengths."""

    def kernel(batches):
        held = None
        for b in batches:
            t = pa.Table.from_batches([b])
            held = t if held is None else pa.concat_tables([held, t])
            while held.num_rows >= 2 * block:
                done = _run_length(held, block)
                yield one(held.slice(0, done))
                held = held.slice(done)
        while held is not None and held.num_rows:
            done = _run_length(held, block)
            yield one(held.slice(0, done))
            held = held.slice(done)

    def _run_length(t, most):
        label, dim = t.column("label")[0].as_py(), t.column("dim")[0].as_py()
        head = t.slice(0, most)
        same = pc.equal(head.column("label"), label).to_numpy() & (head.column("dim").to_numpy() == dim)
        return int(np.argmin(same)) if not same.all() else head.num_rows

    def one(t):
        p = flat_matrix(t.column("proj").combine_chunks())
        return pa.RecordBatch.from_arrays(
            [pa.array([t.column("label")[0].as_py()], pa.string()), pa.array([t.column("dim")[0].as_py()], pa.int64()), pa.array([p.min(0).tolist()]), pa.array([p.max(0).tolist()]),
             pa.array([t.column("node").to_pylist()], pa.list_(pa.int64())), pa.array([t.column("copies").to_pylist()], pa.list_(pa.int64())),
             pa.array([flat_matrix(t.column("vec").combine_chunks()).tobytes()], pa.binary())],
            names=["label", "dim", "lo", "hi", "nodes", "copies", "matrix"],
        )

    return kernel


def _join_blocks(axes, cosine: float, leaf: int):
    """Links between the vectors of two blocks: counts by node and a spanning forest."""
    eps = math.sqrt(max(0.0, 2 - 2 * cosine)) + SLACK

    def links(a, b, pa_, pb, same):
        """Recursion on halves; yields matrices of row pairs."""
        stack = [(0, len(a), 0, len(b))]
        while stack:
            i, j, k, m = stack.pop()
            gap = np.maximum(0, np.maximum(pa_[i:j].min(0) - pb[k:m].max(0), pb[k:m].min(0) - pa_[i:j].max(0)))
            if (gap * gap).sum() > eps * eps:
                continue
            if same and m <= i:
                continue
            if j - i <= leaf and m - k <= leaf:
                r, c = np.nonzero(a[i:j] @ b[k:m].T >= cosine)
                r, c = r + i, c + k
                if same:
                    keep = r < c
                    r, c = r[keep], c[keep]
                if len(r):
                    yield r, c
            elif j - i >= m - k:
                h = (i + j) // 2
                stack += [(i, h, k, m), (h, j, k, m)]
            else:
                h = (k + m) // 2
                stack += [(i, j, k, h), (i, j, h, m)]

    def kernel(batches):
        now, pairs, blocks = None, [], {}
        for batch in batches:
            for row in range(batch.num_rows):
                f = {n: batch.column(n)[row] for n in batch.schema.names}
                cell = f["cell"].as_py()
                if cell != now:
                    now, pairs, blocks = cell, [], {}
                if f["matrix"].as_py() is None:  # the pairs of a square come before its blocks
                    pairs.append((f["block_a"].as_py(), f["block_b"].as_py()))
                    continue
                dim, me = f["dim"].as_py(), f["block_a"].as_py()
                x = _unit(np.frombuffer(f["matrix"].as_py()).reshape(-1, dim))
                blocks[me] = (x, x @ axes[dim], np.array(f["nodes"].as_py()), np.array(f["copies"].as_py()))
                for one, two in pairs:  # each pair is joined when the later of its blocks has come
                    if me in (one, two) and one in blocks and two in blocks:
                        (a, pa_, na, ca), (b, pb, nb, cb) = blocks[one], blocks[two]
                        found = list(links(a, b, pa_, pb, one == two))
                        if found:
                            yield pack(np.concatenate([x[0] for x in found]), np.concatenate([x[1] for x in found]), na, ca, nb, cb)

    def pack(r, c, na, ca, nb, cb):
        more = np.zeros(len(na), np.int64)
        np.add.at(more, r, cb[c])
        less = np.zeros(len(nb), np.int64)
        np.add.at(less, c, ca[r])
        us, vs = _forest(na[r], nb[c])
        kind = np.r_[np.zeros(len(na) + len(nb), bool), np.ones(len(us), bool)]
        a, b = np.r_[na, nb, us], np.r_[more, less, vs]
        use = kind | (b > 0)
        return pa.RecordBatch.from_arrays([pa.array(kind[use]), pa.array(a[use]), pa.array(b[use])], names=["edge", "a", "b"])

    return kernel


def _forest(us, vs):
    """A spanning forest of the given edges."""
    nodes, at = np.unique(np.r_[us, vs], return_inverse=True)
    u, v = at[: len(us)], at[len(us) :]
    low = np.arange(len(nodes))
    while True:  # least label by hooking and shortcutting, all edges at once
        before = low.copy()
        m = np.minimum(low[u], low[v])
        np.minimum.at(low, u, m)
        np.minimum.at(low, v, m)
        low = np.minimum(low, low[low])
        if (low == before).all():
            break
    return nodes[np.flatnonzero(low != np.arange(len(nodes)))], nodes[low[low != np.arange(len(nodes))]]


def near_vectors(vectors: DataFrame, cosine: float = 0.93, id_col: str = "vec_id", vec_col: str = "embedding", label_col: str = "label", dims: int = 6, block: int = 2048, leaf: int = 64) -> DataFrame:
    """Per row ``vec_id, n_links, component_id, kept`` of links with cosine at or above the bound inside a label.

    Vectors that are null, empty, zero or hold null or non-finite parts, and rows whose label or
    id is null, link with nothing; labels of any type are compared as text; such a row is its own component (null for a null id).
    Vectors of different lengths never link. Equal vectors of a label are one class and all
    link with each other; rows sharing an id are one node of the components. Extra columns are ignored.
    """
    spark = vectors.sparkSession
    usable = finite_vector(vec_col) & F.col(label_col).isNotNull() & F.col(id_col).isNotNull()
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(label_col).cast("string").alias("label"), F.when(usable, F.col(vec_col).cast("array<double>")).alias("vec"))
    good = rows.where("vec is not null")
    classes = good.groupBy("label", "vec").agg(F.min("vec_id").alias("node"), F.count("*").alias("copies")).withColumn("dim", F.size("vec").cast("long"))
    classes = save(classes, "vectors")
    axes = principal(classes, dims)
    eps = math.sqrt(max(0.0, 2 - 2 * cosine))
    least = min((a.shape[1] for a in axes.values()), default=dims)

    def grid(batches):
        for b in batches:
            dim = b.column(b.schema.get_field_index("dim")).to_numpy()
            proj, cell = [None] * len(dim), [None] * len(dim)
            for d in np.unique(dim):
                at = np.flatnonzero(dim == d)
                p = _unit(flat_matrix(b.column(b.schema.get_field_index("vec")).take(pa.array(at)))) @ axes[d]
                for i, x, c in zip(at, p[:, :least], np.floor((p + 1) / eps).astype(np.int64)):
                    proj[i], cell[i] = x, c
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(proj, pa.list_(pa.float64())), pa.array(cell, pa.list_(pa.int64()))], names=[*b.schema.names, "proj", "cell"])

    n = classes.count()
    laid = classes.mapInArrow(grid, "label string, vec array<double>, node long, copies long, dim long, proj array<double>, cell array<long>")
    parts = max(1, -(-n // (16 * block)))
    order = ["label", "dim", "cell", "node"]
    laid = laid.repartitionByRange(parts, *order).sortWithinPartitions(*order)
    blocks = laid.select("label", "dim", "node", "copies", "vec", "proj").mapInArrow(_block_kernel(block, dims), "label string, dim long, lo array<double>, hi array<double>, nodes array<long>, copies array<long>, matrix binary")
    blocks = blocks.withColumn("part", F.spark_partition_id()).withColumn("block", F.monotonically_increasing_id())
    blocks = save(blocks, "blocks")
    # squares of about 8 x 8 blocks: a block goes to as many squares as the grid has sides, not to as many as it has partners
    grid_side = max(1, -(-blocks.count() // 8))
    pairs = save(_interval_pairs(blocks.select("label", "dim", "part", "block", "lo", "hi"), least, eps).withColumn("cell", F.concat_ws(":", "dim", *[F.pmod(F.xxhash64(f"block_{x}"), F.lit(grid_side)).cast("string") for x in "ab"])), "pairs")
    wanted = pairs.select("cell", F.explode(F.array("block_a", "block_b")).alias("block")).distinct()
    none = lambda kind: F.lit(None).cast(kind)
    rows_ = blocks.select("block", "nodes", "copies", "matrix", "dim").join(wanted, "block").select("cell", "dim", F.col("block").alias("block_a"), none("long").alias("block_b"), "nodes", "copies", "matrix")
    rows_ = pairs.select("cell", "dim", "block_a", "block_b", none("array<long>").alias("nodes"), none("array<long>").alias("copies"), none("binary").alias("matrix")).unionByName(rows_)
    dealt = rows_.repartition(tasks_for(spark, max(1, pairs.count()), 64), "cell").sortWithinPartitions("cell", F.col("matrix").isNotNull())
    found = save(dealt.mapInArrow(_join_blocks(axes, cosine, leaf), "edge boolean, a long, b long"), "found")
    forget(pairs, blocks)
    links = found.where("not edge").groupBy(F.col("a").alias("node")).agg(F.sum("b").alias("others"))
    roots = components(found.where("edge").select(F.col("a").alias("u"), F.col("b").alias("v")))
    # nodes are least ids of classes; a class is found again by its vector
    named = classes.join(links, "node", "left").join(roots, "node", "left")
    named = named.select("label", "vec", (F.coalesce("others", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("root", "node").alias("component_id"))
    out = rows.join(named, ["label", "vec"], "left")
    component = F.coalesce("component_id", "vec_id")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), component.eqNullSafe(F.col("vec_id")).alias("kept"))


def _interval_pairs(directory: DataFrame, dims: int, eps: float) -> DataFrame:
    """Pairs of blocks that may hold near vectors, level by level from the widest intervals."""
    levels = [directory.withColumn("run", F.expr("part div 64"))]
    levels.append(_boxes(levels[0], ["label", "dim", "run", "part"], dims))
    levels.append(_boxes(levels[1], ["label", "dim", "run"], dims))
    names = ["block", "part", "run"]
    a, b = (levels[2].alias(x) for x in "ab")
    near = _far({k: F.col(f"a.{k}") for k in ("lo", "hi")}, {k: F.col(f"b.{k}") for k in ("lo", "hi")}, dims, eps)
    on = (F.col("a.label") == F.col("b.label")) & (F.col("a.dim") == F.col("b.dim")) & (F.col("a.run") <= F.col("b.run"))
    pairs = a.join(b, on & near).select(F.col("a.label").alias("label"), F.col("a.dim").alias("dim"), F.col("a.run").alias("run_a"), F.col("b.run").alias("run_b"))
    for level in (1, 0):
        up, own = names[level + 1], names[level]
        for s in "ab":
            child = levels[level].select("label", "dim", F.col(up).alias(f"{up}_{s}"), F.col(own).alias(f"{own}_{s}"), F.col("lo").alias(f"lo_{s}"), F.col("hi").alias(f"hi_{s}"))
            pairs = pairs.join(child, ["label", "dim", f"{up}_{s}"])
        near = _far({k: F.col(f"{k}_a") for k in ("lo", "hi")}, {k: F.col(f"{k}_b") for k in ("lo", "hi")}, dims, eps)
        pairs = pairs.where(near & (F.col(f"{own}_a") <= F.col(f"{own}_b"))).select("label", "dim", f"{own}_a", f"{own}_b")
    return pairs.select("dim", "block_a", "block_b")


ORACLE = """
WITH RECURSIVE v AS (SELECT vec_id, label, embedding::DOUBLE[] AS e FROM embeddings
  WHERE label IS NOT NULL AND embedding IS NOT NULL AND len([x for x in embedding if x IS NULL OR NOT isfinite(x)]) = 0 AND len([x for x in embedding if x <> 0]) > 0),
l AS (SELECT a.vec_id AS u, b.vec_id AS w FROM v a JOIN v b ON a.label = b.label AND len(a.e) = len(b.e) AND a.vec_id <> b.vec_id WHERE list_cosine_similarity(a.e, b.e) >= 0.93),
r(vec_id, root) AS (SELECT vec_id, vec_id FROM embeddings UNION SELECT l.w, r.root FROM r JOIN l ON r.vec_id = l.u),
c AS (SELECT vec_id, min(root) AS component_id FROM r GROUP BY vec_id),
n AS (SELECT u AS vec_id, count(*) AS n FROM l GROUP BY u)
SELECT vec_id, coalesce(n, 0)::BIGINT AS n_links, component_id, component_id = vec_id AS kept FROM c LEFT JOIN n USING (vec_id)
"""
