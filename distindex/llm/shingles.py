"""Links between texts whose sets of five-word shingles have a Jaccard similarity of 0.8 or more.

Fingerprints a few bits apart find few of such pairs, so the near-duplicate stage adds
these links. Bands of least hashes propose coarse groups; only the shingle sets of texts in a
group are shuffled, and each group is settled by exact similarities. A pair at 0.8 shares
no band, and is missed, with a probability of 2 in 100,000.
"""

from __future__ import annotations

from functools import partial

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Bloom, forget, save, text_bytes
from .components import components
from .simhash import fingerprint

BANDS, DEPTH = 28, 5
_RNG = np.random.default_rng(42)
_TIMES = _RNG.integers(0, 1 << 32, BANDS * DEPTH, dtype=np.uint32) | np.uint32(1)
_PLUS = _RNG.integers(0, 1 << 32, BANDS * DEPTH, dtype=np.uint32)


def node_of(words: list[bytes]) -> int:
    """Signed 64-bit hash that names a text by its lower-cased words."""
    return int(np.uint64(xxhash.xxh64_intdigest(b" ".join(words))).view(np.int64))


def shingle_set(words: list[bytes], width: int) -> np.ndarray:
    """Distinct 64-bit hashes of the shingles; fewer words than the width are one shingle."""
    parts = [b" ".join(words)] if len(words) < width else map(b" ".join, zip(*(words[k:] for k in range(width))))
    return np.unique(np.frombuffer(b"".join(map(xxhash.xxh64_digest, parts)), np.uint64))


def band_keys(hashes: np.ndarray) -> list[int]:
    """One signed key a band from the least of each of its hash functions."""
    least = np.full(BANDS * DEPTH, 0xFFFFFFFF, np.uint32)
    low = (hashes >> np.uint64(32)).astype(np.uint32)
    for at in range(0, len(low), 2048):
        np.minimum(least, (low[at : at + 2048, None] * _TIMES + _PLUS).min(axis=0), out=least)
    raw, size = least.tobytes(), 4 * DEPTH
    keys = [xxhash.xxh64_intdigest(raw[k * size : (k + 1) * size], seed=k) for k in range(BANDS)]
    return np.array(keys, np.uint64).view(np.int64).tolist()


def forest(sets: list[np.ndarray], similar: float) -> list[tuple[int, int]]:
    """Links that span the sets linked at ``similar`` or more; pairs already joined are not compared."""
    sizes = np.fromiter(map(len, sets), np.int64, len(sets))
    _, flat = np.unique(np.concatenate(sets), return_inverse=True)
    starts = np.r_[0, np.cumsum(sizes)]
    tree, links = np.arange(len(sets)), []
    mark = np.zeros(len(flat), bool)

    def shared(rows):
        at = np.concatenate([flat[starts[r] : starts[r + 1]] for r in rows])
        return np.add.reduceat(mark[at].astype(np.int64), np.r_[0, np.cumsum(sizes[rows])][:-1])

    def linked(x, rows):
        inter = shared(rows)
        return rows[inter >= similar * (sizes[x] + sizes[rows] - inter) - 1e-9]

    for x in range(1, len(sets)):
        own = flat[starts[x] : starts[x + 1]]
        mark[own] = True
        fits = np.minimum(sizes[:x], sizes[x]) >= similar * np.maximum(sizes[:x], sizes[x]) - 1e-9
        left = np.flatnonzero(fits)
        while len(left):
            hits = linked(x, left[-1:])
            last = not len(hits)
            if last:
                hits = linked(x, left)
            for h in hits.tolist():
                if tree[h] != tree[x]:
                    links.append((h, x))
                    tree[tree == tree[x]] = tree[h]
            if last:
                break
            left = left[tree[left] != tree[x]]
        mark[own] = False
    return links


def shingle_links(docs: DataFrame, text_col: str, width: int = 5, similar: float = 0.8, fp_width: int = 3, seed: int = 42, block: int = 1 << 20) -> DataFrame:
    """Edges ``(u, v)`` between fingerprints of texts linked at ``similar`` or more.

    Null and empty texts and texts without partner give none; equal texts are one node. The
    sets of a group above ``block`` hashes are dealt to cells, each of which holds two of the
    group's blocks, so every two texts meet in a cell and no task holds a whole group.
    """
    spark = docs.sparkSession
    texts = docs.select(text_bytes(text_col).alias("t"))

    def bands(batches):
        seen = set()
        for b in batches:
            keys, nodes = [], []
            for x in b.column(0):
                words = x.as_py().lower().split()
                if words and (node := node_of(words)) not in seen:
                    if len(seen) < 1_000_000:  # saves work only: a node may come twice
                        seen.add(node)
                    keys += band_keys(shingle_set(words, width))
                    nodes += [node] * BANDS
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(nodes, pa.int64())], names=["key", "node"])

    rows = save(texts.mapInArrow(bands, "key long, node long"), "bands")
    least = save(rows.groupBy("key").agg(F.min("node").alias("m"), F.max("node").alias("x")).where("m < x").select("key", "m"), "shared-bands")
    stars = rows.join(least, "key").where("node <> m").select(F.col("m").alias("u"), F.col("node").alias("v"))
    hung = components(stars)  # roots are not among its nodes
    coarse = save(hung.union(hung.select("root", "root").distinct()), "coarse")
    forget(rows, least, hung)
    bloom = spark.sparkContext.broadcast(Bloom(coarse.select("node"), coarse.count()))

    def sets(batches):
        seen = set()
        for b in batches:
            split = [x.as_py().lower().split() for x in b.column(0)]
            nodes = np.array([node_of(w) if w else 0 for w in split], np.int64)
            for i in np.flatnonzero(bloom.value.holds(nodes)) if len(nodes) else ():
                node, words = int(nodes[i]), split[i]
                if words and node not in seen:
                    if len(seen) < 1_000_000:
                        seen.add(node)
                    hashes = shingle_set(words, width)
                    fp = np.array([fingerprint(b" ".join(words), fp_width, seed)], np.uint64).view(np.int64)
                    columns = [pa.array([node]), pa.array(fp), pa.array([len(hashes)]), pa.array([hashes.view(np.int64)], pa.list_(pa.int64()))]
                    yield pa.RecordBatch.from_arrays(columns, names=["node", "fp", "n", "hashes"])

    found = texts.mapInArrow(sets, "node long, fp long, n long, hashes array<long>").join(coarse, "node").dropDuplicates(["node"])
    found = save(found, "shingle-sets")
    forget(coarse)
    sizes = found.groupBy("root").agg(F.ceil(F.sum("n") / block).cast("int").alias("k"))
    own = F.pmod(F.xxhash64("node"), F.col("k")).cast("int")
    other = F.explode(F.expr("CASE WHEN k = 1 THEN array(0) ELSE array_except(sequence(0, k - 1), array(own)) END"))
    dealt = found.join(sizes, "root").withColumn("own", own).withColumn("other", other)
    dealt = dealt.select("root", F.least("own", "other").alias("a"), F.greatest("own", "other").alias("b"), "fp", "hashes")

    def solve(t: pa.Table) -> pa.Table:
        fps = t.column("fp").to_numpy()
        arrays = [x.values.to_numpy().view(np.uint64) for x in t.column("hashes")]
        links = forest(arrays, similar) if len(arrays) > 1 else []
        return pa.table({"u": pa.array([fps[i] for i, _ in links], pa.int64()), "v": pa.array([fps[j] for _, j in links], pa.int64())})

    return dealt.groupBy("root", "a", "b").applyInArrow(solve, "u long, v long").where("u <> v")
