"""SimHash fingerprints and exact Hamming joins by the generalised pigeonhole rule.

A pair within ``radius`` bits must agree within ``t_i`` bits in some part ``i`` whenever
the thresholds sum to ``radius - parts + 1``. Correlated bits share a part, and every
fingerprint gets its own thresholds, from -1 (skip the part) upward, by dynamic
programming over the candidates that the parts' histograms predict.
"""

from __future__ import annotations

from functools import partial
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import forget, save, small_batches, tasks_for, text_bytes
from .components import components

BITS = 64


def fingerprint(text: bytes, width: int = 3, seed: int = 42) -> int:
    """Majority vote of the bits of all shingle hashes; 0 for a text without words."""
    words = text.lower().split()
    if not words:
        return 0
    if len(words) < width:
        shingles = [b" ".join(words)]
    else:
        shingles = map(b" ".join, zip(*(words[k:] for k in range(width))))
    digest = partial(xxhash.xxh64_digest, seed=seed)
    hashes = np.frombuffer(b"".join(map(digest, shingles)), np.uint8).reshape(-1, 8)
    ones = np.zeros(BITS, np.int64)
    for at in range(0, len(hashes), 1 << 15):
        ones += np.unpackbits(hashes[at : at + (1 << 15)], axis=1).sum(axis=0, dtype=np.int32)
    return int.from_bytes(np.packbits(ones * 2 > len(hashes)).tobytes(), "big")


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3, seed: int = 42) -> DataFrame:
    """``(id, fp long)`` of every row, in one narrow pass; fp is the fingerprint as signed bits."""
    schema = pa.schema([("id", pa.int64()), ("fp", pa.int64())])

    def kernel(batches):
        for b in batches:
            fps = [fingerprint(b.column(1)[i].as_py(), width, seed) for i in range(b.num_rows)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(np.array(fps, np.uint64).view(np.int64))], schema=schema)

    return docs.select(F.col(id_col).cast("long").alias("id"), text_bytes(text_col).alias("t")).mapInArrow(kernel, "id long, fp long")


def _bits(fps: np.ndarray) -> np.ndarray:
    return np.unpackbits(fps.astype(">u8").view(np.uint8).reshape(-1, 8), axis=1)


def bit_groups(classes: DataFrame, parts: int) -> list[list[int]]:
    """Bits dealt to ``parts`` equal parts so that correlated bits sit together.

    The 64 x 64 co-occurrence counts come from all classes; only they reach the driver.
    """

    def kernel(batches):
        n, both = 0, np.zeros((BITS, BITS))
        for b in batches:
            x = _bits(b.column(0).to_numpy().view(np.uint64)).astype(np.float32)
            n, both = n + len(x), both + x.T @ x
        if n:
            flat = np.append(both.ravel(), n)
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(flat))), pa.array(flat)], names=["at", "n"])

    rows = classes.select("fp").mapInArrow(kernel, "at long, n double").groupBy("at").agg(F.sum("n").alias("n")).collect()
    if not rows:
        return [list(range(k, BITS, parts)) for k in range(parts)]
    flat = np.zeros(BITS * BITS + 1)
    for r in rows:
        flat[r["at"]] = r["n"]
    p = flat[:-1].reshape(BITS, BITS) / flat[-1]
    sd = np.sqrt(np.maximum(np.diag(p) * (1 - np.diag(p)), 1e-12))
    tie = np.abs((p - np.outer(np.diag(p), np.diag(p))) / np.outer(sd, sd))
    left, groups = set(range(BITS)), []
    for k in range(parts):
        room = len(left) // (parts - k)
        start = max(left, key=lambda i: (tie[i, list(left)].sum(), -i))
        group = [start]
        left.discard(start)
        while len(group) < room:
            best = max(left, key=lambda i: (tie[i, group].sum(), -i))
            group.append(best)
            left.discard(best)
        groups.append(sorted(group))
    return groups


def _values(fps: np.ndarray, groups: list[list[int]]) -> list[np.ndarray]:
    bits = _bits(fps)
    return [bits[:, g].astype(np.int64) @ (1 << np.arange(len(g) - 1, -1, -1, dtype=np.int64)) for g in groups]


def _flips(width: int, t: int) -> np.ndarray:
    """Masks of exactly 0, 1 .. t set bits."""
    return np.array([sum(1 << b for b in c) for k in range(t + 1) for c in combinations(range(width), k)], np.int64)


def allocate(costs: list[np.ndarray], total: int) -> np.ndarray:
    """Steps s_i (threshold + 1) per row with sum ``total`` and the least summed cost.

    ``costs[i][s, row]`` is the price of part i at s steps. Ties go to fewer steps in
    earlier parts. Plain dynamic programming over parts, all rows at once.
    """
    n = costs[0].shape[1]
    best = np.full((total + 1, n), np.inf)
    best[0] = 0
    picks = []
    for cost in costs:
        after, pick = np.full((total + 1, n), np.inf), np.zeros((total + 1, n), np.int8)
        for j in range(total + 1):
            for s in range(min(j, len(cost) - 1) + 1):
                price = best[j - s] + cost[s]
                better = price < after[j]
                after[j][better], pick[j][better] = price[better], s
        best = after
        picks.append(pick)
    out, at, row = np.zeros((len(costs), n), np.int64), np.full(n, total), np.arange(n)
    for i in range(len(costs) - 1, -1, -1):
        out[i] = picks[i][at, row]
        at = at - out[i]
    return out


def _probe_rows(groups, tallies, radius, block, probe_cost=0.5):
    """A mapInArrow kernel that deals each fingerprint to index and probe cells."""
    parts, steps = len(groups), radius + 1
    cells = [np.maximum(1, -(-t // block)) for t in tallies]
    prices = []
    for g, tally in zip(groups, tallies):
        values, price, sofar = np.arange(1 << len(g)), [np.zeros(1 << len(g))], np.zeros(1 << len(g))
        for t in range(steps):
            masks = _flips(len(g), t)
            new = masks[len(_flips(len(g), t - 1)) if t else 0 :]
            for m in new:
                sofar = sofar + tally[values ^ m] * 1.0
            price.append(sofar + probe_cost * len(masks))
        prices.append(price)

    def kernel(batches):
        for b in batches:
            fps = b.column(0).to_numpy().view(np.uint64)
            if not len(fps):
                continue
            values = _values(fps, groups)
            s = allocate([np.stack([p[v] for p in price]) for price, v in zip(prices, values)], steps)
            salt = ((fps * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(33)).astype(np.int64)
            out = []
            for i in range(parts):
                out += _dealt(i, values[i], fps, salt, cells[i], False)
                for k in range(1, steps + 1):
                    mine = np.flatnonzero(s[i] == k)
                    for m in _flips(len(groups[i]), k - 1) if len(mine) else ():
                        out += _dealt(i, values[i][mine] ^ m, fps[mine], salt[mine], cells[i], True)
            for cell, fp, probe in out:
                yield pa.RecordBatch.from_arrays([pa.array(cell), pa.array(fp.view(np.int64)), pa.array(np.full(len(fp), probe))], names=["cell", "fp", "probe"])

    return kernel


def _dealt(part, value, fps, salt, cells, probe):
    """Rows of one part; a bucket above the block size is a square of cells.

    An index row goes to one row of the square and a probe to one column, so each
    probe meets each index row of the bucket in exactly one cell.
    """
    n = cells[value]
    out = []
    base = (np.int64(part) << 40) | (value << 16)
    one = n == 1
    if one.any():
        out.append((base[one], fps[one], probe))
    for i in np.flatnonzero(~one):
        k, own = int(n[i]), int(salt[i] % n[i])
        other = np.arange(k)
        index, column = (other, np.full(k, own)) if probe else (np.full(k, own), other)
        square = (index * k + column) * 2_654_435_761 % (1 << 37)
        out.append((base[i] ^ (square << 24) ^ (1 << 62), np.full(k, fps[i]), probe))
    return out


def _match_cells(radius):
    """A mapInArrow kernel over rows sorted by cell: verify, and keep a spanning forest of each cell."""

    def cell_edges(index, probes):
        tree, index = np.arange(len(index)), np.asarray(index)
        us, vs = [], []
        for p in probes:
            hit = np.flatnonzero(np.bitwise_count(index ^ p) <= radius)
            hit = hit[index[hit] != p]
            if not len(hit):
                continue
            own = np.flatnonzero(index == p)
            roots = np.unique(tree[hit])
            mine = tree[own[0]] if len(own) else -1
            new = roots[roots != mine]
            if mine >= 0 and not len(new):
                continue
            if mine < 0:  # the probe comes from another bucket: it has no node here
                us += [p] * len(roots)
                vs += [index[hit[tree[hit] == r][0]] for r in roots]
            else:
                us += [p] * len(new)
                vs += [index[hit[tree[hit] == r][0]] for r in new]
            keep = roots.min() if mine < 0 else min(roots.min(), mine)
            tree[np.isin(tree, np.append(roots, mine))] = keep
        return us, vs

    def small(cell, fp, probe):
        us, vs = [], []
        at = np.arange(len(cell))
        for d in range(1, len(cell)):
            at = at[: np.searchsorted(at, len(cell) - d)]
            at = at[cell[at] == cell[at + d]]
            if not len(at):
                break
            i, j = at, at + d
            ok = (probe[i] != probe[j]) & (fp[i] != fp[j])
            i, j = i[ok], j[ok]
            near = np.bitwise_count(fp[i] ^ fp[j]) <= radius
            us.append(fp[i[near]])
            vs.append(fp[j[near]])
        return (np.concatenate(us), np.concatenate(vs)) if us else (fp[:0], fp[:0])

    def solve(cell, fp, probe):
        starts = np.flatnonzero(np.r_[True, cell[1:] != cell[:-1]])
        sizes = np.diff(np.r_[starts, len(cell)])
        big = np.repeat(sizes > 64, sizes)
        us, vs = small(cell[~big], fp[~big], probe[~big])
        for s, n in zip(starts[sizes > 64], sizes[sizes > 64]):
            f, p = fp[s : s + n], probe[s : s + n]
            if p.any() and not p.all():
                a, b = cell_edges(f[~p], f[p])
                us, vs = np.append(us, np.array(a, np.uint64)), np.append(vs, np.array(b, np.uint64))
        return us, vs

    def kernel(batches):
        held = None
        for b in batches:
            now = (b.column(0).to_numpy(), b.column(1).to_numpy().view(np.uint64), b.column(2).to_numpy(zero_copy_only=False))
            if held is not None:
                now = tuple(np.append(x, y) for x, y in zip(held, now))
            if not len(now[0]):
                continue
            cut = np.searchsorted(now[0], now[0][-1])
            held = tuple(x[cut:] for x in now)
            if cut:
                yield pack(*solve(*(x[:cut] for x in now)))
        if held is not None and len(held[0]):
            yield pack(*solve(*held))

    def pack(us, vs):
        return pa.RecordBatch.from_arrays([pa.array(us.astype(np.uint64).view(np.int64)), pa.array(vs.astype(np.uint64).view(np.int64))], names=["u", "v"])

    return kernel


def hamming_links(classes: DataFrame, radius: int = 3, parts: int | None = None, block: int = 4096) -> DataFrame:
    """Edges ``(u, v)`` between distinct fingerprints that span every set linked within ``radius`` bits.

    Pairs found in several cells repeat, and inside a crowded cell only a spanning forest of
    the links is given, so the rows stay near-linear where thousands of fingerprints are
    mutually close. Histograms of the parts (at most 2^22 counts) reach the driver and the
    tasks; fingerprints never do. ``parts`` defaults to 4, and to 3 above 2^23 classes.
    """
    spark = classes.sparkSession
    n = classes.count()
    parts = parts or (4 if n <= 1 << 23 else 3)
    groups = bit_groups(classes, parts)

    def tally(batches):
        sums = [np.zeros(1 << len(g), np.int64) for g in groups]
        for b in batches:
            for s, v in zip(sums, _values(b.column(0).to_numpy().view(np.uint64), groups)):
                s += np.bincount(v, minlength=len(s))
        for i, s in enumerate(sums):
            at = np.flatnonzero(s)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), i)), pa.array(at), pa.array(s[at])], names=["part", "value", "n"])

    tallies = [np.zeros(1 << len(g), np.int64) for g in groups]
    rows = classes.select("fp").mapInArrow(tally, "part long, value long, n long").groupBy("part", "value").agg(F.sum("n").alias("n")).toArrow()
    part, value, many = (rows.column(k).to_numpy() for k in range(3))
    for i in range(parts):
        tallies[i][value[part == i]] = many[part == i]
    kernel = _probe_rows(groups, tallies, radius, block)
    dealt = classes.select("fp").mapInArrow(kernel, "cell long, fp long, probe boolean")
    tasks = tasks_for(spark, max(1, n * parts), 2_000_000)
    return dealt.repartition(tasks, "cell").sortWithinPartitions("cell").mapInArrow(_match_cells(radius), "u long, v long")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", radius: int = 3, width: int = 3, seed: int = 42) -> DataFrame:
    """``(id, fp, component)`` of every row; component is the least id reachable by links."""
    return grouped(docs, id_col, text_col, radius, width, seed).drop("root")


def grouped(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", radius: int = 3, width: int = 3, seed: int = 42, similar: float | None = None) -> DataFrame:
    """``(id, fp, component, root)`` of every row; root is a fingerprint that tells the groups apart, whatever their ids.

    Nulls and empty texts have fingerprint 0 and are linked like any other. Rows with the
    same id are one node if their texts agree; rows whose id is null get the component of
    their group, or null where all its ids are null. Extra columns are ignored. With ``similar``,
    texts whose five-word shingles are that similar (Jaccard) are linked as well.
    """
    small_batches(docs.sparkSession)
    fps = save(fingerprints(docs, id_col, text_col, width, seed), "fingerprints")
    classes = save(fps.groupBy("fp").agg(F.min("id").alias("least")), "classes")
    links = hamming_links(classes, radius)
    if similar is not None:
        from .shingles import shingle_links  # which builds on the fingerprints here

        links = links.union(shingle_links(docs, text_col, similar=similar, fp_width=width, seed=seed))
    roots = components(links)
    named = classes.join(roots, classes["fp"] == roots["node"], "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    groups = named.groupBy("root").agg(F.min("least").alias("component"))
    named = save(named.join(groups, "root").select("fp", "component", "root"), "named")
    forget(classes)
    return fps.join(named, "fp")
