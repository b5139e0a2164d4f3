"""Removal of repeated word windows by level-wise doubling.

The first level holds every window of a fraction of the length sought. Windows that only one
text has go; of the others, two that lie a step apart make a window of the next level, twice as
long (or as long as sought). Levels go on past the length sought until no window survives.

A class of equal texts is known by 64 bits of a hash and its least id. Texts are read once, for the first level: a task deals its window hashes to buckets, many to a
row, and a bucket's task keeps the windows of two or more texts. The bucket follows from the least
hash of three words inside a window, so neighbouring windows travel in runs. Windows that many texts of
one task have are known to repeat there: they stay out of the buckets but for one notice of each, so no bucket
holds more than a few rows a task of a window that is everywhere. A later level is made from the places and hashes of the survivors alone.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Bloom, forget, held, save, small_batches, text_bytes

_BASE = np.uint64(0x9E3779B97F4A7C15)
_INVERSE = np.uint64(pow(int(_BASE), -1, 1 << 64))
_LAST_ID = (1 << 63) - 1  # stands for a null id, larger than all others


class _Words(dict):
    """64-bit hashes of words, kept for the words met first."""

    ROOM = 250_000

    def __missing__(self, word):
        h = xxhash.xxh3_64_intdigest(word)
        if len(self) < self.ROOM:
            self[word] = h
        return h


def _mixed(h: np.ndarray, by: int) -> np.ndarray:
    h = (h ^ (h >> np.uint64(32))) * np.uint64(by)
    return h ^ (h >> np.uint64(29))


class _Powers:
    """Running powers of the base and its inverse, as long as the longest text so far."""

    def __init__(self):
        self.up = self.down = np.ones(1, np.uint64)

    def of(self, n: int):
        if len(self.up) <= n:
            size = max(4096, 2 * n)
            self.up, self.down = (np.cumprod(np.r_[np.uint64(1), np.full(size, b)], dtype=np.uint64) for b in (_BASE, _INVERSE))
        return self.up[:n], self.down[:n]


def _windows(codes: np.ndarray, width: int, powers: _Powers) -> np.ndarray:
    """Hashes of all windows of ``width`` words."""
    n = len(codes)
    if n < width:
        return np.zeros(0, np.uint64)
    up, down = powers.of(n)
    sums = np.r_[np.uint64(0), np.cumsum(codes * up, dtype=np.uint64)]
    return _mixed((sums[width:] - sums[:-width]) * down[: n - width + 1], 0xD6E8FEB86659FD93)


def _rows(batch):
    """Texts one at a time, so that a batch is never held twice."""
    column = batch.column(batch.num_columns - 1)
    for i in range(batch.num_rows):
        yield column[i].as_py()


def _class(words) -> tuple[int, int, bytes]:
    joined = b" ".join(words)
    key = xxhash.xxh3_128_digest(joined)
    return int.from_bytes(key[:8], "big", signed=True), int.from_bytes(key[8:], "big", signed=True), joined


_DEALT = "bucket int, doc_id long, n_words long, k1 long, k2 long, sha string, least long, owners binary, leasts binary, at binary, size binary, m binary, h binary, high binary, g binary, known binary"
_NAMES = [c.split()[0] for c in _DEALT.split(", ")]
_KINDS = [pa.int32(), *[pa.int64()] * 4, pa.string(), pa.int64(), *[pa.binary()] * 9]
_CROWD = 8  # texts of one task that share a window before it counts as known


def _breaks(*columns) -> np.ndarray:
    """Places at which any of the columns changes."""
    change = columns[0][1:] != columns[0][:-1]
    for c in columns[1:]:
        change = change | (c[1:] != c[:-1])
    return np.flatnonzero(np.r_[True, change]) if len(columns[0]) else np.zeros(0, np.int64)


def _spread(starts, sizes) -> np.ndarray:
    """Indexes of all elements of pieces given by start and size."""
    ends = np.cumsum(sizes)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(starts - (ends - sizes), sizes)


class _Dealer:
    """Windows of one class of equal texts after another, dealt to buckets in runs; a row holds those of one bucket.

    A window has a place, a hash ``h`` (48 bits at the first level, and then 64 with a second hash ``g``) and the least
    hash ``m`` that names its bucket. By run, ``owners``, ``leasts`` (none at the first level), ``at``, ``size`` and ``m``
    lie one after the other, and by window the low 32 bits of ``h``, its ``high`` bits and ``g``. ``known`` are hashes that
    repeat inside the task. Rows with a class of their own are windows that need no bucket.
    """

    def __init__(self, buckets: int, most: int):
        self.buckets, self.most = buckets, most
        self.parts, self.size, self.turn = [], 0, 0

    def add(self, owner: tuple[int, int], at, h, g, m):
        if len(h):
            self.parts.append((owner, at, h, g, m))
            self.size += len(h)
        if self.size >= self.most:
            yield self.flush()

    def flush(self) -> pa.RecordBatch:
        parts, self.parts, self.size = self.parts, [], 0
        out = [[] for _ in _NAMES]

        def row(bucket, owner=(None, None), **blobs):
            values = {"bucket": bucket, "k1": owner[0], "least": owner[1]} | {n: x if x is None else x.tobytes() for n, x in blobs.items()}
            for name, column in zip(_NAMES, out):
                column.append(values.get(name))

        if parts:
            own = np.repeat(np.arange(len(parts)), [len(p[1]) for p in parts])
            at, h, m = (np.concatenate([p[i] for p in parts]) for i in (1, 2, 4))
            g = h if parts[0][3] is None else np.concatenate([p[3] for p in parts])
            alone = parts[0][3] is None
            crowd = self._crowded(own, h, g)
            for b, hashes in self._notices(h[crowd], g[crowd], m[crowd]):
                row(b, known=hashes)
            at_, h_, g_, m_, own_ = (x[crowd] for x in (at, h, g, m, own))
            begin = _breaks(own_)
            for i, j in zip(begin, np.r_[begin[1:], len(own_)]):
                self.turn += 1
                row(self.turn % self.buckets, parts[own_[i]][0], at=at_[i:j].astype(np.uint32), h=h_[i:j], g=None if alone else g_[i:j], m=m_[i:j])
            at, h, g, m, own = (x[~crowd] for x in (at, h, g, m, own))
            begin = _breaks(own, at - np.arange(len(at)), m, np.arange(len(at)) >> 16)
            size = np.diff(np.r_[begin, len(at)])
            bucket = self._bucket(m[begin])
            by = np.argsort(bucket, kind="stable")
            pick = _spread(begin[by], size[by])
            begin, ends, bucket = begin[by], np.r_[0, np.cumsum(size[by])], bucket[by]
            ids = np.array([p[0][0] for p in parts], np.int64)[own[begin]]
            least = None if alone else np.array([p[0][1] for p in parts], np.int64)[own[begin]]
            size, start, low = (size[by] - 1).astype(np.uint16), at[begin].astype(np.uint32), m[begin]
            cut = _breaks(bucket)
            for i, j in zip(cut, np.r_[cut[1:], len(by)]):
                mine = h[pick[ends[i] : ends[j]]]
                high = (mine >> np.uint64(32)).astype(np.uint16 if alone else np.uint32)
                second = None if alone else g[pick[ends[i] : ends[j]]]
                row(int(bucket[i]), owners=ids[i:j], leasts=None if alone else least[i:j], at=start[i:j], size=size[i:j], m=low[i:j], h=mine.astype(np.uint32), high=high, g=second)
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, _KINDS)], names=_NAMES)

    def _bucket(self, m: np.ndarray) -> np.ndarray:
        return (_mixed(m.astype(np.uint64), 0x9FB21C651E98DF25) >> np.uint64(24)).astype(np.int64) % self.buckets

    def _crowded(self, own, h, g) -> np.ndarray:
        """Marks the windows that ``_CROWD`` or more classes of this flush have."""
        by = np.argsort(h, kind="stable") if g is h else np.lexsort((g, h))
        begin = _breaks(h[by], g[by])
        size = np.diff(np.r_[begin, len(h)])
        mark = np.zeros(len(h), bool)
        for i, n in zip(begin[size >= _CROWD], size[size >= _CROWD]):
            if len(np.unique(own[by[i : i + n]])) >= _CROWD:
                mark[by[i : i + n]] = True
        return mark

    def _notices(self, h, g, m):
        bucket = self._bucket(m)
        for b in np.unique(bucket).tolist():
            yield b, np.unique(np.c_[h[bucket == b], g[bucket == b]], axis=0)


def _least(codes: np.ndarray, width: int, powers: _Powers) -> np.ndarray:
    """Of every window of ``width`` words, the least hash of three words in a row."""
    inner = min(3, width)
    low, have, want = _windows(codes, inner, powers), 1, width - inner + 1
    while have < want:  # sliding minimum by doubling
        step = min(have, want - have)
        low, have = np.minimum(low[:-step], low[step:]), have + step
    return (low >> np.uint64(32)).astype(np.uint32)


def _survey(width: int, start: int, buckets: int, most: int):
    """A row per text, and the windows of the first level of each class that the task has not met."""

    def kernel(batches):
        cache, powers, dealer, met, nr = _Words(), _Powers(), _Dealer(buckets, most), set(), 0
        for b in batches:
            rows = [[], [], [], [], []]
            for i, text in enumerate(_rows(b)):
                words = text.split()
                k1, k2, joined = _class(words)
                for column, v in zip(rows, (b.column(0)[i].as_py(), len(words), k1, k2, hashlib.sha256(joined).hexdigest())):
                    column.append(v)
                if len(words) >= width and (k1, k2) not in met:
                    if len(met) < 200_000:
                        met.add((k1, k2))
                    codes = np.fromiter(map(cache.__getitem__, words), np.uint64, len(words))
                    h = _windows(codes, start, powers) >> np.uint64(16)
                    yield from dealer.add((k1, None), np.arange(len(h)), h, None, _least(codes, start, powers))
            n = len(rows[0])
            none = pa.nulls(n, pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array((np.arange(n) + nr) % buckets, pa.int32()), *[pa.array(c, k) for c, k in zip(rows, _KINDS[1:6])], pa.nulls(n, pa.int64()), *[none] * 9], names=_NAMES)
            nr += n
        yield dealer.flush()

    return kernel


_ALIVE = "doc_id long, n_words long, k1 long, k2 long, sha string, least long, at binary, h binary, g binary, m binary"
_KEPT = [c.split()[0] for c in _ALIVE.split(", ")]


def _repeated(t: pa.Table) -> pa.Table:
    """Of one bucket: rows of texts and of known windows as they are, and by class the windows that repeat."""
    through = pc.is_null(t.column("owners"))
    passed = t.filter(pc.and_(through, pc.is_null(t.column("known")))).select(_KEPT).combine_chunks()
    held = t.filter(pc.is_valid(t.column("owners")))
    if not held.num_rows:
        return passed
    join = lambda t, name, kind: np.concatenate([np.zeros(0, kind), *[np.frombuffer(x.as_py(), kind) for x in t.column(name)]])
    k1, start, low = (join(held, n, kind) for n, kind in (("owners", np.int64), ("at", np.uint32), ("m", np.uint32)))
    size = join(held, "size", np.uint16).astype(np.int64) + 1
    alone = held.column("g")[0].as_py() is None
    h = join(held, "h", np.uint32).astype(np.uint64) | join(held, "high", np.uint16 if alone else np.uint32).astype(np.uint64) << np.uint64(32)
    g = h if alone else join(held, "g", np.uint64)
    least = np.zeros(len(k1), np.int64) if alone else join(held, "leasts", np.int64)
    classes, number = np.unique(np.c_[k1, least], axis=0, return_inverse=True)
    own = np.repeat(number.ravel(), size)
    by = np.argsort(h, kind="stable") if alone else np.lexsort((g, h))
    begin = _breaks(h[by], g[by])
    many = np.diff(np.r_[begin, len(h)])
    two = np.minimum.reduceat(own[by], begin) != np.maximum.reduceat(own[by], begin)
    known = join(t.filter(pc.is_valid(t.column("known"))), "known", np.uint64).reshape(-1, 2)
    if len(known):
        both = np.dtype([("h", np.uint64), ("g", np.uint64)])
        two |= np.isin(np.c_[h[by[begin]], g[by[begin]]].view(both).ravel(), np.ascontiguousarray(known).view(both).ravel())
    keep = np.sort(by[np.repeat(two, many)])
    if not len(keep):
        return passed
    at = _spread(start.astype(np.int64), size)[keep]
    h, g, own, m = h[keep], g[keep], own[keep], np.repeat(low, size)[keep]
    by = np.lexsort((at, own))
    by = by[_breaks(own[by], at[by])]  # copies met by several tasks
    at, h, g, own, m = at[by], h[by], g[by], own[by], m[by]
    begin = _breaks(own)
    cut = lambda x: pa.array([x[i:j].tobytes() for i, j in zip(begin, np.r_[begin[1:], len(x)])], pa.binary())
    k = classes[own[begin]]
    none = pa.nulls(len(k), pa.int64())
    found = [none, none, pa.array(k[:, 0]), none, pa.nulls(len(k), pa.string()), none if alone else pa.array(k[:, 1]), cut(at.astype(np.uint32)), cut(h), pa.nulls(len(k), pa.binary()) if alone else cut(g), cut(m)]
    return pa.concat_tables([passed, pa.table(found, schema=passed.schema)])


def _by_class(batches):
    """Rows sorted by class, joined to one per class: owner, places, hashes and least hashes, by place."""
    now, parts = None, []

    def one():
        at, h, m = (np.concatenate([np.frombuffer(p[i], kind) for p in parts]) for i, kind in ((0, np.uint32), (1, np.uint64), (3, np.uint32)))
        g = h if parts[0][2] is None else np.concatenate([np.frombuffer(p[2], np.uint64) for p in parts])
        by = np.argsort(at, kind="stable")
        by = by[_breaks(at[by])]  # a window may be known to one task and found in a bucket by another
        return now, at[by].astype(np.int64), h[by], g[by], m[by]

    for b in batches:
        for k1, least, *rest in zip(*(c.to_pylist() for c in b.columns)):
            if (k1, least) != now:
                if parts:
                    yield one()
                now, parts = (k1, least), []
            parts.append(rest)
    if parts:
        yield one()


def _lengthen(step: int, buckets: int, most: int):
    """Windows of the next level: those whose first and last part, a step apart, both survived."""

    def kernel(batches):
        dealer = _Dealer(buckets, most)
        for owner, at, h, g, m in _by_class(batches):
            other = np.searchsorted(at, at + step)
            first = np.flatnonzero(at[np.minimum(other, len(at) - 1)] == at + step)
            last = other[first]
            one = _mixed(h[first] * np.uint64(3) + _mixed(h[last], 0x9FB21C651E98DF25), 0xC2B2AE3D27D4EB4F)
            two = _mixed(g[first] * np.uint64(5) + _mixed(g[last], 0xA0761D6478BD642F), 0xE7037ED1A0B428DB)
            yield from dealer.add(owner, at[first], one, two, m[first])
        yield dealer.flush()

    return kernel


def _places(batches):
    """Windows as rows of two hashes, class and place."""
    held, size = [], 0

    def rows():
        n = [len(x[1]) for x in held]
        columns = [*(np.concatenate([x[i] for x in held]).view(np.int64) for i in (2, 3)), *(np.repeat([x[0][i] for x in held], n) for i in range(2))]
        return pa.RecordBatch.from_arrays([*map(pa.array, columns), pa.array(np.concatenate([x[1] for x in held]).astype(np.int32))], names=["h", "g", "k1", "least", "at"])

    for one in _by_class(batches):
        held.append(one)
        size += len(one[1])
        if size >= 50_000:
            yield rows()
            held, size = [], 0
    if held:
        yield rows()


def _covered(width: int):
    """The word ranges under windows whose starts are bits of numbered 64-bit masks, as begin, end, begin, end .."""

    def kernel(batches):
        for b in batches:
            out = []
            for x in b.column(2):
                at = np.array(sorted((m["nr"], m["mask"]) for m in x.as_py()), np.int64)
                bits = np.unpackbits(at[:, 1:].copy().view(np.uint8), axis=1, bitorder="little")
                row, bit = np.nonzero(bits)
                at = at[row, 0] * 64 + bit
                begin = np.flatnonzero(np.r_[True, at[1:] > at[:-1] + width])
                last = np.r_[begin[1:], len(at)] - 1
                out.append(np.c_[at[begin], at[last] + width].ravel().tolist())
            yield pa.RecordBatch.from_arrays([*b.columns[:2], pa.array(out, pa.list_(pa.int64()))], names=["k1", "least", "ranges"])

    return kernel


def _cut(with_text: bool):
    """Texts without the words of the given ranges."""

    def kernel(batches):
        for b in batches:
            sha, kept = [], []
            for i, text in enumerate(_rows(b)):
                words, left, at = text.split(), [], 0
                ends = b.column(2)[i].as_py()
                for begin, end in zip(ends[::2], ends[1::2]):
                    left += words[at:begin]
                    at = end
                joined = b" ".join(left + words[at:])
                sha.append(hashlib.sha256(joined).hexdigest())
                kept.append(joined.decode("utf-8", "replace") if with_text else None)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(sha, pa.string()), pa.array(kept, pa.string())], names=["doc_id", "k1", "cut_sha", "kept"])

    return kernel


def _levels(docs: DataFrame, id_col: str, text_col: str, width: int, halvings: int, beyond: bool):
    """The rows of the texts, the least id by class, by class the word ranges to remove, and the levels reached from ``width`` on.

    Levels end when no window survives, or, unless ``beyond``, at ``width``.
    """
    small_batches(docs.sparkSession)
    src = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(_LAST_ID)).alias("doc_id"), text_bytes(text_col).alias("t"))
    total = (src.agg(F.sum(F.octet_length("t").cast("long"))).first()[0] or 0) // 5
    per_bucket = max(1 << 20, math.isqrt(4 * total))
    buckets = max(1, -(-total // per_bucket))
    most = max(1 << 19, min(1 << 23, 16 * buckets))
    level = -(-width // (1 << halvings))
    dealt = src.mapInArrow(_survey(width, level, buckets, most), _DEALT)
    state = save(dealt.groupBy("bucket").applyInArrow(_repeated, _ALIVE), "windows")
    seen = state.where("doc_id is not null").select("doc_id", "n_words", "k1", "k2", F.col("sha").alias("kept_sha256"))
    first = save(seen.where(F.col("n_words") >= width).groupBy("k1", "k2").agg(F.min("doc_id").alias("least")), "first")
    alive = state.where("doc_id is null").drop("least").join(first.select("k1", "least"), "k1")
    ranges, longest, now = None, [], None
    while alive.limit(1).count():
        by_class = alive.select("k1", "least", "at", "h", "g", "m").repartition("k1").sortWithinPartitions("k1", "least")
        if level == width:  # the one level at which it matters which text has the smallest id
            rows = save(by_class.mapInArrow(_places, "h long, g long, k1 long, least long, at int"), "rows")
            low = save(rows.groupBy("h", "g").agg(F.min("least").alias("lo"), F.max("least").alias("hi")).where("lo < hi").drop("hi"), "low")
            gone = rows.join(low, ["h", "g"]).where("least > lo").groupBy("k1", "least", F.expr("at div 64").alias("nr")).agg(F.expr("bit_or(shiftleft(1L, at % 64))").alias("mask"))
            gone = gone.groupBy("k1", "least").agg(F.collect_list(F.struct("nr", "mask")).alias("starts"))
            ranges = save(gone.mapInArrow(_covered(width), "k1 long, least long, ranges array<long>"), "ranges")
            forget(rows, low)
            if not beyond:
                break
        if level >= width:
            longest.append(save(alive.select("k1").distinct().withColumn("level", F.lit(level).cast("long")), "level"))
        longer = 2 * level if level >= width else -(-width // (1 << (halvings - 1)))
        halvings -= 1
        dealt = by_class.mapInArrow(_lengthen(longer - level, buckets, most), _DEALT)
        after = save(dealt.groupBy("bucket").applyInArrow(_repeated, _ALIVE), "windows")
        if now is not None:
            forget(now)
        alive, now, level = after, after, longer
    return src, seen, first, ranges, longest


def repeated_windows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 50, with_text: bool = False, halvings: int = 2) -> DataFrame:
    """Per row ``doc_id, n_words, n_removed, kept_sha256`` (and ``cut_text``, null where
    nothing goes, on request).

    A word goes if a window of ``width`` words that covers it also starts in a document
    with a smaller id. Windows are judged on the input. Null texts have no words; texts
    shorter than a window keep all. Null ids count as larger than all others. Rows with
    equal id and text get equal results; extra columns are ignored.

    Documents with equal word sequences are one class: only its smallest id keeps words. Levels start at
    ``width / 2^halvings`` words and end when no window survives or ``width`` is reached: longer windows
    remove nothing more. Only texts that lose words are read a second time.
    """
    src, seen, first, ranges, _ = _levels(docs, id_col, text_col, width, halvings, False)
    removed = F.aggregate(F.sequence(F.lit(0), F.size("ranges") - 1), F.lit(0).cast("long"), lambda s, i: F.when(i % 2 == 1, s + F.get("ranges", i)).otherwise(s - F.get("ranges", i)))
    out = seen.join(first, ["k1", "k2"], "left")
    if ranges is None:
        out = out.withColumns({"gone": F.lit(0).cast("long"), "cut_sha": F.lit(None).cast("string"), "kept": F.lit(None).cast("string")})
    else:
        hit = ranges.select(F.col("least").alias("doc_id"), "k1", "ranges", removed.alias("gone"))
        # only texts that lose words (and a filter's few false positives) are shuffled
        some = src.sparkSession.sparkContext.broadcast(Bloom(hit.select("doc_id").distinct(), ranges.count()))
        src = src.mapInArrow(held(some, True), src.schema)
        if _repeated_ids(seen):  # the class key tells rows of one id apart where the text is read again
            keyed = src.join(hit.select("doc_id").distinct(), "doc_id", "left_semi").mapInArrow(_keyed, "doc_id long, k1 long, t binary")
            texts = keyed.join(hit, ["doc_id", "k1"]).select("doc_id", "k1", "ranges", "t").dropDuplicates(["doc_id", "k1"])
        else:
            texts = src.join(hit, "doc_id").select("doc_id", "k1", "ranges", "t")
        cut = save(texts.mapInArrow(_cut(with_text), "doc_id long, k1 long, cut_sha string, kept string"), "cut")
        out = out.join(cut.join(hit.drop("ranges"), ["doc_id", "k1"]), ["doc_id", "k1"], "left")
    copy = F.coalesce(F.col("least") < F.col("doc_id"), F.lit(False))
    cols = [
        F.nullif("doc_id", F.lit(_LAST_ID)).alias("doc_id"),
        "n_words",
        F.when(copy, F.col("n_words")).otherwise(F.coalesce("gone", F.lit(0))).alias("n_removed"),
        F.when(copy, F.lit(hashlib.sha256(b"").hexdigest())).otherwise(F.coalesce("cut_sha", "kept_sha256")).alias("kept_sha256"),
    ]
    if with_text:
        cols.append(F.when(copy, "").otherwise(F.col("kept")).alias("cut_text"))
    return out.select(*cols)


def longest_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 50, halvings: int = 0) -> DataFrame:
    """``doc_id, longest``: the largest of width, 2 width, 4 width .. at which a window of the row is also in another document; 0 if none.

    A class of several ids repeats as a whole; levels go on until no window survives.
    """
    _, seen, _, _, longest = _levels(docs, id_col, text_col, width, halvings, True)
    many = seen.where(F.col("n_words") >= width).groupBy("k1", "k2").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi"), F.max("n_words").alias("n")).where("lo < hi")
    best = many.select("k1", (F.pow(F.lit(2.0), F.floor(F.log2(F.col("n") / width))) * width).cast("long").alias("level"))
    for level in longest:
        best = best.union(level)
    best = save(best.groupBy("k1").agg(F.max("level").alias("level")), "longest")
    return seen.join(best, "k1", "left").select(F.nullif("doc_id", F.lit(_LAST_ID)).alias("doc_id"), F.coalesce("level", F.lit(0).cast("long")).alias("longest"))


def _keyed(batches):
    for b in batches:
        keys = [_class(t.split())[0] for t in _rows(b)]
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array(keys, pa.int64()), b.column(1)], names=["doc_id", "k1", "t"])


def _repeated_ids(seen: DataFrame) -> bool:
    return bool(seen.groupBy("doc_id").count().where("count > 1").limit(1).count())


ORACLE = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT doc_id, unnest(range(len(w) - 49)) AS p, w FROM d WHERE len(w) >= 50),
h AS (SELECT doc_id, p, md5(array_to_string(w[p + 1 : p + 50], ' ')) AS h FROM s),
m AS (SELECT h, min(doc_id) AS lo FROM h GROUP BY h HAVING min(doc_id) < max(doc_id)),
g AS (SELECT DISTINCT doc_id, p + i AS place FROM h JOIN m USING (h), range(50) x(i) WHERE doc_id > lo),
t AS (SELECT doc_id, unnest(w) AS word, unnest(range(len(w))) AS place FROM d),
k AS (SELECT doc_id, count(*) FILTER (WHERE g.place IS NOT NULL) AS gone, string_agg(word, ' ' ORDER BY t.place) FILTER (WHERE g.place IS NULL) AS kept FROM t LEFT JOIN g USING (doc_id, place) GROUP BY doc_id)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(gone, 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM d LEFT JOIN k USING (doc_id)
"""
