"""Packing of token pieces into fixed windows by minimum bin slack.

A document's tokens (ids, then an end id) are cut into full windows and a rest. Rests
have at most ``capacity - 1`` lengths, so the whole plan needs only their histogram:
a bitset subset-sum program picks, for the longest rest left, the multiset of lengths
that fills its window closest to capacity, and the pattern is used as often as the counts allow.
"""

from __future__ import annotations

import math
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import save, small_batches

_WORKER: dict = {}
# white space on which regular-expression engines may differ
_SPACES = tuple(chr(c) for c in (0x1C, 0x1D, 0x1E, 0x1F, 0x85, 0xA0))


class _Encoder:
    """Ids of whole texts by the tokenizer file.

    Its vocabulary also comes as ranks. Byte-pair merging by rank gives the same ids several
    times faster, and is used for texts of Latin-1 characters, on whose classes the two
    libraries agree; all other texts go through the tokenizer itself.
    """

    def __init__(self, name: str):
        import base64

        from distindex import _tokenizer_assets
        import tiktoken
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(_tokenizer_assets.path(name))
        self.tokenizer.encode_special_tokens = True
        try:
            lines = open(_tokenizer_assets.path(name.replace(".json", ".tiktoken")), "rb").read().splitlines()
        except FileNotFoundError:
            self.ranks = None
            return
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        self.ranks = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})

    def _plain(self, t: str) -> bool:
        if t.isascii():
            return not any(map(t.__contains__, _SPACES[:4]))
        try:
            t.encode("latin-1")
        except UnicodeEncodeError:
            return False
        return not any(map(t.__contains__, _SPACES))

    def encode(self, text: str) -> bytes:
        if self.ranks is not None and self._plain(text):
            return self.ranks.encode_to_numpy(text, disallowed_special=()).astype("<u4").tobytes()
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()


def _encoder(name: str) -> _Encoder:
    if name not in _WORKER:
        _WORKER[name] = _Encoder(name)
    return _WORKER[name]


def pieces(docs: DataFrame, capacity: int = 1024, tokenizer: str = "byte_bpe_50k.json", end_id: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, start, length, ids_crc32, doc_tokens, nr``: each row's tokens cut at multiples of ``capacity``; nr counts a task's pieces."""
    end = np.array([end_id], "<u4").tobytes()
    names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "nr"]

    def kernel(batches):
        encode, nr = _encoder(tokenizer).encode, 0
        for b in batches:
            ids, start, length, crc, total = [], [], [], [], []
            for key, text in zip(b.column(0).to_pylist(), b.column(1)):
                raw = encode(text.as_py()) + end
                n = len(raw) // 4
                for s in range(0, n, capacity):
                    ids.append(key)
                    start.append(s)
                    length.append(min(capacity, n - s))
                    crc.append(zlib.crc32(raw[4 * s : 4 * (s + capacity)]))
                    total.append(n)
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in (ids, start, length, crc, total, range(nr, nr + len(ids)))], names=names)
            nr += len(ids)

    src = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("t"))
    return src.mapInArrow(kernel, ", ".join(f"{n} long" for n in names))


def fullest(counts: dict[int, int], room: int) -> dict[int, int]:
    """The multiset of available lengths whose sum is at most ``room`` and closest to it.

    Reachable sums are the bits of one integer per step; counts are split into powers
    of two, and the steps are walked back to recover how many of each length were used.
    """
    steps, reach, mask = [], 1, (1 << (room + 1)) - 1
    goal = 1 << room
    for length in sorted(counts, reverse=True):
        left, size = min(counts[length], room // length), 1
        while left > 0:
            take = min(size, left)
            steps.append((length, take, reach))
            reach |= (reach << (length * take)) & mask
            left, size = left - take, size * 2
        if reach & goal:
            break
    total, out = reach.bit_length() - 1, {}
    for length, take, before in reversed(steps):
        if not before >> total & 1:
            out[length] = out.get(length, 0) + take
            total -= length * take
    return out


def plan(counts: dict[int, int], capacity: int) -> list[tuple[int, dict[int, int]]]:
    """Patterns ``(times, {length: how many})`` that use every rest exactly once."""
    left, out = {k: v for k, v in counts.items() if v > 0}, []
    while left:
        top = max(left)
        left[top] -= 1
        pattern = fullest({k: v for k, v in left.items() if v}, capacity - top)
        left[top] += 1
        pattern[top] = pattern.get(top, 0) + 1
        times = min(left[k] // v for k, v in pattern.items())
        for k, v in pattern.items():
            left[k] -= times * v
            if not left[k]:
                del left[k]
        out.append((times, pattern))
    return out


def pack(docs: DataFrame, capacity: int = 1024, tokenizer: str = "byte_bpe_50k.json", end_id: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece: ``doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset``.

    Pieces of full length are sequences of their own. Null texts count as empty and give the
    end id alone; repeated rows are packed once each; extra columns are ignored; an empty table
    gives no rows. Only the histogram of rest lengths (fewer than ``capacity`` rows) and the
    plan (a few times that) reach the driver. Ordinals within one length come from counts per
    hash bucket, so a length that many rows share is never ranked in one task.
    """
    spark = docs.sparkSession
    small_batches(spark)
    cut = save(pieces(docs, capacity, tokenizer, end_id, id_col, text_col), "pieces")
    histogram = {r["length"]: r["n"] for r in cut.groupBy("length").agg(F.count("*").alias("n")).collect()}
    buckets = max(1, math.isqrt(sum(histogram.values())))  # a bucket has at most about as many rows as there are buckets
    keyed = cut.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "start", "nr"), F.lit(buckets)))
    before = keyed.groupBy("length", "bucket").agg(F.count("*").alias("n"))
    w = Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    before = before.select("length", "bucket", F.coalesce(F.sum("n").over(w), F.lit(0)).alias("ahead"))
    own = F.row_number().over(Window.partitionBy("length", "bucket").orderBy("doc_id", "start", "ids_crc32", "nr")) - 1
    ranked = keyed.withColumn("own", own).join(before, ["length", "bucket"]).withColumn("nr", F.col("ahead") + F.col("own"))
    first = histogram.pop(capacity, 0)
    used, rows = {}, [(capacity, 0, first, 1, 0, 0)] if first else []
    for times, pattern in plan(histogram, capacity):
        at = 0
        for length in sorted(pattern, reverse=True):
            many, lo = pattern[length], used.get(length, 0)
            rows.append((length, lo, lo + times * many, many, first, at))
            used[length] = lo + times * many
            at += length * many
        first += times
    table = spark.createDataFrame(rows or [(0, 0, 0, 1, 0, 0)], "length long, lo long, hi long, many long, base long, at long")
    near = (ranked["length"] == table["length"]) & (ranked["nr"] >= table["lo"]) & (ranked["nr"] < table["hi"])
    joined = ranked.join(F.broadcast(table), near)
    step = F.col("nr") - F.col("lo")
    return joined.select(
        "doc_id", "start", ranked["length"], "ids_crc32", "doc_tokens",
        (F.col("base") + F.expr("(nr - lo) div many")).alias("sequence_id"),
        (F.col("at") + step % F.col("many") * ranked["length"]).alias("offset"),
    )
