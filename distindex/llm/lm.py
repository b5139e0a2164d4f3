"""Maximum-entropy language model over hashed n-gram and skip features.

The softmax is factored by class: the ``classes * members`` most frequent tokens fall into
classes of like frequency, and every other token, seen or not, into one of a few open
classes by its shape. P(token | context) = P(class | context) * P(token | class, context).
A context feature (previous word, the word before, both, and the constant) is hashed to a row of
class scores and, with the class, to a row of member scores.

Inside an open class a token is reached by yes-no decisions, each of them scored by the same
features: the next ``tree`` words in frequency are leaves of their own of a Huffman tree, all others
share its leaves by the first bits of their hash, and go on by further bits until a place holds
about one word of the training texts. What still meets in a place has its add-one share there.
Up to four levels of decisions below each other are hashed together to a run of 16 scores.

Counts cover all training tokens. Gradient steps run in every partition over all its
training tokens from the same start, and the partitions' parameters are mixed by tokens.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass, field
from heapq import heapify, heappop, heapreplace

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import save, small_batches, text_bytes

END = b"\n"  # no word holds a line feed


@dataclass(frozen=True)
class Shape:
    classes: int = 20
    members: int = 32
    open_classes: int = 8
    class_rows: tuple[int, ...] = (1, 2048, 2048, 8192)  # constant, previous, one before, both
    member_rows: tuple[int, ...] = (1, 4096, 4096, 8192)
    tree: int = 1 << 17  # words with leaves of their own in the open classes
    tree_bits: int = 8  # bits of the hash by which all others share leaves
    tree_rows: int = 1 << 22  # scores of (feature, decision), a power of two
    tree_rate: float = 0.15
    rate: float = 0.6
    batch: int = 8192
    chunk: int = 1 << 16  # parameters in one row when partitions are mixed

    @property
    def head(self) -> int:
        return self.classes * self.members

    @property
    def outputs(self) -> int:
        return self.classes + self.open_classes

    def place(self, word: bytes) -> int:
        """Open class and hash of a word outside the head."""
        return open_class(word, self.open_classes) << 32 | zlib.crc32(word)

    def places(self, words: pa.Array) -> np.ndarray:
        """:meth:`place` of all words."""
        code, kinds = shapes(words, self.open_classes)
        return kinds.astype(np.int64) << 32 | code


def tokens_of(text: bytes) -> list[bytes]:
    """Words with A-Z lowered, then the end."""
    out = text.lower().split()
    out.append(END)
    return out


def encode(texts) -> tuple[list[bytes], np.ndarray, np.ndarray]:
    """Distinct tokens of the texts, all tokens as numbers of those, and how many each text has; as :func:`tokens_of`."""
    words, at, sizes = _encoded(texts)
    return words.to_pylist(), at, sizes


def _encoded(texts) -> tuple[pa.Array, np.ndarray, np.ndarray]:
    """As :func:`encode`, the words as an Arrow array: objects of single words would cost more than all else here."""
    column = pa.array(texts, pa.large_binary()).view(pa.large_string())
    parts = pc.ascii_split_whitespace(pc.ascii_lower(column))
    words, bounds = parts.flatten(), parts.offsets.to_numpy()
    full = pc.binary_length(words).to_numpy() > 0
    sizes = np.diff(np.r_[0, np.cumsum(full)][bounds]) + 1
    if not full.all():
        words = words.filter(pa.array(full))
    coded = words.dictionary_encode()
    distinct = coded.dictionary.view(pa.large_binary())
    last = np.cumsum(sizes) - 1
    at = np.full(int(sizes.sum()), len(distinct), np.int64)
    inner = np.ones(len(at), bool)
    inner[last] = False
    at[inner] = coded.indices.to_numpy()
    return pa.concat_arrays([distinct, pa.array([END], pa.large_binary())]), at, sizes


_ASCII = bytes(range(128))


def open_class(word: bytes, n: int) -> int:
    """Shape of a token outside the head: length and last letter, or the first letter beyond ASCII."""
    if word.isascii():
        return ((len(word) >= 8) + 2 * (not word[-1:].isalpha())) % n
    # the byte after the lead of the first such letter tells accents of different languages apart
    odd = word.translate(None, _ASCII)
    return (4 + odd[min(1, len(odd) - 1)] % 4) % n


_CRC = np.arange(256, dtype=np.uint32)
for _ in range(8):
    _CRC = _CRC >> 1 ^ np.where(_CRC & 1, np.uint32(0xEDB88320), np.uint32(0))
_LETTER = np.array([bytes([i]).isalpha() for i in range(256)])


def shapes(words: pa.Array, n: int, most: int = 64) -> tuple[np.ndarray, np.ndarray]:
    """zlib's CRC-32 and :func:`open_class` of all words, none of them empty; bytes past the first ``most`` are left to zlib."""
    if not len(words):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    bounds = np.frombuffer(words.buffers()[1], np.int64)[words.offset : words.offset + len(words) + 1]
    data = np.frombuffer(words.buffers()[2], np.uint8)[bounds[0] : bounds[-1]]
    bounds = bounds - bounds[0]
    start, size = bounds[:-1], np.diff(bounds)
    order = np.argsort(most - np.minimum(size, most).astype(np.uint8), kind="stable")
    first, code = start[order], np.full(len(words), 0xFFFFFFFF, np.uint32)
    # how many words are longer than 0, 1, 2 ... bytes
    for j, m in enumerate((len(words) - np.cumsum(np.bincount(np.minimum(size, most)))[:-1]).tolist()):
        code[:m] = _CRC[(code[:m] ^ data[first[:m] + j]) & 255] ^ code[:m] >> 8
    hashes = np.empty(len(words), np.int64)
    hashes[order] = ~code
    for i in np.flatnonzero(size > most).tolist():
        hashes[i] = zlib.crc32(data[bounds[i] + most : bounds[i + 1]], int(hashes[i]))
    kinds = (size >= 8) + 2 * ~_LETTER[data[bounds[1:] - 1]]
    odd = np.flatnonzero(data >= 128)
    if len(odd):
        before = np.searchsorted(odd, bounds)
        found = np.diff(before)
        beyond = np.flatnonzero(found)
        kinds[beyond] = 4 + data[odd[before[beyond] + np.minimum(1, found[beyond] - 1)]] % 4
    return hashes, kinds % n


def count_tokens(docs: DataFrame, id_col: str, text_col: str, train: Column, room: int = 6_000_000) -> DataFrame:
    """``(word binary, n)`` over all training rows; tasks add up ``room`` bytes of text before the shuffle."""

    def kernel(batches):
        texts, size = [], 0
        for b in batches:
            for x in b.column(0):
                texts.append(x.as_py())
                size += len(texts[-1])
                if size >= room:
                    yield pack(texts)
                    texts, size = [], 0
        if texts:
            yield pack(texts)

    def pack(texts):
        words, at, _ = _encoded(texts)
        return pa.RecordBatch.from_arrays([words.cast(pa.binary()), pa.array(np.bincount(at, minlength=len(words)))], names=["word", "n"])

    rows = docs.where(train).select(text_bytes(text_col).alias("t")).mapInArrow(kernel, "word binary, n long")
    return rows.groupBy("word").agg(F.sum("n").alias("n"))


@dataclass
class Tree:
    """Huffman trees of the open classes: leaves are ``words``, then the shared ones by class and hash bits."""

    words: list[bytes]
    parent: np.ndarray  # -1 at the roots
    side: np.ndarray  # which child of its parent
    prior: np.ndarray  # log odds of side 1 by the training counts
    line: np.ndarray  # hash of the group of up to four levels of decisions that a node is in
    slot: np.ndarray  # place in its group, 1 to 15
    deep: int  # further bits of the hash that words of a shared leaf are told apart by


def grow(words: list[bytes], counts: np.ndarray, shared: np.ndarray, shape: Shape) -> Tree:
    """Trees over words with counts and the ``(tokens, types)`` of the shared leaves; every weight is an add-one count."""
    weights = np.r_[counts + 1, shared.sum(1) + 1].tolist()
    classes = [open_class(w, shape.open_classes) for w in words] + [i >> shape.tree_bits for i in range(len(shared))]
    by = [[] for _ in range(shape.open_classes)]
    for i, c in enumerate(classes):
        by[c].append((weights[i], i))
    parent, side = [-1] * len(weights), [0] * len(weights)
    for heap in by:
        heapify(heap)
        while len(heap) > 1:
            (m, i), (n, j) = heappop(heap), heap[0]
            parent[i] = parent[j] = len(parent)
            side[j] = 1
            heapreplace(heap, (m + n, len(parent)))
            weights.append(m + n)
            parent.append(-1)
            side.append(0)
    line, slot = list(range(len(parent))), [1] * len(parent)
    for i in range(len(parent) - 1, len(classes) - 1, -1):  # parents come before their children
        if parent[i] >= 0 and slot[parent[i]] < 8:
            line[i], slot[i] = line[parent[i]], 2 * slot[parent[i]] + side[i]
    line, slot = _mixed_bits(np.array(line, np.uint64)), np.array(slot, np.uint32)
    parent, side, weights = np.array(parent, np.int32), np.array(side, np.int8), np.array(weights, np.float64)
    below = np.zeros((2, len(parent)))
    inner = np.flatnonzero(parent >= 0)
    below[side[inner], parent[inner]] = weights[inner]
    prior = np.log(np.maximum(below[1], 1) / np.maximum(below[0], 1)).astype(np.float32)
    types = int(shared[:, 1].sum())
    deep = min(max(0, types - 1).bit_length() - (len(shared).bit_length() - 1), 32 - shape.tree_bits)
    return Tree(words, parent, side, prior, line, slot, max(deep, 0))


def _mixed_bits(x: np.ndarray) -> np.ndarray:
    """32 well mixed bits of unsigned 64-bit numbers."""
    x = (x + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    x ^= x >> np.uint64(29)
    x *= np.uint64(0xC2B2AE3D27D4EB4F)
    return (x >> np.uint64(32)).astype(np.uint32)


@dataclass
class Vocabulary:
    shape: Shape
    words: list[bytes]
    counts: np.ndarray
    tokens: int  # N
    types: int  # V
    open_tokens: np.ndarray  # by open class
    open_types: np.ndarray
    tree: Tree | None = None
    made: dict = field(default_factory=dict, repr=False, compare=False)  # what kernels of one process share

    def shared(self, name: str, of, make):
        """``make()``, once for each ``of``."""
        if name not in self.made or self.made[name][0] is not of:
            self.made[name] = of, make()
        return self.made[name][1]

    def __getstate__(self):
        return self.__dict__ | {"made": {}}


def vocabulary(counts: DataFrame, shape: Shape, common: int) -> tuple[Vocabulary, dict[bytes, int]]:
    """The vocabulary, and the counts of its ``common`` most frequent words.

    A bounded number of words and the sums of the shared leaves are all that reaches the driver.
    """
    total = counts.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count("*")).first()
    most = shape.head + shape.tree
    top = counts.orderBy(F.desc("n"), "word").limit(max(common, most)).toArrow()
    words, n = top.column("word").to_pylist(), top.column("n").to_numpy().astype(np.int64)
    head, shift, leaves = words[: shape.head], 32 - shape.tree_bits, shape.open_classes << shape.tree_bits

    def kernel(batches):
        sums, first = np.zeros((leaves, 2), np.int64), pa.array(head, pa.large_binary())
        for b in batches:
            words = b.column(0).cast(pa.large_binary())
            rest = pc.invert(pc.is_in(words, value_set=first))
            k = b.column(1).filter(rest).to_numpy()
            at = shape.places(words.filter(rest)) >> shift
            np.add.at(sums, at, np.stack([k, np.ones_like(k)], axis=1))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(leaves)), pa.array(sums[:, 0]), pa.array(sums[:, 1])], names=["c", "n", "v"])

    sums = np.zeros((leaves, 2), np.int64)
    for r in counts.mapInArrow(kernel, "c long, n long, v long").groupBy("c").agg(F.sum("n").alias("n"), F.sum("v").alias("v")).collect():
        sums[r["c"]] = (r["n"], r["v"])
    by = sums.reshape(shape.open_classes, -1, 2).sum(1)
    own = words[shape.head : most]
    for w, k in zip(own, n[shape.head : most].tolist()):
        sums[shape.place(w) >> shift] -= (k, 1)
    tree = grow(own, n[shape.head : most], sums, shape)
    return Vocabulary(shape, words[: shape.head], n[: shape.head], total[0], total[1], by[:, 0], by[:, 1], tree), dict(zip(words[:common], n[:common].tolist()))


def start(v: Vocabulary) -> np.ndarray:
    """Parameters in one flat array: zero but for the constants, which hold the log shares."""
    s = v.shape
    out = np.zeros(s.outputs * sum(s.class_rows) + s.members * sum(s.member_rows) + s.classes * s.members + s.tree_rows, np.float32)
    a, _, constant = _views(out, s)
    counts = np.zeros(s.head)
    counts[: len(v.counts)] = v.counts
    by = counts.reshape(s.classes, s.members)
    a[0][0, : s.classes] = np.log(by.sum(1) + 1)
    a[0][0, s.classes :] = np.log(v.open_tokens + v.open_types + 1)
    a[0] -= a[0].max()
    constant[:] = np.where(by > 0, np.log(np.maximum(by, 1) / np.maximum(by.max(1, keepdims=True), 1)), -30)
    return out


def _views(flat, s: Shape):
    at, a, b = 0, [], []
    for rows in s.class_rows:
        a.append(flat[at : at + rows * s.outputs].reshape(rows, s.outputs))
        at += rows * s.outputs
    for rows in s.member_rows:
        b.append(flat[at : at + rows * s.members].reshape(rows, s.members))
        at += rows * s.members
    return a, b, flat[at : at + s.classes * s.members].reshape(s.classes, s.members)


class _Words:
    """Places of words in an array of distinct ones, found by CRC-32 and then compared; the table is built once, unlike that of ``pc.index_in``."""

    def __init__(self, words: pa.Array, code: np.ndarray):
        self.bits = 32 - max(1, len(words)).bit_length()
        self.words, self.order = words, np.argsort(code, kind="stable")
        self.code = code[self.order]
        self.first = np.searchsorted(self.code >> self.bits, np.arange((1 << 32 - self.bits) + 1))
        again = np.zeros(len(words), bool)
        same = np.flatnonzero(self.code[1:] == self.code[:-1])
        again[same + 1] = again[same] = True
        self.shared = self.order[again]  # words that have their CRC-32 in common

    def find(self, words: pa.Array, code: np.ndarray) -> np.ndarray:
        """-1 for words not held."""
        out, todo = np.full(len(words), -1), np.arange(len(words))
        at, end = self.first[code >> self.bits], self.first[(code >> self.bits) + 1]
        while len(todo):
            todo = todo[at[todo] < end[todo]]
            hit = self.code[at[todo]] == code[todo]
            out[todo[hit]] = self.order[at[todo[hit]]]
            todo = todo[~hit]
            at[todo] += 1
        found = np.flatnonzero(out >= 0)
        same = pc.equal(words.take(pa.array(found)), self.words.take(pa.array(out[found]))).to_numpy(zero_copy_only=False)
        other = found[~same]
        out[other] = -1
        if len(other) and len(self.shared):
            which = pc.index_in(words.take(pa.array(other)), value_set=self.words.take(pa.array(self.shared)))
            out[other] = np.r_[self.shared, -1][which.fill_null(-1).to_numpy()]
        return out


class _Known:
    """Output number, leaf, hash and count of words, in arrays that each call fills anew from their start.

    Output numbers are head indexes, or the head's size + the open class; the tree's leaves count from 0. Words whose
    count no task has count -1.
    """

    def __init__(self, v: Vocabulary, counts: dict[bytes, int] | None = None):
        own, counts = v.tree.words if v.tree else [], counts or {}
        held = {*v.words, *own}
        words = [*v.words, *own, *(w for w in counts if w not in held)]
        self.shape, self.own, held = v.shape, len(own), pa.array(words, pa.large_binary())
        count = np.fromiter((counts.get(w, -1) for w in words), np.int64, len(words)) if counts else np.full(len(words), -1)
        self.all = (*self._found(*shapes(held, self.shape.open_classes)), count)
        head, n = len(v.words), len(v.words) + len(own)
        out, leaf, code, _ = self.all
        out[:head], leaf[:head] = np.arange(head), -1
        leaf[head:n] = np.arange(len(own))
        self.words = _Words(held, code)
        self.out, self.leaf, self.hash, self.count = (x[:0] for x in self.all)

    def _found(self, code: np.ndarray, kinds: np.ndarray):
        """Output number, leaf and hash of words outside the head and the tree."""
        leaf = self.own + (kinds << self.shape.tree_bits | code >> (32 - self.shape.tree_bits))
        return (self.shape.head + kinds).astype(np.int32), leaf.astype(np.int32), code

    def places(self, tokens) -> np.ndarray:
        words = tokens if isinstance(tokens, pa.Array) else pa.array(tokens, pa.large_binary())
        code, kinds = shapes(words, self.shape.open_classes)
        at = self.words.find(words, code)
        if len(at) > len(self.out):
            self.out, self.leaf, self.hash, self.count = (np.empty(len(at), x.dtype) for x in self.all)
        n, known = len(at), np.flatnonzero(at >= 0)
        self.out[:n], self.leaf[:n], self.hash[:n] = self._found(code, kinds)
        self.count[:n] = -1
        for x, into in zip(self.all, (self.out, self.leaf, self.hash, self.count)):
            into[known] = np.take(x, at[known])
        return np.arange(n)


# up to four sides, taken one below the other, have a code (a leading 1 and a bit each): its slots, and 1 for side 0, -1 for side 1
_SLOTS, _SIGNS = np.zeros((32, 4), np.int64), np.ones((32, 4), np.float32)
for _code in range(2, 32):
    for _j in range(_sides := _code.bit_length() - 1):
        _SLOTS[_code, _j] = _code >> (_sides - _j)
        _SIGNS[_code, _j] = 1 - 2 * (_code >> (_sides - 1 - _j) & 1)
_NONE = np.where(_SLOTS > 0, np.float32(0), np.float32(-np.inf))  # prior log odds of decisions that have none, and -inf where there is no decision


def _aligned(n: int, tail: int | None = None) -> np.ndarray:
    """An array of 32-bit floats whose last ``tail`` start with a line of the CPU's cache, so that a run of 16 lies in one."""
    raw = np.empty(n + 16, np.float32)
    at = -(raw.ctypes.data // 4 + n - (n if tail is None else tail)) % 16
    return raw[at : at + n]


class _Paths:
    """The groups of decisions on the way to each leaf, from its root down: line, code of the sides taken, and prior log odds against them."""

    def __init__(self, t: Tree, leaves: int):
        slot = t.slot.astype(np.int64)
        group = np.arange(len(slot))  # the root of the group that a node decides in
        for _ in range(3):
            group = np.where(slot[group] > 1, t.parent[group], group)
        roots = np.flatnonzero(slot[leaves:] == 1)
        number, priors = np.zeros(len(slot), np.int64), np.zeros((len(roots), 16), np.float32)
        number[leaves + roots] = np.arange(len(roots))
        priors[number[group[leaves:]], slot[leaves:]] = t.prior[leaves:]
        at, node, self.groups, steps = np.arange(leaves), np.arange(leaves), np.zeros(leaves, np.int64), []
        while len(node):
            inner = np.flatnonzero(t.parent[node] >= 0)
            at, node = at[inner], node[inner]
            up = t.parent[node]
            steps.append((at, group[up], 2 * slot[up] + t.side[node]))
            self.groups[at] += 1
            node = group[up]
        self.starts = np.cumsum(self.groups) - self.groups
        self.rows = _aligned(int(self.groups.sum()) * 8).reshape(-1, 8)
        line, code, prior = self._columns(self.rows)
        last = self.starts + self.groups
        for at, g, sides in steps:  # from the leaves up
            last[at] -= 1
            e = last[at]
            line[e], code[e] = t.line[g], sides
            prior[e] = np.take(priors, (number[g] * 16)[:, None] + _SLOTS[sides]) * _SIGNS[sides] + _NONE[sides]

    @staticmethod
    def _columns(rows: np.ndarray):
        whole = rows.view(np.uint32)
        return whole[:, 0], whole[:, 1], rows[:, 4:]

    def of(self, leaf: np.ndarray):
        """Token, line, code and priors of all groups."""
        n = np.take(self.groups, leaf)
        token = np.repeat(np.arange(len(leaf)), n)
        e = np.take(np.take(self.starts, leaf) - (np.cumsum(n) - n), token)
        e += np.arange(len(e))
        return token, *self._columns(np.take(self.rows, e, axis=0, mode="clip"))


def _pieces(n: int, size: int = 2048):
    """Slices few enough that what they touch stays in the CPU's cache: first one score of each run is read, then the others."""
    return (slice(i, min(i + size, n)) for i in range(0, n, size))


class Kernel:
    """Scores, and learns from, runs of tokens in sparse batches."""

    def __init__(self, v: Vocabulary, flat: np.ndarray, learn: bool = False, counts: dict[bytes, int] | None = None):
        self.v, self.s = v, v.shape
        self.flat = _aligned(len(flat), self.s.tree_rows)
        self.flat[:] = flat
        self.a, self.b, self.constant = _views(self.flat, self.s)
        self.known = v.shared("known", counts, lambda: _Known(v, counts))
        self.scores = self.flat[len(flat) - self.s.tree_rows :]
        if learn:
            self.squares = _aligned(len(flat), self.s.tree_rows)
            self.squares[:] = 0.5
            self.qa, self.qb, _ = _views(self.squares, self.s)
            self.qt = self.squares[len(flat) - self.s.tree_rows :]
        if v.tree:
            self.paths = v.shared("paths", v.tree, lambda: _Paths(v.tree, len(v.tree.words) + (self.s.open_classes << self.s.tree_bits)))

    def context(self, hashes: np.ndarray, firsts: np.ndarray):
        """Hashes of previous, one before and both; 0 stands before the first token of a text."""
        p1 = np.r_[0, hashes[:-1]]
        p1[firsts] = 0
        p2 = np.r_[0, p1[:-1]]
        p2[firsts] = 0
        m = np.int64(0x7FFFFFFF)
        return (p1 * 40503 + 7) & m, (p2 * 69069 + 11) & m, ((p1 * 48271 + p2 * 69621) & m)

    def _softmax(self, x):
        """Unnormalised shares in place, and their sums; scores beyond the range of exp are held at its end."""
        np.minimum(x, 80, out=x)
        np.exp(x, out=x)
        return x, x @ np.ones(x.shape[1], np.float32)

    def batch(self, out: np.ndarray, ctx, learn: bool) -> np.ndarray | None:
        """log10 P of each token's class and, in the head, member; learning moves the rows of all features instead."""
        s = self.s
        known = out < s.head
        cls = np.where(known, out // s.members, out - s.head + s.classes)
        rows = [_modulo(h, n) for h, n in zip(ctx, s.class_rows[1:])]
        x = self.a[0] + np.take(self.a[1], rows[0], axis=0, mode="clip")
        x += np.take(self.a[2], rows[1], axis=0, mode="clip")
        x += np.take(self.a[3], rows[2], axis=0, mode="clip")
        p, total = self._softmax(x)
        every, logp = np.arange(len(out)), None
        if learn:
            p *= (1 / total)[:, None]
            p[every, cls] -= 1
            for k in range(3):
                self._update(self.a[k + 1], self.qa[k + 1], rows[k], p)
        else:
            logp = np.log10(np.maximum(p[every, cls], 1e-30) / total)
        at = np.flatnonzero(known)
        if len(at):
            c, m = cls[at], out[at] % s.members
            rows = [_modulo(h[at] + c * 7919, n) for h, n in zip(ctx, s.member_rows[1:])]
            x = np.take(self.constant, c, axis=0)
            for k in range(3):
                x += np.take(self.b[k + 1], rows[k], axis=0, mode="clip")
            p, total = self._softmax(x)
            every = np.arange(len(at))
            if learn:
                p *= (1 / total)[:, None]
                p[every, m] -= 1
                for k in range(3):
                    self._update(self.b[k + 1], self.qb[k + 1], rows[k], p)
            else:
                logp[at] += np.log10(np.maximum(p[every, m], 1e-30) / total)
        return logp

    def decisions(self, leaf: np.ndarray, code: np.ndarray):
        """Token, line, code of sides and priors of all groups of decisions: down to the leaf, then down the bits of shared leaves."""
        t, s = self.v.tree, self.s
        found = [self.paths.of(leaf)]
        at = np.flatnonzero(leaf >= len(t.words))
        if len(at) and t.deep:
            rest = 32 - s.tree_bits
            full = (leaf[at].astype(np.int64) - len(t.words)) << rest | code[at] & ((1 << rest) - 1)
            for k in range(0, t.deep, 4):
                n = min(4, t.deep - k)
                line = _mixed_bits((len(t.parent) + (full >> (rest - k) << 5 | k)).astype(np.uint64))
                sides = 1 << n | full >> (rest - k - n) & ((1 << n) - 1)
                found.append((at, line, sides.astype(np.uint32), np.take(_NONE, sides, axis=0)))
        return tuple(np.concatenate(x) for x in zip(*found))

    def tail(self, leaf: np.ndarray, code: np.ndarray, ctx, learn: bool) -> np.ndarray | None:
        """log10 of each token's share of its open class, down to its leaf and the further bits of a shared one; learning moves scores instead."""
        token, line, sides, prior = self.decisions(leaf, code)
        shift, runs, keys = np.uint32(33 - self.s.tree_rows.bit_length()), [], []
        slots, sign = np.take(_SLOTS, sides, axis=0, mode="clip"), np.take(_SIGNS, sides, axis=0, mode="clip")
        # the decisions of a group lie in one run of 16 scores, in an order of the group's own
        for k, h in enumerate(ctx):
            run = np.take(_mixed_bits(h.astype(np.uint64) * np.uint64(3) + np.uint64(k)), token, mode="clip")
            run ^= line
            run *= np.uint32(0x9E3779B1)
            run >>= shift
            runs.append(run.astype(np.int64))
            keys.append(np.empty_like(slots))
            for j in range(4):
                np.bitwise_xor(runs[k], slots[:, j], out=keys[k][:, j])
        x = np.empty(sign.shape, np.float32)
        for i in _pieces(len(x)):
            x[i] = prior[i]
            for run, key in zip(runs, keys):
                self.scores.take(run[i], mode="clip")
                x[i] += sign[i] * self.scores.take(key[i], mode="clip")
        # odds against the side taken; 0 where there is no decision
        np.minimum(x, 30, out=x)
        np.exp(x, out=x)
        if not learn:
            x += 1
            return np.bincount(token, np.log(x, out=x) @ np.ones(4, np.float32), len(leaf)) * (-1 / np.log(10))
        x /= 1 + x
        x *= sign
        square = x * x
        for run, key in zip(runs, keys):
            self._move(run, key, x, square)

    def _move(self, run, key, g, square):
        """Adagrad on single scores; keys may repeat."""
        for i in _pieces(len(run)):
            self.qt.take(run[i], mode="clip")
            np.add.at(self.qt, key[i].reshape(-1), square[i].reshape(-1))
        for i in _pieces(len(run)):
            self.qt.take(run[i], mode="clip")
            q = self.qt.take(key[i], mode="clip")
            np.sqrt(q, out=q)
            np.divide(g[i], q, out=q)
            q *= self.s.tree_rate
            self.scores.take(run[i], mode="clip")
            np.subtract.at(self.scores, key[i].reshape(-1), q.reshape(-1))

    def _update(self, table, squares, rows, g):
        """Adagrad on the rows hit; rows of equal hash add up their gradients first."""
        rows = rows.astype(np.uint16) if len(table) <= 1 << 16 else rows
        order = np.argsort(rows, kind="stable")
        rows = np.take(rows, order)
        first = np.r_[0, np.flatnonzero(rows[1:] != rows[:-1]) + 1]
        hit, n = rows[first].astype(np.int64), np.diff(first, append=len(rows))
        g = _run_sums(g, order, n)
        g *= (1 / np.sqrt(n)).astype(np.float32)[:, None]
        q = np.take(squares, hit, axis=0, mode="clip")
        q += g * g
        whole = np.dtype((np.void, q.itemsize * q.shape[1]))  # a row as one item
        np.put(squares.view(whole), hit, q.view(whole))
        g *= self.s.rate
        g /= np.sqrt(q, out=q)
        np.subtract(np.take(table, hit, axis=0, mode="clip"), g, out=g)
        np.put(table.view(whole), hit, g.view(whole))

    def run(self, texts, learn: bool):
        """Distinct tokens of the texts, how many tokens each text has, and by token its number among those, output number, leaf, count, hash and, unless learning, log10 share."""
        words, number, sizes = _encoded(texts)
        firsts = np.r_[0, np.cumsum(sizes)][:-1]
        at = self.known.places(words)[number]
        out, leaf, count, code = (np.take(x, at) for x in (self.known.out, self.known.leaf, self.known.count, self.known.hash))
        ctx = self.context(code >> 1, firsts)
        b, shares = self.s.batch, []
        for i in range(0, len(out), b):
            logp = self.batch(out[i : i + b], tuple(h[i : i + b] for h in ctx), learn)
            outside = np.flatnonzero(leaf[i : i + b] >= 0) if self.v.tree else ()
            if len(outside):
                more = self.tail(leaf[i + outside], code[i + outside], tuple(h[i + outside] for h in ctx), learn)
            if not learn:
                shares.append(logp.astype(np.float64))
                if len(outside):
                    shares[-1][outside] += more
        return words, sizes, firsts, number, out, leaf, count, code, None if learn else np.concatenate(shares)


def _modulo(h: np.ndarray, n: int) -> np.ndarray:
    """``h % n`` of numbers that are not negative, where powers of two need no division."""
    return h % n if n & (n - 1) else h & (n - 1)


def _run_sums(g: np.ndarray, order: np.ndarray, n: np.ndarray, bits: int = 4) -> np.ndarray:
    """Sums of rows of ``g``, taken in ``order``, over runs of lengths ``n``; as differences of sums from the start of a block of 2^``bits`` rows."""
    block = 1 << bits
    blocks = -(-len(order) // block)
    at = np.zeros(blocks * block, np.int64)
    at[: len(order)] = order
    x = np.empty((block + 1, blocks, g.shape[1]), g.dtype)
    x[0] = 0
    np.take(g, at.reshape(blocks, block).T, axis=0, out=x[1:], mode="clip")
    for i in range(1, block):
        x[i + 1] += x[i]
    last = np.cumsum(n) - 1
    first = last - n + 1
    b, i, c, j = first >> bits, first & (block - 1), last >> bits, last & (block - 1)
    flat = x.reshape(-1, g.shape[1])
    out = np.take(flat, (j + 1) * blocks + c, axis=0, mode="clip")
    out -= np.take(flat, i * blocks + b, axis=0, mode="clip")
    over = np.flatnonzero(c > b)
    if len(over):
        out[over] += np.take(x[block], b[over], axis=0, mode="clip")
    far = np.flatnonzero(c > b + 1)
    if len(far):  # whole blocks between the ends: a pair of bounds each, of which the sums between runs are left out
        bounds = np.stack([b[far] + 1, c[far]], axis=1).reshape(-1)
        out[far] += np.add.reduceat(x[block], bounds, axis=0)[::2]
    return out


def _groups(batch, most: int = 1_000_000):
    column, group, size = batch.column(batch.num_columns - 1), [], 0
    for i in range(batch.num_rows):
        group.append(column[i].as_py())
        size += len(group[-1])
        if size >= most:
            yield i + 1 - len(group), group
            group, size = [], 0
    if group:
        yield batch.num_rows - len(group), group


def train(docs: DataFrame, v: Vocabulary, id_col: str, text_col: str, rows: Column, rounds: int = 1) -> np.ndarray:
    """Distributed gradient updates: each round mixes the partitions' parameters by their tokens.

    A partition sends the change of its parameters in half precision, in pieces; means are
    taken over 32 partitions at a time, level by level.
    """
    s, flat = v.shape, start(v)
    spark = docs.sparkSession
    for _ in range(rounds):
        shared = spark.sparkContext.broadcast((v, flat))

        def kernel(batches, shared=shared):
            vocabulary, begin = shared.value
            k, n = Kernel(vocabulary, begin, True), 0
            for b in batches:
                for _, texts in _groups(b):
                    n += int(k.run(texts, True)[1].sum())
            if n:
                change = (k.flat - begin).astype(np.float16)
                parts = [change[i : i + s.chunk].tobytes() for i in range(0, len(change), s.chunk)]
                yield pa.RecordBatch.from_arrays([pa.array(range(len(parts))), pa.array([n] * len(parts), pa.int64()), pa.array(parts, pa.binary())], names=["part", "n", "change"])

        source = docs.where(rows).select(text_bytes(text_col).alias("t"))
        sent = source.mapInArrow(kernel, "part long, n long, change binary").withColumn("salt", F.spark_partition_id())
        kind, tasks = np.float16, source.rdd.getNumPartitions()
        while tasks > 1:  # 32 partitions' changes at most meet in a task
            sent = sent.withColumn("salt", F.expr("salt div 32").cast("int")).groupBy("part", "salt").applyInArrow(_mixed(kind), "part long, salt int, n long, change binary")
            kind, tasks = np.float32, -(-tasks // 32)
        for r in sent.collect():
            at = r["part"] * s.chunk
            step = np.frombuffer(r["change"], kind).astype(np.float32)
            flat[at : at + len(step)] += step
        shared.unpersist()
    return flat


def _mixed(kind):
    def merge(table: pa.Table) -> pa.Table:
        n = table.column("n").to_numpy()
        total = np.zeros(len(table.column("change")[0].as_py()) // np.dtype(kind).itemsize, np.float64)
        for w, raw in zip(n, table.column("change")):
            total += float(w) * np.frombuffer(raw.as_py(), kind).astype(np.float64)
        mean = (total / n.sum()).astype(np.float32)
        return pa.table({"part": [table.column("part")[0].as_py()], "salt": pa.array([table.column("salt")[0].as_py()], pa.int32()), "n": [int(n.sum())], "change": pa.array([mean.tobytes()], pa.binary())})

    return merge


def scored(docs: DataFrame, train_rows: Column, id_col: str = "doc_id", text_col: str = "text", shape: Shape | None = None, rounds: int = 1, common: int = 150_000) -> DataFrame:
    """Per row ``id, n_tokens, n_known, train_tokens, base_score, score``.

    ``train_rows`` is a condition on ``docs``. Null and empty texts are the end token alone;
    repeated rows count and are scored once each; a null id is kept; extra columns are
    ignored; without training rows all shares are those of unseen tokens. Counts of the
    ``common`` most frequent words (a fixed bound) go to every task; the counts of all other words, and of
    those that share their place, are joined, so each token meets its exact count.
    """
    s = shape or Shape()
    spark = docs.sparkSession
    small_batches(spark)
    counts = save(count_tokens(docs, id_col, text_col, train_rows), "counts")
    v, table = vocabulary(counts, s, common)
    flat = train(docs, v, id_col, text_col, train_rows, rounds) if v.tokens else start(v)
    complete = len(table) == v.types <= len(v.words) + len(v.tree.words)
    shared = spark.sparkContext.broadcast((v, flat, table))
    del table
    deep, rest = v.tree.deep, 32 - s.tree_bits
    low = rest - deep  # bits of the hash that no decision sees

    def kernel(batches):
        vocabulary, begin, counts_of = shared.value
        k, own = Kernel(vocabulary, begin, counts=counts_of), len(vocabulary.tree.words)
        for b in batches:
            for at, texts in _groups(b):
                words, sizes, firsts, number, out, leaf, c, code, logp = k.run(texts, False)
                sent = np.zeros(len(c), bool) if complete else (leaf >= own) | (c < 0)
                c[sent] = 0
                per = [np.add.reduceat(x, firsts) for x in (np.log10(np.maximum(c, 0) + 1.0), logp, (c > 0).astype(np.int64))]
                rare = np.flatnonzero(sent)
                doc = np.searchsorted(firsts, rare, "right") - 1
                _, first, times = np.unique(doc * len(words) + number[rare], return_index=True, return_counts=True)
                rare, doc = rare[first], doc[first]
                place = (leaf[rare].astype(np.int64) - own) << deep | (code[rare] & ((1 << rest) - 1)) >> low
                for i in np.flatnonzero(leaf[rare] < own).tolist():
                    place[i] = s.place(words[number[rare[i]]].as_py()) >> low
                found = pa.StructArray.from_arrays(
                    [pa.array(place), words.take(pa.array(number[rare])).cast(pa.binary()), pa.array(times.astype(np.int64)), pa.array(leaf[rare] >= own)],
                    names=["place", "word", "k", "shares"],
                )
                ends = np.searchsorted(doc, np.arange(len(texts) + 1)).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(ends), found)
                yield pa.RecordBatch.from_arrays([b.column(0).slice(at, len(texts)), pa.array(sizes), pa.array(per[2]), pa.array(per[0]), pa.array(per[1]), lists], names=["id", "n_tokens", "known", "logc", "logp", "rare"])

    src = docs.select(F.col(id_col).alias("id"), text_bytes(text_col).alias("t"))
    part = src.mapInArrow(kernel, f"id {dict(docs.dtypes)[id_col]}, n_tokens long, known long, logc double, logp double, rare array<struct<place: long, word: binary, k: long, shares: boolean>>")
    norm = float(np.log10(v.tokens + v.types + 1.0))
    if complete:
        both = part.select("*", F.lit(0).cast("long").alias("more"), F.lit(0.0).alias("add"), F.lit(0.0).alias("inside"))
    else:
        part = save(part.withColumn("row", F.monotonically_increasing_id()), "scored")
        places = _places(counts, shared, low)
        rare = part.select("row", F.inline("rare")).join(places, "place", "left")
        at = F.array_position(F.col("words")["word"], F.col("word")).cast("int")
        n = F.coalesce(F.get(F.col("words")["n"], at - 1), F.lit(0))
        rare = rare.select("row", "k", "shares", n.alias("n"), F.coalesce("total", F.lit(0)).alias("total")).select(
            "row", F.when(F.col("n") > 0, F.col("k")).otherwise(0).alias("more"), (F.col("k") * F.log10(F.col("n") + 1.0)).alias("add"),
            F.when(F.col("shares"), F.col("k") * (F.log10(F.col("n") + 1.0) - F.log10(F.col("total") + 1.0))).otherwise(0.0).alias("inside"),
        )
        found = rare.groupBy("row").agg(*(F.sum(x).alias(x) for x in ("more", "add", "inside")))
        both = part.join(found, "row", "left").na.fill(0, ["more"]).na.fill(0.0, ["add", "inside"])
    return both.select(
        "id", "n_tokens", (F.col("known") + F.col("more")).alias("n_known"), F.lit(v.tokens).cast("long").alias("train_tokens"),
        (F.col("logc") + F.col("add") - F.col("n_tokens") * F.lit(norm)).alias("base_score"),
        (F.col("logp") + F.col("inside")).alias("score"),
    )


def _places(counts: DataFrame, shared, low: int) -> DataFrame:
    """By place (class and hash bits) the add-one sum of the words that share it, and all its words whose counts no task has."""

    def kernel(batches):
        v, _, table = shared.value
        own = [*v.words, *v.tree.words]
        alone = pa.array(own, pa.large_binary())
        known = _Words(alone, shapes(alone, v.shape.open_classes)[0])
        counted = np.array([w in table for w in own], bool)
        for b in batches:
            words, n = b.column(0).cast(pa.large_binary()), b.column(1).to_numpy()
            code, kinds = shapes(words, v.shape.open_classes)
            at = known.find(words, code)
            # a word with a leaf of its own is needed only for its count
            rows = np.flatnonzero((at < 0) | ~np.r_[counted, False][at])
            place = kinds[rows].astype(np.int64) << (32 - low) | code[rows] >> low
            yield pa.RecordBatch.from_arrays([pa.array(place), b.column(0).take(pa.array(rows)), pa.array(n[rows]), pa.array(np.where(at[rows] < 0, n[rows] + 1, 0))], names=["place", "word", "n", "weight"])

    rows = counts.mapInArrow(kernel, "place long, word binary, n long, weight long")
    return rows.groupBy("place").agg(F.sum("weight").alias("total"), F.collect_list(F.struct("word", "n")).alias("words"))
