"""Brute force and held-out quality for the vector joins and searches, the classifier and the language model."""

import math
import pickle
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from distindex.llm import ego, lm, queries, toxicity, vptree

DATA = "/root/testdata/sf0.01"
WORD = re.compile(rb"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def vectors(spark):
    rnd = np.random.default_rng(5)
    rows = []
    for i in range(900):
        x = rnd.normal(size=8)
        rows.append((i, (x / np.linalg.norm(x)).tolist(), int(rnd.integers(0, 3)), 0))
    for i in range(900, 1000):
        rows.append((i, [2.0 * v for v in rows[3][1]], rows[3][2], 1))  # scaled copies
        rows.append((i + 1000, rows[7][1], rows[7][2], 1))  # equal copies
    rows += [(5000, None, 1, 0), (5001, [], 1, 0), (5002, [0.0] * 8, 1, 0), (5003, [float("nan")] * 8, 1, 0), (5004, [None] + [1.0] * 7, 1, 0)]
    rows += [(5005, rows[0][1], None, 0), (None, rows[0][1], 0, 0), (5006, [1.0, 2.0], 0, 0), (5007, [1.0, 2.0], 0, 0)]
    return spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int, node int")


def _good(r):
    e = r["embedding"]
    return e is not None and len(e) and None not in e and np.isfinite(e).all() and np.any(np.array(e) != 0)


@pytest.mark.parametrize("block,leaf", [(512, 64), (16, 4)])
def test_epsilon_grid(vectors, block, leaf):
    rows = vectors.collect()
    use = [r for r in rows if _good(r) and r["label"] is not None and r["vec_id"] is not None]
    root = {r["vec_id"]: r["vec_id"] for r in rows if r["vec_id"] is not None}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    links = Counter()
    for i, a in enumerate(use):
        for b in use[:i]:
            if a["label"] == b["label"] and len(a["embedding"]) == len(b["embedding"]):
                x, y = np.array(a["embedding"]), np.array(b["embedding"])
                if x @ y / np.sqrt((x @ x) * (y @ y)) >= 0.93:
                    links[a["vec_id"]] += 1
                    links[b["vec_id"]] += 1
                    p, q = find(a["vec_id"]), find(b["vec_id"])
                    root[max(p, q)] = min(p, q)
    got = ego.near_vectors(vectors, block=block, leaf=leaf).collect()
    assert len(got) == len(rows)
    for r in got:
        i = r["vec_id"]
        assert (r["n_links"], r["component_id"]) == (links[i], find(i) if i is not None else None)
        assert r["kept"] == (r["component_id"] == i)
    assert ego.near_vectors(vectors.limit(0)).count() == 0


def test_epsilon_grid_takes_text_labels_and_any_scale(spark):
    rows = [(1, [1e200, 1e200], "a"), (2, [1e-200, 1e-200], "a"), (3, [1.0, 1.0], "b"), (4, [1.0, -1.0], "a")]
    got = ego.near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label string")).collect()
    assert {r["vec_id"]: (r["n_links"], r["component_id"]) for r in got} == {1: (1, 1), 2: (1, 1), 3: (0, 3), 4: (0, 4)}


def test_many_equal_vectors_do_not_grow_what_a_search_keeps(spark):
    rows = [(i, [1.0, 0.0, 0.0]) for i in range(6000)] + [(i, [float(i % 7), 1.0, 2.0]) for i in range(6000, 6200)]
    table = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = vptree.nearest(table, table.where("vec_id in (0, 40, 6006)"), k=5, factor=1.0, leaf=16).collect()
    by = {q: [r["vec_id"] for r in sorted(got, key=lambda r: r["rank"]) if r["query_id"] == q] for q in (0, 40, 6006)}
    want = lambda q: [i for _, i in sorted((-sum(a * b for a, b in zip(v, dict(rows)[q])), i) for i, v in rows if i != q)][:5]
    assert all(by[q] == want(q) for q in by)


@pytest.mark.parametrize("factor,least", [(1.0, 1.0), (1.15, 0.9)])
def test_vantage_point(vectors, factor, least):
    rows = [r for r in vectors.collect() if _good(r) and r["vec_id"] is not None]
    asked = [r for r in rows if r["vec_id"] % 20 == 0]
    got = vptree.nearest(vectors, vectors.where("vec_id % 20 = 0"), factor=factor, shard=300, block=20, leaf=16).collect()
    by = {}
    for r in sorted(got, key=lambda r: r["rank"]):
        by.setdefault(r["query_id"], []).append((r["vec_id"], r["score"]))
    hit = total = 0
    for q in asked:
        x = np.array(q["embedding"])
        all_ = [(-float((np.array(r["embedding"]) * x).sum()), r["vec_id"]) for r in rows if len(r["embedding"]) == len(x) and r["vec_id"] != q["vec_id"]]
        want = [(i, -s) for s, i in sorted(all_)[:20]]
        have = by.get(q["vec_id"], [])
        assert len(have) == len(want)
        hit += len({i for i, _ in have} & {i for i, _ in want})
        total += len(want)
        if factor == 1:
            assert have == want
        assert all(abs(s - dict((i, -s) for s, i in all_)[i]) < 1e-12 for i, s in have)
    assert hit / total >= least
    assert vptree.nearest(vectors.limit(0), vectors.limit(0)).count() == 0


def test_toxicity_held_out(spark):
    d = "/root/testdata/sf0.1"
    got = queries.op2_toxicity_cnn(spark, d).join(spark.read.parquet(f"{d}/labels.parquet"), "doc_id").where("held_out").collect()
    y, s = np.array([r["toxic"] for r in got]), np.array([r["score"] for r in got])
    assert s.min() >= 0 and s.max() <= 1
    rank = s.argsort().argsort()
    auc = (rank[y == 1].mean() - (y.sum() - 1) / 2) / (y == 0).sum()
    assert auc > 0.9
    assert ((s >= 0.5) & (y == 0)).sum() <= 0.01 * (y == 0).sum()


def test_toxicity_edges(spark):
    rows = [(i, ("bad word here " if i % 2 else "good word here ") * (i % 5 + 1), "en") for i in range(60)] + [(None, None, None), (61, "", "xx"), (62, "bad " * 30000, "en")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string").withColumn("score", F.lit("clash"))
    labels = spark.createDataFrame([(i, i % 2) for i in range(60)] + [(61, None), (None, 1)], "doc_id long, toxic int")
    model = toxicity.fit(docs, labels, settings=toxicity.Settings(epochs=20))
    got = {r["doc_id"]: r["toxic_score"] for r in toxicity.scored(docs, model).collect()}
    assert len(got) == 63 and got[1] > 0.5 > got[2] and got[62] > 0.5 and got[61] == got[None]
    none = toxicity.fit(docs.limit(0), labels)
    assert [r["toxic_score"] <= 1e-5 for r in toxicity.scored(docs.limit(1), none).collect()] == [True]
    assert toxicity.scored(docs.limit(0), model).count() == 0


def test_convolution_matches_plain_loops(spark):
    texts = [b"a b c d", b"", b"c c", b"z"]
    model = toxicity.train([b"a b", b"c d", b"a c d", b"b b"] * 9, np.array([1, 0, 1, 0] * 9), ["x"] * 36, toxicity.Settings(least_docs=1, epochs=2))
    s = model.settings

    def vector(word):
        return sum(model.table[model.rows.get(k, 0)] for k in toxicity._slots(word, s))

    want = []
    for t in texts:
        x = [vector(w) for w in t.split()] + [np.zeros(s.dim)] * 4
        tops = []
        for w, weight in zip(s.widths, model.weights):
            tops.append(np.max([sum(x[i + k] @ weight[k] for k in range(w)) for i in range(len(t.split()) + 1)], axis=0))
        z = np.maximum(np.concatenate(tops) + np.concatenate(model.bias), 0) @ model.out + model.base
        want.append(1 / (1 + math.exp(-z)))
    assert np.allclose(toxicity.score(model, texts), want, atol=1e-5)


def test_language_model(spark):
    docs = spark.read.parquet(f"{DATA}/documents.parquet").select("doc_id", "text")
    docs = docs.union(spark.createDataFrame([(100001, None), (100002, ""), (100003, "É ABC abc"), (None, "x " * 30000)], docs.schema)).withColumn("rare", F.lit(1))
    held = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 7 == 2
    rows = docs.collect()
    out = lambda i: zlib.crc32(b"" if i is None else str(i).encode()) % 7 == 2
    low = lambda t: re.sub(rb"[A-Z]", lambda m: m[0].lower(), (t or "").encode())
    words = {r["doc_id"]: WORD.findall(low(r["text"])) + [b"\n"] for r in rows}
    counts = Counter(w for r in rows if not out(r["doc_id"]) for w in words[r["doc_id"]])
    n, v = sum(counts.values()), len(counts)
    totals = {}
    for common in (10**6, 500):
        got = lm.scored(docs, ~held, common=max(common, lm.Shape().head)).collect()
        assert len(got) == len(rows)
        model = base = 0.0
        for r in got:
            w = words[r["id"]]
            want = sum(math.log10((counts[x] + 1) / (n + v + 1)) for x in w)
            assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (len(w), sum(counts[x] > 0 for x in w), n)
            assert abs(r["base_score"] - want) < 1e-6 * max(1, abs(want))
            assert r["score"] < 0
            if out(r["id"]):
                model, base = model + r["score"], base + r["base_score"]
        totals[common] = model
        assert model > base  # closer to 0 on texts not learned from
    assert abs(totals[10**6] - totals[500]) < 1e-4 * abs(totals[500])
    assert lm.scored(docs.limit(0), ~held).count() == 0


def test_one_batch_teaches_every_feature():
    words = [b"a", b"b", b"c", b"d"]
    s = lm.Shape(classes=2, members=2, class_rows=(1, 8, 8, 8), member_rows=(1, 8, 8, 8))
    v = lm.Vocabulary(s, words, np.array([9, 7, 5, 3]), 24, 4, np.zeros(8, np.int64), np.zeros(8, np.int64))
    k = lm.Kernel(v, lm.start(v), True)
    before = lm._views(lm.start(v), s)
    k.run([b"a b c d b a d c", b"c a b d"], True)
    for now, then in ((k.a, before[0]), (k.b, before[1])):
        assert all((now[i] != then[i]).any() for i in (1, 2, 3))


def test_language_model_shares_sum_to_one():
    """Over the head, the seen words outside and one unseen word per open class."""
    texts = [b"a b c", b"a b d", b"b c a", b"e f gggggggggg \xc3\xa9"]
    counts = Counter(w for t in texts for w in lm.tokens_of(t))
    s = lm.Shape(classes=2, members=2, class_rows=(1, 8, 8, 8), member_rows=(1, 8, 8, 8))
    order = sorted(counts.items(), key=lambda x: (-x[1], x[0]))
    sums = np.zeros((s.open_classes, 2), np.int64)
    for w, k in order[s.head :]:
        sums[lm.open_class(w, s.open_classes)] += (k, 1)
    v = lm.Vocabulary(s, [w for w, _ in order[: s.head]], np.array([k for _, k in order[: s.head]]), sum(counts.values()), len(counts), sums[:, 0], sums[:, 1])
    k = lm.Kernel(v, lm.start(v), True)
    for _ in range(30):
        k.run(texts, True)
    shares = {}
    for w in [*counts, *[None] * s.open_classes]:
        out = len(shares)
        if w is None:
            c = out - len(counts)
            code, inside = s.head + c, math.log10(1 / (sums[c].sum() + 1))
        else:
            code = int(k.known.out[k.known.places([w])[0]])
            inside = 0 if code < s.head else math.log10((counts[w] + 1) / (sums[code - s.head].sum() + 1))
        ctx = tuple(np.array([x]) for x in (3, 5, 9))
        shares[out] = 10 ** (k.batch(np.array([code]), ctx, False)[0] + inside)
    assert abs(sum(shares.values()) - 1) < 1e-4


def _small_vocabulary(texts, **shape):
    counts = Counter(w for t in texts for w in lm.tokens_of(t))
    s = lm.Shape(classes=2, members=2, class_rows=(1, 8, 8, 8), member_rows=(1, 8, 8, 8), **({"tree_rows": 1 << 12} | shape))
    order = sorted(counts.items(), key=lambda x: (-x[1], x[0]))
    most, by, shared = s.head + s.tree, np.zeros((s.open_classes, 2), np.int64), np.zeros((s.open_classes << s.tree_bits, 2), np.int64)
    for i, (w, k) in enumerate(order[s.head :]):
        by[lm.open_class(w, s.open_classes)] += (k, 1)
        if i >= s.tree:
            shared[s.place(w) >> (32 - s.tree_bits)] += (k, 1)
    own = order[s.head : most]
    tree = lm.grow([w for w, _ in own], np.array([k for _, k in own], np.int64), shared, s)
    return counts, lm.Vocabulary(s, [w for w, _ in order[: s.head]], np.array([k for _, k in order[: s.head]]), sum(counts.values()), len(counts), by[:, 0], by[:, 1], tree)


def test_language_model_tells_words_outside_the_head_apart_by_context():
    rnd = np.random.default_rng(2)
    pairs = [(b"left%d" % i, b"word%d" % i) for i in range(60)]
    texts = [b" ".join(b" ".join(pairs[i]) for i in rnd.integers(0, 60, 40)) for _ in range(60)]
    _, v = _small_vocabulary(texts, tree=30, tree_bits=1, tree_rows=1 << 16, batch=64)
    assert v.tree.deep > 0  # words beyond the tree are told apart as well
    k = lm.Kernel(v, lm.start(v), True)
    for _ in range(5):
        k.run(texts, True)
    right = [k.run([b" ".join(p)], False)[-1][1] for p in pairs]
    wrong = [k.run([pairs[i - 1][0] + b" " + pairs[i][1]], False)[-1][1] for i in range(60)]
    outside = [k.run([p[1]], False)[4][0] >= 0 for p in pairs]
    assert sum(outside) > 50
    assert all(r > w + 0.5 for r, w, o in zip(right, wrong, outside) if o)


def test_language_model_shares_of_the_trees_sum_to_one():
    """Over the head, the words of the trees, all others at their places, and one unseen word per place."""
    texts = [b" ".join(b"w%d" % (i * j % 97) for j in range(40)) + b" \xc3\xa9%d x%d." % (i, i) for i in range(60)]
    counts, v = _small_vocabulary(texts, tree=20, tree_bits=1)
    s = v.shape
    assert v.tree.deep > 0
    k = lm.Kernel(v, lm.start(v), True)
    for _ in range(3):
        k.run(texts, True)
    low, own = 32 - s.tree_bits - v.tree.deep, {*v.words, *v.tree.words}
    held = Counter()
    for w in counts.keys() - own:
        held[s.place(w) >> low] += counts[w] + 1
    ctx = tuple(np.array([x]) for x in (3, 5, 9))

    def share(out, leaf, code):
        got = k.batch(np.array([out]), ctx, False)[0]
        return 10 ** (got + (k.tail(np.array([leaf]), np.array([code]), ctx, False)[0] if leaf >= 0 else 0))

    total = 0.0
    for w in own:
        at = k.known.places([w])[0]
        total += share(k.known.out[at], k.known.leaf[at], k.known.hash[at])
    for place in range(s.open_classes << (s.tree_bits + v.tree.deep)):
        c, code = place >> (s.tree_bits + v.tree.deep), (place << low) & 0xFFFFFFFF
        # the place's words have (n + 1) / (held + 1) of it, an unseen one 1 / (held + 1)
        parts = [(n + 1) / (held[place] + 1) for w, n in counts.items() if w not in own and s.place(w) >> low == place]
        assert abs(sum(parts) + 1 / (held[place] + 1) - 1) < 1e-9
        total += share(s.head + c, len(v.tree.words) + (place >> v.tree.deep), code)
    assert abs(total - 1) < 1e-3


def test_language_model_joins_the_places_of_words_beyond_the_tree(spark):
    docs = spark.createDataFrame([(i, " ".join(f"w{i * j % 211}" for j in range(50)) + f" only{i}") for i in range(80)], "doc_id long, text string").coalesce(1)
    train, shape = F.col("doc_id") < 60, lm.Shape(classes=2, members=2, tree=20, tree_bits=1, tree_rows=1 << 12)
    texts = {r["doc_id"]: r["text"].encode() for r in docs.collect()}
    counts = Counter(w for i, t in texts.items() if i < 60 for w in lm.tokens_of(t))
    got = {}
    for common in (10**6, 10, 4):
        got[common] = {r["id"]: r for r in lm.scored(docs, train, shape=shape, common=common).collect()}
        for i, r in got[common].items():
            w = lm.tokens_of(texts[i])
            assert r["n_known"] == sum(counts[x] > 0 for x in w)
            assert abs(r["base_score"] - sum(math.log10((counts[x] + 1) / (sum(counts.values()) + len(counts) + 1)) for x in w)) < 1e-6
    # one partition: the same steps here give the same parameters but for their half precision
    v, _ = lm.vocabulary(lm.count_tokens(docs, "doc_id", "text", train), shape, 10**6)
    flat = lm.train(docs, v, "doc_id", "text", train)
    low, own, held = 32 - shape.tree_bits - v.tree.deep, {*v.words, *v.tree.words}, Counter()
    for w in counts.keys() - own:
        held[shape.place(w) >> low] += counts[w] + 1
    k = lm.Kernel(v, flat)
    for i, t in texts.items():
        want = k.run([t], False)[-1].sum() + sum(math.log10((counts[w] + 1) / (held[shape.place(w) >> low] + 1)) for w in lm.tokens_of(t) if w not in own)
        assert all(abs(got[common][i]["score"] - want) < 1e-3 for common in got)


def test_language_model_encodes_tokens_as_they_are_split():
    rnd = np.random.default_rng(4)
    parts = [b" ", b"\t", b"\n", b"\x0b", b"\x0c", b"\r", b"\x1c", b"\x85", b"\xc2\xa0", b"A", b"z", b"\xc3\x89", b"\x00", b"\xe2\x80\xa8"]
    texts = [b"", b"  ", *(b"".join(parts[i] for i in rnd.integers(0, len(parts), rnd.integers(0, 20))) for _ in range(300))]
    words, number, sizes = lm.encode(texts)
    lists = [lm.tokens_of(t) for t in texts]
    assert sizes.tolist() == [len(x) for x in lists]
    assert [words[i] for i in number.tolist()] == [w for x in lists for w in x]


def test_language_model_finds_shapes_of_words_at_once():
    rnd = np.random.default_rng(5)
    parts = [b"a", b"z", b"9", b".", b"\xc3\xa9", b"\xd0\xb6", b"\xe2\x82\xac", b"\x00"]
    words = [b"\n", b"x" * 64, b"y" * 65, b"\xc3\xa9" * 5000, *(b"".join(parts[i] for i in rnd.integers(0, len(parts), rnd.integers(1, 15))) for _ in range(500))]
    array = pa.array([b"before", *words], pa.large_binary())[1:]  # a slice does not start at its buffer's first byte
    for n in (8, 3):
        code, kinds = lm.shapes(array, n)
        assert code.tolist() == [zlib.crc32(w) for w in words]
        assert kinds.tolist() == [lm.open_class(w, n) for w in words]


def test_language_model_sums_rows_of_equal_hash():
    rnd = np.random.default_rng(6)
    for rows in (rnd.integers(0, 50, 1000), np.zeros(500, np.int64), np.arange(40), np.array([7]), rnd.zipf(1.3, 8192) % 300):
        g = rnd.standard_normal((len(rows), 5)).astype(np.float32)
        hit, n = np.unique(rows, return_counts=True)
        got = lm._run_sums(g, np.argsort(rows, kind="stable"), n)
        assert np.allclose(got, [g[rows == r].sum(0, dtype=np.float64) for r in hit], atol=1e-4)


def test_language_model_learns_without_an_object_per_word(monkeypatch):
    """Words outside the tables are met in Arrow arrays; single ones reach neither zlib nor open_class."""
    texts = [b" ".join(b"w%d" % (i * j % 997) for j in range(200)) for i in range(20)]
    _, v = _small_vocabulary(texts[:5], tree=20, tree_bits=1)
    k, calls = lm.Kernel(v, lm.start(v), True), []
    monkeypatch.setattr(lm, "open_class", lambda *a: calls.append(a) or 0)
    assert k.run(texts, True)[1].sum() == 20 * 201
    assert not calls


def test_language_model_finds_words_in_a_table_built_once(monkeypatch):
    """Equal CRC-32 is not enough, and no batch builds a table of the whole vocabulary."""
    words = [b"plumless", b"a", *(b"w%d" % i for i in range(3000))]
    assert zlib.crc32(b"plumless") == zlib.crc32(b"buckeroo")
    asked = pa.array([b"buckeroo", b"w7", b"plumless", b"w3000", b"a", b"aa"], pa.large_binary())
    for held in (words, [*words, b"buckeroo"]):
        table = pa.array(held, pa.large_binary())
        found = lm._Words(table, lm.shapes(table, 8)[0]).find(asked, lm.shapes(asked, 8)[0])
        assert found.tolist() == [held.index(w) if w in held else -1 for w in asked.to_pylist()]
    none = pa.array([], pa.large_binary())
    assert lm._Words(none, lm.shapes(none, 8)[0]).find(asked, lm.shapes(asked, 8)[0]).tolist() == [-1] * 6
    texts = [b" ".join(b"w%d" % (i * j % 997) for j in range(200)) for i in range(20)]
    _, v = _small_vocabulary(texts[:5], tree=20, tree_bits=1)
    k, calls = lm.Kernel(v, lm.start(v), True), []
    monkeypatch.setattr(lm.pc, "index_in", lambda *a, **b: calls.append(a))
    k.run(texts, True)
    assert not calls


def test_language_model_meets_decisions_by_groups():
    """Up to four decisions of a token are one row, and are those that lead from its root down to its leaf and bits."""
    texts = [b" ".join(b"w%d" % (i * j % 397) for j in range(40)) + b" \xc3\xa9%d x%d." % (i, i) for i in range(60)]
    counts, v = _small_vocabulary(texts, tree=150, tree_bits=1)
    t, s, k = v.tree, v.shape, lm.Kernel(v, lm.start(v), True)
    assert t.deep > 4 and k.scores.ctypes.data % 64 == 0
    words = sorted(counts.keys() - set(v.words))
    at = k.known.places(words)
    leaf, code = k.known.leaf[at], k.known.hash[at]
    token, line, sides, prior = k.decisions(leaf, code)
    got = [[] for _ in words]
    for i, row, c, p in zip(token.tolist(), line.tolist(), sides.tolist(), prior.tolist()):
        n = c.bit_length() - 1
        assert p[n:] == [-math.inf] * (4 - n)
        got[i] += [(row, c >> (n - j), c >> (n - 1 - j) & 1, round(p[j], 5) + 0) for j in range(n)]
    for i, node in enumerate(leaf.tolist()):
        want = []
        while t.parent[node] >= 0:
            up, side = t.parent[node], int(t.side[node])
            want.insert(0, (int(t.line[up]), int(t.slot[up]), side, round(float(t.prior[up]) * (1 - 2 * side), 5) + 0))
            node = up
        bits = s.tree_bits
        if leaf[i] >= len(t.words):
            full = (int(leaf[i]) - len(t.words)) << (32 - bits) | int(code[i]) & ((1 << (32 - bits)) - 1)
            for j in range(t.deep):
                low = 32 - bits - j
                if j % 4 == 0:
                    row = int(lm._mixed_bits(np.array([len(t.parent) + (full >> low << 5 | j)], np.uint64))[0])
                want.append((row, 1 << j % 4 | full >> low & ((1 << j % 4) - 1), full >> (low - 1) & 1, 0.0))
        assert sorted(got[i]) == sorted(want)
    x = lm.Kernel(v, lm.start(v))
    ctx = tuple(np.full(len(words), h) for h in (3, 5, 9))
    plain = [sum(-math.log10(1 + math.exp(p)) for *_, p in g) for g in got]  # scores are still zero
    assert np.allclose(x.tail(leaf, code, ctx, False), plain, atol=1e-4)


def test_language_model_kernels_of_a_process_share_their_tables():
    _, v = _small_vocabulary([b"a b c d e f g h"], tree=3, tree_bits=1)
    first, counts = lm.Kernel(v, lm.start(v), True), {b"a": 7}
    second = lm.Kernel(v, lm.start(v), True)
    assert second.paths is first.paths and second.known is first.known
    third = lm.Kernel(v, lm.start(v), counts=counts)
    at = third.known.places([b"a", b"zz"])
    assert third.paths is first.paths and third.known.count[at].tolist() == [7, -1]
    assert not pickle.loads(pickle.dumps(v)).made
