"""Vocabulary, postings, sharded lists and what can be measured on them."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import cached_property, reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.text import tokenize, words
from ..params import CostParams, Layout, Topology
from ..plans import layout as place
from ..storage import forget, fresh_path, keep, ranked


def vocabulary(tokens: DataFrame, min_cf: int = 1) -> DataFrame:
    """``word, rank, cf, df``: rank 0 is the most frequent word, ties by word.

    Counts are made per document first, so the second shuffle carries a row per word and task;
    ``min_cf`` leaves out the tail.
    """
    per_doc = tokens.groupBy("word", "doc_id").agg(F.count("*").alias("tf"))
    return _ranked_words(per_doc.groupBy("word").agg(F.sum("tf").alias("cf"), F.count("*").alias("df")), min_cf)


def text_vocabulary(docs: DataFrame, text: str = "text", min_cf: int = 1) -> DataFrame:
    """:func:`vocabulary` of whole texts with one shuffle: a document's words are sorted in its row, where a change marks a new word."""
    rows = docs.select(F.sort_array(words(text)).alias("w"))
    seen = rows.select(F.inline(F.transform("w", lambda x, i: F.struct(x.alias("word"), ((i == 0) | (F.get("w", i - 1) != x)).cast("long").alias("first")))))
    return _ranked_words(seen.groupBy("word").agg(F.count("*").alias("cf"), F.sum("first").alias("df")), min_cf)


def _ranked_words(counts: DataFrame, min_cf: int) -> DataFrame:
    return ranked(counts.where(F.col("cf") >= min_cf), [F.desc("cf"), F.asc("word")]).select("word", "rank", "cf", "df")


def postings(tokens: DataFrame, vocab: DataFrame, head: int = 65_536) -> DataFrame:
    """``rank, doc_id, pos`` of every occurrence, one flat row each.

    The ``head`` most frequent words (a fixed bound) are looked up by broadcast, so no frequent word is a hot key;
    only the occurrences of the others are shuffled to meet the vocabulary.
    """
    v = vocab.select("word", "rank")
    looked = keep(tokens.join(F.broadcast(v.where(F.col("rank") < head)), "word", "left").select("doc_id", "pos", "rank", F.when(F.col("rank").isNull(), F.col("word")).alias("word")), "tokens")
    tail = looked.where("rank is null").drop("rank").join(v.where(F.col("rank") >= head), "word")
    return looked.where("rank is not null").select("rank", "doc_id", "pos").unionByName(tail.select("rank", "doc_id", "pos"))


def text_counts(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``word, doc_id, tf`` without a shuffle: lengths of the runs of a document's sorted words."""
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.sort_array(words(text)).alias("w")).where(F.size("w") > 0)
    first = F.filter(F.sequence(F.lit(0), F.size("w") - 1), lambda i: (i == 0) | (F.get("w", i - 1) != F.get("w", i)))
    rows = rows.select("doc_id", "w", first.alias("at"))
    run = lambda p, j: F.struct(F.get("w", p).alias("word"), (F.coalesce(F.get("at", j + 1), F.size("w")) - p).cast("long").alias("tf"))
    return rows.select("doc_id", F.inline(F.transform("at", run))).select("word", "doc_id", "tf")


def document_lists(flat: DataFrame) -> DataFrame:
    """``rank, doc_id, tf``: what queries without distances read."""
    return flat.groupBy("rank", "doc_id").agg(F.count("*").alias("tf"))


def sharded(flat: DataFrame, layout: Layout, topo: Topology, how: str = "round_robin") -> DataFrame:
    """``flat`` with ``shard`` and the home disk of its list, ``list_disk``; no shuffle."""
    disk = place.document_disk("doc_id", topo, how)
    s = flat.withColumn("shard", place.shard_of(layout, disk, topo))
    return s.withColumn("list_disk", place.list_disk(layout, "shard", "rank", topo))


def write_index(index: DataFrame, layout: Layout, topo: Topology, path: str | None = None) -> DataFrame:
    """An index in files of its own: a folder per disk, and in it the lists that live there, by word and document.

    A word's list is in the folder of its home disk, so a query reads only the folders of its keywords. In the
    document-partitioned layouts a bucket is a shard: the lists of all disks of a shard meet in one task, and
    AND queries on them need no exchange. Rows are range-partitioned on disk, word and document: a
    frequent word spreads over files.
    """
    spark, path = index.sparkSession, path or fresh_path(index.sparkSession, f"index-{layout.value}")
    laid = index.repartitionByRange("list_disk", "rank", "doc_id").sortWithinPartitions("list_disk", "rank", "doc_id")
    if layout is Layout.GLOBAL:
        laid.write.partitionBy("list_disk").parquet(path)
        return spark.read.schema(index.schema).parquet(path)
    name = f"distindex_{layout.value}_{uuid.uuid4().hex}"
    laid.write.partitionBy("list_disk").bucketBy(layout.shards(topo), "shard").sortBy("rank", "doc_id").option("path", path).saveAsTable(name)
    return spark.table(name)


def pruned(index: DataFrame, ranks: list[int] | None, layout: Layout | None = None, topo: Topology | None = None) -> DataFrame:
    """``index`` with filters that skip files and row groups without any of ``ranks`` (None: all are wanted).

    Up to 50 ranks are pushed to the files as they are, in groups that Spark pushes exactly; more as their range. The
    home disks of the ranks select folders.
    """
    if ranks is None:
        return index
    if not ranks:
        return index.where(F.lit(False))
    ranks = sorted(set(ranks))
    if "list_disk" in index.columns and layout is not None:
        x = layout.span(topo)
        turns = {r % x for r in ranks}
        if len(turns) < x:
            index = index.where(F.col("list_disk").isin([s * x + t for s in range(layout.shards(topo)) for t in turns]))
    if len(ranks) <= 50:
        groups = [F.col("rank").isin(ranks[i : i + 10]) for i in range(0, len(ranks), 10)]
        return index.where(reduce(lambda a, b: a | b, groups))
    return index.where(F.col("rank").between(ranks[0], ranks[-1]))


def as_lists(index: DataFrame, vocab: DataFrame, most: int = 100_000) -> DataFrame:
    """``shard, list_disk, rank, word, entries``: lists as arrays, for words of at most ``most`` occurrences."""
    small = vocab.where(F.col("cf") <= most)
    return index.join(small.select("rank", "word"), "rank").groupBy("shard", "list_disk", "rank", "word").agg(F.array_sort(F.collect_list(F.struct("doc_id", "pos"))).alias("entries"))


def list_stats(index: DataFrame, cost: CostParams = CostParams()) -> DataFrame:
    """``shard, list_disk, rank, entries, docs, bytes, blocks`` of every list of every shard.

    ``index`` has a row per occurrence, or per document with ``tf``.
    """
    tf = F.col("tf") if "tf" in index.columns else F.lit(1)
    s = index.groupBy("shard", "list_disk", "rank", "doc_id").agg(F.sum(tf).alias("n")) if "tf" not in index.columns else index.withColumn("n", tf)
    s = s.groupBy("shard", "list_disk", "rank").agg(F.sum("n").alias("entries"), F.count("*").alias("docs"))
    used = F.col("entries") * F.lit(cost.entry_bits * cost.compress / 8)
    return s.withColumn("bytes", used).withColumn("blocks", F.ceil(used / cost.block_size).cast("long"))


def fragmentation(stats: DataFrame, cost: CostParams = CostParams()) -> DataFrame:
    """``lists, blocks, wasted_bytes``: allocated less used."""
    return stats.agg(F.count("*").alias("lists"), F.sum("blocks").alias("blocks"), F.sum(F.col("blocks") * cost.block_size - F.col("bytes")).alias("wasted_bytes"))


def shard_skew(stats: DataFrame, shards: int) -> DataFrame:
    """``rank, mean, stddev, peak``: how much a word's list varies over all shards, absent lists counting as empty."""
    sums = stats.groupBy("rank").agg(F.sum("entries").alias("n"), F.sum(F.col("entries") * F.col("entries")).alias("n2"), F.max("entries").alias("most"))
    mean = F.col("n") / shards
    sd = F.sqrt(F.greatest(F.lit(0.0), (F.col("n2") - F.col("n") * F.col("n") / shards) / (shards - 1))) if shards > 1 else F.lit(0.0)
    return sums.select("rank", mean.alias("mean"), sd.alias("stddev"), (F.col("most") / mean).alias("peak"))


def _chunked(index: DataFrame) -> DataFrame:
    return index.withColumn("__chunk", F.floor(F.col("doc_id") / 65536))


def gaps(index: DataFrame) -> DataFrame:
    """``index`` with ``gap``: the difference to the document before in the list (the first document + 1; 0 inside one document).

    Gaps are taken inside ranges of documents; a range's first row takes the last document of the ranges before it, so
    the list of a frequent word is not one task.
    """
    rows = _chunked(index)
    w = Window.partitionBy("shard", "rank", "__chunk").orderBy(*[c for c in ("doc_id", "pos") if c in index.columns])
    lasts = rows.groupBy("shard", "rank", "__chunk").agg(F.max("doc_id").alias("__last"))
    before = F.lag("__last").over(Window.partitionBy("shard", "rank").orderBy("__chunk"))
    lasts = lasts.select(F.col("shard").alias("__s"), F.col("rank").alias("__r"), F.col("__chunk").alias("__c"), before.alias("__before"))
    rows = rows.withColumn("__prev", F.lag("doc_id").over(w))
    rows = rows.join(lasts, (F.col("shard") == F.col("__s")) & (F.col("rank") == F.col("__r")) & (F.col("__chunk") == F.col("__c")))
    return rows.withColumn("gap", F.col("doc_id") - F.coalesce("__prev", "__before", F.lit(-1))).drop("__chunk", "__s", "__r", "__c", "__before", "__prev")


def code_bits(gap, code: str):
    """Bits of a gap: as is, unary, gamma, or in groups of 7 bits with a continuation bit."""
    g = F.col(gap) if isinstance(gap, str) else gap
    length = F.length(F.bin(g + 1))  # gaps of 0 are coded as 1
    if code == "binary":
        return F.length(F.bin(g))
    if code == "unary":
        return g + 1
    if code == "gamma":
        return 2 * (length - 1) + 1
    if code == "vbyte":
        return F.ceil(F.length(F.bin(g)) / 7) * 8
    raise ValueError(f"unknown code {code}")


def pack_blocks(index: DataFrame, cost: CostParams = CostParams()) -> DataFrame:
    """``shard, list_disk, rank, block_no, n, first_doc, last_doc``: a directory of fixed-size blocks.

    Entries are numbered inside ranges of documents and the ranges' counts added up, so the list
    of a frequent word is not numbered in one task.
    """
    per_block = max(1, int(cost.block_size * 8 / (cost.entry_bits * cost.compress)))
    chunked = _chunked(index)
    sizes = chunked.groupBy("shard", "rank", "__chunk").agg(F.count("*").alias("__n"))
    w = Window.partitionBy("shard", "rank").orderBy("__chunk").rowsBetween(Window.unboundedPreceding, -1)
    ahead = sizes.select(F.col("shard").alias("s"), F.col("rank").alias("r"), F.col("__chunk").alias("c"), F.coalesce(F.sum("__n").over(w), F.lit(0)).alias("ahead"))
    order = [c for c in ("doc_id", "pos") if c in index.columns]
    own = F.row_number().over(Window.partitionBy("shard", "rank", "__chunk").orderBy(*order)) - 1
    numbered = chunked.withColumn("__own", own).join(ahead, (F.col("shard") == F.col("s")) & (F.col("rank") == F.col("r")) & (F.col("__chunk") == F.col("c")))
    block = F.floor((F.col("ahead") + F.col("__own")) / per_block).alias("block_no")
    return numbered.groupBy("shard", "list_disk", "rank", block).agg(F.count("*").alias("n"), F.min("doc_id").alias("first_doc"), F.max("doc_id").alias("last_doc"))


def allocate(directory: DataFrame, layout: Layout, topo: Topology, stripe_frac: float, query_words: float) -> DataFrame:
    """``directory`` with ``disk``: blocks of striped words go round the stripe group, others stay at home."""
    striped = place.is_striped("rank", stripe_frac, query_words)
    return directory.withColumn("disk", F.when(striped, place.block_disk(layout, "list_disk", "block_no", topo)).otherwise(F.col("list_disk")))


def conserved(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row ``same``: whether two indexes hold the same postings, by count and hash sums."""
    cols = [c for c in ("rank", "doc_id", "pos", "tf") if c in a.columns and c in b.columns]
    mark = lambda df, n: df.agg(F.count("*").alias(f"n{n}"), F.sum(F.xxhash64(*cols).cast("decimal(38,0)")).alias(f"h{n}"))
    return mark(a, 1).join(F.broadcast(mark(b, 2))).select((F.col("n1").eqNullSafe(F.col("n2")) & F.col("h1").eqNullSafe(F.col("h2"))).alias("same"))


@dataclass
class Corpus:
    """A corpus with its vocabulary and postings, written once."""

    spark: SparkSession
    vocab: DataFrame
    places: Callable[[], DataFrame]  # makes rank, doc_id, pos
    lists: DataFrame  # rank, doc_id, tf
    words: int  # distinct words
    documents: int
    tokens: int
    layouts: dict = field(default_factory=dict)

    @classmethod
    def build(cls, docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> "Corpus":
        spark = docs.sparkSession
        if int(str(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) < 1 << 30:
            docs = docs.repartition(spark.sparkContext.defaultParallelism)  # a small table may be one row group, that is one task
        counts = keep(text_counts(docs, doc_id, text), "counts")
        vocab = keep(_ranked_words(counts.groupBy("word").agg(F.sum("tf").alias("cf"), F.count("*").alias("df")), 1), "vocab")
        return cls._of(spark, docs.select(F.col(doc_id).alias("doc_id")).distinct().count(), vocab, counts, lambda: postings(tokenize(docs, doc_id, text), vocab))

    @classmethod
    def from_postings(cls, raw: DataFrame) -> "Corpus":
        """From ``word, doc_id, pos`` rows that exist already, such as order lines."""
        vocab = keep(vocabulary(raw), "vocab")
        counts = keep(raw.groupBy("word", "doc_id").agg(F.count("*").alias("tf")), "counts")
        return cls._of(raw.sparkSession, raw.select("doc_id").distinct().count(), vocab, counts, lambda: postings(raw, vocab))

    @classmethod
    def _of(cls, spark, documents, vocab, counts, places, head: int = 65_536) -> "Corpus":
        """``counts(word, doc_id, tf)`` are deleted once the lists are written. The ``head`` words are looked up as in :func:`postings`."""
        v = vocab.select("word", "rank")
        often = F.broadcast(v.where(F.col("rank") < head))
        tail = counts.join(often, "word", "left_anti").join(v.where(F.col("rank") >= head), "word")
        found = counts.join(often, "word").select("rank", "doc_id", "tf").unionByName(tail.select("rank", "doc_id", "tf"))
        lists = found.repartitionByRange("rank", "doc_id").groupBy("rank", "doc_id").agg(F.sum("tf").alias("tf"))
        lists = keep(lists.sortWithinPartitions("rank", "doc_id"), "lists")
        forget(counts)
        n, tokens = vocab.agg(F.count("*"), F.coalesce(F.sum("cf"), F.lit(0))).first()
        return cls(spark, vocab, places, lists, n, documents, tokens)

    @cached_property
    def flat(self) -> DataFrame:
        """``rank, doc_id, pos`` of every occurrence, written when first asked for: AND queries need the lists alone."""
        return keep(self.places().repartitionByRange("rank", "doc_id").sortWithinPartitions("rank", "doc_id", "pos"), "postings")

    @classmethod
    def from_table(cls, spark: SparkSession, sf_dir: str, name: str = "documents", id: str = "doc_id", text: str = "text") -> "Corpus":
        """The corpus of a table; one per session, folder and state of its files."""
        path = f"{sf_dir}/{name}.parquet"
        key = (spark.sparkContext.applicationId, path, id, text, _state(spark, path))
        if key not in _known:
            _known[key] = cls.build(spark.read.parquet(path).select(id, text), id, text)
        return _known[key]

    def close(self) -> None:
        """Forget this corpus and delete its tables."""
        for key in [k for k, c in _known.items() if c is self]:
            del _known[key]
        forget(self.vocab, self.lists, *([self.flat] if "flat" in self.__dict__ else []))

    def index(self, layout: Layout, topo: Topology = Topology(), positions: bool = False) -> DataFrame:
        """The index in its own files (written when first asked for), or with positions as a view of the postings."""
        if positions:
            return sharded(self.flat, layout, topo)
        if (layout, topo) not in self.layouts:
            self.layouts[layout, topo] = write_index(sharded(self.lists, layout, topo), layout, topo)
        return self.layouts[layout, topo]

    def blocks(self, layout: Layout, topo: Topology = Topology(), cost: CostParams = CostParams()) -> DataFrame:
        """The block directory of an index, written with it when first asked for."""
        if (layout, topo, cost) not in self.layouts:
            self.layouts[layout, topo, cost] = keep(pack_blocks(self.index(layout, topo), cost).repartitionByRange("rank", "shard").sortWithinPartitions("rank", "shard"), "blocks")
        return self.layouts[layout, topo, cost]

    def conjunction(self, queries: DataFrame) -> DataFrame:
        """Plain AND on the lists."""
        from .search import conjunction

        return conjunction(self.lists, queries)

    def query_words(self, u: float) -> int:
        return max(1, int(u * self.words + 1e-9))


_known: dict[tuple, Corpus] = {}


def _state(spark: SparkSession, path: str) -> str:
    """Sizes and times of the files of a table: changed files are another table."""
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    found = at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).globStatus(jvm.org.apache.hadoop.fs.Path(path + "{,/*}"))
    return ",".join(sorted(f"{f.getPath().getName()}:{f.getLen()}:{f.getModificationTime()}" for f in found or []))


def union_layouts(make, layouts=tuple(Layout)) -> DataFrame:
    """One table over all layouts, with a ``layout`` column."""
    return reduce(DataFrame.unionByName, [make(x).withColumn("layout", F.lit(x.value)) for x in layouts])
