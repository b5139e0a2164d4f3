"""Secret scans with DataFrame functions: fixed patterns and character Markov models.

Spans are code points, end exclusive. Runs that no pattern claims are compared by the
log-likelihood ratio of two first-order character models, one of random strings and one of
ordinary identifiers, trained on labelled samples.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fresh, save

# The patterns of the three base kinds, with the group whose length counts and its least length.
_ASSIGN = r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
BASE = (("assign", _ASSIGN, 2, 6), ("access", "AKIA[A-Z0-9]{16,}", 0, 20), ("hex", "[0-9a-f]{24,}", 0, 24))
ADDED = "random"
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
# Ordinary parts of identifiers, for made-up samples.
PARTS = "get set user name file path index count value list item node data type size first last next open close read write load save parse build make test check error result state event handler config option source target queue worker thread stream buffer cache table column row key order account customer total price number date time start stop update delete create find search sort filter map reduce join split merge".split()

# Further parts, only for the samples that set the threshold: identifiers whose words were not learned.
HELD_PARTS = "account2 address agent alert archive asset audit backup balance banner batch billing bridge budget campaign catalog channel client cluster command comment company contact contract coupon currency dashboard delivery deploy device document domain driver email employee engine feature feedback field gateway group history image import invoice language layer ledger library license location message metric module monitor network notice package partner payment period permission policy profile project provider query queue region release report request resource response review schedule schema score segment service session setting shipment snapshot status storage summary supplier support survey template tenant ticket tracker transfer trigger vendor version warehouse window workflow".replace("account2 ", "").split()


def _let(value: Column, use) -> Column:
    """``use`` of a value that is worked out once: as a lambda's variable, not as an expression in each element."""
    return F.get(F.transform(F.array(value), use), F.lit(0))


def _scan(values: Column, combine, first) -> Column:
    """Running totals of an array by doubling steps: n log n, where appending one by one is quadratic."""
    steps = F.when(F.size(values) > 1, F.sequence(F.lit(0), F.ceil(F.log2(F.size(values))).cast("int"))).otherwise(F.array().cast("array<int>"))

    def step(acc, j):
        back = F.shiftleft(F.lit(1), 0) * F.pow(F.lit(2.0), j).cast("int")
        return F.transform(acc, lambda x, i: combine(x, F.coalesce(F.get(acc, i - back), F.lit(first))))

    return F.aggregate(steps, values, step)


def _spans(text: Column, pattern: str, group: int, least: int) -> Column:
    """Places of all matches, from running totals of the lengths of the matches and of what lies between."""
    whole = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    part = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else whole
    empty = F.array().cast("array<struct<s:int,e:int,w:int>>")

    def placed(found: Column) -> Column:
        whole, part, between = found["whole"], found["part"], found["between"]
        ends = _scan(F.transform(whole, lambda x, i: x + F.get(between, i)), lambda x, y: x + y, 0)
        return F.transform(ends, lambda e, i: F.struct((e - F.get(whole, i)).alias("s"), e.alias("e"), F.get(part, i).alias("w")))

    lengths = F.struct(F.transform(whole, F.length).alias("whole"), F.transform(part, F.length).alias("part"), F.transform(F.split(text, pattern, -1), F.length).alias("between"))
    found = F.when(F.size(whole) > 0, _let(lengths, placed)).otherwise(empty)
    return F.filter(found, lambda x: x["w"] >= least)


def _free(runs: Column, base: Column) -> Column:
    """Runs that touch no base span: all are sorted by place; the furthest end before and the next start after decide."""
    mark = lambda kind: lambda x: F.struct(x["s"].alias("s"), F.lit(kind).alias("kind"), x["e"].alias("e"))
    marks = F.array_sort(F.concat(F.transform(base, mark(0)), F.transform(runs, mark(1))))
    last = (1 << 31) - 1

    def chosen(m: Column) -> Column:
        ends = _scan(F.transform(m, lambda x: F.when(x["kind"] == 0, x["e"]).otherwise(-1)), F.greatest, -1)
        starts = F.reverse(_scan(F.transform(F.reverse(m), lambda x: F.when(x["kind"] == 0, x["s"]).otherwise(last)), F.least, last))
        tag = lambda b: F.transform(m, lambda x, i: F.struct(x["s"].alias("s"), x["e"].alias("e"), ((x["kind"] == 1) & (F.get(b["ends"], i) <= x["s"]) & (F.get(b["starts"], i) >= x["e"])).alias("ok")))
        tagged = _let(F.struct(ends.alias("ends"), starts.alias("starts")), tag)
        return F.transform(F.filter(tagged, lambda x: x["ok"]), lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e")))

    plain = F.transform(runs, lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e")))
    return F.when((F.size(runs) == 0) | (F.size(base) == 0), plain).otherwise(_let(marks, chosen))


def _found(text: Column, shortest: int) -> dict[str, Column]:
    run = f"[A-Za-z0-9+/_=-]{{{shortest},}}"
    return {k: _spans(text, p, g, n) for k, p, g, n in BASE} | {"runs": _spans(text, run, 0, shortest)}


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shortest: int = 20) -> DataFrame:
    """One pass over whole texts: ``doc_id, assign, access, hex, runs`` (arrays of spans; free runs with their text)."""
    found = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("t"))
    found = found.select("doc_id", "t", *[c.alias(k) for k, c in _found(F.col("t"), shortest).items()])
    free, known = _worded(F.col("t"), {k: F.col(k) for k in ("runs", *[k for k, *_ in BASE])})
    return found.select("doc_id", *[k for k, *_ in BASE], free.alias("runs"), known.alias("known"))


def _worded(text: Column, found: dict[str, Column]) -> tuple[Column, Column]:
    """Free runs with their text, and the texts of pattern matches that are random by nature."""
    part = lambda x: F.substring(text, x["s"] + 1, x["e"] - x["s"])
    free = _free(found["runs"], F.concat(*[found[k] for k, *_ in BASE]))
    return F.transform(free, lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e"), part(x).alias("w"))), F.transform(F.concat(found["access"], found["hex"]), part)


def made_samples(spark: SparkSession, n: int = 4096, parts: list[str] = PARTS) -> DataFrame:
    """Labelled samples by rule: encodings of hashes as random, joined word parts as ordinary."""
    h = spark.range(n).select("id", F.sha2(F.concat(F.lit("random:"), F.col("id").cast("string")).cast("binary"), 256).alias("h"))
    forms = F.array(F.substring("h", 1, 40), F.substring(F.base64(F.unhex("h")), 1, 40), F.upper(F.substring(F.base64(F.unhex("h")), 1, 24)))
    random = h.select(F.explode(forms).alias("w"), F.lit(True).alias("random"))
    words = F.array(*[F.lit(w) for w in parts])
    pick = lambda k: F.element_at(words, (F.pmod(F.xxhash64(F.col("id"), F.lit(k)), F.lit(len(parts))) + 1).cast("int"))
    three = [pick(k) for k in range(3)]
    number = lambda k, most: F.pmod(F.xxhash64(F.col("id"), F.lit(100 + k)), F.lit(most)).cast("string")
    year, day = F.concat(F.lit("20"), F.lpad(number(0, 40), 2, "0")), F.lpad(number(1, 31), 2, "0")
    ordinary = F.array(
        F.concat_ws("_", *three), F.concat(three[0], *[F.initcap(x) for x in three[1:]]), F.upper(F.concat_ws("_", *three)), F.concat_ws("-", *three), F.concat_ws("/", *three),
        F.concat_ws("_", *three, number(2, 100)), F.concat(three[0], F.initcap(three[1]), number(3, 10), F.initcap(three[2])), F.upper(F.concat_ws("_", three[0], number(4, 1000), three[1])),
        F.concat_ws("-", three[0], year, day, three[1], F.concat(F.lit("v"), number(5, 10))), F.concat_ws("/", three[0], F.concat(three[1], number(6, 100)), F.concat(three[2], year)),
    )
    return random.union(spark.range(n).select(F.explode(ordinary).alias("w"), F.lit(False).alias("random")))


def corpus_samples(found: DataFrame) -> DataFrame:
    """Labelled samples of the corpus: pattern matches as random, runs of letters alone as ordinary."""
    random = found.select(F.explode("known").alias("w"), F.lit(True).alias("random"))
    runs = found.select(F.explode("runs").alias("r")).select(F.col("r.w").alias("w"), F.lit(False).alias("random"))
    return random.union(runs.where("w rlike '^[A-Za-z_-]+$'")).distinct()


@dataclass(frozen=True)
class CharModels:
    """Per pair of characters: log P_random - log P_ordinary, and the threshold per character."""

    ratios: tuple[float, ...]
    least: float

    def column(self, text: Column) -> Column:
        """Mean log-likelihood ratio per character (natural log) of a string over the alphabet."""
        size = len(ALPHABET) + 1
        table = F.expr("array(" + ",".join(f"{x:.6f}D" for x in self.ratios) + ")")

        def step(acc, i):
            now = F.instr(F.lit(ALPHABET), F.substring(text, i, F.lit(1)))
            return F.struct((acc["sum"] + F.element_at(table, acc["prev"] * size + now + 1)).alias("sum"), now.alias("prev"))

        start = F.struct(F.lit(0.0).alias("sum"), F.lit(0).alias("prev"))
        return F.aggregate(F.sequence(F.lit(1), F.length(text)), start, step)["sum"] / F.length(text)


def _held(w: str = "w") -> Column:
    return F.pmod(F.xxhash64(w, F.lit(17)), F.lit(4)) == 0


def train(samples: DataFrame, held: DataFrame | None = None, false_rate: float = 0.005, smooth: float = 2.0) -> CharModels:
    """First-order models from ``samples(w, random)``; only (characters + 1)^2 counts per label reach the driver.

    State 0 starts a string. Labels are balanced by normalising each row of transitions. The threshold is the least ratio,
    0 or more, that at most ``false_rate`` of the ordinary samples in ``held`` reach; without it a quarter of
    ``samples``, by hash, is held out for that.
    """
    at = lambda i: F.when(i > 0, F.instr(F.lit(ALPHABET), F.substring("w", i, F.lit(1)))).otherwise(0)
    samples = samples.where("length(w) > 0")
    if held is None:
        samples, held = samples.where(~_held()), samples.where(_held())
    pairs = samples.select("random", "w", F.explode(F.sequence(F.lit(1), F.length("w"))).alias("i"))
    pairs = pairs.select("random", at(F.col("i") - 1).alias("a"), at(F.col("i")).alias("b")).groupBy("random", "a", "b").count().collect()
    size = len(ALPHABET) + 1
    counts = {True: [[smooth] * size for _ in range(size)], False: [[smooth] * size for _ in range(size)]}
    for r in pairs:
        counts[r["random"]][r["a"]][r["b"]] += r["count"]
    logs = {k: [[math.log(x / sum(row)) for x in row] for row in rows] for k, rows in counts.items()}
    models = CharModels(tuple(x - y for a, b in zip(logs[True], logs[False]) for x, y in zip(a, b)), 0.0)
    ordinary = held.where(~F.col("random") & (F.length("w") > 0))
    top = ordinary.select(F.percentile(models.column(F.col("w")), F.lit(1 - false_rate))).first()[0]
    return CharModels(models.ratios, max(0.0, (top or 0.0) + 1e-9))


def learned(spark: SparkSession, corpus: DataFrame, false_rate: float = 0.005) -> CharModels:
    """Models from made samples and those of the corpus; the threshold from made samples of other words."""
    return train(made_samples(spark).union(corpus), made_samples(spark, 4096, HELD_PARTS), false_rate)


def quality(models: CharModels, samples: DataFrame) -> DataFrame:
    """One row ``recall, false_rate`` over labelled samples."""
    marked = (models.column(F.col("w")) >= models.least).cast("double")
    return samples.where(F.length("w") > 0).agg(F.avg(F.when(F.col("random"), marked)).alias("recall"), F.avg(F.when(~F.col("random"), marked)).alias("false_rate"))


def _added(runs: Column, models: CharModels) -> Column:
    mixed = lambda x: x["w"].rlike("[0-9]") & x["w"].rlike("[A-Za-z]")
    return F.filter(runs, lambda x: mixed(x) & (models.column(x["w"]) >= models.least))


def secret_spans(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", samples: DataFrame | None = None, shortest: int = 20, false_rate: float = 0.005) -> DataFrame:
    """Per row ``doc_id, assign, access, hex, added`` (arrays of spans).

    Null and empty texts give empty arrays, a null id stays null, repeated rows are scanned
    once each, extra columns are ignored. ``added`` holds runs of at least ``shortest``
    characters with a letter and a digit that touch no base span and whose mean ratio reaches the
    threshold that ``train`` sets. Without ``samples`` the models learn from made samples and from the corpus.
    """
    found = save(scan(docs, id_col, text_col, shortest), "scan")
    models = train(samples, false_rate=false_rate) if samples is not None else learned(docs.sparkSession, corpus_samples(found), false_rate)
    return found.select("doc_id", *[k for k, *_ in BASE], _added(F.col("runs"), models).alias("added"))


def _labelled(kinds: list[tuple[str, str]]) -> Column:
    def named(nr: int, kind: str):
        return lambda x: F.struct(x["s"].alias("s"), F.lit(nr).alias("nr"), x["e"].alias("e"), F.lit(kind).alias("k"))

    return F.array_sort(F.concat(*[F.transform(c, named(nr, kind)) for nr, (kind, c) in enumerate(kinds)]))


def _text_of(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["k"], x["s"].cast("string"), x["e"].cast("string"))), ",")


def digest(found: DataFrame) -> DataFrame:
    """Counts, the hash of the base spans and all spans as text."""
    base = [(k, k) for k, *_ in BASE]
    return found.select(
        "doc_id",
        *[F.size(k).cast("long").alias(f"n_{k}") for k, *_ in BASE],
        F.sha2(_text_of(_labelled(base)).cast("binary"), 256).alias("base_sha256"),
        _text_of(_labelled([*base, (ADDED, "added")])).alias("spans"),
    )


def redact(docs: DataFrame, text_col: str = "text", mark: str = "[SECRET]", shortest: int = 20) -> DataFrame:
    """``docs`` with every span of its texts replaced by ``mark``; overlapping spans share one mark.

    Texts are scanned once and written with their spans, so nothing is joined. Null texts stay null.
    """
    base, runs, known = fresh(docs, "base", "runs", "known")
    found = _found(F.coalesce(F.col(text_col), F.lit("")), shortest)
    held = dict(zip(found, fresh(docs, *[f"found_{k}" for k in found])))
    wide = docs.select("*", *[c.alias(held[k]) for k, c in found.items()])
    free, random = _worded(F.coalesce(F.col(text_col), F.lit("")), {k: F.col(n) for k, n in held.items()})
    wide = save(wide.select(*docs.columns, F.concat(*[held[k] for k, *_ in BASE]).alias(base), free.alias(runs), random.alias(known)), "scan")
    models = learned(docs.sparkSession, corpus_samples(wide.select(F.col(known).alias("known"), F.col(runs).alias("runs"))))
    plain = lambda c: F.transform(c, lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e")))
    (spans,) = fresh(wide, "spans")
    wide = wide.withColumn(spans, F.array_sort(F.concat(plain(F.col(base)), plain(_added(F.col(runs), models)))))

    def replaced(m: Column) -> Column:
        """The gap before each span and a mark, less where an earlier span reaches over its start; then the rest."""
        text = F.col(text_col)

        def masked(reach: Column) -> Column:
            before = lambda i: F.coalesce(F.get(reach, i - 1), F.lit(0))
            gaps = F.transform(m, lambda x, i: F.when(x["s"] >= before(i), F.concat(F.substring(text, before(i) + 1, x["s"] - before(i)), F.lit(mark))).otherwise(""))
            return F.concat(F.array_join(gaps, ""), F.substring(text, F.get(reach, F.size(m) - 1) + 1, F.length(text)))

        return _let(_scan(F.transform(m, lambda x: x["e"]), F.greatest, 0), masked)

    out = F.when(F.size(spans) > 0, _let(F.col(spans), replaced)).otherwise(F.col(text_col))
    return wide.withColumn(text_col, out).select(*docs.columns)
