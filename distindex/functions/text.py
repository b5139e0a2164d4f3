"""Words and their positions."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..session import small_batches

WORD = r"[\p{L}\p{N}]+"


def words(text) -> Column:
    """Lower-case runs of letters and digits, in order; empty for null."""
    c = F.col(text) if isinstance(text, str) else text
    return F.regexp_extract_all(F.lower(F.coalesce(c, F.lit(""))), F.lit(WORD), F.lit(0))


def html_text(html) -> Column:
    """Text of a page: scripts, styles, comments and tags become spaces."""
    c = F.col(html) if isinstance(html, str) else html
    c = F.regexp_replace(c, r"(?is)<(script|style)[^>]*>.*?</(script|style)>|<!--.*?-->", " ")
    return F.regexp_replace(c, r"<[^>]*>", " ")


def _begins(gaps: pa.Array, sizes: pa.Array) -> pa.Array:
    """Running sums in every list: a text of n words takes n steps."""
    at = gaps.offsets.to_numpy()
    own = sizes.values.to_numpy()[sizes.offsets[0].as_py() :][: at[-1] - at[0]]
    ends = np.cumsum(gaps.values.to_numpy()[at[0] : at[-1]] + own, dtype="int64")
    at = at - at[0]
    before = np.repeat(np.concatenate([[0], ends])[at[:-1]], np.diff(at))
    return pa.ListArray.from_arrays(at, pa.array((ends - own - before).astype("int32")))


begins = F.arrow_udf(_begins, T.ArrayType(T.IntegerType()))


def tokenize(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", position: str = "word", stop: DataFrame | None = None) -> DataFrame:
    """``doc_id, pos, word``. Positions count words from 0, or bytes of the lower-cased text.

    Words of ``stop(word)`` are left out and keep their positions taken.
    """
    if position == "word":
        out = docs.select(F.col(doc_id).alias("doc_id"), F.posexplode(words(text)).alias("pos", "word"))
    elif position == "byte":
        small_batches(docs.sparkSession)  # rows wait beside their batch
        low = docs.select(F.col(doc_id).alias("doc_id"), F.lower(F.coalesce(F.col(text), F.lit(""))).alias("low"))
        parts = low.select("doc_id", F.regexp_extract_all("low", F.lit(WORD), F.lit(0)).alias("word"), F.split("low", WORD, -1).alias("gap"))
        gaps = F.transform(F.slice("gap", 1, F.size("word")), F.octet_length)
        placed = parts.select("doc_id", "word", begins(gaps, F.transform("word", F.octet_length)).alias("pos"))
        out = placed.select("doc_id", F.inline(F.arrays_zip("pos", "word")))
    else:
        raise ValueError(f"unknown position {position}")
    return out.join(stop.select("word"), "word", "left_anti").select("doc_id", "pos", "word") if stop is not None else out
