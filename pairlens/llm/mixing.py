"""Mixing sources to target weights.

Tokens, of the byte-level BPE that the token store writes (or runs of non-space characters, with tokens="words"), are summed by source over all documents; source s with weight w_s of a budget of B tokens gets the repetition rate r_s = w_s B / tokens_s; each of
its documents is emitted floor(r_s) times, and once more if a hash of seed and id, as a number in [0, 1), lies below the fraction of r_s.

Weights are given by source (those not named get none), or are in proportion to the square root of the sources' tokens. B is by default all
tokens. A null source is a source of its own. A source without tokens has rate 1, whatever its weight. Null ids share one draw,
repeated rows one draw each time, so that copies of a row are treated alike. Null and empty texts have no tokens; very long texts count in full. An empty table gives an empty result. Ids may be of any type.
mix adds no column; mixed_documents adds copy and rate, and columns of the input by these names become copy_in and rate_in.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import bpe
from .shared import BROADCAST_IDS, lean, materialise, packed, unpacked

SEED = 7
SCALE = 1 << 52


def n_tokens(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(r"\S+")), F.lit(0)).cast("bigint")


def draw(id_: Column, seed: int) -> Column:
    """A number in [0, 1) from the MD5 of seed and id; the same in every engine."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}|"), F.coalesce(id_.cast("string"), F.lit("")))), 1, 13), 16, 10).cast("bigint") / F.lit(float(SCALE))


def _bpe_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for a, b, _, _, _, first in bpe.encode_column(batch.column(1), bpe.TOKENIZER):
            part = pa.table({"source": batch.column(0).slice(a, b - a), "t": np.diff(first)}).group_by("source").aggregate([("t", "sum")])
            yield from part.rename_columns({"t_sum": "t"}).select(["source", "t"]).to_batches()


def source_tokens(docs: DataFrame, tokens: str = "bpe", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """(source, tokens): one pass with map-side combining, written once."""
    rows = docs.select(F.col(source_col).cast("string").alias("source"), F.col(text_col).alias("text"))
    if tokens not in ("bpe", "words"):
        raise ValueError("tokens are bpe or words")
    counted = rows.mapInArrow(lean(_bpe_counts, "bpe"), "source STRING, t BIGINT") if tokens == "bpe" else rows.select("source", n_tokens(F.col("text")).alias("t"))
    return materialise(counted.groupBy("source").agg(F.sum("t").alias("tokens")))


def rates(docs: DataFrame, weights: dict[str, float] | None = None, budget: int | None = None, text_col: str = "text", source_col: str = "source", tokens: str = "bpe") -> DataFrame:
    """(source, tokens, rate), one row a source: arithmetic on the few rows of source_tokens."""
    by = source_tokens(docs, tokens, text_col, source_col)
    if weights is None:
        by = by.withColumn("w", F.sqrt(F.col("tokens").cast("double")).cast("decimal(24,6)"))
    else:
        named = F.create_map(*(F.lit(x) for kv in weights.items() for x in kv)) if weights else F.lit(None).cast("map<string,double>")
        by = by.withColumn("w", F.coalesce(named[F.col("source")], F.lit(0.0)).cast("decimal(24,6)"))
    total = by.agg(F.sum("w").cast("double").alias("w_all"), F.sum("tokens").alias("t_all"))
    share = F.col("w").cast("double") / F.when(F.col("w_all") > 0, F.col("w_all"))
    rate = F.coalesce(share, F.lit(0.0)) * (F.lit(float(budget)) if budget is not None else F.col("t_all").cast("double")) / F.col("tokens").cast("double")
    return by.crossJoin(F.broadcast(total)).select("source", "tokens", F.when(F.col("tokens") > 0, rate).otherwise(1.0).alias("rate"))


def _copies(docs: DataFrame, weights: dict[str, float] | None, budget: int | None, seed: int, id_col: str, text_col: str, source_col: str, tokens: str) -> DataFrame:
    """(row, id, source, rate, n, copy): the documents themselves aren't shuffled."""
    table = materialise(rates(docs, weights, budget, text_col, source_col, tokens).select(F.col("source").alias("s"), "rate"))
    rate = F.broadcast(table) if table.count() <= BROADCAST_IDS else table
    whole = F.floor("rate").cast("int")
    copies = whole + (draw(F.col("id"), seed) < F.col("rate") - whole).cast("int")
    joined = packed(docs, id=id_col, source=source_col).join(rate, F.col("source").cast("string").eqNullSafe(F.col("s"))).withColumn("n", copies)
    return joined.filter("n > 0").withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("n"))))


def mix(docs: DataFrame, weights: dict[str, float] | None = None, budget: int | None = None, seed: int = SEED, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", tokens: str = "bpe") -> DataFrame:
    """A row for each copy, with the columns of documents."""
    return unpacked(_copies(docs, weights, budget, seed, id_col, text_col, source_col, tokens))


def mixed_documents(docs: DataFrame, tokens: str = "bpe") -> DataFrame:
    """The query: every copy with the documents' columns, its number and its source's rate."""
    return unpacked(_copies(docs, None, None, SEED, "doc_id", "text", "source", tokens).withColumn("rate", F.round("rate", 9)), "copy", "rate")


#: For tokens="words"; BPE tokens can't be had in SQL.
SQL = f"""
WITH s AS (SELECT source, sum(len(regexp_extract_all(coalesce(text, ''), '\\S+')))::BIGINT AS tokens FROM documents GROUP BY source),
w AS (SELECT *, CAST(sqrt(tokens::DOUBLE) AS DECIMAL(24,6)) AS w FROM s),
r AS (SELECT source, CASE WHEN tokens > 0 THEN w::DOUBLE / (SELECT sum(w)::DOUBLE FROM w) * (SELECT sum(tokens)::DOUBLE FROM w) / tokens::DOUBLE ELSE 1.0 END AS rate FROM w),
d AS (SELECT documents.*, rate, CAST(floor(rate) AS BIGINT) + CASE WHEN ('0x' || substr(md5('{SEED}|' || coalesce(doc_id::VARCHAR, '')), 1, 13))::BIGINT / {float(SCALE)}::DOUBLE < rate - floor(rate) THEN 1 ELSE 0 END AS n
  FROM documents JOIN r ON documents.source IS NOT DISTINCT FROM r.source)
SELECT doc_id, text, lang, source, n_chars, CAST(c AS INTEGER) AS copy, round(rate, 9) AS rate FROM d, LATERAL unnest(generate_series(1, n)) AS u(c)
"""
