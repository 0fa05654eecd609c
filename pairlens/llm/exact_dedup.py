"""Exact deduplication with a heavy-hitter split.

Texts are compared by SHA-256. One pass keeps Misra-Gries counters of the digests in every partition and merges them: each digest of more
than n / (COUNTERS + 1) rows is among the candidates. Their exact counts and least ids are taken by a map-side aggregate; the verified heavy digests, COUNTERS at most, are
broadcast with their winners, so that rows of a heavy digest other than the winner go on the map side. The other digests take an ordinary shuffle, in which none is hot.

Of equal texts the least id stays; repeated rows are copies like any other; null texts are never equal (each row stays, n_copies 1); the empty text is a text like
others, a very long one too. Rows with a null id stay only if their text has no other id. An empty table has no survivors. Ids may be of any type that has an order. Other columns are ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import id_of, id_type, keyed_join, lean, materialise, packed, unpacked

COUNTERS = 1000
MERGE_WIDTH = 1000


def merge_counters(keys: np.ndarray, counts: np.ndarray, more: np.ndarray, more_counts: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Sum of two Misra-Gries summaries, cut to k counters by taking the (k + 1)-th largest count from all."""
    u, inv = np.unique(np.concatenate([keys, more]), return_inverse=True)
    c = np.bincount(inv, weights=np.concatenate([counts, more_counts]), minlength=u.size).astype(np.int64)
    if u.size > k:
        c = c - np.partition(c, u.size - k - 1)[u.size - k - 1]
        u, c = u[c > 0], c[c > 0]
    return u, c


def _summary(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, counts = np.zeros(0, np.int64), np.zeros(0, np.int64)
        for batch in batches:
            if batch.num_rows:
                keys, counts = merge_counters(keys, counts, batch.column(0).to_numpy(), batch.column(1).to_numpy(), k)
        yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(counts)], ["key", "n"])

    return run


def frequent_keys(keys: DataFrame, k: int = COUNTERS) -> DataFrame:
    """(key, n) with at most k rows: every key of more than rows / (k + 1) rows is there. ``keys``: key BIGINT, n BIGINT."""
    parts = keys.mapInArrow(lean(_summary(k)), "key BIGINT, n BIGINT")
    width = keys.rdd.getNumPartitions()
    while width > MERGE_WIDTH:  # summaries of thousands of partitions are merged in levels
        width = -(-width // MERGE_WIDTH)
        parts = parts.repartition(width, F.spark_partition_id()).mapInArrow(lean(_summary(k)), "key BIGINT, n BIGINT")
    return parts.repartition(1).mapInArrow(lean(_summary(k)), "key BIGINT, n BIGINT")


def survivors(docs: DataFrame, k: int = COUNTERS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, digest, n_copies, heavy): one row a distinct text, with the id that stays; null texts have no digest."""
    rows = materialise(docs.select(id_of(docs, id_col).alias("doc_id"), F.unhex(F.sha2(F.col(text_col).cast("binary"), 256)).alias("digest")))
    some = rows.filter("digest IS NOT NULL")
    n = some.count()
    # the first eight bytes are a key for counting; heavy digests are verified in full
    key = F.conv(F.substring(F.hex("digest"), 1, 15), 16, 10).cast("bigint")
    candidates = frequent_keys(some.select(key.alias("key"), F.lit(1).cast("bigint").alias("n")), k).select("key")
    heavy = some.withColumn("key", key).join(F.broadcast(candidates), "key", "left_semi").groupBy("digest").agg(F.min("doc_id").alias("doc_id"), F.count("*").alias("n_copies")).filter(F.col("n_copies") * (k + 1) > F.lit(n))
    heavy = docs.sparkSession.createDataFrame(heavy.collect(), f"digest BINARY, doc_id {id_type(docs, id_col)}, n_copies BIGINT")  # k rows at most
    light = some.join(F.broadcast(heavy.select("digest")), "digest", "left_anti").groupBy("digest").agg(F.min("doc_id").alias("doc_id"), F.count("*").alias("n_copies"))
    out = [x.select("doc_id", F.lower(F.hex("digest")).alias("digest"), "n_copies", F.lit(h).alias("heavy")) for x, h in ((light, False), (heavy, True))]
    null = rows.filter("digest IS NULL").select("doc_id", F.lit(None).cast("string").alias("digest"), F.lit(1).cast("bigint").alias("n_copies"), F.lit(False).alias("heavy"))
    return out[0].unionByName(out[1]).unionByName(null)


def drop_exact_duplicates(docs: DataFrame, k: int = COUNTERS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents' rows whose id stays, with all their columns; rows of one id and one text stay together."""
    kept = materialise(survivors(docs, k, id_col, text_col).select(F.col("doc_id").cast(docs.schema[id_col].dataType).alias("__keep")).filter("__keep IS NOT NULL").distinct())
    rows = packed(docs, id=id_col).withColumn("__keep", F.col("id"))
    return unpacked(keyed_join(rows, kept, "__keep", "left_semi", kept.count()))


SQL = f"""
WITH g AS (SELECT min(doc_id) AS doc_id, sha256(text) AS digest, count(*) AS n_copies FROM documents WHERE text IS NOT NULL GROUP BY sha256(text))
SELECT doc_id, digest, n_copies, n_copies * {COUNTERS + 1} > (SELECT count(text) FROM documents) AS heavy FROM g
UNION ALL SELECT doc_id, NULL, 1, false FROM documents WHERE text IS NULL
"""
