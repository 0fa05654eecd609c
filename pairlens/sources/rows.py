"""Row addressing: a table whose rows have ordinals 0..N - 1, and the fetching of drawn pairs by ordinal."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

BROADCAST_DRAWS, BROADCAST_FILES = 1_000_000, 200_000
ORD = "__ord"


@dataclass(frozen=True)
class RowSource:
    """modes: dense_key (a column holds 0..N - 1), file_row (file and row index of Parquet), total_order (a sort; tests only), pool (a bounded sample)."""

    df: DataFrame
    n_rows: int
    mode: str = "dense_key"
    key: str | None = None
    files: tuple[tuple[str, int], ...] = ()
    pool_of: int | None = None

    @staticmethod
    def of(df: DataFrame, mode: str = "file_row", key: str | None = None, n_rows: int | None = None, pool_size: int = 1_000_000, folder: str | None = None) -> RowSource:
        if mode == "dense_key":
            if n_rows is None:
                row = df.agg(F.count("*").alias("n"), F.min(key).alias("lo"), F.max(key).alias("hi")).first()
                if row.n and (row.lo != 0 or row.hi != row.n - 1):
                    raise ValueError(f"{key} isn't 0..{row.n - 1}")
                n_rows = row.n
            return RowSource(df, n_rows, mode, key)
        if mode == "file_row":
            counts = sorted((r.f, r.n) for r in df.groupBy(F.col("_metadata.file_path").alias("f")).agg(F.count("*").alias("n")).collect())
            starts, at = [], 0
            for f, n in counts:
                starts.append((f, at))
                at += n
            return RowSource(df, at, mode, None, tuple(starts))
        if mode == "total_order":
            ordered = df.withColumn(ORD, F.row_number().over(Window.orderBy(*df.columns)) - 1)
            return RowSource(ordered, df.count() if n_rows is None else n_rows, mode, ORD)
        if mode == "pool":
            if folder is None:
                raise ValueError("a pool needs a folder that all executors share")
            chosen = bottom_k(df, pool_size)
            chosen.write.mode("overwrite").parquet(folder)
            inner = RowSource.of(df.sparkSession.read.parquet(folder), "file_row")
            return replace(inner, pool_of=df.count() if n_rows is None else n_rows)
        raise ValueError(f"no mode {mode!r}")

    def rows(self, columns: list[str]) -> DataFrame:
        """(__ord, columns)."""
        if self.mode == "file_row":
            offsets = self.df.sparkSession.createDataFrame(list(self.files), "__f STRING, __base BIGINT")
            rows = self.df.select(*columns, F.col("_metadata.file_path").alias("__f"), F.col("_metadata.row_index").alias("__i"))
            return rows.join(F.broadcast(offsets) if len(self.files) <= BROADCAST_FILES else offsets, "__f").select((F.col("__base") + F.col("__i")).alias(ORD), *columns)
        return self.df.select(F.col(self.key).cast("bigint").alias(ORD), *columns)

    def touched(self, ordinals: DataFrame) -> RowSource:
        """The source cut down to the files that hold drawn rows, where that leaves out half of them or more: row numbers aren't pushed into scans, files are."""
        if self.mode != "file_row" or len(self.files) < 4:
            return self
        bases = ordinals.sparkSession.sparkContext.broadcast(np.array([b for _, b in self.files], np.int64))

        def locate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                yield pa.RecordBatch.from_arrays([pa.array(np.unique(np.searchsorted(bases.value, batch.column(0).to_numpy(), "right") - 1))], ["k"])

        hit = ordinals.select(ORD).mapInArrow(locate, "k BIGINT").distinct().collect()
        if 2 * len(hit) > len(self.files):
            return self
        keep = sorted(self.files[r.k] for r in hit)
        reader = self.df.sparkSession.read.schema(self.df.schema)
        return replace(self, df=reader.parquet(*[f for f, _ in keep]), files=tuple(sorted(keep, key=lambda f: f[1])))

    def shrink(self, n: int) -> float:
        """The share of n draws that counts where pairs are drawn inside a pool: its rows are shared by pairs, which adds 4 zeta / rows to the variance p (1 - p) / n of a share, zeta being p (1 - p) / 2 at most."""
        return self.n_rows / (self.n_rows + 2 * n) if self.pool_of and self.pool_of > self.n_rows and n else 1.0


def bottom_k(df: DataFrame, k: int, seed: int = 7) -> DataFrame:
    """A uniform sample of k rows without replacement: those of the least hashes of (seed, row). Two samples merge by the same rule."""
    hashable = [c for c, t in df.dtypes if not t.startswith("map")]
    return df.withColumn("__h", F.xxhash64(F.lit(seed), *hashable)).orderBy("__h").limit(k).drop("__h")


def merge_pools(a: DataFrame, b: DataFrame, k: int, seed: int = 7) -> DataFrame:
    return bottom_k(a.unionByName(b), k, seed)


def fetch_pairs(source: RowSource, draws: DataFrame, columns: list[str], n_draws: int, removed: DataFrame | None = None) -> DataFrame:
    """(draw_no, x, y): drawn rows as structs. One scan of the wanted columns; only rows that were drawn are shuffled, by draw.

    Draws of which a row isn't there, or is among ``removed`` (__ord), are left out; the removed rows themselves aren't shuffled.
    """
    hint = F.broadcast if n_draws <= BROADCAST_DRAWS else lambda x: x
    ends = draws.select("draw_no", F.explode(F.array(F.struct(F.lit(0).alias("side"), F.col("rx").alias(ORD)), F.struct(F.lit(1).alias("side"), F.col("ry").alias(ORD)))).alias("e")).select("draw_no", "e.side", F.col(f"e.{ORD}").alias(ORD))
    source = source.touched(ends)
    if removed is not None:
        gone = removed.join(hint(ends.select(ORD)), ORD, "left_semi").distinct()
        ends = ends.join(hint(gone), ORD, "left_anti")
    rows = source.rows(columns).select(ORD, F.struct(*columns).alias("r"))
    hits = rows.join(hint(ends), ORD)
    both = hits.groupBy("draw_no").agg(F.max(F.when(F.col("side") == 0, F.col("r"))).alias("x"), F.max(F.when(F.col("side") == 1, F.col("r"))).alias("y"))
    return both.filter("x IS NOT NULL AND y IS NOT NULL")
