"""A live profile: batches of a stream update the state, each committed once, and the constraint views follow."""

from __future__ import annotations

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pairlens.operators.classify import classify, dc_table
from pairlens.operators.graph import register_graph
from pairlens.plans import dynamic
from pairlens.plans.profiler import SamplingProfiler, emitted
from pairlens.plans.state import ProfileState, versions
from pairlens.sources.rows import ORD, RowSource


class ProfileService:
    """Rows are appended with ordinals below ``path``/rows, states below ``path``/state; ``on_batch`` is for foreachBatch.

    A batch that comes again is skipped: its rows are written to a folder of its own number, its state is committed under its number.
    With ``key``, a row whose key is there already is left out. With ``op``, a column of the stream that isn't profiled, rows of value "delete" name by their key rows to be removed; of one
    batch, insertions come first. ``keep``: a window of so many rows; when more are alive, the oldest are removed.
    """

    def __init__(self, path: str, profiler: SamplingProfiler, key: str | None = None, insert_mode: str = "area", op: str | None = None, keep: int | None = None):
        if op and not key:
            raise ValueError("removals need a key")
        self.path, self.profiler, self.key, self.insert_mode, self.op, self.keep = path, profiler, key, insert_mode, op, keep
        self.listeners: list = []

    def rows(self, spark: SparkSession) -> DataFrame | None:
        try:
            return spark.read.parquet(f"{self.path}/rows")
        except AnalysisException:
            return None

    def source(self, spark: SparkSession, n: int) -> RowSource:
        return RowSource(self.rows(spark).filter(F.col(ORD) < n).drop("batch"), n, "dense_key", ORD)

    def _known(self, spark: SparkSession, batch: DataFrame, n_old: int) -> DataFrame | None:
        """(key, __ord) of rows that have a key of the batch: the history is scanned within the batch's range of keys only, which Parquet's statistics prune, and isn't shuffled."""
        old = self.rows(spark)
        if old is None:
            return None
        span = batch.agg(F.min(self.key).alias("lo"), F.max(self.key).alias("hi")).first()
        near = old.filter((F.col(ORD) < n_old) & F.col(self.key).between(F.lit(span.lo), F.lit(span.hi))).select(self.key, ORD)
        return near.join(F.broadcast(batch.select(self.key).distinct()), self.key, "left_semi")

    def _number(self, spark: SparkSession, rows: DataFrame, at: int, batch_id: int) -> int:
        """Write rows with ordinals from ``at`` on: numbered within hash buckets of the batch, with the counts of the buckets before. Returns the end."""
        part = rows.withColumn("__p", F.pmod(F.xxhash64(*rows.columns), F.lit(64)).cast("int"))
        sizes = {r["__p"]: r["count"] for r in part.groupBy("__p").count().collect()}
        base = []
        for p in sorted(sizes):
            base.append((p, at))
            at += sizes[p]
        if base:
            offsets = F.broadcast(spark.createDataFrame(base, "__p INT, __b BIGINT"))
            number = F.row_number().over(Window.partitionBy("__p").orderBy(*rows.columns)) - 1
            part.withColumn(ORD, number).join(offsets, "__p").withColumn(ORD, F.col(ORD) + F.col("__b")).drop("__p", "__b").write.mode("overwrite").parquet(f"{self.path}/rows/batch={batch_id}")
        return at

    def on_batch(self, batch: DataFrame, batch_id: int) -> ProfileState | None:
        spark = batch.sparkSession
        name = f"b{batch_id}"
        done = versions(spark, f"{self.path}/state")
        if name in [b for _, b in done]:
            return ProfileState.load(spark, f"{self.path}/state")
        state = ProfileState.load(spark, f"{self.path}/state") if done else None
        n_old = state.n_rows if state else 0
        columns = self.profiler.space.columns
        rows = batch.filter(F.coalesce(F.col(self.op), F.lit("")) != "delete") if self.op else batch
        rows = rows.dropDuplicates([self.key]) if self.key else rows
        rows = rows.select(*columns, *([self.key] if self.key and self.key not in columns else []))
        known = self._known(spark, rows, n_old) if self.key else None
        if known is not None:  # rows that an earlier batch brought already
            rows = rows.join(known.select(self.key).distinct(), self.key, "left_anti")
        n = self._number(spark, rows, n_old, batch_id)
        folder = f"{self.path}/tombstones/{name}"
        if n > n_old:
            if state is None or state.n_alive < 2:
                state = self.profiler.fit(self.source(spark, n)) if not (state and state.removed) else dynamic.insert_batch(state, self.source(spark, n), n_old, self.profiler)
            else:
                state = dynamic.insert_batch(state, self.source(spark, n), n_old, self.profiler, self.insert_mode)
        if state is None:
            return None
        if self.op:
            gone = self._known(spark, batch.filter(F.col(self.op) == "delete"), n)
            if gone is not None:
                state = dynamic.delete_batch(state, self.source(spark, n), gone.select(ORD), self.profiler, folder=folder)
        if self.keep is not None and state.n_alive > self.keep:
            state = dynamic.delete_batch(state, self.source(spark, n), self._oldest(spark, state, state.n_alive - self.keep), self.profiler, folder=f"{folder}-window")
        state.save(spark, f"{self.path}/state", name)
        self.publish(spark, state)
        return state

    def _oldest(self, spark: SparkSession, state: ProfileState, n: int) -> DataFrame:
        """(__ord) of the n live rows of least ordinals: the window's past end moves over tombstones that are there already."""
        past = state.tombstones(spark)
        low = 0 if past is None else state.options.get("window_from", 0)
        end = low + n
        while past is not None and (more := n - (end - low - past.filter(F.col(ORD).between(low, end - 1)).count())) > 0:
            end += more
        state.options["window_from"] = end
        return spark.range(low, end).select(F.col("id").alias(ORD))

    def publish(self, spark: SparkSession, state: ProfileState) -> None:
        """Point the views at the new version and re-run standing queries."""
        dcs = [state.space.text(c.mask) for c in emitted(state) if all(state.space.predicates[b].kind == "pair" for b in state.space.bits(c.mask))]
        register_graph(classify(dc_table(spark, dcs)))
        for f in self.listeners:
            f(spark, state)

    def start(self, stream: DataFrame, checkpoint: str, ts: str | None = None, lateness: str = "10 minutes"):
        """Run on a streaming DataFrame: repeats of a key are dropped within the watermark, late rows come with the batch they arrive in."""
        if ts and self.key:
            stream = stream.withWatermark(ts, lateness).dropDuplicatesWithinWatermark([self.key])
        return stream.writeStream.foreachBatch(lambda df, i: self.on_batch(df, i) and None).option("checkpointLocation", checkpoint)


def windowed_tally(events: DataFrame, ts: str, columns: dict[str, str], size: str, slide: str | None = None) -> DataFrame:
    """(window start, group value, n, agree pairs) by tumbling or sliding windows: how many pairs of a window's rows agree on a column, from counts alone."""
    (name, col), *_ = columns.items()
    w = F.window(ts, size, slide) if slide else F.window(ts, size)
    return events.groupBy(w.alias("w"), F.col(col).alias(name)).agg(F.count("*").alias("c")).groupBy("w").agg(F.sum("c").alias("n"), F.sum(F.col("c") * (F.col("c") - 1)).alias("agree")).select(F.col("w.start").alias("start"), "n", "agree")


def session_tally(events: DataFrame, ts: str, by: str, gap: str) -> DataFrame:
    """(by, session start, n) of sessions that a gap ends."""
    return events.groupBy(F.session_window(ts, gap).alias("w"), by).agg(F.count("*").alias("n")).select(by, F.col("w.start").alias("start"), "n")


def running_counts(stream: DataFrame, by: str, ts: str, lateness: str = "10 minutes") -> DataFrame:
    """(key, n, late): by key, rows so far and those of them that came after the watermark had passed their time; a custom state of two counts a key, sent out whenever it changes."""
    from collections.abc import Iterator

    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, late = state.get if state.exists else (0, 0)
        mark = state.getCurrentWatermarkMs()
        for rows in batches:
            n += len(rows)
            late += int((rows["__ms"] < mark).sum())
        state.update((n, late))
        yield pd.DataFrame({"key": [key[0]], "n": [n], "late": [late]})

    # the watermark is on a second column, so that rows behind it are counted and not dropped
    timed = stream.select(F.col(by).cast("string").alias("key"), F.unix_millis(F.col(ts).cast("timestamp")).alias("__ms"), F.col(ts).cast("timestamp").alias("__ts")).withWatermark("__ts", lateness)
    return timed.groupBy("key").applyInPandasWithState(step, "key STRING, n BIGINT, late BIGINT", "n BIGINT, late BIGINT", "update", GroupStateTimeout.NoTimeout)
