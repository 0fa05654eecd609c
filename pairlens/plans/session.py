"""The front door: choose a dataset, an algorithm and eps; then insert and remove batches and watch the constraints."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairlens.functions.predicates import predicate_space
from pairlens.operators.baselines import EvidenceCover, SampledClassic
from pairlens.operators.classify import classify, dc_table
from pairlens.operators.graph import associations, graph_query, register_graph
from pairlens.operators.metrics import churn, run_report
from pairlens.plans import dynamic
from pairlens.plans.profiler import SamplingProfiler, emitted
from pairlens.sources.rows import ORD, RowSource
from pairlens.sources.tables import read_any

ALGORITHMS = ("sampling", "evidence_cover", "sampled_classic")


class ProfileSession:
    """A dataset is a path, a table's name or a DataFrame. Rows are addressed by file and place: Parquet files stay where they are, anything else is written once below ``folder``. Removed rows stay as tombstones.

    ``eps`` may be a list; the first is the one whose constraints are shown.
    """

    def __init__(self, spark: SparkSession, dataset: str | DataFrame, folder: str, algorithm: str = "sampling", eps: float | list[float] = 0.01, space_options: dict | None = None, schema=None, **options):
        if algorithm not in ALGORITHMS:
            raise ValueError(f"algorithms are {ALGORITHMS}")
        self.spark, self.folder, self.algorithm, self.ladder, self.options = spark, folder.rstrip("/"), algorithm, eps, options
        self.eps = eps[0] if isinstance(eps, (list, tuple)) else eps
        df = read_any(spark, dataset, schema)
        self.space = predicate_space(df, **(space_options or {}))
        self.schema, self.columns, self.n_rows, self.n_parts, self.removed = df.schema, df.columns, 0, 0, []
        self.files: list[tuple[str, int]] = []
        self.log: list[dict] = []
        self._append(df, in_place=isinstance(dataset, str) and dataset.rstrip("/").endswith(".parquet"))
        self.state = None
        self._step("load", self._fit)

    def _append(self, df: DataFrame, in_place: bool = False) -> None:
        if not in_place:
            path = f"{self.folder}/in/p={self.n_parts}"
            df.select(*self.columns).write.mode("overwrite").parquet(path)
            df = self.spark.read.schema(self.schema).parquet(path)
        source = RowSource.of(df, "file_row")
        self.files += [(f, at + self.n_rows) for f, at in source.files]
        self.n_rows += source.n_rows
        self.n_parts += 1

    @property
    def source(self) -> RowSource:
        reader = self.spark.read.schema(self.schema)
        df = reader.parquet(*[f for f, _ in self.files]) if self.files else self.spark.createDataFrame([], self.schema)
        return RowSource(df, self.n_rows, "file_row", None, tuple(self.files))

    @property
    def n_removed(self) -> int:
        return self.spark.read.parquet(*self.removed).count() if self.removed else 0

    def _numbered(self) -> DataFrame:
        """The rows as they are now, with their ordinals."""
        rows = self.source.rows(self.columns)
        return rows.join(self.spark.read.parquet(*self.removed), ORD, "left_anti") if self.removed else rows

    @property
    def rows(self) -> DataFrame:
        """The rows as they are now."""
        return self._numbered().select(*self.columns)

    def _profiler(self) -> SamplingProfiler:
        return SamplingProfiler(self.space, self.ladder, **self.options)

    def _fit(self) -> None:
        if self.algorithm == "sampling":
            self.state = self._profiler().fit(self.source)
        elif self.algorithm == "evidence_cover":
            self.state = EvidenceCover(self.space, self.eps, **self.options).fit(self.rows)
        else:
            path = f"{self.folder}/live/s={len(self.log)}"  # the live rows, numbered anew
            self.rows.write.mode("overwrite").parquet(path)
            self.state = SampledClassic(self.space, self.options.get("n", 20_000), self.eps, self.options.get("max_level", 3)).fit(RowSource.of(self.spark.read.schema(self.schema).parquet(path), "file_row"))

    def _step(self, what: str, f) -> None:
        before, began = set(self.texts()) if self.state is not None else set(), time.time()
        f()
        after = set(self.texts())
        self.log.append({"step": what, "rows": self.n_rows - self.n_removed, "seconds": time.time() - began, **churn({"added": after - before, "dropped": before - after, "kept": before & after})})

    def texts(self) -> list[str]:
        masks = [c.mask for c in (emitted(self.state, self.eps) if self.algorithm == "sampling" else self.state)]
        return [self.space.text(m) for m in masks]

    def insert(self, df: DataFrame, mode: str = "area") -> None:
        n_old = self.n_rows
        self._append(df)
        self._step("insert", lambda: setattr(self, "state", dynamic.insert_batch(self.state, self.source, n_old, self._profiler(), mode)) if self.algorithm == "sampling" else self._fit())

    def remove(self, rows: str | DataFrame) -> None:
        """Remove the rows that a condition picks, or those that are equal to rows of a DataFrame (all copies of each)."""
        now = self._numbered()
        if isinstance(rows, str):
            gone = now.filter(rows)
        else:
            other = rows.select(*self.columns).distinct().toDF(*[f"__r_{c}" for c in self.columns])
            same = [F.col(c).eqNullSafe(F.col(f"__r_{c}")) for c in self.columns]
            gone = now.join(other, same, "left_semi")
        path = f"{self.folder}/removed/r={len(self.log)}"
        gone.select(ORD).write.mode("overwrite").parquet(path)
        picked = self.spark.read.parquet(path)
        if picked.limit(1).count():
            self.removed.append(path)
            self._step("remove", lambda: setattr(self, "state", dynamic.delete_batch(self.state, self.source, picked, self._profiler(), folder=f"{self.folder}/state")) if self.algorithm == "sampling" else self._fit())

    def constraints(self) -> DataFrame:
        return classify(dc_table(self.spark, [t for t in self.texts() if " = y." not in t or "'" not in t]))

    def associations(self) -> DataFrame:
        return associations(self.constraints())

    def query(self, name_or_sql: str, **params) -> DataFrame:
        register_graph(self.constraints())
        return graph_query(self.spark, name_or_sql, **params)

    def history(self) -> DataFrame:
        return self.spark.createDataFrame([(x["step"], x["rows"], x["seconds"], x["added"], x["dropped"], x["kept"]) for x in self.log], "step STRING, rows BIGINT, seconds DOUBLE, added INT, dropped INT, kept INT")

    def report(self) -> DataFrame:
        return run_report(self.spark, self.state, self.log[-1]["seconds"])
