"""Tables by name, files of several formats, and the wide joined views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A Parquet table below a folder; columns are pruned and filters pushed by the plan that uses it."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_any(spark: SparkSession, source: str | DataFrame, schema: StructType | str | None = None) -> DataFrame:
    """A DataFrame as it is; else a file by its ending (parquet, csv, json, orc), or a table or view by its name."""
    if isinstance(source, DataFrame):
        return source
    kind = source.rstrip("/").rpartition(".")[2].lower()
    if "/" not in source and kind not in ("parquet", "csv", "json", "orc"):
        return spark.table(source)
    reader = spark.read.schema(schema) if schema is not None else spark.read
    if kind == "csv":
        return reader.options(header=True, inferSchema=schema is None).csv(source)
    return reader.json(source) if kind == "json" else reader.orc(source) if kind == "orc" else reader.parquet(source)


def joined(spark: SparkSession, sf_dir: str, view: str) -> DataFrame:
    """j1: lineitem with orders; j2: documents with labels; j3: the seven-way star. Join order and strategy are Catalyst's."""
    t = lambda name: load(spark, sf_dir, name)
    if view == "j2":
        return t("documents").join(t("labels"), "doc_id")
    j1 = t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    if view == "j1":
        return j1
    if view != "j3":
        raise ValueError(f"no view {view!r}")
    sn = t("nation").toDF("sn_nationkey", "sn_name", "sn_regionkey")
    return (
        j1.join(t("customer"), F.col("o_custkey") == F.col("c_custkey"))
        .join(t("part"), F.col("l_partkey") == F.col("p_partkey"))
        .join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
        .join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey"))
        .join(sn, F.col("s_nationkey") == F.col("sn_nationkey"))
        .join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    )


def project(df: DataFrame, columns: list[str] | None = None, json: dict[str, tuple[str, str]] | None = None, lengths: tuple[str, ...] = ()) -> DataFrame:
    """Chosen columns, JSON paths as columns (name -> (column, path)) and array lengths (as <column>_size)."""
    out = df.withColumns({k: F.get_json_object(c, p) for k, (c, p) in (json or {}).items()} | {f"{c}_size": F.size(c) for c in lengths})
    return out if columns is None else out.select(*columns, *(json or {}), *(f"{c}_size" for c in lengths))
