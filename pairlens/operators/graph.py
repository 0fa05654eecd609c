"""Constraints as a graph of attributes, predicates and constraints, and queries on it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def associations(dcs: DataFrame) -> DataFrame:
    """(a, b, n_dcs, kinds, best_effect): attribute pairs that constraints bring together; dcs: dc_id, preds, kind and, if there is one, effect."""
    effect = F.col("effect") if "effect" in dcs.columns else F.lit(None).cast("double")
    attrs = dcs.select("dc_id", "kind", effect.alias("effect"), F.array_distinct(F.flatten(F.transform("preds", lambda p: F.array(p["a"], p["b"])))).alias("attrs"))
    pairs = attrs.withColumn("a", F.explode("attrs")).withColumn("b", F.explode("attrs")).filter("a < b")
    return pairs.groupBy("a", "b").agg(F.count("*").alias("n_dcs"), F.array_sort(F.collect_set("kind")).alias("kinds"), F.min("effect").alias("best_effect"))


def build_graph(dcs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(vertices (id, type, label), edges (src, dst, type)): constraints require predicates, predicates mention attributes, constraints specialise those of fewer predicates."""
    text = lambda p: F.concat(F.lit("x."), p["a"], F.lit(" "), p["op"], F.lit(" y."), p["b"])
    flat = dcs.select(F.concat(F.lit("dc:"), F.col("dc_id").cast("string")).alias("dc"), F.explode("preds").alias("p"), F.array_sort(F.transform("preds", text)).alias("all")).withColumn("pred", F.concat(F.lit("p:"), text(F.col("p"))))
    vertices = (
        flat.select(F.col("dc").alias("id"), F.lit("constraint").alias("type"), F.array_join("all", " and ").alias("label"))
        .unionByName(flat.select(F.col("pred").alias("id"), F.lit("predicate").alias("type"), F.substring("pred", 3, 10_000).alias("label")))
        .unionByName(flat.select(F.explode(F.array(F.col("p.a"), F.col("p.b"))).alias("label")).select(F.concat(F.lit("a:"), F.col("label")).alias("id"), F.lit("attribute").alias("type"), "label"))
        .distinct()
    )
    requires = flat.select(F.col("dc").alias("src"), F.col("pred").alias("dst"), F.lit("requires").alias("type"))
    mentions = flat.select(F.col("pred").alias("src"), F.explode(F.array(F.col("p.a"), F.col("p.b"))).alias("x")).select("src", F.concat(F.lit("a:"), F.col("x")).alias("dst"), F.lit("mentions").alias("type"))
    sets = flat.select("dc", "all").distinct()
    small = sets.select(F.col("dc").alias("dst"), F.col("all").alias("some"))
    special = sets.crossJoin(F.broadcast(small)).filter((F.size("some") < F.size("all")) & (F.size(F.array_except("some", "all")) == 0)).select(F.col("dc").alias("src"), "dst", F.lit("specialises").alias("type"))
    return vertices, requires.unionByName(mentions).unionByName(special).distinct()


def register_graph(dcs: DataFrame) -> None:
    """Views dc_constraints, dc_vertices and dc_edges for queries of the user's own."""
    v, e = build_graph(dcs)
    dcs.createOrReplaceTempView("dc_constraints")
    v.createOrReplaceTempView("dc_vertices")
    e.createOrReplaceTempView("dc_edges")


PREDEFINED = {
    "all": "SELECT * FROM dc_constraints",
    "fds": "SELECT * FROM dc_constraints WHERE kind IN ('FD', 'CFD')",
    "ods": "SELECT * FROM dc_constraints WHERE kind IN ('OD', 'COD')",
    "keys": "SELECT * FROM dc_constraints WHERE kind IN ('UCC', 'CUCC')",
    "neighbours": "SELECT DISTINCT o.dst AS attribute FROM dc_edges m JOIN dc_edges r ON m.src = r.dst AND r.type = 'requires' JOIN dc_edges q ON q.src = r.src AND q.type = 'requires' JOIN dc_edges o ON o.src = q.dst AND o.type = 'mentions' "
    "WHERE m.type = 'mentions' AND m.dst = concat('a:', :attribute) AND o.dst <> m.dst",
    "within": "SELECT * FROM dc_constraints WHERE forall(preds, p -> array_contains(:attributes, p.a) AND array_contains(:attributes, p.b))",
}


def graph_query(spark: SparkSession, name_or_sql: str, **params) -> DataFrame:
    """A pre-defined query by name, or SQL over the graph's views, with named parameters."""
    args = {k: F.array(*map(F.lit, v)) if isinstance(v, (list, tuple)) else v for k, v in params.items()}
    return spark.sql(PREDEFINED.get(name_or_sql, name_or_sql), args=args or None)


def fd_closure(fds: DataFrame, attributes: list[str]) -> list[str]:
    """All attributes that the given ones determine, by (lhs ARRAY, rhs ARRAY) dependencies: a fixpoint of at most as many rounds as there are attributes."""
    known = set(attributes)
    while True:
        have = F.array(*[F.lit(a) for a in sorted(known)]) if known else F.array().cast("array<string>")
        step = fds.filter(F.size(F.array_except("lhs", have)) == 0).select(F.explode("rhs").alias("a")).distinct().collect()
        more = {r.a for r in step} - known
        if not more:
            return sorted(known)
        known |= more


def attribute_groups(assoc: DataFrame, rounds: int = 64) -> DataFrame:
    """(attribute, grp): connected groups of associated attributes, by the least name reached; few rows, so label propagation over local data."""
    edges = [(r.a, r.b) for r in assoc.select("a", "b").collect()]
    label: dict[str, str] = {x: x for e in edges for x in e}
    for _ in range(rounds):
        changed = False
        for a, b in edges:
            low = min(label[a], label[b])
            changed |= label[a] != low or label[b] != low
            label[a] = label[b] = low
        if not changed:
            break
    return assoc.sparkSession.createDataFrame(sorted(label.items()), "attribute STRING, grp STRING")


def shortest_path(assoc: DataFrame, start: str, end: str) -> list[str]:
    """A shortest chain of associated attributes, or an empty list."""
    near: dict[str, set[str]] = {}
    for r in assoc.select("a", "b").collect():
        near.setdefault(r.a, set()).add(r.b)
        near.setdefault(r.b, set()).add(r.a)
    paths, seen = [[start]], {start}
    while paths:
        nxt = []
        for p in paths:
            if p[-1] == end:
                return p
            for b in sorted(near.get(p[-1], ())):
                if b not in seen:
                    seen.add(b)
                    nxt.append([*p, b])
        paths = nxt
    return []


def graph_json(dcs: DataFrame) -> DataFrame:
    """One JSON document a vertex with its out-edges, for a front end."""
    v, e = build_graph(dcs)
    out = e.groupBy(F.col("src").alias("id")).agg(F.array_sort(F.collect_list(F.struct("type", "dst"))).alias("out"))
    return v.join(out, "id", "left").select(F.to_json(F.struct("id", "type", "label", "out")).alias("json"))
