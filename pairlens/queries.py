"""Queries by name over a folder of tables, and SQL for those that SQL can express.

Sampled queries draw by MD5 counters, so that SQL makes the same draws and must come to the same counts.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pairlens.functions import posterior
from pairlens.functions.predicates import Dc, PredicateSpace, predicate_space, space_table
from pairlens.operators import allocate, baselines, classify, dependence, draws, evidence, exact, graph, lattice, metrics
from pairlens.plans import dynamic
from pairlens.plans.profiler import SamplingProfiler, valid_dcs
from pairlens.sources import tables
from pairlens.sources.rows import ORD, RowSource, fetch_pairs
from pairlens.sources.shared import shared_path
from pairlens.streaming import service

Query = Callable[[SparkSession, str], DataFrame]
N_DRAWS = 10_000
#: Rows of the pool that pairs of a joined view are drawn from: a uniform sample of the view where it has more.
POOL = 1_000_000
FIXTURE = [
    "x.n_nationkey = y.n_nationkey",
    "x.n_nationkey = y.n_nationkey and x.n_name != y.n_name",
    "x.n_nationkey = y.n_nationkey and x.n_regionkey != y.n_regionkey",
    "x.n_regionkey = y.n_regionkey and x.r_name != y.r_name",
    "x.ts < y.ts and x.event_id > y.event_id",
    "x.turn = y.turn and x.role != y.role and x.conv_id < y.conv_id",
]
_found: dict[str, Query] = {}
_sql: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f: Query) -> Query:
        _found[f.__name__] = f
        if sql:
            _sql[f.__name__] = sql
        return f

    return add


def put(name: str, f: Query, sql: str | None = None) -> None:
    _found[name] = f
    if sql:
        _sql[name] = sql


t = tables.load

# ---- spaces, known by schema, for SQL that is made without data

_OPS6, _OPS2 = ("=", "!=", "<", "<=", ">", ">="), ("=", "!=")


def _space(ordered: str, nominal: str, order: str) -> PredicateSpace:
    from pairlens.functions.predicates import Predicate

    o = set(ordered.split())
    return PredicateSpace(tuple(Predicate(c, op, c) for c in order.split() for op in (_OPS6 if c in o else _OPS2)))


PART = _space("p_partkey p_size p_retailprice", "p_name p_brand p_type", "p_partkey p_name p_brand p_type p_size p_retailprice")
DOCUMENTS = _space("doc_id n_chars", "text lang source", "doc_id text lang source n_chars")
CONVERSATIONS = _space("conv_id turn", "role", "conv_id turn role")
LINEITEM = _space("l_orderkey l_partkey l_suppkey l_linenumber l_quantity l_extendedprice l_discount l_tax l_shipdate", "", "l_orderkey l_partkey l_suppkey l_linenumber l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus l_shipdate")
NATION = _space("n_nationkey n_regionkey", "n_name", "n_nationkey n_name n_regionkey")
_SOURCES = {"part": (PART, "p_partkey", "part"), "documents": (DOCUMENTS, "doc_id", "documents"), "conversations": (CONVERSATIONS, None, "(SELECT conv_id, turn, role, row_number() OVER (ORDER BY conv_id, turn, role) - 1 AS ord FROM conversations)")}


def _source(spark: SparkSession, sf: str, name: str) -> tuple[RowSource, PredicateSpace]:
    space, key, _ = _SOURCES[name]
    df = t(spark, sf, name)
    return (RowSource.of(df, "dense_key", key) if key else RowSource.of(df.select(*space.columns).select("conv_id", "turn", "role"), "total_order")), space


def _bits(spark: SparkSession, sf: str, name: str, n: int = N_DRAWS) -> tuple[DataFrame, PredicateSpace]:
    source, space = _source(spark, sf, name)
    return evidence.evidence_bits(fetch_pairs(source, draws.draw_pairs(spark, source.n_rows, 0, n), space.columns, n), space), space


def _h(i: str, side: str, seed: int = draws.SEED) -> str:
    return f"('0x' || substr(md5('{seed}|' || {i} || '|{side}'), 1, 15))::BIGINT"


def _draws_sql(table: str, n: int = N_DRAWS, seed: int = draws.SEED, rows: str | None = None) -> str:
    rows = rows or f"SELECT count(*) FROM {table}"
    return f"nr AS (SELECT ({rows}) AS n), dr AS (SELECT i AS draw_no, {_h('i', 'x', seed)} % n AS rx, {_h('i', 'y', seed)} % (n - 1) AS st, n FROM range(0, {n}) r(i), nr), pr AS (SELECT draw_no, rx, (rx + 1 + st) % n AS ry FROM dr)"


def _long_sql(name: str, n: int = N_DRAWS, pairs: str = "pr") -> str:
    """CTE el (draw_no, bit): predicates that hold for each draw."""
    space, key, table = _SOURCES[name]
    on = key or "ord"
    cases = ", ".join(f"CASE WHEN {p.sql()} THEN {i} END" for i, p in enumerate(space.predicates))
    return f"el AS (SELECT draw_no, unnest(list_filter([{cases}], lambda v: v IS NOT NULL)) AS bit FROM {pairs} JOIN {table} x ON x.{on} = rx JOIN {table} y ON y.{on} = ry)"


def _values(rows) -> str:
    return ", ".join("(" + ", ".join(f"'{v}'" if isinstance(v, str) else str(v) for v in r) + ")" for r in rows)


def _pairs_of(space: PredicateSpace) -> list[tuple[int, int]]:
    return [(i, j) for i in range(len(space)) for j in range(i + 1, len(space)) if not space.rivals[i] & space.rivals[j]]


def _candidates(spark: SparkSession, space: PredicateSpace, sets: list[tuple[int, ...]]) -> DataFrame:
    return spark.createDataFrame([(list(s), space.split(sum(1 << b for b in s))) for s in sets], "bits ARRAY<INT>, mask ARRAY<BIGINT>")


def _level(name: str, level: int) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        bits, space = _bits(spark, sf, name)
        sets = [(i,) for i in range(len(space))] if level == 1 else _pairs_of(space)
        out = evidence.tally(evidence.histogram(bits), _candidates(spark, space, sets))
        return out.select(*[F.col("bits")[j].alias(f"b{j + 1}") for j in range(level)], "n", "k")

    return run


def _level_sql(name: str, level: int, n: int = N_DRAWS) -> str:
    space, _, table = _SOURCES[name]
    head = f"WITH {_draws_sql(table, n)}, {_long_sql(name)}, nd AS (SELECT count(*) AS n FROM pr)"
    if level == 1:
        return f"{head}, c AS (SELECT bit, count(*) AS k FROM el GROUP BY 1), s(b) AS (VALUES {_values([(i,) for i in range(len(space))])}) SELECT CAST(b AS INT) AS b1, n, coalesce(k, 0) AS k FROM s CROSS JOIN nd LEFT JOIN c ON c.bit = s.b"
    return (
        f"{head}, c AS (SELECT a.bit AS i, b.bit AS j, count(*) AS k FROM el a JOIN el b ON a.draw_no = b.draw_no AND a.bit < b.bit GROUP BY 1, 2), s(p, q) AS (VALUES {_values(_pairs_of(space))}) "
        "SELECT CAST(p AS INT) AS b1, CAST(q AS INT) AS b2, n, coalesce(k, 0) AS k FROM s CROSS JOIN nd LEFT JOIN c ON c.i = s.p AND c.j = s.q"
    )


# ---- M1 predicate spaces


def _space_query(name: str, space: PredicateSpace) -> None:
    rows = [(i, p.a, p.op, p.b, p.kind) for i, p in enumerate(space.predicates)]
    put(f"predicate_space_{name}", lambda spark, sf: space_table(df := t(spark, sf, name), predicate_space(df)), f"SELECT CAST(bit AS INT) AS bit, attribute, op, other, kind FROM (VALUES {_values(rows)}) v(bit, attribute, op, other, kind)")


_space_query("part", PART)
_space_query("lineitem", LINEITEM)
_space_query("nation", NATION)
put("predicate_space_j1", lambda spark, sf: space_table(df := tables.joined(spark, sf, "j1"), predicate_space(df)))

# ---- X1 to X7 exact counters


def _agree(table: str, cols: str) -> None:
    c = cols.split()
    put(f"agree_pairs_{table}_{'_'.join(c)}", lambda spark, sf: exact.exact_agree(t(spark, sf, table), c), f"SELECT CAST(coalesce(sum(c * (c - 1)), 0) AS BIGINT) AS n_pairs FROM (SELECT count(*) AS c FROM {table} GROUP BY {', '.join(c)})")


for _t, _c in (("orders", "o_custkey"), ("orders", "o_orderstatus"), ("lineitem", "l_returnflag"), ("lineitem", "l_discount l_tax"), ("documents", "text"), ("documents", "n_chars"), ("events", "user_id event_type")):
    _agree(_t, _c)


def _fd(name: str, table: str, a: str, b: str) -> None:
    put(
        f"fd_violations_{name}",
        lambda spark, sf: exact.exact_eq_neq(t(spark, sf, table), [a], [b]),
        f"SELECT CAST((SELECT coalesce(sum(c * c), 0) FROM (SELECT count(*) AS c FROM {table} GROUP BY {a})) - (SELECT coalesce(sum(c * c), 0) FROM (SELECT count(*) AS c FROM {table} GROUP BY {a}, {b})) AS BIGINT) AS n_pairs",
    )


for _n, _t, _a, _b in (("text_lang", "documents", "text", "lang"), ("nchars_lang", "documents", "n_chars", "lang"), ("price_status", "orders", "o_totalprice", "o_orderstatus"), ("turn_role", "conversations", "turn", "role"), ("custkey_name", "customer", "c_custkey", "c_name")):
    _fd(_n, _t, _a, _b)
put(
    "two_neq_pairs_lineitem",
    lambda spark, sf: exact.exact_eq_neq(t(spark, sf, "lineitem"), ["l_orderkey"], ["l_returnflag", "l_linestatus"]),
    "SELECT count(*) AS n_pairs FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_returnflag <> y.l_returnflag AND x.l_linestatus <> y.l_linestatus",
)
put(
    "one_order_pairs_lineitem",
    lambda spark, sf: exact.exact_one_order(t(spark, sf, "lineitem"), ["l_orderkey"], "l_quantity"),
    "SELECT count(*) AS n_pairs FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_quantity < y.l_quantity",
)
put("two_order_pairs_part", lambda spark, sf: exact.exact_two_order(t(spark, sf, "part"), [], "p_partkey", "p_retailprice"), "SELECT count(*) AS n_pairs FROM part x JOIN part y ON x.p_partkey < y.p_partkey AND x.p_retailprice > y.p_retailprice")
put("two_order_pairs_events", lambda spark, sf: exact.exact_two_order(t(spark, sf, "events"), [], "event_id", "ts"), "SELECT count(*) AS n_pairs FROM events x JOIN events y ON x.event_id < y.event_id AND x.ts > y.ts")
put(
    "two_order_in_groups_lineitem",
    lambda spark, sf: exact.exact_two_order(t(spark, sf, "lineitem"), ["l_orderkey"], "l_quantity", "l_extendedprice"),
    "SELECT count(*) AS n_pairs FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_quantity < y.l_quantity AND x.l_extendedprice > y.l_extendedprice",
)


def _all_pairs(name: str, table: str, key: str, text: str) -> None:
    dc = Dc.parse(text)
    put(f"allpairs_dc_{name}", lambda spark, sf: exact.exact_all_pairs(t(spark, sf, table), dc), f"SELECT count(*) AS n_pairs FROM {table} x JOIN {table} y ON x.{key} <> y.{key} AND {dc.sql()}")


_all_pairs("part", "part", "p_partkey", "x.p_partkey < y.p_partkey and x.p_retailprice > y.p_retailprice")
_all_pairs("customer", "customer", "c_custkey", "x.c_custkey < y.c_custkey and x.c_name > y.c_name")
_all_pairs("supplier", "supplier", "s_suppkey", "x.s_nationkey = y.s_nationkey and x.s_acctbal < y.s_acctbal")
put(
    "violating_pairs_conversations",
    lambda spark, sf: exact.violating_pairs(t(spark, sf, "conversations").withColumn("id", F.col("conv_id") * 1000 + F.col("turn")), Dc.parse("x.turn = y.turn and x.role != y.role"), "id"),
    "WITH c AS (SELECT *, conv_id * 1000 + turn AS id FROM conversations) SELECT x.id AS kx, y.id AS ky FROM c x JOIN c y ON x.turn = y.turn AND x.role <> y.role AND x.id <> y.id",
)
put(
    "violations_top_documents",
    lambda spark, sf: exact.top_violators(t(spark, sf, "documents"), Dc.parse("x.n_chars = y.n_chars and x.lang != y.lang"), "doc_id", 10),
    "WITH v AS (SELECT x.doc_id AS a, y.doc_id AS b FROM documents x JOIN documents y ON x.n_chars = y.n_chars AND x.lang <> y.lang AND x.doc_id <> y.doc_id) SELECT doc_id, count(*) AS n_violations FROM (SELECT a AS doc_id FROM v UNION ALL SELECT b FROM v) GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 10",
)
for _t in ("part", "events", "documents", "nation"):
    _cols = {"part": PART, "documents": DOCUMENTS, "nation": NATION}.get(_t)
    _cols = list(dict.fromkeys(p.a for p in _cols.predicates)) if _cols else ["event_id", "ts", "user_id", "event_type", "value"]
    put(
        f"exact_uccs_{_t}",
        lambda spark, sf, _t=_t, _cols=_cols: exact.exact_uccs(t(spark, sf, _t), _cols),
        " UNION ALL ".join(f"SELECT '{c}' AS \"column\", count(*) AS n_rows, count(DISTINCT {c}) AS n_distinct, count(*) = count(DISTINCT {c}) AS is_key FROM {_t}" for c in _cols),
    )
_FDS = [("o_orderkey", "o_custkey"), ("o_custkey", "o_orderstatus"), ("o_totalprice", "o_orderstatus")]
put(
    "exact_fds_orders",
    lambda spark, sf: exact.exact_fds(t(spark, sf, "orders"), _FDS),
    " UNION ALL ".join(f"SELECT '{a}' AS lhs, '{b}' AS rhs, v AS violating_pairs, v = 0 AS holds FROM (SELECT CAST((SELECT sum(c * c) FROM (SELECT count(*) AS c FROM orders GROUP BY {a})) - (SELECT sum(c * c) FROM (SELECT count(*) AS c FROM orders GROUP BY {a}, {b})) AS BIGINT) AS v)" for a, b in _FDS),
)
_ODS = [("event_id", "ts"), ("ts", "event_id"), ("event_id", "value"), ("user_id", "event_id")]
put(
    "exact_ods_events",
    lambda spark, sf: exact.exact_ods(t(spark, sf, "events"), _ODS),
    " UNION ALL ".join(f"SELECT '{a}' AS lhs, '{b}' AS rhs, coalesce(bool_and(m IS NULL OR m <= lo), true) AS holds FROM (SELECT lo, max(hi) OVER (ORDER BY a ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS m FROM (SELECT {a} AS a, min({b}) AS lo, max({b}) AS hi FROM events GROUP BY 1))" for a, b in _ODS),
)

# ---- M3 to M6 draws, bits, tallies


@query(f"WITH {_draws_sql('part')} SELECT * FROM pr")
def draw_pairs_part(spark: SparkSession, sf: str) -> DataFrame:
    return draws.draw_pairs(spark, t(spark, sf, "part").count(), 0, N_DRAWS)


_weights = " + ".join(f"CASE WHEN {p.sql()} THEN {1 << i} ELSE 0 END" for i, p in enumerate(PART.predicates))


@query(f"WITH {_draws_sql('part')} SELECT draw_no, CAST({_weights} AS BIGINT) AS w0 FROM pr JOIN part x ON x.p_partkey = rx JOIN part y ON y.p_partkey = ry")
def sample_bits_part(spark: SparkSession, sf: str) -> DataFrame:
    return _bits(spark, sf, "part")[0]


for _n in _SOURCES:
    put(f"tally_level1_{_n}", _level(_n, 1), _level_sql(_n, 1))
    put(f"tally_level2_{_n}", _level(_n, 2), _level_sql(_n, 2))


@query(_level_sql("part", 1).replace("SELECT CAST(b AS INT) AS b1, n", "SELECT CAST(b AS VARCHAR) AS dc_id, n"))
def tally_bitmaps_part(spark: SparkSession, sf: str) -> DataFrame:
    from pairlens.operators.evidence import Bitmaps, collect_words, tally_bitmaps

    bits, space = _bits(spark, sf, "part")
    maps = Bitmaps(len(space))
    maps.append(*collect_words(bits, space))
    return tally_bitmaps(spark.createDataFrame([(str(i), [i]) for i in range(len(space))], "dc_id STRING, bits ARRAY<INT>"), maps)


@query("WITH g AS (SELECT user_id, event_type, count(*) AS c FROM events GROUP BY 1, 2) SELECT CAST(1000 AS BIGINT) AS n, true AS agree, true AS distinct_rows FROM g HAVING sum(c * (c - 1)) > 0")
def focused_draws_events(spark: SparkSession, sf: str) -> DataFrame:
    e = t(spark, sf, "events").select("event_id", "user_id", "event_type")
    d = draws.draw_agreeing(e, ["user_id", "event_type"], "event_id", 0, 1000)
    x, y = e.toDF("kx", "ux", "tx"), e.toDF("ky", "uy", "ty")
    j = d.join(x, "kx").join(y, "ky")
    return j.agg(F.count("*").alias("n"), F.bool_and((F.col("ux") == F.col("uy")) & (F.col("tx") == F.col("ty"))).alias("agree"), F.bool_and(F.col("kx") != F.col("ky")).alias("distinct_rows"))


# ---- M7 to M9, M11, M12


def _series_sql(x: str, which: str) -> str:
    y = f"({x} + 10.0)"
    r = f"(1.0 / ({y} * {y}))"
    if which == "digamma":
        return f"(ln({y}) - 0.5 / {y} - {r} * (1.0 / 12 - {r} * (1.0 / 120 - {r} * (1.0 / 252 - {r} * (1.0 / 240 - {r} / 132))))" + "".join(f" - 1.0 / ({x} + {j})" for j in range(10)) + ")"
    return f"((1.0 + 0.5 / {y} + {r} * (1.0 / 6 - {r} * (1.0 / 30 - {r} * (1.0 / 42 - {r} / 30)))) / {y}" + "".join(f" + 1.0 / (({x} + {j}) * ({x} + {j}))" for j in range(10)) + ")"


_moments_sql = f"round({_series_sql('(k + 0.5::DOUBLE)', 'digamma')} - {_series_sql('(n + 1.0::DOUBLE)', 'digamma')}, 6) AS mean_lnp, round({_series_sql('(k + 0.5::DOUBLE)', 'trigamma')} - {_series_sql('(n + 1.0::DOUBLE)', 'trigamma')}, 6) AS var_lnp"


@query(f"SELECT b1, n, k, {_moments_sql} FROM ({_level_sql('part', 1)})")
def posterior_moments_part(spark: SparkSession, sf: str) -> DataFrame:
    rows = _level("part", 1)(spark, sf)
    return rows.withColumn("mean_lnp", F.round(posterior.mean_lnp(F.col("n"), F.col("k")), 6)).withColumn("var_lnp", F.round(posterior.var_lnp(F.col("n"), F.col("k")), 6))


def _dependence(name: str) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        bits, space = _bits(spark, sf, name)
        sets = [(i,) for i in range(len(space))] + _pairs_of(space)
        counted = evidence.tally(evidence.histogram(bits), _candidates(spark, space, sets))
        out = dependence.dependence(counted)
        return out.select("p", "q", (F.round("delta", 6) + 0.0).alias("delta"), F.round("se", 6).alias("se"), "decidable", "lowers", "alters")

    return run


def _dependence_sql(name: str) -> str:
    one, two = _level_sql(name, 1), _level_sql(name, 2)
    cells = f"s AS ({one}), d AS ({two}), u AS (SELECT b1 AS p, b2 AS q, n, k FROM d UNION ALL SELECT b2, b1, n, k FROM d), c AS (SELECT u.p, u.q, u.k + 0.5::DOUBLE AS a, x.k + 1.0::DOUBLE AS kp, y.k + 1.0::DOUBLE AS kq, u.n + 2.0::DOUBLE AS kr FROM u JOIN s x ON x.b1 = u.p JOIN s y ON y.b1 = u.q)"
    e = "e AS (SELECT *, ln(a) - ln(kp) - ln(kq) + ln(kr) AS delta, sqrt(greatest(1 / a - 1 / kp - 1 / kq + 2 * a / (kp * kq) - 1 / kr, 1e-12)) AS se, kp * kq / kr >= 10 AS decidable FROM c)"
    return f"WITH {cells}, {e} SELECT p, q, round(delta, 6) + 0.0 AS delta, round(se, 6) AS se, decidable, decidable AND -delta >= 4 * se AS lowers, decidable AND abs(delta) >= 4 * se AS alters FROM e"


for _n in _SOURCES:
    put(f"dependence_pairs_{_n}", _dependence(_n), _dependence_sql(_n))


@query(
    f"WITH m AS (SELECT CAST(b1 AS VARCHAR) AS dc_id, {_moments_sql} FROM ({_level_sql('part', 1)})), e AS (SELECT dc_id, var_lnp, 10000 * var_lnp / sum(var_lnp) OVER () AS x FROM m), r AS (SELECT *, row_number() OVER (ORDER BY round(x - floor(x), 9) DESC, dc_id) AS k, 10000 - sum(floor(x)) OVER () AS rest FROM e) "
    "SELECT dc_id, var_lnp, CAST(floor(x) + CASE WHEN k <= rest THEN 1 ELSE 0 END AS BIGINT) AS dn FROM r"
)
def allocate_round_part(spark: SparkSession, sf: str) -> DataFrame:
    m = posterior_moments_part(spark, sf).select(F.col("b1").cast("string").alias("dc_id"), "var_lnp")
    return allocate.allocate(m, 10_000)


@query(f"SELECT [b1, b2] AS bits FROM (VALUES {_values(_pairs_of(PART))}) v(b1, b2)".replace("[b1, b2] AS bits", "CAST(b1 AS INT) AS b1, CAST(b2 AS INT) AS b2"))
def expand_level2_part(spark: SparkSession, sf: str) -> DataFrame:
    singles = _candidates(spark, PART, [(i,) for i in range(len(PART))]).select("bits")
    out = lattice.expand_table(singles, space_table(singles, PART), singles)
    return out.select(F.col("bits")[0].alias("b1"), F.col("bits")[1].alias("b2"))


_owner = _values([(i, p.a) for i, p in enumerate(CONVERSATIONS.predicates)])


@query(
    f"WITH o(bit, a) AS (VALUES {_owner}), g AS ({_dependence_sql('conversations')}), r AS (SELECT DISTINCT p, q FROM g WHERE alters AND p < q) "
    "SELECT DISTINCT CAST(l[1] AS INT) AS b1, CAST(l[2] AS INT) AS b2, CAST(l[3] AS INT) AS b3 FROM (SELECT list_sort([p, q, z.bit]) AS l FROM r JOIN o x ON x.bit = p JOIN o y ON y.bit = q JOIN o z ON z.a <> x.a AND z.a <> y.a)"
)
def expand_level3_conversations(spark: SparkSession, sf: str) -> DataFrame:
    bits, space = _bits(spark, sf, "conversations")
    sets = [(i,) for i in range(len(space))] + _pairs_of(space)
    counted = evidence.tally(evidence.histogram(bits), _candidates(spark, space, sets))
    related = dependence.lowering_of(dependence.dependence(counted)).filter("related").select("bits")
    out = lattice.expand_table(related, space_table(counted, space), _candidates(spark, space, sets))
    return out.select(*[F.col("bits")[j].alias(f"b{j + 1}") for j in range(3)])


# ---- M10, M13: discovery


def _discover(name: str, eps: float, drop: tuple[str, ...] = (), key: str | None = None, **options) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        df = (tables.joined(spark, sf, name) if name in ("j1", "j2", "j3") else t(spark, sf, name)).drop(*drop)
        if name in ("j1", "j2", "j3"):
            source = RowSource.of(df, "pool", pool_size=POOL, folder=shared_path(spark, name))
        else:
            source = RowSource.of(df, "dense_key", key) if key else RowSource.of(df, "file_row")
        space = predicate_space(df)
        return valid_dcs(spark, SamplingProfiler(space, eps, **options).fit(source))

    return run


for _n, _e, _k in (("part", 0.01, "p_partkey"), ("orders", 0.01, "o_orderkey"), ("events", 0.01, "event_id"), ("documents", 0.001, "doc_id")):
    put(f"discover_{_n}", _discover(_n, _e, (), _k))
put("discover_conversations", _discover("conversations", 0.07))
put("discover_lineitem", _discover("lineitem", 0.01))
put("discover_j1", _discover("j1", 0.01))
put("discover_ablation_ungated", _discover("part", 0.01, (), "p_partkey", gate="off"))
put("discover_ablation_uniform", _discover("part", 0.13, (), "p_partkey", allocation="uniform"))
put("discover_without_criterion", _discover("part", 0.01, (), "p_partkey", criterion=False, gate="off"))

# ---- M15, M16: updates

_G1 = ["x.p_partkey < y.p_partkey", "x.p_retailprice > y.p_retailprice"]


def _g1_counts(pairs: DataFrame, *by: str) -> DataFrame:
    a, b = (Dc.parse(p).column() for p in _G1)
    return pairs.groupBy(*by).agg(F.count("*").alias("n"), F.count_if(a).alias("k_a"), F.count_if(b).alias("k_b"), F.count_if(a & b).alias("k_ab"))


_counts_sql = "count(*) AS n, count(*) FILTER (x.p_partkey < y.p_partkey) AS k_a, count(*) FILTER (x.p_retailprice > y.p_retailprice) AS k_b, count(*) FILTER (x.p_partkey < y.p_partkey AND x.p_retailprice > y.p_retailprice) AS k_ab"


def _region_sql(n: int, seed: int) -> str:
    return (
        f"z AS (SELECT count(*) AS n2, count(*) // 2 AS n1, count(*) - count(*) // 2 AS m FROM part), a AS (SELECT *, m::HUGEINT * n1 AS s1, (m::HUGEINT * n1 + n1::HUGEINT * m) AS s2, (n2::HUGEINT * (n2 - 1) - n1::HUGEINT * (n1 - 1)) AS s FROM z), "
        f"g AS (SELECT i AS draw_no, {_h('i', 'r', seed)} AS r, {_h('i', 'x', seed)} AS hx, {_h('i', 'y', seed)} AS hy, a.* FROM range(0, {n}) q(i), a), "
        "h AS (SELECT *, CASE WHEN r < s1 * 1152921504606846976 // s THEN 'new_old' WHEN r < s2 * 1152921504606846976 // s THEN 'old_new' ELSE 'new_new' END AS region FROM g), "
        "w AS (SELECT draw_no, region, CASE WHEN region = 'old_new' THEN hy % n1 ELSE hx % m + n1 END AS rx, CASE WHEN region = 'new_old' THEN hy % n1 WHEN region = 'old_new' THEN hx % m + n1 ELSE (hx % m + 1 + hy % (m - 1)) % m + n1 END AS ry FROM h)"
    )


@query(f"WITH {_region_sql(N_DRAWS, 7)} SELECT region, {_counts_sql} FROM w JOIN part x ON x.p_partkey = rx JOIN part y ON y.p_partkey = ry GROUP BY region")
def insert_region_tally_part(spark: SparkSession, sf: str) -> DataFrame:
    source, _ = _source(spark, sf, "part")
    n = source.n_rows
    d = draws.draw_region(spark, n // 2, n, 0, N_DRAWS)
    pairs = fetch_pairs(source, d, ["p_partkey", "p_retailprice"], N_DRAWS)
    return _g1_counts(pairs.join(d.select("draw_no", "region"), "draw_no"), "region")


@query(f"WITH {_region_sql(N_DRAWS, 7)} SELECT {_counts_sql} FROM w JOIN part x ON x.p_partkey = rx JOIN part y ON y.p_partkey = ry")
def delete_region_tally_part(spark: SparkSession, sf: str) -> DataFrame:
    source, _ = _source(spark, sf, "part")
    d = draws.draw_region(spark, source.n_rows // 2, source.n_rows, 0, N_DRAWS).drop("region")
    return _g1_counts(fetch_pairs(source, d, ["p_partkey", "p_retailprice"], N_DRAWS))


@query(f"WITH {_region_sql(N_DRAWS, 7)} SELECT region, count(*) AS draws FROM w GROUP BY 1")
def region_draws_part(spark: SparkSession, sf: str) -> DataFrame:
    n = t(spark, sf, "part").count()
    return dynamic.region_counts(draws.draw_region(spark, n // 2, n, 0, N_DRAWS))


# ---- B2, B3, B8: classical ways


def _multiset_sql(table: str, key: str, space: PredicateSpace, where: str) -> str:
    w = " + ".join(f"CASE WHEN {p.sql()} THEN {1 << i} ELSE 0 END" for i, p in enumerate(space.predicates))
    return f"WITH r AS (SELECT * FROM {table} WHERE {where}) SELECT CAST({w} AS BIGINT) AS w0, count(*) AS draws FROM r x JOIN r y ON x.{key} <> y.{key} GROUP BY 1"


put("evidence_multiset_nation", lambda spark, sf: baselines.evidence_multiset(t(spark, sf, "nation"), NATION), _multiset_sql("nation", "n_nationkey", NATION, "true"))
put("evidence_multiset_part", lambda spark, sf: baselines.evidence_multiset(t(spark, sf, "part"), PART), _multiset_sql("part", "p_partkey", PART, "true"))


@query(_multiset_sql("supplier", "s_suppkey", S := _space("s_suppkey s_nationkey s_acctbal", "s_name", "s_suppkey s_name s_nationkey s_acctbal"), "s_suppkey % 3 <> 0"))
def incremental_evidence_supplier(spark: SparkSession, sf: str) -> DataFrame:
    """The multiset after two inserts and a deletion of every third supplier."""
    rows = t(spark, sf, "supplier").withColumn("__row", F.col("s_suppkey")).select("__row", *S.columns)
    inc = baselines.IncrementalEvidence(S)
    inc.insert(rows.filter("s_suppkey % 2 = 0"))
    inc.insert(rows.filter("s_suppkey % 2 = 1"))
    return inc.remove(rows.filter("s_suppkey % 3 = 0"))


def _found_table(spark: SparkSession, space: PredicateSpace, found: list[baselines.Found]) -> DataFrame:
    return spark.createDataFrame([(space.text(f.mask), f.mask.bit_count(), f.k, f.n) for f in found], "dc STRING, level INT, k BIGINT, n BIGINT")


@query()
def sampled_classical_part(spark: SparkSession, sf: str) -> DataFrame:
    return _found_table(spark, PART, baselines.SampledClassic(PART, 65_536, 0.01).fit(_source(spark, sf, "part")[0]))


@query()
def classical_exact_supplier(spark: SparkSession, sf: str) -> DataFrame:
    return _found_table(spark, S, baselines.EvidenceCover(S, 0.0).fit(t(spark, sf, "supplier")))


@query()
def classical_vs_dependence_counts(spark: SparkSession, sf: str) -> DataFrame:
    """How many constraints either notion of validity gives on the same draws' worth of data."""
    rows = []
    for name, eps in (("part", 0.01), ("conversations", 0.07)):
        source, space = _source(spark, sf, name)
        found = baselines.SampledClassic(space, 65_536, eps).fit(source)
        state = SamplingProfiler(space, eps).fit(source)
        rows.append((name, eps, len(found), valid_dcs(spark, state).count()))
    return spark.createDataFrame(rows, "relation STRING, eps DOUBLE, classical INT, dependence INT")


@query()
def run_report_part(spark: SparkSession, sf: str) -> DataFrame:
    source, space = _source(spark, sf, "part")
    return metrics.run_report(spark, SamplingProfiler(space, 0.01).fit(source))


# ---- M18 to M20: uses


def _fixture(spark: SparkSession) -> DataFrame:
    return classify.classify(classify.dc_table(spark, FIXTURE))


@query("SELECT * FROM (VALUES (0, 'UCC', 'n_nationkey', ''), (1, 'FD', 'n_nationkey', 'n_name'), (2, 'FD', 'n_nationkey', 'n_regionkey'), (3, 'FD', 'n_regionkey', 'r_name'), (4, 'OD', 'ts', 'event_id'), (5, 'DC', 'turn', 'conv_id')) v(dc_id, kind, lhs, rhs)")
def classify_fixture(spark: SparkSession, sf: str) -> DataFrame:
    return _fixture(spark).select("dc_id", "kind", F.array_join("lhs", ",").alias("lhs"), F.array_join("rhs", ",").alias("rhs"))


@query(
    "SELECT a, b, CAST(n AS BIGINT) AS n_dcs, kinds FROM (VALUES ('n_name', 'n_nationkey', 1, 'FD'), ('n_nationkey', 'n_regionkey', 1, 'FD'), ('n_regionkey', 'r_name', 1, 'FD'), ('event_id', 'ts', 1, 'OD'), ('conv_id', 'turn', 1, 'DC'), ('conv_id', 'role', 1, 'DC'), ('role', 'turn', 1, 'DC')) v(a, b, n, kinds)"
)
def associations_fixture(spark: SparkSession, sf: str) -> DataFrame:
    return graph.associations(_fixture(spark)).select("a", "b", "n_dcs", F.array_join("kinds", ",").alias("kinds"))


_attrs = sorted({c for d in FIXTURE for p in Dc.parse(d).predicates for c in p.attributes})
_preds = sorted({str(p) for d in FIXTURE for p in Dc.parse(d).predicates})
_texts = [" and ".join(sorted(str(p) for p in Dc.parse(d).predicates)) for d in FIXTURE]


@query(f"SELECT * FROM (VALUES {_values([(f'a:{a}', 'attribute', a) for a in _attrs] + [(f'p:{p}', 'predicate', p) for p in _preds] + [(f'dc:{i}', 'constraint', x) for i, x in enumerate(_texts)])}) v(id, type, label)")
def graph_vertices(spark: SparkSession, sf: str) -> DataFrame:
    return graph.build_graph(_fixture(spark))[0]


_edges = {(f"dc:{i}", f"p:{p}", "requires") for i, d in enumerate(FIXTURE) for p in Dc.parse(d).predicates} | {(f"p:{p}", f"a:{p.a}", "mentions") for d in FIXTURE for p in Dc.parse(d).predicates} | {("dc:1", "dc:0", "specialises"), ("dc:2", "dc:0", "specialises")}


@query(f"SELECT * FROM (VALUES {_values(sorted(_edges))}) v(src, dst, type)")
def graph_edges(spark: SparkSession, sf: str) -> DataFrame:
    return graph.build_graph(_fixture(spark))[1]


@query("SELECT * FROM (VALUES ('n_name'), ('n_nationkey'), ('n_regionkey'), ('r_name')) v(attribute)")
def fd_closure_nation(spark: SparkSession, sf: str) -> DataFrame:
    fds = classify.of_kind(_fixture(spark), "FD")
    return spark.createDataFrame([(a,) for a in graph.fd_closure(fds, ["n_nationkey"])], "attribute STRING")


@query("SELECT * FROM (VALUES ('conv_id', 'conv_id'), ('role', 'conv_id'), ('turn', 'conv_id'), ('event_id', 'event_id'), ('ts', 'event_id'), ('n_name', 'n_name'), ('n_nationkey', 'n_name'), ('n_regionkey', 'n_name'), ('r_name', 'n_name')) v(attribute, grp)")
def attribute_groups(spark: SparkSession, sf: str) -> DataFrame:
    return graph.attribute_groups(graph.associations(_fixture(spark)))


@query("SELECT * FROM (VALUES ('a:n_name'), ('a:n_regionkey')) v(attribute)")
def graph_neighbours_nationkey(spark: SparkSession, sf: str) -> DataFrame:
    graph.register_graph(_fixture(spark))
    return graph.graph_query(spark, "neighbours", attribute="n_nationkey")


# ---- S16 windows over events, batch form


@query("SELECT start, CAST(sum(c) AS BIGINT) AS n, CAST(sum(c * (c - 1)) AS BIGINT) AS agree FROM (SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS c FROM events GROUP BY 1, 2) GROUP BY 1")
def events_window_tally(spark: SparkSession, sf: str) -> DataFrame:
    return service.windowed_tally(t(spark, sf, "events"), "ts", {"g": "event_type"}, "1 hour")


@query(
    "SELECT start, CAST(sum(c) AS BIGINT) AS n, CAST(sum(c * (c - 1)) AS BIGINT) AS agree FROM (SELECT time_bucket(INTERVAL 1 HOUR, ts) - k * INTERVAL 1 HOUR AS start, event_type, count(*) AS c FROM events, (VALUES (0), (1)) v(k) GROUP BY 1, 2) GROUP BY 1"
)
def events_sliding_tally(spark: SparkSession, sf: str) -> DataFrame:
    return service.windowed_tally(t(spark, sf, "events"), "ts", {"g": "event_type"}, "2 hours", "1 hour")


@query(
    "WITH l AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 1 HOUR THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM l) SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, k"
)
def events_session_tally(spark: SparkSession, sf: str) -> DataFrame:
    return service.session_tally(t(spark, sf, "events"), "ts", "user_id", "1 hour")


# ---- S6 to S15: surrounding operators


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS props_k FROM events")
def op_json_flatten(spark: SparkSession, sf: str) -> DataFrame:
    return tables.project(t(spark, sf, "events"), ["event_id"], {"props_k": ("props", "$.k")}).withColumn("props_k", F.col("props_k").cast("int"))


@query("SELECT vec_id, CAST(len(embedding) AS INT) AS embedding_size FROM embeddings")
def op_array_length(spark: SparkSession, sf: str) -> DataFrame:
    return tables.project(t(spark, sf, "embeddings"), ["vec_id"], lengths=("embedding",))


@query("SELECT o_orderpriority, o_orderstatus, count(*) AS n, CAST(grouping(o_orderpriority, o_orderstatus) AS BIGINT) AS g FROM orders GROUP BY CUBE (o_orderpriority, o_orderstatus)")
def op_cube_orders(spark: SparkSession, sf: str) -> DataFrame:
    return t(spark, sf, "orders").cube("o_orderpriority", "o_orderstatus").agg(F.count("*").alias("n"), F.grouping_id().alias("g"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def op_rollup_lineitem(spark: SparkSession, sf: str) -> DataFrame:
    return t(spark, sf, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
def op_anti_join_customers(spark: SparkSession, sf: str) -> DataFrame:
    return t(spark, sf, "customer").join(t(spark, sf, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)")
def op_semi_join_customers(spark: SparkSession, sf: str) -> DataFrame:
    return t(spark, sf, "customer").join(t(spark, sf, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@query("SELECT n_nationkey, count(s_suppkey) AS n FROM nation LEFT JOIN supplier ON n_nationkey = s_nationkey GROUP BY 1")
def op_left_join_nations(spark: SparkSession, sf: str) -> DataFrame:
    return F.broadcast(t(spark, sf, "nation")).join(t(spark, sf, "supplier"), F.col("n_nationkey") == F.col("s_nationkey"), "left").groupBy("n_nationkey").agg(F.count("s_suppkey").alias("n"))


@query("SELECT coalesce(c_nationkey, s_nationkey) AS nation, count(DISTINCT c_custkey) AS c, count(DISTINCT s_suppkey) AS s FROM customer FULL JOIN supplier ON c_nationkey = s_nationkey GROUP BY 1")
def op_full_join_nations(spark: SparkSession, sf: str) -> DataFrame:
    c, s = t(spark, sf, "customer"), t(spark, sf, "supplier")
    return c.join(s, F.col("c_nationkey") == F.col("s_nationkey"), "full").groupBy(F.coalesce("c_nationkey", "s_nationkey").alias("nation")).agg(F.count_distinct("c_custkey").alias("c"), F.count_distinct("s_suppkey").alias("s"))


@query("SELECT o_custkey, o_orderkey, row_number() OVER w AS rn, lag(o_orderkey) OVER w AS prev, max(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS top FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def op_window_orders(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return t(spark, sf, "orders").select("o_custkey", "o_orderkey", F.row_number().over(w).alias("rn"), F.lag("o_orderkey").over(w).alias("prev"), F.max("o_totalprice").over(w.rowsBetween(Window.unboundedPreceding, -1)).alias("top"))


@query("SELECT o_orderpriority, o_orderkey, o_totalprice FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3")
def op_top_k_orders(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return t(spark, sf, "orders").withColumn("r", F.row_number().over(w)).filter("r <= 3").select("o_orderpriority", "o_orderkey", "o_totalprice")


@query("SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier")
def op_intersect_nations(spark: SparkSession, sf: str) -> DataFrame:
    return t(spark, sf, "customer").select(F.col("c_nationkey").alias("k")).intersect(t(spark, sf, "supplier").select("s_nationkey"))


@query("SELECT l_linenumber AS k FROM lineitem EXCEPT ALL SELECT CAST(p_size AS INT) FROM part")
def op_except_all(spark: SparkSession, sf: str) -> DataFrame:
    return t(spark, sf, "lineitem").select(F.col("l_linenumber").alias("k")).exceptAll(t(spark, sf, "part").select(F.col("p_size").cast("int")))


@query("SELECT e.event_id, max(o.event_id) AS last_purchase FROM events e LEFT JOIN events o ON o.user_id = e.user_id AND o.event_id < e.event_id AND o.event_type = e.event_type GROUP BY 1")
def op_as_of_events(spark: SparkSession, sf: str) -> DataFrame:
    """For each event, the same user's latest earlier one of its type: an as-of join as one window, without a range join."""
    w = Window.partitionBy("user_id", "event_type").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1)
    return t(spark, sf, "events").select("event_id", F.max("event_id").over(w).alias("last_purchase"))


@query("SELECT o_orderkey, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey AND l_shipdate >= o_orderdate AND l_shipdate < o_orderdate + INTERVAL 30 DAY GROUP BY 1")
def op_range_join_shipments(spark: SparkSession, sf: str) -> DataFrame:
    o, li = t(spark, sf, "orders").select("o_orderkey", "o_orderdate"), t(spark, sf, "lineitem").select("l_orderkey", "l_shipdate")
    within = (F.col("l_shipdate") >= F.col("o_orderdate")) & (F.col("l_shipdate") < F.col("o_orderdate") + F.expr("INTERVAL 30 DAYS"))
    return o.join(li, (F.col("o_orderkey") == F.col("l_orderkey")) & within).groupBy("o_orderkey").agg(F.count("*").alias("n"))


@query("SELECT n_nationkey, md5(n_name) AS h, CAST(bit_count(n_nationkey) AS INT) AS ones, lower(trim(n_name)) AS low, substr(n_name, 1, 4) AS head FROM nation")
def op_scalar_nation(spark: SparkSession, sf: str) -> DataFrame:
    return t(spark, sf, "nation").select("n_nationkey", F.md5("n_name").alias("h"), F.bit_count("n_nationkey").alias("ones"), F.lower(F.trim("n_name")).alias("low"), F.substring("n_name", 1, 4).alias("head"))


def queries() -> dict[str, Query]:
    from pairlens import studies

    return _found | studies.queries()


def oracle_sql() -> dict[str, str]:
    from pairlens import studies

    return _sql | studies.oracle_sql()


__all__ = ["ORD", "oracle_sql", "queries"]
