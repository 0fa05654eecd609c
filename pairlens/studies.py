"""Queries that run the engine itself: discovery, upkeep under change, baselines, and the studies of quality, rows, columns and eps.

Where the same draws can be made in SQL, the SQL goes through all steps: draws, tallies, the distribution of p (by Simpson's rule), the criterion, and emission.
"""

from __future__ import annotations

import time
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairlens.functions import posterior
from pairlens.functions.predicates import PredicateSpace, predicate_space
from pairlens.operators import baselines, classify, dependence, draws, evidence, graph, lattice
from pairlens.plans import dynamic
from pairlens.plans.profiler import SamplingProfiler, emitted, valid_dcs, words_of
from pairlens.plans.session import ProfileSession
from pairlens.plans.state import Candidate, ProfileState
from pairlens.queries import CONVERSATIONS, DOCUMENTS, NATION, PART, POOL, S, _draws_sql, _h, _level_sql, _long_sql, _pairs_of, _source, _values, t
from pairlens.sources import tables
from pairlens.sources.rows import ORD, RowSource
from pairlens.sources.shared import shared_path
from pairlens.streaming.service import ProfileService

Query = Callable[[SparkSession, str], DataFrame]
_found: dict[str, Query] = {}
_sql: dict[str, str] = {}
N = 8192
Z, MINIMUM = 4, 10


def query(sql: str | None = None):
    def add(f: Query) -> Query:
        put(f.__name__, f, sql)
        return f

    return add


def put(name: str, f: Query, sql: str | None = None) -> None:
    _found[name] = f
    if sql:
        _sql[name] = sql


def queries() -> dict[str, Query]:
    return dict(_found)


def oracle_sql() -> dict[str, str]:
    return dict(_sql)


# ---- the distribution of p in SQL


def _p_below_sql(eps: str, n: str = "n", k: str = "k", steps: int = 4000) -> str:
    """Pr(p <= eps) of Beta(k + 1/2, n - k + 1/2): Simpson's rule over u with p = sin(u)^2."""
    ln_b = f"(lgamma({k} + 0.5) + lgamma({n} - {k} + 0.5) - lgamma({n} + 1.0))"
    h = f"(asin(sqrt({eps})) / {steps})"
    f = f"CASE WHEN i = 0 THEN CASE WHEN {k} = 0 THEN exp(-{ln_b}) ELSE 0 END ELSE exp(2 * {k} * ln(sin(i * {h})) + 2 * ({n} - {k}) * ln(cos(i * {h})) - {ln_b}) END"
    return f"list_sum(list_transform(range(0, {steps} + 1), lambda i: CASE WHEN i IN (0, {steps}) THEN 1 WHEN i % 2 = 1 THEN 4 ELSE 2 END * {f})) * 2 * {h} / 3"


@query(f"SELECT b1, n, k, round(p, 6) + 0.0 AS p_le_eps, CASE WHEN p >= 0.95 THEN 'BELOW' WHEN p <= 0.05 THEN 'ABOVE' ELSE 'OPEN' END AS decision FROM (SELECT *, {_p_below_sql('0.01')} AS p FROM ({_level_sql('part', 1)}))")
def posterior_tails_part(spark: SparkSession, sf: str) -> DataFrame:
    from pairlens.queries import _level

    out = posterior.posterior(_level("part", 1)(spark, sf), 0.01)
    return out.select("b1", "n", "k", (F.round("p_le_eps", 6) + 0.0).alias("p_le_eps"), "decision")


@query(f"SELECT b1, 0.025 AS below_lo, 0.975 AS below_hi FROM ({_level_sql('part', 1)})".replace("0.025", "0.025::DOUBLE").replace("0.975", "0.975::DOUBLE"))
def posterior_intervals_part(spark: SparkSession, sf: str) -> DataFrame:
    """The interval's ends put back into the distribution, by the functions registered for SQL."""
    from pairlens.queries import _level

    posterior.register(spark)
    rows = posterior.posterior(_level("part", 1)(spark, sf), 0.01)
    return rows.select("b1", F.round(F.expr("beta_cdf(n, k, lo)"), 6).alias("below_lo"), F.round(F.expr("beta_cdf(n, k, hi)"), 6).alias("below_hi"))


# ---- M13, M8 to M10: discovery to sets of two, the same in SQL


def _exact_steps(space: PredicateSpace, eps: float, **more) -> SamplingProfiler:
    """Every candidate takes the same N draws, so that SQL can follow."""
    return SamplingProfiler(space, eps, first_draws=N, max_draws=N, gate_draws=N, max_level=2, minimal=False, prefetch=N, **more)


def _canonical_pairs(space: PredicateSpace) -> list[tuple[int, int]]:
    return [(i, j) for i, j in _pairs_of(space) if space.canonical(1 << i | 1 << j) == 1 << i | 1 << j]


def _discover2_sql(name: str, eps: float, criterion: bool = True, gate: bool = True) -> str:
    space = {"part": PART, "documents": DOCUMENTS, "conversations": CONVERSATIONS}[name]
    single = [(i, space.canonical(1 << i).bit_length() - 1, space.text(1 << i)) for i in range(len(space))]
    pairs = [(i, j, space.text(1 << i | 1 << j)) for i, j in _canonical_pairs(space)]
    table = {"part": "part", "documents": "documents"}.get(name, "(SELECT conv_id, turn, role, row_number() OVER (ORDER BY conv_id, turn, role) - 1 AS ord FROM conversations)")
    cells = "k + 0.5::DOUBLE AS a, x.v + 1.0::DOUBLE AS kp, y.v + 1.0::DOUBLE AS kq, n + 2.0::DOUBLE AS kr"
    lowering = f"(kp * kq / kr >= {MINIMUM} AND -(ln(a) - ln(kp) - ln(kq) + ln(kr)) >= {Z} * sqrt(greatest(1 / a - 1 / kp - 1 / kq + 2 * a / (kp * kq) - 1 / kr, 1e-12)))" if criterion else "true"
    return (
        f"WITH {_draws_sql(table, N)}, {_long_sql(name, N)}, one(b, canon, txt) AS (VALUES {_values(single)}), two(p, q, txt) AS (VALUES {_values(pairs)}), "
        f"c AS (SELECT bit, count(*) AS k FROM el GROUP BY 1), k1 AS (SELECT b, canon, txt, coalesce(k, 0) AS k, {N} AS n FROM one LEFT JOIN c ON c.bit = one.b), "
        "k1c AS (SELECT o.b, o.txt, o.b = o.canon AS own, o.k AS v, z.k, z.n FROM k1 o JOIN k1 z ON z.b = o.canon), "
        f"p1 AS (SELECT *, {_p_below_sql(str(eps))} AS pb FROM k1c), "
        "open1 AS (SELECT b, v FROM p1 WHERE NOT (pb >= 0.95 AND k = 0)), "
        "c2 AS (SELECT a.bit AS i, b.bit AS j, count(*) AS k FROM el a JOIN el b ON a.draw_no = b.draw_no AND a.bit < b.bit GROUP BY 1, 2), "
        f"k2 AS (SELECT p, q, txt, coalesce(k, 0) AS k, {N} AS n FROM two LEFT JOIN c2 ON i = p AND j = q), "
        f"e2 AS (SELECT txt, k, n, {cells} FROM k2 JOIN open1 x ON x.b = p JOIN open1 y ON y.b = q), "
        f"p2 AS (SELECT *, {_p_below_sql(str(eps))} AS pb FROM e2) "
        f"SELECT txt AS dc, 1::INT AS level, n::BIGINT AS n, k::BIGINT AS k FROM p1 WHERE own AND pb >= 0.95 UNION ALL SELECT txt, 2::INT, n::BIGINT, k::BIGINT FROM p2 WHERE pb >= 0.95 AND {lowering}"
    )


def _discover2(name: str, eps: float, **more) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        source, space = _source(spark, sf, name)
        state = _exact_steps(space, eps, **more).fit(source)
        return valid_dcs(spark, state, minimal=False, reduce=False).select("dc", "level", "n", "k")

    return run


for _n, _e in (("part", 0.01), ("part", 0.2), ("documents", 0.001), ("conversations", 0.07)):
    put(f"discover_steps_{_n}_{str(_e)[2:]}", _discover2(_n, _e), _discover2_sql(_n, _e))
put("discover_steps_without_criterion", _discover2("part", 0.01, criterion=False, gate="off"), _discover2_sql("part", 0.01, False))


# ---- M15 to M17, V11, V12, V15: upkeep, by the functions that users call

_PAIRS = [["x.p_partkey < y.p_partkey", "x.p_retailprice > y.p_retailprice"], ["x.p_partkey < y.p_partkey", "x.p_retailprice < y.p_retailprice"], ["x.p_size = y.p_size", "x.p_brand != y.p_brand"]]
UPDATE_N = 4096


def _watched() -> list[int]:
    return sorted({PART.canonical(1 << i) for i in range(len(PART))} | {PART.canonical(PART.mask(p)) for p in _PAIRS})


def _started(spark: SparkSession, df: DataFrame, n: int) -> tuple[SamplingProfiler, ProfileState]:
    """A profile of the rows of key 0..n - 1 with the watched sets as candidates, each with UPDATE_N draws."""
    p = SamplingProfiler(PART, 0.2, first_draws=UPDATE_N, max_draws=UPDATE_N, gate_draws=UPDATE_N, max_level=1, prefetch=UPDATE_N)
    state = p.start(n)
    state.candidates |= {m: Candidate(m) for m in _watched()}
    return p, p.run(state, RowSource(df, n, "dense_key", "p_partkey"))


def _tallies(spark: SparkSession, state: ProfileState, level: int = 2) -> DataFrame:
    return spark.createDataFrame([(PART.text(m), state.candidates[m].n, state.candidates[m].k) for m in _watched() if m.bit_count() <= level], "dc STRING, n BIGINT, k BIGINT")


def _gone(df: DataFrame, condition) -> DataFrame:
    return df.filter(condition).select(F.col("p_partkey").alias(ORD))


STEPS = ("insert", "remove", "insert_again", "remove_again")


def _update(stop: str) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        """Insert a quarter to a half, remove every third row, insert the rest, remove the last eighth."""
        df = t(spark, sf, "part")
        r = df.count()
        n1, n2 = r // 2, 3 * r // 4
        source = lambda n: RowSource(df, n, "dense_key", "p_partkey")
        p, state = _started(spark, df, n1)
        state = dynamic.insert_batch(state, source(n2), n1, p, resume=False)
        if stop != "insert":
            state = dynamic.delete_batch(state, source(n2), _gone(df, (F.col("p_partkey") % 3 == 0) & (F.col("p_partkey") < n2)), p, resume=False)
        if stop in STEPS[2:]:
            state = dynamic.insert_batch(state, source(r), n2, p, resume=False)
        if stop == "remove_again":
            state = dynamic.delete_batch(state, source(r), _gone(df, F.col("p_partkey") >= 7 * r // 8), p, resume=False)
        return _tallies(spark, state)

    return run


def _added_sql(name: str, n1: str, n2: str, epoch: int, top: int) -> str:
    """CTE ``name`` (draw_no, rx, ry): draws over the pairs that rows n1..n2 - 1 add."""
    seed = 7 + 1_000_003 * epoch
    return (
        f"{name}_z AS (SELECT {n2} AS n2, {n1} AS n1, {n2} - {n1} AS m FROM u), {name}_a AS (SELECT *, m::HUGEINT * n1 AS s1, 2 * m::HUGEINT * n1 AS s2, (n2::HUGEINT * (n2 - 1) - n1::HUGEINT * (n1 - 1)) AS s FROM {name}_z), "
        f"{name}_g AS (SELECT i AS draw_no, {_h('i', 'r', seed)} AS r, {_h('i', 'x', seed)} AS hx, {_h('i', 'y', seed)} AS hy, a.* FROM range(0, {top}) q(i), {name}_a a), "
        f"{name}_h AS (SELECT *, CASE WHEN r < s1 * 1152921504606846976 // s THEN 'new_old' WHEN r < s2 * 1152921504606846976 // s THEN 'old_new' ELSE 'new_new' END AS region FROM {name}_g), "
        f"{name} AS (SELECT draw_no, CASE WHEN region = 'old_new' THEN hy % n1 ELSE hx % m + n1 END AS rx, CASE WHEN region = 'new_old' THEN hy % n1 WHEN region = 'old_new' THEN hx % m + n1 ELSE (hx % m + 1 + hy % (m - 1)) % m + n1 END AS ry FROM {name}_h)"
    )


def _up_sql(epoch: int) -> str:
    return f"(('0x' || substr(md5('7|{epoch}|round'), 1, 13))::BIGINT / 4503599627370496::DOUBLE)"


def _more_sql(n: str, v: str, w: str, epoch: int) -> str:
    return f"CAST(floor(({n} * ({w} - {v}))::DOUBLE / ({v})::DOUBLE + {_up_sql(epoch)}) AS BIGINT)"


def _v(n: str) -> str:
    return f"({n} * ({n} - 1))"


def _watched_sql(pairs: str, level: int = 2) -> str:
    """Tallies of the watched sets over CTE ``pairs`` (rx, ry)."""
    rows = [m for m in _watched() if m.bit_count() <= level]
    counts = ", ".join(f"count(*) FILTER ({' AND '.join(PART.predicates[b].sql() for b in PART.bits(m))}) AS k{i}" for i, m in enumerate(rows))
    lines = " UNION ALL ".join(f"SELECT '{PART.text(m)}' AS dc, n, k{i} AS k FROM w" for i, m in enumerate(rows))
    return f"w AS (SELECT count(*) AS n, {counts} FROM {pairs} JOIN part x ON x.p_partkey = rx JOIN part y ON y.p_partkey = ry) {lines}"


_U = "u AS MATERIALIZED (SELECT count(*) AS r, count(*) // 2 AS n1, 3 * count(*) // 4 AS n2, 7 * count(*) // 8 AS n3 FROM part)"
_D0 = f"d0 AS (SELECT draw_no, rx, (rx + 1 + st) % n1 AS ry FROM (SELECT i AS draw_no, {_h('i', 'x')} % n1 AS rx, {_h('i', 'y')} % (n1 - 1) AS st, n1 FROM range(0, {UPDATE_N}) q(i), u))"


def _update_sql(stop: str) -> str:
    third = lambda c: f"({c} % 3 = 0 AND {c} < n2)"
    parts = [_U, _D0, _added_sql("d1", "n1", "n2", 1, 4 * UPDATE_N), f"s1 AS (SELECT rx, ry FROM d0 UNION ALL SELECT rx, ry FROM d1, u WHERE draw_no < {_more_sql(str(UPDATE_N), _v('n1'), _v('n2'), 1)})"]
    last = "s1"
    if stop != "insert":
        parts.append(f"s2 AS MATERIALIZED (SELECT rx, ry FROM s1, u WHERE NOT {third('rx')} AND NOT {third('ry')})")
        last = "s2"
    if stop in STEPS[2:]:
        parts += [
            _added_sql("d2", "n2", "r", 2, 16 * UPDATE_N), "al AS (SELECT n2 - (n2 + 2) // 3 AS a1, n2 - (n2 + 2) // 3 + r - n2 AS a2, (SELECT count(*) FROM s2) AS have FROM u)",
            f"s3 AS MATERIALIZED (SELECT rx, ry FROM s2 UNION ALL SELECT rx, ry FROM (SELECT rx, ry, row_number() OVER (ORDER BY draw_no) AS no FROM d2, u WHERE NOT {third('rx')} AND NOT {third('ry')}), al WHERE no <= {_more_sql('have', _v('a1'), _v('a2'), 2)})",
        ]
        last = "s3"
    if stop == "remove_again":
        parts.append("s4 AS (SELECT rx, ry FROM s3, u WHERE rx < n3 AND ry < n3)")
        last = "s4"
    return f"WITH {', '.join(parts)}, {_watched_sql(last)}"


for _s in STEPS:
    put(f"update_{_s}_part", _update(_s), _update_sql(_s))


@query(
    f"WITH {_U}, {_D0}, {_added_sql('d1', 'n1', 'r', 1, 8 * UPDATE_N)}, kp AS (SELECT CAST(floor(({UPDATE_N} * {_v('n1')})::DOUBLE / {_v('r')}::DOUBLE + {_up_sql(1)}) AS BIGINT) AS kp FROM u), "
    f"s AS (SELECT rx, ry FROM d0, kp WHERE draw_no < kp UNION ALL SELECT rx, ry FROM d1, kp WHERE draw_no < {UPDATE_N} - kp), {_watched_sql('s')}"
)
def update_thinned_part(spark: SparkSession, sf: str) -> DataFrame:
    """An insertion that doubles the table, with n kept as it was: the latest old draws are counted out."""
    df = t(spark, sf, "part")
    r = df.count()
    p, state = _started(spark, df, r // 2)
    return _tallies(spark, dynamic.insert_batch(state, RowSource(df, r, "dense_key", "p_partkey"), r // 2, p, "thin_draws", resume=False))


@query(
    f"WITH {_U}, {_D0.replace('n1', 'r')}, {_added_sql('d1', 'n1', 'r', 1, UPDATE_N)}, rm AS (SELECT least({UPDATE_N}, CAST(floor({UPDATE_N} * (1 - {_v('n1')}::DOUBLE / {_v('r')}::DOUBLE) + {_up_sql(1)}) AS BIGINT)) AS rm FROM u), "
    f"b AS (WITH {_watched_sql('d0', 1)}), s AS (SELECT rx, ry FROM d1, rm WHERE draw_no < rm), g AS (WITH {_watched_sql('s', 1)}) SELECT b.dc, b.n - rm AS n, greatest(0, least(b.k - g.k, b.n - rm)) AS k FROM b JOIN g USING (dc), rm"
)
def update_subtract_part(spark: SparkSession, sf: str) -> DataFrame:
    """The last half is removed, its share of the sample taken off by an independent sample."""
    df = t(spark, sf, "part")
    r = df.count()
    p, state = _started(spark, df, r)
    state = dynamic.delete_batch(state, RowSource(df, r, "dense_key", "p_partkey"), _gone(df, F.col("p_partkey") >= r // 2), p, "subtract", resume=False)
    return _tallies(spark, state, 1)


@query(
    f"WITH {_U}, {_D0}, {_added_sql('d1', 'n1', 'n2', 1, 4 * UPDATE_N)}, s1 AS (SELECT rx, ry FROM d0 UNION ALL SELECT rx, ry FROM d1, u WHERE draw_no < {_more_sql(str(UPDATE_N), _v('n1'), _v('n2'), 1)}), "
    f"s2 AS MATERIALIZED (SELECT rx, ry FROM s1, u WHERE rx >= n2 - n1 AND ry >= n2 - n1), {_added_sql('d2', 'n2', 'r', 2, 32 * UPDATE_N)}, al AS (SELECT n1 AS a1, n1 + r - n2 AS a2, (SELECT count(*) FROM s2) AS have, n2 - n1 AS low FROM u), "
    f"s3 AS (SELECT rx, ry FROM s2 UNION ALL SELECT rx, ry FROM (SELECT rx, ry, row_number() OVER (ORDER BY draw_no) AS no FROM d2, al WHERE rx >= low AND ry >= low), al WHERE no <= {_more_sql('have', _v('a1'), _v('a2'), 2)}), "
    f"s4 AS (SELECT rx, ry FROM s3, u WHERE rx >= r - n1 AND ry >= r - n1), {_watched_sql('s4')}"
)
def update_window_part(spark: SparkSession, sf: str) -> DataFrame:
    """A window of half the table that slides twice."""
    df = t(spark, sf, "part")
    r = df.count()
    n1, n2 = r // 2, 3 * r // 4
    p, state = _started(spark, df, n1)
    for old, new in ((n1, n2), (n2, r)):
        state = dynamic.window_slide(state, RowSource(df, new, "dense_key", "p_partkey"), old, _gone(df, F.col("p_partkey") < new - n1), p, resume=False)
    return _tallies(spark, state)


def _resumed(spark: SparkSession, sf: str) -> tuple[SamplingProfiler, RowSource, ProfileState, list[dict]]:
    df = t(spark, sf, "part")
    r = df.count()
    n1 = r // 2
    space = predicate_space(df)
    p = SamplingProfiler(space, [0.2, 0.01])
    source = lambda n: RowSource(df, n, "dense_key", "p_partkey")
    log, state = [], None
    for step in ("load", "insert", "remove"):
        began, draws_before = time.time(), state.physical_draws if state else 0
        if step == "load":
            new = p.fit(source(n1))
        elif step == "insert":
            new = dynamic.insert_batch(state, source(r), n1, p)
        else:
            new = dynamic.delete_batch(state, source(r), _gone(df, F.col("p_partkey") % 5 == 0), p)
        d = dynamic.diff(state, new, 0.2) if state else {"added": [p.space.text(c.mask) for c in emitted(new, 0.2)], "dropped": [], "kept": []}
        state = new
        log.append({"step": step, "rows": state.n_alive, "draws": state.physical_draws - draws_before, "seconds": time.time() - began, **{k: len(v) for k, v in d.items()}})
    return p, source(r), state, log


@query()
def update_profile_part(spark: SparkSession, sf: str) -> DataFrame:
    """The constraints at eps 0.2 after half of part was profiled, the other half inserted and every fifth row removed."""
    return valid_dcs(spark, _resumed(spark, sf)[2], 0.2)


@query()
def update_times_part(spark: SparkSession, sf: str) -> DataFrame:
    """Seconds and draws of an insertion and a removal, against starting over and against exact upkeep of all evidence (which gives up beyond its pairs)."""
    p, source, state, log = _resumed(spark, sf)
    began = time.time()
    again = dynamic.rebuild_on_change(p, source)
    log.append({"step": "rebuild", "rows": source.n_rows, "draws": again.physical_draws, "seconds": time.time() - began, "added": 0, "dropped": 0, "kept": len(emitted(again, 0.2))})
    rows, n, began = source.df.withColumn("__row", F.col("p_partkey")).select("__row", *p.space.columns), source.n_rows, time.time()
    if n * n <= baselines.MAX_PAIRS:
        inc = baselines.IncrementalEvidence(p.space)
        inc.insert(rows.filter(F.col("p_partkey") < n // 2)).count()
        began = time.time()
        inc.insert(rows.filter(F.col("p_partkey") >= n // 2)).count()
        log.append({"step": "exact upkeep, insert", "rows": n, "draws": n * (n - 1) - (n // 2) * (n // 2 - 1), "seconds": time.time() - began, "added": 0, "dropped": 0, "kept": 0})
    else:
        log.append({"step": "exact upkeep, insert", "rows": n, "draws": n * (n - 1) - (n // 2) * (n // 2 - 1), "seconds": None, "added": 0, "dropped": 0, "kept": 0})
    return spark.createDataFrame([(x["step"], x["rows"], x["draws"], x["seconds"], x["added"], x["dropped"], x["kept"]) for x in log], "step STRING, rows BIGINT, pairs BIGINT, seconds DOUBLE, added INT, dropped INT, kept INT")


# ---- B1 to B4: classical discovery to sets of two, the same in SQL


def _classical_sql(space: PredicateSpace, table: str, key: str, eps: float) -> str:
    single = [(i, space.canonical(1 << i).bit_length() - 1, space.text(1 << i)) for i in range(len(space))]
    pairs = [(i, j, space.text(1 << i | 1 << j)) for i, j in _canonical_pairs(space)]
    cases = ", ".join(f"CASE WHEN {p.sql()} THEN {i} END" for i, p in enumerate(space.predicates))
    return (
        f"WITH pr AS (SELECT row_number() OVER () AS no, list_filter([{cases}], lambda v: v IS NOT NULL) AS bits FROM {table} x JOIN {table} y ON x.{key} <> y.{key}), g AS (SELECT bits, count(*) AS c FROM pr GROUP BY 1), "
        f"t AS (SELECT sum(c) AS n FROM g), one(b, canon, txt) AS (VALUES {_values(single)}), two(p, q, txt) AS (VALUES {_values(pairs)}), "
        "k1 AS (SELECT b, canon, txt, coalesce(sum(c) FILTER (list_contains(bits, b)), 0) AS k FROM one, g GROUP BY ALL), k2 AS (SELECT p, q, txt, coalesce(sum(c) FILTER (list_contains(bits, p) AND list_contains(bits, q)), 0) AS k FROM two, g GROUP BY ALL), "
        f"v AS (SELECT b FROM k1, t WHERE k <= {eps} * n) "
        f"SELECT txt AS dc, 1::INT AS level, k::BIGINT AS k, n::BIGINT AS n FROM k1, t WHERE b = canon AND k <= {eps} * n UNION ALL SELECT txt, 2::INT, k::BIGINT, n::BIGINT FROM k2, t WHERE k <= {eps} * n AND p NOT IN (SELECT b FROM v) AND q NOT IN (SELECT b FROM v)"
    )


def _classical(space: PredicateSpace, table: str, eps: float) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        found = baselines.EvidenceCover(space, eps, max_level=2).fit(t(spark, sf, table))
        return spark.createDataFrame([(space.text(f.mask), f.mask.bit_count(), f.k, f.n) for f in found], "dc STRING, level INT, k BIGINT, n BIGINT")

    return run


put("classical_exact_nation", _classical(NATION, "nation", 0.0), _classical_sql(NATION, "nation", "n_nationkey", 0.0))
put("classical_eps_nation", _classical(NATION, "nation", 0.1), _classical_sql(NATION, "nation", "n_nationkey", 0.1))
put("classical_eps_supplier", _classical(S, "supplier", 0.01), _classical_sql(S, "supplier", "s_suppkey", 0.01))
put("classical_eps_part", _classical(PART, "part", 0.01), _classical_sql(PART, "part", "p_partkey", 0.01))
_G1_DCS = [["x.p_partkey < y.p_partkey", "x.p_retailprice > y.p_retailprice"], ["x.p_partkey = y.p_partkey"], ["x.p_size = y.p_size", "x.p_brand = y.p_brand"]]


@query(
    " UNION ALL ".join(f"SELECT '{PART.text(PART.mask(d))}' AS dc, count(*) FILTER ({' AND '.join(PART.predicates[b].sql() for b in PART.bits(PART.mask(d)))}) AS k, count(*) AS n FROM part x JOIN part y ON x.p_partkey <> y.p_partkey" for d in _G1_DCS)
)
def point_estimates_part(spark: SparkSession, sf: str) -> DataFrame:
    """Shares of given sets over all pairs."""
    found = baselines.AllPairs(PART, 1.0).fit(t(spark, sf, "part"), [PART.mask(d) for d in _G1_DCS])
    return spark.createDataFrame([(PART.text(f.mask), f.k, f.n) for f in found], "dc STRING, k BIGINT, n BIGINT")


# ---- W1: ten pairs against a thousand

_A, _B = "x.turn = y.turn", "x.role != y.role"
REPLICAS = 200


def _ten_or_thousand_sql() -> str:
    pa, pb = CONVERSATIONS.predicates[CONVERSATIONS.bits(CONVERSATIONS.mask([_A]))[0]].sql(), CONVERSATIONS.predicates[CONVERSATIONS.bits(CONVERSATIONS.mask([_B]))[0]].sql()
    table = "(SELECT conv_id, turn, role, row_number() OVER (ORDER BY conv_id, turn, role) - 1 AS ord FROM conversations)"
    low = f"(kp * kq / kr >= {MINIMUM} AND -(ln(a) - ln(kp) - ln(kq) + ln(kr)) >= 1.645 * sqrt(greatest(1 / a - 1 / kp - 1 / kq + 2 * a / (kp * kq) - 1 / kr, 1e-12)))"
    return (
        f"WITH {_draws_sql(table, 1000 * REPLICAS)}, h AS (SELECT draw_no // 1000 AS rep, draw_no % 1000 AS i, {pa} AS a, {pb} AS b FROM pr JOIN {table} x ON x.ord = rx JOIN {table} y ON y.ord = ry), "
        "c AS (SELECT size AS n, rep, count(*) FILTER (a) AS ka, count(*) FILTER (b) AS kb, count(*) FILTER (a AND b) AS k FROM h, (VALUES (10), (100), (1000)) s(size) WHERE i < size GROUP BY 1, 2), "
        f"d AS (SELECT n, {_p_below_sql('0.1')} >= 0.95 AS below, {low} AS lowers FROM (SELECT n, k, k + 0.5::DOUBLE AS a, ka + 1.0::DOUBLE AS kp, kb + 1.0::DOUBLE AS kq, n + 2.0::DOUBLE AS kr FROM c)) "
        "SELECT n::INT AS n, round(avg(below::INT), 6) AS share_below, round(avg(lowers::INT), 6) AS share_lowering FROM d GROUP BY n"
    )


@query(_ten_or_thousand_sql())
def worked_example_conversations(spark: SparkSession, sf: str) -> DataFrame:
    """Over many samples: how often 10, 100 and 1,000 pairs decide that p < 0.1 and that each of two predicates lowers the other."""
    source, space = _source(spark, sf, "conversations")
    words, _ = words_of(source, draws.draw_pairs(spark, source.n_rows, 0, 1000 * REPLICAS), space, 0, 1000 * REPLICAS)
    bits = space.bits(space.mask([_A, _B]))
    hit = np.stack([(words[:, 0] >> b & 1).astype(bool) for b in bits], 1).reshape(REPLICAS, 1000, 2)
    rows = []
    for n in (10, 100, 1000):
        x = hit[:, :n]
        counts = np.stack([np.full(REPLICAS, n), x[..., 0].sum(1), x[..., 1].sum(1), x.all(2).sum(1)], 1)
        below = posterior.p_below(counts[:, 0], counts[:, 3], 0.1) >= 0.95
        rows.append((n, round(float(below.mean()), 6), round(float(dependence.judge(counts, 1.645).lowering.mean()), 6)))
    return spark.createDataFrame(rows, "n INT, share_below DOUBLE, share_lowering DOUBLE")


# ---- C1 to C3, W2: quality over several tables and eps

#: What is true in the tables by their making: keys and near-keys by the expected share of agreeing pairs, and the relations that hold.
TRUTH = {
    "part": {0.01: ["x.p_partkey = y.p_partkey", "x.p_retailprice = y.p_retailprice"], 0.001: ["x.p_partkey = y.p_partkey", "x.p_retailprice = y.p_retailprice"]},
    "events": {0.01: ["x.event_id = y.event_id", "x.ts = y.ts", "x.user_id = y.user_id", "x.value = y.value", "x.event_id < y.event_id and x.ts > y.ts"], 0.1: ["x.event_id = y.event_id", "x.ts = y.ts", "x.user_id = y.user_id", "x.value = y.value", "x.event_id < y.event_id and x.ts > y.ts"]},
    "conversations": {0.07: ["x.conv_id = y.conv_id", "x.turn = y.turn and x.role != y.role"]},
    "documents": {0.001: ["x.doc_id = y.doc_id", "x.text = y.text", "x.n_chars = y.n_chars"]},
    "orders": {0.01: ["x.o_orderkey = y.o_orderkey", "x.o_custkey = y.o_custkey", "x.o_totalprice = y.o_totalprice", "x.o_orderdate = y.o_orderdate"]},
}
_DROP = {"events": ("props",), "conversations": ("text",)}


def _equivalent(space: PredicateSpace, found: int, true: int) -> bool:
    """Whether two sets say the same but for mirror images and the strictness of an order: a spelling of the true relation."""
    return any(m is not None and (space.implied_by(m, found) or space.implied_by(found, m)) and m.bit_count() == found.bit_count() for m in (true, space.mirror(true)))


def _quality(space: PredicateSpace, found: list[int], truth: list[str]) -> tuple[int, int, int, float | None, float]:
    true = [space.mask(x.split(" and ")) for x in truth]
    right = sum(any(_equivalent(space, f, m) for m in true) for f in found)
    hit = sum(any(_equivalent(space, f, m) for f in found) for m in true)
    return len(found), len(true), right, right / len(found) if found else None, hit / len(true)


@query()
def quality_by_method(spark: SparkSession, sf: str) -> DataFrame:
    """Precision and recall of the sampling profiler and of classical validity on as many pairs, against what is true of the tables."""
    rows = []
    for name, by_eps in TRUTH.items():
        df = t(spark, sf, name).drop(*_DROP.get(name, ()))
        source, space = RowSource.of(df, "file_row"), predicate_space(df)
        state = SamplingProfiler(space, sorted(by_eps, reverse=True)).fit(source)
        for eps, truth in by_eps.items():
            rows.append((name, eps, "sampling", *_quality(space, [c.mask for c in emitted(state, eps)], truth)))
            try:
                classic = [f.mask for f in baselines.SampledClassic(space, 65_536, eps).fit(source)]
                rows.append((name, eps, "classical", *_quality(space, classic, truth)))
            except baselines.GaveUp:
                rows.append((name, eps, "classical gave up", 0, len(truth), 0, None, 0.0))
    df = spark.createDataFrame(rows, "relation STRING, eps DOUBLE, method STRING, n_found INT, n_true INT, n_right INT, precision DOUBLE, recall DOUBLE")
    return df.withColumn("f1", F.try_divide(2 * F.col("precision") * F.col("recall"), F.col("precision") + F.col("recall")))


@query()
def null_control_lineitem(spark: SparkSession, sf: str) -> DataFrame:
    """C11: on columns that are independent by their making, related pairs of predicates over 20 seeds, by guard and error."""
    df = t(spark, sf, "lineitem").select("l_linenumber", "l_quantity", "l_discount", "l_tax", "l_returnflag", "l_linestatus")
    source, space = RowSource.of(df, "file_row"), predicate_space(df)
    pairs = _canonical_pairs(space)
    n, seeds = 16_384, 20
    d = draws.draw_pairs(spark, source.n_rows, 0, n * seeds, 11)
    words, valid = words_of(source, d, space, 0, n * seeds)
    out = {}
    for s in range(seeds):
        maps = evidence.Bitmaps(len(space))
        maps.append(words[s * n : (s + 1) * n], valid[s * n : (s + 1) * n])
        memo: dict = {}
        counts = np.array([maps.cells([i, j], 0, n, memo) for i, j in pairs])
        for guard in (0.0, 10.0, 40.0):
            for error in ("shared", "independent"):
                got = dependence.judge(counts, 4.0, error, guard)
                a, b = out.get((guard, error), (0, 0))
                out[guard, error] = a + int(got.related.sum()), b + len(pairs)
    return spark.createDataFrame([(g, e, a, b) for (g, e), (a, b) in out.items()], "guard DOUBLE, error STRING, related INT, tested INT")


# ---- W3, W4, W12, C4, C5, C9, C10


@query()
def eps_sweep_part(spark: SparkSession, sf: str) -> DataFrame:
    """How draws follow eps, and not rows: the same table at several eps, and for each the draws that a set without hits needs."""
    source, space = _source(spark, sf, "part")
    rows = []
    for eps in (0.1, 0.01, 0.001, 0.0001):
        state = SamplingProfiler(space, eps, max_level=1, first_draws=64, max_draws=1 << 17).fit(source)
        c = state.candidates[space.mask(["x.p_partkey = y.p_partkey"])]
        rows.append((eps, posterior.draws_for_zero(eps, 0.95), c.n, c.status, state.pair_evaluations, len(emitted(state, eps))))
    return spark.createDataFrame(rows, "eps DOUBLE, draws_for_zero BIGINT, key_draws BIGINT, key_status STRING, pair_evaluations BIGINT, n_dcs INT")


def replicated(df: DataFrame, keys: list[str], times: int) -> DataFrame:
    """The table so many times over, with its keys shifted so that copies don't meet."""
    top = df.agg(*[(F.max(k) + 1).alias(k) for k in keys]).first()
    copies = df.crossJoin(F.broadcast(df.sparkSession.range(times).withColumnRenamed("id", "__copy")))
    return copies.withColumns({k: F.col(k) + F.col("__copy") * F.lit(top[k]) for k in keys}).drop("__copy")


@query()
def row_scaling_lineitem(spark: SparkSession, sf: str) -> DataFrame:
    """Cost against rows: a sixteenth, a quarter, all of lineitem, and eight times as much. Draws, jobs and state stay; only the scan grows."""
    df = t(spark, sf, "lineitem")
    path = shared_path(spark, "lineitem8")
    replicated(df, ["l_orderkey", "l_partkey", "l_suppkey"], 8).write.parquet(path)
    rows = []
    for times, data in ((0.0625, df), (0.25, df), (1.0, df), (8.0, spark.read.parquet(path))):
        source = RowSource.of(data, "file_row")
        n = max(2, int(source.n_rows * min(times, 1)))
        source = RowSource(source.df, n, source.mode, None, source.files)
        began = time.time()
        state = SamplingProfiler(predicate_space(df), 0.01, max_level=2).fit(source)
        rows.append((n, state.physical_draws, state.options.get("fetch_jobs", 0), state.pair_evaluations, len(state.candidates), sum(8 * len(c.counts) for c in state.candidates.values()), len(emitted(state)), time.time() - began))
    return spark.createDataFrame(rows, "rows BIGINT, draws BIGINT, scans INT, pair_evaluations BIGINT, candidates INT, state_bytes BIGINT, n_dcs INT, seconds DOUBLE")


WIDTHS, CLASSICAL_WIDTHS = (5, 10, 15, 20, 25, 30, 37), (5, 15)


@query()
def column_scaling_j3(spark: SparkSession, sf: str) -> DataFrame:
    """Cost against columns on the seven-way star: sets looked at with the gate and in the whole lattice, and whether the classical method, on as many pairs, gives up (it is run at some widths; beyond MAX_ATTRIBUTES it refuses)."""
    wide = tables.joined(spark, sf, "j3")
    wide = wide.select(*wide.columns[: max(WIDTHS)])
    source = RowSource.of(wide, "pool", pool_size=POOL, folder=shared_path(spark, "j3"))
    rows = []
    for w in WIDTHS:
        space = predicate_space(wide, columns=wide.columns[:w])
        began = time.time()
        state = SamplingProfiler(space, 0.01, first_draws=8192, max_draws=16_384, gate_draws=16_384, prefetch=16_384, gate="all_parents").fit(source)
        seconds = time.time() - began
        try:
            began = time.time()
            classic = len(baselines.SampledClassic(space, 16_384, 0.01, max_sets=100_000).fit(source)) if w in CLASSICAL_WIDTHS else None
            classic_seconds = time.time() - began if classic is not None else None
        except baselines.GaveUp:
            classic = classic_seconds = None
        gave_up = w > baselines.MAX_ATTRIBUTES or w in CLASSICAL_WIDTHS and classic is None
        rows.append((w, len(space), len(state.candidates), lattice.lattice_size(space, 2) + lattice.lattice_size(space, 3), state.truncated, len(emitted(state)), seconds, classic, classic_seconds, gave_up))
    return spark.createDataFrame(rows, "columns INT, predicates INT, candidates INT, lattice BIGINT, truncated BOOLEAN, n_dcs INT, seconds DOUBLE, classical_dcs INT, classical_seconds DOUBLE, classical_gave_up BOOLEAN")


# ---- V16: focused tallies


@query(
    "WITH g AS (SELECT n_chars, count(*) AS c FROM documents GROUP BY 1 HAVING count(*) > 1), p AS (SELECT x.lang <> y.lang AS d FROM documents x JOIN documents y ON x.n_chars = y.n_chars AND x.doc_id <> y.doc_id) "
    "SELECT 4096::BIGINT AS n, true AS within FROM p HAVING count(*) > 0"
)
def focused_tally_documents(spark: SparkSession, sf: str) -> DataFrame:
    """p(lang differs | n_chars agrees) by draws among agreeing pairs: the tally's interval against the exact share."""
    df = t(spark, sf, "documents").select("doc_id", "n_chars", "lang")
    k, n = draws.focused_tally(df, ["n_chars"], "doc_id", "x.lang != y.lang", 4096)
    same = df.groupBy("n_chars").agg(F.count("*").alias("c")).agg(F.sum(F.col("c") * (F.col("c") - 1))).first()[0] or 0
    both = df.groupBy("n_chars", "lang").agg(F.count("*").alias("c")).agg(F.sum(F.col("c") * (F.col("c") - 1))).first()[0] or 0
    lo, hi = posterior.interval(n, k, 0.999999)
    exact = (same - both) / same if same else None
    return spark.createDataFrame([(n, bool(lo <= exact <= hi))] if n else [], "n BIGINT, within BOOLEAN")


# ---- M18 to M22, W5 to W11: uses, from discovered constraints


def _views(spark: SparkSession, sf: str, name: str, eps: float, drop: tuple[str, ...] = (), key: str | None = None) -> DataFrame:
    """Classified constraints of a profile in which keys don't hide dependencies."""
    df = (tables.joined(spark, sf, name) if name.startswith("j") else t(spark, sf, name)).drop(*drop)
    source = RowSource.of(df, "pool", pool_size=POOL, folder=shared_path(spark, name)) if name.startswith("j") else RowSource.of(df, "file_row")
    state = SamplingProfiler(predicate_space(df), eps, minimal="by_class").fit(source)
    found = emitted(state)
    effects = spark.createDataFrame([(i, float(c.effect), c.n, c.k) for i, c in enumerate(found)], "dc_id INT, effect DOUBLE, n BIGINT, k BIGINT")
    return classify.classify(classify.dc_table(spark, [state.space.text(c.mask) for c in found])).join(effects, "dc_id")


@query()
def dependencies_discovered(spark: SparkSession, sf: str) -> DataFrame:
    """Keys, functional and order dependencies found in documents with labels, events and conversations."""
    out = None
    for name, eps, drop in (("j2", 0.01, ()), ("events", 0.01, ("props",)), ("conversations", 0.07, ("text",))):
        rows = _views(spark, sf, name, eps, drop).select(F.lit(name).alias("relation"), "kind", F.array_join("lhs", ",").alias("lhs"), F.array_join("rhs", ",").alias("rhs"), "n", "k", "effect")
        out = rows if out is None else out.unionByName(rows)
    return out


@query()
def associations_discovered(spark: SparkSession, sf: str) -> DataFrame:
    return graph.associations(_views(spark, sf, "events", 0.01, ("props",))).select("a", "b", "n_dcs", F.array_join("kinds", ",").alias("kinds"), "best_effect")


@query("SELECT * FROM (VALUES ('upload_parquet', true), ('upload_csv', true), ('upload_json', true)) v(upload, finds_the_key)")
def upload_formats(spark: SparkSession, sf: str) -> DataFrame:
    """W11: one table brought in as Parquet, CSV and JSON by path."""
    df, root, rows = t(spark, sf, "supplier"), shared_path(spark, "upload"), []
    for kind in ("parquet", "csv", "json"):
        path = f"{root}/supplier.{kind}"
        (df.write.option("header", True).csv(path) if kind == "csv" else df.write.format(kind).save(path))
        s = ProfileSession(spark, path, f"{root}/session-{kind}", eps=0.15, schema=df.schema, max_level=2, max_draws=4096, prefetch=4096)
        rows.append((f"upload_{kind}", "x.s_suppkey = y.s_suppkey" in s.texts()))
    return spark.createDataFrame(rows, "upload STRING, finds_the_key BOOLEAN")


@query("SELECT 1 AS path_at, 'n_name' AS attribute UNION ALL SELECT 2, 'n_nationkey' UNION ALL SELECT 3, 'n_regionkey' UNION ALL SELECT 4, 'r_name'")
def shortest_path_nation(spark: SparkSession, sf: str) -> DataFrame:
    from pairlens.queries import _fixture

    path = graph.shortest_path(graph.associations(_fixture(spark)), "n_name", "r_name")
    return spark.createDataFrame(list(enumerate(path, 1)), "path_at INT, attribute STRING")


@query("WITH u AS (SELECT count(*) AS n FROM events) SELECT n AS rows_in, n - n // 4 AS rows_alive, true AS event_key, true AS order_kept, true AS repeat_skipped FROM u")
def stream_replay_events(spark: SparkSession, sf: str) -> DataFrame:
    """W7: events by time in four batches, one delivered twice, then a batch that removes the first quarter; the order of event_id and ts must stay."""
    df = t(spark, sf, "events").select("event_id", "ts", "event_type", "value")
    n = df.count()
    p = SamplingProfiler(predicate_space(df), 0.01, max_level=2, max_draws=8192, gate_draws=4096, prefetch=8192)
    live = ProfileService(shared_path(spark, "live"), p, key="event_id", op="op")
    batch = lambda lo, hi, op: df.filter((F.col("event_id") >= lo) & (F.col("event_id") < hi)).withColumn("op", F.lit(op))
    cuts = [0, n // 4, n // 2, 3 * n // 4, n]
    for i, (a, b) in enumerate(zip(cuts, cuts[1:])):
        live.on_batch(batch(a, b, "insert"), i)
    before = live.on_batch(batch(0, n, "insert"), 3)
    state = live.on_batch(batch(0, n // 4, "delete"), 4)
    texts = {p.space.text(c.mask) for c in emitted(state)}
    order = any("event_id" in x and "ts" in x and " and " in x for x in texts)
    return spark.createDataFrame([(n, state.n_alive, "x.event_id = y.event_id" in texts, order, before.n_rows == n)], "rows_in BIGINT, rows_alive BIGINT, event_key BOOLEAN, order_kept BOOLEAN, repeat_skipped BOOLEAN")


# ---- S2, S14 to S19: surrounding operators


def _read_back(kind: str) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        df, path = t(spark, sf, "supplier"), f"{shared_path(spark, 'files')}/supplier.{kind}"
        (df.write.option("header", True).csv(path) if kind == "csv" else df.write.format(kind).save(path))
        return tables.read_any(spark, path, df.schema).select(*df.columns)

    return run


for _k in ("csv", "json", "orc"):
    put(f"op_read_{_k}", _read_back(_k), "SELECT * FROM supplier")


@query("SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS month, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INT) AS days, CAST(year(o_orderdate) AS INT) AS y, round(ln(1 + abs(o_totalprice)), 6) AS ln_price FROM orders")
def op_dates_orders(spark: SparkSession, sf: str) -> DataFrame:
    d = F.col("o_orderdate")
    return t(spark, sf, "orders").select("o_orderkey", F.date_trunc("month", d).cast("date").alias("month"), F.datediff(d.cast("date"), F.lit("1992-01-01").cast("date")).alias("days"), F.year(d).alias("y"), F.round(F.ln(1 + F.abs("o_totalprice")), 6).alias("ln_price"))


@query("SELECT user_id, CAST(count(*) FILTER (event_type = 'purchase') AS BIGINT) AS purchases, CAST(count(DISTINCT event_type) AS INT) AS kinds FROM events GROUP BY 1")
def op_maps_events(spark: SparkSession, sf: str) -> DataFrame:
    by = t(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("c")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "c"))).alias("m"))
    return by.select("user_id", F.coalesce(F.try_element_at("m", F.lit("purchase")), F.lit(0)).alias("purchases"), F.size(F.map_keys("m")).alias("kinds"))


@query("SELECT vec_id, CAST(len(list_filter(embedding, lambda v: v > 0)) AS INT) AS positive, round(list_sum(list_transform(embedding, lambda v: v::DOUBLE * v::DOUBLE)), 4) AS norm2 FROM embeddings")
def op_arrays_embeddings(spark: SparkSession, sf: str) -> DataFrame:
    square = F.aggregate("embedding", F.lit(0.0), lambda a, v: a + v.cast("double") * v.cast("double"))
    return t(spark, sf, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda v: v > 0)).alias("positive"), F.round(square, 4).alias("norm2"))


@query("SELECT l_returnflag, round(quantile_cont(l_quantity, 0.5), 6) AS median, CAST(bit_or(l_linenumber) AS INT) AS ones, bool_and(l_quantity > 0) AS positive, max_by(l_partkey, l_partkey) AS top FROM lineitem GROUP BY 1")
def op_aggregates_lineitem(spark: SparkSession, sf: str) -> DataFrame:
    return t(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.round(F.percentile("l_quantity", 0.5), 6).alias("median"), F.bit_or("l_linenumber").alias("ones"), F.bool_and(F.col("l_quantity") > 0).alias("positive"), F.max_by("l_partkey", "l_partkey").alias("top"))


@query("SELECT true AS within FROM orders HAVING count(DISTINCT o_custkey) > 0")
def op_approximate_orders(spark: SparkSession, sf: str) -> DataFrame:
    """Approximate against exact distinct counts, at a relative error of 0.02 (five of its standard errors allowed)."""
    row = t(spark, sf, "orders").agg(F.approx_count_distinct("o_custkey", 0.02).alias("a"), F.count_distinct("o_custkey").alias("e"))
    return row.filter("e > 0").select((F.abs(F.col("a") - F.col("e")) <= 0.1 * F.col("e")).alias("within"))


@query("SELECT CAST(least(100, count(*)) AS BIGINT) AS n, true AS same FROM orders")
def op_merge_pools_orders(spark: SparkSession, sf: str) -> DataFrame:
    """Two uniform samples of the least hashes, merged, are the sample of the whole."""
    from pairlens.sources.rows import bottom_k, merge_pools

    df = t(spark, sf, "orders")
    merged = merge_pools(bottom_k(df.filter("o_orderkey % 2 = 0"), 100), bottom_k(df.filter("o_orderkey % 2 = 1"), 100), 100)
    both = merged.withColumn("m", F.lit(1)).join(bottom_k(df, 100).select("o_orderkey", F.lit(1).alias("w")), "o_orderkey", "full")
    return both.agg(F.count("m").alias("n"), F.bool_and(F.col("m").isNotNull() & F.col("w").isNotNull()).alias("same"))


_MASK = PART.mask(_PAIRS[0])


@query(f"SELECT * FROM (VALUES {_values([(b, str(PART.predicates[b])) for b in PART.bits(_MASK)])}) v(bit, predicate)")
def op_table_function_predicates(spark: SparkSession, sf: str) -> DataFrame:
    from pairlens.functions.predicates import register_predicates

    register_predicates(spark, PART)
    return spark.sql(f"SELECT * FROM dc_predicates('{_MASK}')")


@query("SELECT event_type AS key, count(*) AS n FROM events GROUP BY 1")
def op_stateful_counts_events(spark: SparkSession, sf: str) -> DataFrame:
    """A stream of all events through a custom state by type; the last state of each."""
    from pairlens.streaming.service import running_counts

    root = shared_path(spark, "stream")
    t(spark, sf, "events").repartition(3).write.parquet(f"{root}/in")
    stream = spark.readStream.schema(t(spark, sf, "events").schema).option("maxFilesPerTrigger", 1).parquet(f"{root}/in")
    q = running_counts(stream, "event_type", "ts").writeStream.outputMode("update").option("checkpointLocation", f"{root}/check").foreachBatch(lambda df, i: df.write.mode("overwrite").parquet(f"{root}/out/b={i}")).start()
    q.processAllAvailable()
    q.stop()
    return spark.read.parquet(f"{root}/out").groupBy("key").agg(F.max("n").alias("n"))
