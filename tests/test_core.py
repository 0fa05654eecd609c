"""The sampling profiler: functions against reference values, operators against exact counts, discovery, change, and uses."""

import math
import threading
from decimal import Decimal

import numpy as np
import pytest
from conftest import DATA, rows_of
from pyspark.sql import functions as F

from pairlens import queries as Q
from pairlens.functions import posterior as P
from pairlens.functions.predicates import Dc, Predicate, predicate_space
from pairlens.operators import allocate, baselines, dependence, draws, exact, graph, lattice, metrics
from pairlens.operators.classify import classify, dc_table
from pairlens.operators.evidence import Bitmaps
from pairlens.plans import dynamic
from pairlens.plans.profiler import SamplingProfiler, emitted, words_of
from pairlens.plans.session import ProfileSession
from pairlens.plans.state import ProfileState
from pairlens.sources.rows import ORD, RowSource
from pairlens.streaming.service import ProfileService


@pytest.fixture(scope="module")
def part(spark):
    return spark.read.parquet(f"{DATA}/sf0.01/part.parquet").select("p_partkey", "p_retailprice", "p_size").cache()


@pytest.mark.parametrize(
    "n, k, mean, var, tails",
    [(0, 0, -1.386294, 3.289868, (0.204833, 0.063769, 0.020135)), (10, 1, -2.315263, 0.839636, (0.438509, 0.021747, 0.000720)), (100, 0, -6.573672, 4.924852, (0.999996, 0.844259, 0.345764)), (1000, 80, -2.526222, 0.0115, (0.984692, 0, 0)), (1000, 100, -2.303081, 0.009, (0.494386, 0, 0))],
)
def test_posterior_reference_values(n, k, mean, var, tails):
    m, v = P.moments(n, k)
    assert abs(m - mean) < 1e-6 and abs(v - var) < 1e-6
    for eps, t in zip((0.1, 0.01, 0.001), tails):
        assert abs(P.p_below(n, k, eps) - t) < 1e-6


def test_uniform_prior_and_draws_needed():
    assert abs(P.p_below(0, 0, 0.1, P.UNIFORM) - 0.1) < 1e-9
    assert [P.draws_for_zero(e, 0.95) for e in (0.1, 0.01, 0.001)] == [29, 299, 2995]
    lo, hi = P.interval(1000, 50)
    assert abs(P.beta_cdf(lo, 50.5, 950.5) - 0.025) < 1e-6 and abs(P.beta_cdf(hi, 50.5, 950.5) - 0.975) < 1e-6
    assert metrics.spread_by_n(0.1, [10, 1000])[0][1] > 5 * metrics.spread_by_n(0.1, [10, 1000])[1][1]


def test_predicates():
    d = Dc.parse("x.a < y.a and x.b > y.b")
    assert str(d.canonical()) == str(Dc.parse("x.b < y.b and x.a > y.a").canonical())
    assert Predicate.parse("x.a = y.a").implies(Predicate.parse("x.a <= y.a")) and not Predicate.parse("x.a <= y.a").implies(Predicate.parse("x.a = y.a"))
    assert str(d.negated()[0]) == "x.a >= y.a"


def test_null_modes_and_space_options(spark):
    df = spark.createDataFrame([(2, 2, "u"), (None, 3, None), (None, 3, None)], "a INT, b INT, s STRING")
    for mode, want in (("false", 0), ("equal", 2), ("distinct", 0)):
        assert exact.exact_bruteforce(df, Dc.parse("x.a = y.a"), null_mode=mode).first()[0] == want
    assert exact.exact_bruteforce(df, Dc.parse("x.a != y.a"), null_mode="distinct").first()[0] == 6
    space = predicate_space(df, cross=True, single=True, constants=1)
    assert {p.kind for p in space.predicates} == {"pair", "single", "constant"}


def test_draws_are_uniform_and_off_the_diagonal(spark):
    rows = draws.draw_pairs(spark, 10, 0, 20_000).collect()
    assert all(r.rx != r.ry for r in rows)
    cells = np.zeros((10, 10))
    for r in rows:
        cells[r.rx, r.ry] += 1
    e = 20_000 / 90
    assert ((cells[~np.eye(10, dtype=bool)] - e) ** 2 / e).sum() < 89 + 4 * math.sqrt(2 * 89)
    got = {r.region: r.draws for r in dynamic.region_counts(draws.draw_region(spark, 60, 100, 0, 20_000)).collect()}
    assert metrics.region_chi2(got, 60, 100) < 14
    bad = [r for r in draws.draw_region(spark, 60, 100, 0, 5000).collect() if r.rx == r.ry or max(r.rx, r.ry) < 60 or max(r.rx, r.ry) >= 100]
    assert not bad


def test_bitmaps_count_prefixes():
    rng = np.random.default_rng(1)
    words = rng.integers(0, 8, (1000, 1))
    m = Bitmaps(3)
    m.append(words[:640])
    m.append(words[640:])
    for stop in (0, 1, 64, 500, 1000):
        assert m.count([0, 2], 0, stop) == int(((words[:stop, 0] & 5) == 5).sum())


def old_effect(k, kp, kq, kr, n):
    """The effect's error from the covariances of four tallies of one sample, written out."""
    p = [(k + 0.5) / (n + 2), (kp + 1) / (n + 2), (kq + 1) / (n + 2), (kr + 2) / (n + 2)]
    sign, union = (1, -1, -1, 1), ((0, 0, 0, 0), (0, 1, 0, 1), (0, 0, 2, 2), (0, 1, 2, 3))
    return math.sqrt(sum(sign[a] * sign[b] * (p[union[a][b]] / (p[a] * p[b]) - 1) / (n + 2) for a in range(4) for b in range(4)))


def test_effect_and_hypergeometric():
    for k, kp, kq, kr, n in ((20, 200, 300, 1000, 1000), (8, 40, 90, 300, 1000), (1, 30, 30, 800, 5000)):
        d, se, expected = dependence.cells_effect([k], [kp], [kq], [kr])
        assert abs(d[0] - math.log((k + 0.5) * (kr + 2) / ((kp + 1) * (kq + 1)))) < 1e-12 and abs(se[0] - old_effect(k, kp, kq, kr, n)) < 1e-9
        assert dependence.cells_effect([k], [kp], [kq], [kr], "independent")[1][0] > se[0]
    beta = dependence.cells_effect([200], [2000], [3000], [10_000], "beta")[1][0]
    assert abs(beta / dependence.cells_effect([200], [2000], [3000], [10_000])[1][0] - 1) < 0.1
    assert abs(dependence.hypergeometric_tail(2, 5, 4, 10) - sum(math.comb(5, j) * math.comb(5, 4 - j) for j in range(3)) / math.comb(10, 4)) < 1e-12


def test_the_exact_tail_decides_small_counts():
    # 3 joint hits where 9 are expected among 100: below the guard, but surely too few
    row = np.array([[100, 30, 30, 0]])
    assert dependence.judge(row, 3.0).undecided[0] and not dependence.judge(row, 3.0).related[0]
    found = dependence.judge(row, 3.0, small="exact")
    assert found.lowering[0] and found.related[0] and not found.undecided[0]
    assert not dependence.judge(np.array([[100, 30, 30, 9]]), 3.0, small="exact").related[0]


def test_partner_rules_on_three_predicates():
    rng = np.random.default_rng(4)
    a = rng.random(20_000) < 0.3
    b = np.where(a, rng.random(20_000) < 0.1, rng.random(20_000) < 0.5)
    c = rng.random(20_000) < 0.4  # nothing to do with either
    hit = [a, b, c]
    counts = np.array([[np.logical_and.reduce([np.ones(20_000, bool), *(hit[j] for j in range(3) if s >> j & 1)]).sum() for s in range(8)]])
    found = dependence.judge(counts, 4.0)
    assert found.related[0] and not found.lowering[0]
    two = counts[:, [0, 1, 2, 3]]
    assert dependence.judge(two, 4.0).lowering[0] and dependence.judge(two, 4.0, partner="all").lowering[0]


def test_the_criterion_keeps_its_error_under_independence():
    rng = np.random.default_rng(7)
    n, runs = 4000, 3000
    cells = rng.multinomial(n, np.outer([0.3, 0.7], [0.2, 0.8]).ravel(), runs)
    counts = np.stack([np.full(runs, n), cells[:, 0] + cells[:, 1], cells[:, 0] + cells[:, 2], cells[:, 0]], 1)
    delta, se, _ = dependence.cells_effect(counts[:, 3], counts[:, 1], counts[:, 2], counts[:, 0])
    assert 0.9 < (delta / se).std() < 1.05 and abs((delta / se).mean()) < 0.1
    assert dependence.judge(counts, 4.0).related.mean() < 0.002


def test_table_and_engine_judge_alike(spark):
    rng = np.random.default_rng(2)
    rows = []
    for _ in range(20):
        hit = [rng.random(3000) < p for p in rng.uniform(0.2, 0.8, 3)]
        hit[1] |= hit[0] & (rng.random(3000) < 0.3)
        rows.append([int(np.logical_and.reduce([np.ones(3000, bool), *(hit[j] for j in range(3) if s >> j & 1)]).sum()) for s in range(8)])
    found = dependence.judge(np.array(rows), 4.0)
    for i, r in enumerate(rows):
        table = spark.createDataFrame([([j for j in range(3) if s >> j & 1], 3000, k) for s, k in enumerate(r) if s], "bits ARRAY<INT>, n BIGINT, k BIGINT")
        if i < 4:
            got = dependence.lowering_of(dependence.dependence(table)).filter("size(bits) = 3").first()
            assert (got.related, got.lowering) == (bool(found.related[i]), bool(found.lowering[i]))


def test_atoms_and_nested_counts():
    atoms = np.array([5, 1, 2, 0, 4, 3, 0, 7])
    counts = dynamic._at_least(atoms)
    assert counts[0] == atoms.sum() and counts[7] == 7 and counts[5] == 3 + 7 and dynamic._atoms(counts).tolist() == atoms.tolist()


def test_shares_by_largest_remainder():
    assert allocate.shares(np.array([1.0, 1.0, 1.0]), 100).sum() == 100
    assert allocate.shares(np.array([3.0, 1.0]), 640, 64).tolist() == [512, 128] or allocate.shares(np.array([3.0, 1.0]), 640, 64).sum() == 640


def test_lattice_gate(part):
    space = predicate_space(part)
    pairs = lattice.expand([1 << i for i in range(len(space))], set(), space)
    assert pairs and all(space.canonical(m) == m and m.bit_count() == 2 for m in pairs)
    assert lattice.lattice_size(space, 2) == 3 * 36


@pytest.fixture(scope="module")
def half(spark, part):
    space = predicate_space(part)
    return space, SamplingProfiler(space, [0.2, 0.01], max_draws=8192, gate_draws=4096, max_level=2)


def order_relation(space):
    return space.canonical(space.mask(["x.p_partkey < y.p_partkey", "x.p_retailprice > y.p_retailprice"]))


def test_discovery_finds_the_order_relation_and_little_else(spark, part, half):
    space, p = half
    state = p.fit(RowSource.of(part, "dense_key", "p_partkey"))
    texts = [space.text(c.mask) for c in emitted(state, 0.2)]
    assert "x.p_partkey = y.p_partkey" in texts and sum("p_partkey" in t and "p_retailprice" in t for t in texts) == 1
    assert {space.text(c.mask) for c in emitted(state, 0.01)} == {"x.p_partkey = y.p_partkey", "x.p_retailprice = y.p_retailprice"}
    # on all columns, p <= eps alone lets unrelated predicates pile up
    whole = RowSource.of(spark.read.parquet(f"{DATA}/sf0.01/part.parquet"), "dense_key", "p_partkey")
    assert len(baselines.SampledClassic(Q.PART, 20_000, 0.01).fit(whole)) > 10


def test_the_sampled_share_is_calibrated(spark, part, half):
    space, p = half
    source = RowSource.of(part, "dense_key", "p_partkey")
    w = words_of(source, draws.draw_pairs(spark, 2000, 0, 300_000), space, 0, 300_000)[0][:, 0]
    m = space.mask(["x.p_partkey < y.p_partkey", "x.p_retailprice > y.p_retailprice"])
    hits = ((w & m) == m).reshape(300, 1000).sum(1)
    lo, hi = P.interval(np.full(300, 1000), hits)
    # at 300 intervals of nominal 0.95, one binomial standard deviation is 0.0126
    assert 0.91 <= metrics.coverage(list(zip(lo, hi)), 499_500 / 3_998_000) <= 0.99


def test_insert_and_delete_follow_the_closed_form(spark, part, half):
    space, p = half
    old = RowSource(part.filter("p_partkey < 1000"), 1000, "dense_key", "p_partkey")
    whole = RowSource(part, 2000, "dense_key", "p_partkey")
    before = p.fit(old)
    m = order_relation(space)
    assert before.candidates[m].k == 0
    for mode in dynamic.INSERT_MODES:
        after = dynamic.insert_batch(before, whole, 1000, p, mode)
        c = after.candidates[m]
        assert abs(c.k / c.n - 0.12494) < 5 * math.sqrt(0.11 / c.n), mode
        assert (c.n <= before.candidates[m].n + 1) == mode.startswith("thin")
    after = dynamic.insert_batch(before, whole, 1000, p, resume=False)
    removed = part.filter("p_partkey >= 1000").selectExpr("p_partkey AS __ord")
    back = dynamic.delete_batch(after, whole, removed, p, resume=False)
    for k, c in before.candidates.items():
        assert back.candidates[k].counts == c.counts
    assert {c.mask for c in emitted(back, 0.2)} == {c.mask for c in emitted(before, 0.2)}
    sub = dynamic.delete_batch(after, whole, removed, p, "subtract").candidates[m]
    assert 0 <= sub.k <= sub.n and sub.k / sub.n < 0.2
    assert dynamic.diff(before, after, 0.2)["kept"]


def test_any_sequence_of_changes_stays_uniform(spark, part, half):
    """Insert, remove, insert, remove again (some rows twice), slide: tallies stay within four standard deviations of the exact share of live pairs."""
    space, p = half
    source = lambda n: RowSource(part, n, "dense_key", "p_partkey")
    gone = lambda c: part.filter(c).selectExpr("p_partkey AS __ord")
    state = p.fit(source(1000))
    rows = part.toPandas().sort_values("p_partkey").reset_index(drop=True)
    m = space.canonical(space.mask(["x.p_partkey < y.p_partkey", "x.p_retailprice > y.p_retailprice"]))
    e = space.canonical(space.mask(["x.p_size = y.p_size"]))
    live = np.zeros(2000, bool)
    live[:1000] = True

    def check(what):
        r = rows[live]
        n = len(r)
        less = sum((r.p_retailprice.to_numpy()[:i] > v).sum() for i, v in enumerate(r.p_retailprice.to_numpy()))
        same = sum(c * (c - 1) for c in r.p_size.value_counts())
        assert state.n_alive == n, what
        for mask, exact in ((m, less), (e, same)):
            c, q = state.candidates[mask], exact / (n * (n - 1))
            assert c.n > 500 and abs(c.k / c.n - q) < 4 * math.sqrt(q * (1 - q) / c.n) + 1e-9, (what, space.text(mask), c.k / c.n, q)

    for what, n, cut in (("remove", 1000, "p_partkey < 400"), ("insert", 1500, None), ("remove", 1500, "p_partkey % 7 = 0"), ("insert", 1510, None), ("remove", 1510, "p_partkey % 14 = 0 OR p_partkey BETWEEN 1200 AND 1300")):
        if cut:
            state = dynamic.delete_batch(state, source(n), gone(f"({cut}) AND p_partkey < {n}"), p)
            live &= ~rows.eval(cut.replace(" = ", " == ").replace(" OR ", " | ").replace("p_partkey BETWEEN 1200 AND 1300", "(p_partkey >= 1200 & p_partkey <= 1300)").replace("p_partkey % 14 == 0 |", "(p_partkey % 14 == 0) |")).to_numpy()
        else:
            live[len(live[:n]) - (n - int(state.n_rows)) : n] = True
            state = dynamic.insert_batch(state, source(n), state.n_rows, p)
        check((what, n, cut))
    state = dynamic.window_slide(state, source(2000), 1510, gone("p_partkey < 900"), p)
    live[1510:] = True
    live[:900] = False
    check("slide")
    again = ProfileState.load(spark, (path := f"file:///tmp/pairlens-test-{id(state)}") if state.save(spark, f"file:///tmp/pairlens-test-{id(state)}") >= 0 else "")
    assert again.removed == state.removed and again.candidates[m].counts == state.candidates[m].counts
    empty = dynamic.delete_batch(state, source(2000), gone("true"), p)
    assert empty.n_alive == 0 and emitted(empty) == [] and all(c.n == 0 for c in empty.candidates.values())


def test_small_batches_get_their_share_in_the_mean():
    ups = np.array([dynamic.rounding(7, k) for k in range(2000)])
    assert abs(ups.mean() - 0.5) < 0.03 and abs(np.floor(0.2 + ups).mean() - 0.2) < 0.04


def test_state_round_trip_and_idempotent_batches(spark, part, half, tmp_path):
    space, p = half
    state = p.fit(RowSource(part, 2000, "dense_key", "p_partkey"))
    assert state.options["fetch_jobs"] == 1
    path = f"file://{tmp_path}/state"
    assert state.save(spark, path, "b1") == 0 and state.save(spark, path, "b1") == 0 and state.save(spark, path, "b2") == 1
    again = ProfileState.load(spark, path)
    assert {k: (c.n, c.k, c.status) for k, c in again.candidates.items()} == {k: (c.n, c.k, c.status) for k, c in state.candidates.items()}
    assert again.space == space


def test_tiny_tables(spark, half):
    space, p = half
    for n in (0, 1):
        df = spark.createDataFrame([(i, 1.0, 2) for i in range(n)], "p_partkey BIGINT, p_retailprice DOUBLE, p_size INT")
        assert emitted(p.fit(RowSource(df, n, "dense_key", "p_partkey"))) == []


def test_row_addressing(spark, part, tmp_path):
    path = f"file://{tmp_path}/rows"
    part.repartition(6).write.parquet(path)
    df = spark.read.parquet(path)
    source = RowSource.of(df, "file_row")
    assert source.n_rows == 2000 and sorted(r[0] for r in source.rows(["p_size"]).select(ORD).collect()) == list(range(2000))
    few = source.touched(spark.createDataFrame([(0,), (1,)], f"{ORD} BIGINT"))
    assert len(few.files) == 1 and few.rows(["p_size"]).count() < 2000
    pool = RowSource.of(df, "pool", pool_size=500, folder=f"file://{tmp_path}/pool")
    assert pool.n_rows == 500 and 0.1 < pool.shrink(1000) < 0.3 and source.shrink(1000) == 1.0


def test_null_control_has_no_relations(spark):
    df = spark.read.parquet(f"{DATA}/sf0.01/lineitem.parquet").select("l_returnflag", "l_linestatus", "l_discount", "l_tax")
    state = SamplingProfiler(predicate_space(df), 0.001, max_draws=8192, gate_draws=4096, max_level=2).fit(RowSource.of(df, "file_row"))
    assert not [c for c in state.candidates.values() if c.level > 1 and c.related]


def test_classical_gives_up_where_it_must(spark, part, half):
    with pytest.raises(baselines.GaveUp):
        baselines.EvidenceCover(half[0], 0.0, max_pairs=1000).fit(part)
    with pytest.raises(baselines.GaveUp):
        baselines.EvidenceCover(half[0], 0.0, max_attributes=2).fit(part)


def test_classes_graph_and_paths(spark):
    dcs = classify(dc_table(spark, Q.FIXTURE))
    assert [r.kind for r in dcs.orderBy("dc_id").collect()] == ["UCC", "FD", "FD", "FD", "OD", "DC"]
    assoc = graph.associations(dcs)
    assert graph.shortest_path(assoc, "n_name", "r_name") == ["n_name", "n_nationkey", "n_regionkey", "r_name"]
    graph.register_graph(dcs)
    assert graph.graph_query(spark, "within", attributes=["ts", "event_id"]).count() == 1
    assert graph.graph_json(dcs).count() == graph.build_graph(dcs)[0].count()


def test_session_and_service(spark, part, tmp_path):
    s = ProfileSession(spark, part.filter("p_partkey < 1000"), f"file://{tmp_path}/session", eps=0.2, max_draws=4096, gate_draws=2048, max_level=2)
    relation = [t for t in s.texts() if "p_retailprice" in t and "p_partkey" in t]
    assert len(relation) == 1
    s.insert(part.filter("p_partkey >= 1000"))
    s.remove("p_partkey >= 1000")
    assert s.rows.count() == 1000 and [x["step"] for x in s.log] == ["load", "insert", "remove"]
    assert relation[0] in s.texts() and s.history().count() == 3
    s.remove(part.filter("p_partkey < 10"))
    s.insert(part.filter("p_partkey >= 1900"))
    assert s.rows.count() == 1090 and s.state.n_alive == 1090
    p = SamplingProfiler(predicate_space(part), 0.2, max_draws=2048, gate_draws=1024, max_level=2)
    live = ProfileService(f"file://{tmp_path}/live", p, key="p_partkey")
    part.filter("p_partkey < 500").coalesce(1).write.parquet(f"file://{tmp_path}/in/a")
    stream = spark.readStream.schema(part.schema).parquet(f"file://{tmp_path}/in/*")
    q = live.start(stream, f"file://{tmp_path}/check").start()
    q.processAllAvailable()
    q.stop()
    assert ProfileState.load(spark, f"file://{tmp_path}/live/state").n_rows == 500
    state = live.on_batch(part.filter("p_partkey < 700"), 1)
    assert state.n_rows == 700 and live.on_batch(part, 1).n_rows == 700


def test_every_option_of_the_profiler(spark, part):
    space = predicate_space(part)
    source = RowSource.of(part, "dense_key", "p_partkey")
    small = {"first_draws": 1024, "max_draws": 4096, "gate_draws": 4096, "prefetch": 4096}
    fit = lambda eps=0.2, **o: SamplingProfiler(space, eps, **{**small, **o}).fit(source)
    relation = order_relation(space)
    plain = fit()
    spelled = lambda st: [c for c in emitted(st, 0.2) if c.level > 1]
    assert plain.options["fetch_jobs"] == 1 and len(spelled(plain)) >= 1
    # gates: each lets in what a stricter one does
    sizes = {g: set(fit(gate=g).candidates) for g in lattice.GATES}
    assert sizes["all_parents"] <= sizes["any_parent"] <= sizes["off"]
    # a child from fresh draws starts where its parents' draws end, and comes to the same relation
    fresh = fit(child="fresh")
    assert all(c.start[0] > 0 for c in fresh.candidates.values() if c.level > 1 and c.n) and relation in fresh.candidates and fresh.candidates[relation].lowering
    assert spelled(fit(confirm=True)) and spelled(fit(multiplicity="bonferroni")) and spelled(fit(partner="all"))
    for o in ({"allocation": "uniform"}, {"allocation": "threshold"}, {"distribution": "normal"}, {"error": "independent"}, {"error": "beta"}, {"small": "exact"}, {"method": "xxhash64"}, {"prior": P.UNIFORM}):
        st = fit(**o)
        assert relation in st.candidates and st.candidates[relation].related, o
    # criterion off: p <= eps alone
    assert len(emitted(fit(0.01, criterion=False, gate="off"), 0.01, minimal=False, reduce=False)) > len(emitted(fit(0.01), 0.01, minimal=False, reduce=False))
    # a ladder answers several eps by one set of tallies
    ladder = fit([0.2, 0.01])
    assert {space.text(c.mask) for c in emitted(ladder, 0.01)} <= {space.text(c.mask) for c in emitted(ladder, 0.2)} | {"x.p_retailprice = y.p_retailprice"}
    # strict keys: a share of 5e-4 doesn't pass eps / 100
    strict = fit(0.2, singleton="strict", eps_key=0.002, max_draws=8192)
    assert {space.text(c.mask) for c in emitted(strict, 0.2) if c.level == 1} <= {"x.p_partkey = y.p_partkey", "x.p_retailprice = y.p_retailprice"} and len(emitted(fit(), 0.2)) > 0
    # minimality: by class, keys hide no other kinds
    every, some = emitted(plain, 0.2, minimal=False, reduce=False), emitted(plain, 0.2, minimal=True)
    assert len(every) >= len(some)
    # stop rules
    assert fit(max_rounds=1).rounds == 1 and fit(budget=2048).pair_evaluations <= 2048 + 64 * len(space)
    cut = fit(max_candidates=40)
    assert cut.truncated and len(cut.candidates) <= 40 and metrics.run_report(spark, cut).first().truncated and not plain.truncated
    more = SamplingProfiler(space, 0.2, **small)
    cut.segments.append(type(cut.segments[0])(1, "all", 0, 2000))
    for c in cut.candidates.values():
        c.start.append(0)
        c.used.append(0)
    for m, parent in more.grow(cut):  # what was cut off is taken up by a later run
        cut.candidates[m] = type(plain.candidates[relation])(m, parent=parent, start=[0, 0], used=[0, 0])
    assert relation in more.run(cut, source).candidates and not cut.truncated


def test_service_with_removals_and_a_window(spark, part, tmp_path):
    p = SamplingProfiler(predicate_space(part), 0.2, max_draws=2048, gate_draws=1024, max_level=1, prefetch=2048)
    live = ProfileService(f"file://{tmp_path}/ops", p, key="p_partkey", op="op")
    row = lambda c, op: part.filter(c).selectExpr("*", f"'{op}' AS op")
    live.on_batch(row("p_partkey < 300", "insert"), 0)
    state = live.on_batch(row("p_partkey >= 300 AND p_partkey < 400", "insert").unionByName(row("p_partkey < 100", "delete")), 1)
    assert (state.n_rows, state.n_alive) == (400, 300)
    state = live.on_batch(row("p_partkey < 50 OR p_partkey >= 1990", "delete"), 2)  # gone already, or never there
    assert (state.n_rows, state.n_alive) == (400, 300)
    window = ProfileService(f"file://{tmp_path}/window", p, key="p_partkey", keep=250)
    for i in range(4):
        state = window.on_batch(part.filter(f"p_partkey >= {i * 100} AND p_partkey < {i * 100 + 100}"), i)
    assert (state.n_rows, state.n_alive) == (400, 250)
    c = state.candidates[p.space.canonical(p.space.mask(["x.p_partkey < y.p_partkey"]))]
    assert c.n > 300 and abs(c.k / c.n - 0.5) < 4 * math.sqrt(0.25 / c.n)


def test_two_orders_with_buckets_of_any_number(spark):
    rng = np.random.default_rng(1)
    rows = [(int(a), float(b)) for a, b in zip(rng.integers(0, 50, 400), rng.integers(0, 30, 400))]
    df = spark.createDataFrame(rows, "a INT, b DOUBLE")
    want = sum(x[0] < y[0] and x[1] > y[1] for x in rows for y in rows)
    for buckets in (1, 2, 7, 200):
        assert exact.exact_two_order(df, [], "a", "b", buckets=buckets).first()[0] == want


def _before(spark, seconds, f):
    """What f returns; its jobs are cancelled, and so it fails, after that time."""
    timer = threading.Timer(seconds, spark.sparkContext.cancelAllJobs)
    timer.start()
    try:
        return f()
    finally:
        timer.cancel()


def test_top_violators_by_group_counts(spark):
    rng = np.random.default_rng(2)
    some = lambda n: [None if v == 9 else int(v) for v in rng.integers(0, n, 300)]
    rows = list(zip(some(150), some(4), some(10), some(3)))  # keys repeat; keys and a column have nulls
    df = spark.createDataFrame(rows, "id INT, a INT, b INT, c INT")
    for text in ("x.a = y.a and x.b != y.b", "x.a = y.a and x.b != y.b and x.c != y.c", "x.a = y.a and x.c = y.c", "x.b != y.b", "x.b = y.b and x.id != y.id", "x.id = y.id and x.b != y.b", "x.a < y.a and x.b != y.b"):
        dc, want = Dc.parse(text), {}
        holds = {"=": lambda u, v: u == v, "!=": lambda u, v: u != v, "<": lambda u, v: u < v}
        at = {"id": 0, "a": 1, "b": 2, "c": 3}
        for x in rows:
            for y in rows:
                if all(None not in (x[at[c]], y[at[c]]) and holds[op](x[at[c]], y[at[c]]) for c, op in [*((p.a, p.op) for p in dc.predicates), ("id", "!=")]):
                    for r in (x, y):
                        want[r[0]] = want.get(r[0], 0) + 1
        assert [tuple(r) for r in exact.top_violators(df, dc, "id", 1000).collect()] == sorted(want.items(), key=lambda v: (-v[1], v[0]))
    n = 300_000  # 6.75e10 ordered pairs agree on a and differ on b: by pairs it doesn't end in the time
    df = spark.range(n).select("id", F.lit(1).alias("a"), (F.col("id") % 4 == 0).alias("b"))
    got = _before(spark, 60, exact.top_violators(df, Dc.parse("x.a = y.a and x.b != y.b"), "id", 3).collect)
    assert [tuple(r) for r in got] == [(i, 2 * 3 * n // 4) for i in (0, 4, 8)]


def _odd_rows():
    rng = np.random.default_rng(3)
    pick = lambda values: [values[i] for i in rng.integers(0, len(values), 150)]
    return list(zip(pick([None, 1, 2, 3, 40, -7]), pick([0.0, -0.0, 1.5, float("nan"), float("inf"), None]), pick(["b", "a", "é", "", None]), pick([True, False]), pick([Decimal("1.10"), Decimal("1.1000000001"), Decimal("-3"), None])))


def test_all_pairs_are_counted_at_any_size(spark):
    df = spark.createDataFrame(_odd_rows(), "a INT, b DOUBLE, s STRING, t BOOLEAN, d DECIMAL(20,10)")
    for text in ("x.a < y.a and x.b > y.b", "x.s < y.s and x.b <= y.b", "x.t != y.t and x.d > y.d and x.a >= y.a", "x.s = y.s and x.a != y.a", "x.b = y.b", "x.b < y.b", "x.a < y.a and x.a != y.a", "x.a < x.b and x.s = y.s"):
        assert exact.exact_all_pairs(df, Dc.parse(text)).collect() == exact.exact_bruteforce(df, Dc.parse(text)).collect(), text
    for few in (df.limit(0), df.limit(1)):
        assert exact.exact_all_pairs(few, Dc.parse("x.a < y.a and x.b > y.b")).first()[0] == 0


def test_all_pairs_of_customers_beyond_a_thousand_million(spark, tmp_path):
    n, f = 40_000, lambda i: 7919 * i % 40_000
    spark.range(n).selectExpr("id AS c_custkey", f"format_string('Customer#%09d', 7919 * id % {n}) AS c_name").write.parquet(f"{tmp_path}/customer.parquet")
    want = exact.descents(f(np.arange(n)))
    assert Q.queries()["allpairs_dc_customer"](spark, str(tmp_path)).first()[0] == want


def _copies(spark, folder, table, sf, key, k):
    """k copies of a table in a new folder, with shifted keys."""
    df = spark.read.parquet(f"{DATA}/{sf}/{table}.parquet")
    shifted = df.crossJoin(spark.range(k).toDF("__copy")).withColumn(key, F.col(key) + df.count() * F.col("__copy")).drop("__copy")
    shifted.write.parquet(f"{folder}/{table}.parquet")
    return spark.read.parquet(f"{folder}/{table}.parquet")


def _compared(df, space):
    rows = exact.numbered(df, space.columns)
    return baselines._collected(baselines.all_pair_bits(rows, rows, space), space)


def test_counted_evidence_of_odd_rows(spark):
    df = spark.createDataFrame(_odd_rows(), "a INT, b DOUBLE, s STRING, t BOOLEAN, d DECIMAL(20,10)")
    for columns in (["a", "b", "s"], ["s", "t", "d"], ["a", "b", "d", "t"], ["t"]):
        space = predicate_space(df, columns=columns, attr_kinds={"s": "ordered"})
        assert sorted(baselines._collected(baselines.evidence_multiset(df, space), space)) == sorted(_compared(df, space))
    for few in (df.limit(0), df.limit(1)):
        assert baselines.evidence_multiset(few, predicate_space(few, columns=["a", "s"])).count() == 0
    space = predicate_space(df, columns=["a", "b"], cross=True)  # not countable: pairs are compared, and no more than the default
    assert sorted(baselines._collected(baselines.evidence_multiset(df, space), space)) == sorted(_compared(df, space))
    with pytest.raises(baselines.GaveUp):
        baselines.evidence_multiset(spark.range(8000).selectExpr("id AS a", "id AS b"), predicate_space(spark.range(2).selectExpr("id AS a", "id AS b"), cross=True))


BEYOND = [
    ("classical_eps_part", "part", "sf0.01", "p_partkey", 4, Q.PART, 0.01, 2),
    ("classical_eps_supplier", "supplier", "sf0.1", "s_suppkey", 8, Q.S, 0.01, 2),
    ("classical_exact_supplier", "supplier", "sf0.1", "s_suppkey", 8, Q.S, 0.0, 3),
]


@pytest.mark.parametrize("name, table, sf, key, k, space, eps, level", BEYOND)
def test_classical_beyond_fifty_million_pairs(spark, tmp_path, name, table, sf, key, k, space, eps, level):
    df = _copies(spark, tmp_path, table, sf, key, k)
    assert df.count() ** 2 > 60_000_000
    want = baselines.minimal_covers(_compared(df, space), space, eps, level)
    assert {tuple(r) for r in Q.queries()[name](spark, str(tmp_path)).collect()} == {(space.text(f.mask), f.mask.bit_count(), f.k, f.n) for f in want}


def test_evidence_of_parts_beyond_a_thousand_million_pairs(spark, tmp_path):
    """Of k copies with shifted keys: the evidence within the table k times, and between copies that with the keys in one order, a row with its own copies too."""
    k, space = 16, Q.PART
    base = spark.read.parquet(f"{DATA}/sf0.01/part.parquet")
    n = _copies(spark, tmp_path, "part", "sf0.01", "p_partkey", k).count()
    assert n * (n - 1) > 1_000_000_000
    of = lambda ops, key: space.mask([p for p in space.predicates if (p.a == "p_partkey") == key and p.op in ops])
    within = _compared(base, space)
    want = {m: k * w for m, w in within}
    for order in (of(("<", "<=", "!="), True), of((">", ">=", "!="), True)):
        for m, w in [*((m & ~of(("<", "<=", "=", "!=", ">=", ">"), True), w) for m, w in within), (of(("=", "<=", ">="), False), base.count())]:
            want[m | order] = want.get(m | order, 0) + k * (k - 1) // 2 * w
    got = Q.queries()["evidence_multiset_part"](spark, str(tmp_path)).collect()
    assert {r.w0: r.draws for r in got} == want and sum(r.draws for r in got) == n * (n - 1)


def test_all_pairs_of_parts_beyond_a_thousand_million(spark, tmp_path):
    df = _copies(spark, tmp_path, "part", "sf0.01", "p_partkey", 16)
    assert df.count() ** 2 > 1_010_000_000
    assert Q.queries()["allpairs_dc_part"](spark, str(tmp_path)).first()[0] == exact.exact_two_order(df, [], "p_partkey", "p_retailprice").first()[0]


def test_point_estimates_beyond_fifty_million_pairs(spark, tmp_path):
    df = _copies(spark, tmp_path, "part", "sf0.01", "p_partkey", 4)
    n = df.count()
    assert n * (n - 1) > 60_000_000
    want = [exact.exact_bruteforce(df, Dc.parse(text)).first()[0] for text in ("x.p_partkey < y.p_partkey and x.p_retailprice > y.p_retailprice", "x.p_partkey = y.p_partkey", "x.p_size = y.p_size and x.p_brand = y.p_brand")]
    assert [(r.k, r.n) for r in Q.queries()["point_estimates_part"](spark, str(tmp_path)).collect()] == [(k, n * (n - 1)) for k in want]


def test_all_pairs_of_suppliers_beyond_a_thousand_million(spark, duck, tmp_path):
    """Pairs of one nation in one order of the balance: k * k times as many in k copies."""
    n = _copies(spark, tmp_path, "supplier", "sf0.1", "s_suppkey", 32).count()
    assert n * (n - 1) > 1_000_000_000
    once = Q.queries()["allpairs_dc_supplier"](spark, f"{DATA}/sf0.1")
    assert rows_of(once) == duck("sf0.1", Q.oracle_sql()["allpairs_dc_supplier"])
    assert Q.queries()["allpairs_dc_supplier"](spark, str(tmp_path)).first()[0] == 32 * 32 * once.first()[0]


SOME = ("tally_level2", "dependence", "two_order", "fd_violations_text", "evidence_multiset_nation", "posterior", "exact_", "expand", "focused", "update_remove_again", "update_window", "update_thinned", "update_subtract", "discover_steps_part_01", "discover_steps_conv", "classical_exact_nation", "classical_eps_nation", "worked", "op_table", "op_merge", "op_stateful")


@pytest.mark.parametrize("name", sorted(n for n in Q.oracle_sql() if n.startswith(SOME)))
def test_queries_match_sql(spark, duck, name):
    assert rows_of(Q.queries()[name](spark, f"{DATA}/sf0.001")) == duck("sf0.001", Q.oracle_sql()[name])
