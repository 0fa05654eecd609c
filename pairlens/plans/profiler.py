"""The sampling profiler: rounds of drawing, counting, inferring and judging over a lattice of candidates that grows only on evidence.

One round is one Spark job over the data (draws are made by counter, rows fetched by ordinal, pairs turned to bits); what comes to the
driver is bound by the round's draws, which eps decides, and not by the table.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from statistics import NormalDist

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairlens.functions import posterior
from pairlens.functions.predicates import PredicateSpace
from pairlens.operators import allocate, dependence, draws, evidence, lattice
from pairlens.plans.state import ABOVE, EXHAUSTED, OPEN, UNRELATED, VALID, Candidate, ProfileState, Segment
from pairlens.sources.rows import RowSource, fetch_pairs

BIT_STEP = 64
#: Draws fetched by one job at least; later jobs double what is there.
PREFETCH = 65_536
#: Below this share of live pairs, drawing over ordinals wastes too much; the table should be compacted and profiled anew.
MIN_LIVE = 1 / 64


def segment_draws(spark: SparkSession, s: Segment, start: int, stop: int, seed: int, method: str) -> DataFrame:
    salt = seed + 1_000_003 * s.epoch
    if s.region == "all":
        return draws.draw_pairs(spark, s.n_new, start, stop, salt, method)
    return draws.draw_region(spark, s.n_old, s.n_new, start, stop, salt, method).drop("region")


def words_of(source: RowSource, d: DataFrame, space: PredicateSpace, start: int, stop: int, removed: DataFrame | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Evidence words of draws start..stop - 1 in order, and which of them have two rows that are there and not removed: one scan."""
    return evidence.collect_words(evidence.evidence_bits(fetch_pairs(source, d, space.columns, stop - start, removed), space), space, start, stop)


class Drawn:
    """The draws of one segment as bitmaps, fetched as they are asked for: few jobs, whatever the rounds."""

    def __init__(self, source: RowSource, state: ProfileState, segment: Segment, method: str, share: float = 1.0, prefetch: int = PREFETCH):
        self.source, self.state, self.segment, self.method, self.share, self.prefetch = source, state, segment, method, share, prefetch
        self.removed = state.tombstones(source.df.sparkSession)
        self.maps, self.jobs, self.memo = evidence.Bitmaps(len(state.space)), 0, {}

    def up_to(self, stop: int) -> None:
        """Have draws 0..stop - 1 at least."""
        if stop <= self.maps.n:
            return
        stop = -(-max(stop, min(2 * self.maps.n, self.maps.n + (1 << 20))) // BIT_STEP) * BIT_STEP
        at = self.maps.n
        d = segment_draws(self.source.df.sparkSession, self.segment, at, stop, self.state.seed, self.method)
        self.maps.append(*words_of(self.source, d, self.state.space, at, stop, self.removed))
        self.jobs += 1
        self.memo.clear()

    def valid(self, start: int, n: int) -> int:
        """The end of the first n valid draws from ``start`` on; draws are fetched until there are so many."""
        while self.maps.room(start) < n:
            more = n - self.maps.room(start)
            self.up_to(max(start, self.maps.n) + int(more / self.share * 1.05) + (256 if self.share < 1 else 0))
        return self.maps.end_of(start, n)

    def cells(self, bits: list[int], start: int, stop: int) -> list[int]:
        return self.maps.cells(bits, start, stop, self.memo)


@dataclass
class SamplingProfiler:
    """Options: eps, one value or several (a ladder answered by the same tallies); confidence of p <= eps; z of relations;
    first_draws, growth, max_draws, budget: draws by candidate and in all; allocation, gate, child (prefix, fresh), error, partner, minimal, singleton, multiplicity:
    see the operators; distribution of ln p: beta, or normal (an approximation); small: what decides pairs of few expected hits (guard, or the exact tail); criterion False: p <= eps alone."""

    space: PredicateSpace
    eps: float | list[float] = 0.01
    confidence: float = 0.95
    z: float = 4.0
    seed: int = 7
    first_draws: int = 2048
    growth: float = 2.0
    max_draws: int = 65_536
    gate_draws: int = 16_384
    budget: int = 1 << 40
    max_level: int = 3
    max_rounds: int = 40
    max_candidates: int = 200_000
    allocation: str = "variance"
    gate: str = "any_parent"
    child: str = "prefix"
    error: str = "shared"
    partner: str = "exists"
    minimum: float = 0.0
    min_expected: float = dependence.MIN_EXPECTED
    minimal: str | bool = True
    singleton: str = "accept"
    eps_key: float | None = None
    multiplicity: str = "none"
    distribution: str = "beta"
    small: str = "guard"
    prefetch: int = PREFETCH
    criterion: bool = True
    confirm: bool = False
    prior: tuple[float, float] = posterior.JEFFREYS
    method: str = "md5"
    history: list[dict] = field(default_factory=list)

    def ladder(self) -> list[float]:
        return sorted(self.eps if isinstance(self.eps, (list, tuple)) else [self.eps], reverse=True)

    def start(self, n_rows: int) -> ProfileState:
        state = ProfileState(
            self.space, self.ladder(), self.confidence, self.z, self.seed, n_rows, min_expected=self.min_expected, minimum=self.minimum, partner=self.partner, minimal=self.minimal, singleton=self.singleton, eps_key=self.eps_key, segments=[Segment(0, "all", 0, n_rows)]
        )
        state.candidates = {m: Candidate(m) for m in lattice.seed(self.space)}
        state.candidates[0].status = ABOVE
        return state

    def fit(self, source: RowSource) -> ProfileState:
        return self.run(self.start(source.n_rows), source)

    # ---- rounds, from any state that has candidates open; its last segment is of the table as it is

    def run(self, state: ProfileState, source: RowSource) -> ProfileState:
        pairs = state.n_rows * (state.n_rows - 1)
        share = state.domain / pairs if pairs > 0 else 0.0
        if not len(self.space) or share < MIN_LIVE:
            for c in state.candidates.values():
                if c.mask and c.status == OPEN:
                    c.status = EXHAUSTED
            return state
        drawn = Drawn(source, state, state.segments[-1], self.method, share, self.prefetch)
        base = {m: list(c.counts) for m, c in state.candidates.items()}
        taken = dict.fromkeys(state.candidates, 0)
        spent, step, rounds = 0, self.first_draws, 0
        if any(c.status == OPEN and c.level for c in state.candidates.values()):
            drawn.up_to(int(min(self.prefetch, self.max_draws, self.budget) / share))
        while rounds < self.max_rounds:
            todo = [c for c in state.candidates.values() if c.status == OPEN and c.level and c.n < self.max_draws]
            if not todo or spent >= self.budget:
                break
            w = allocate.weights([c.n for c in todo], [c.k for c in todo], min(state.eps), self.allocation, self.prior)
            for c, x in zip(todo, allocate.shares(w, min(step * len(todo), self.budget - spent), BIT_STEP).tolist()):
                # no candidate runs ahead of the round by more than its growth
                more = max(0, min(max(int(x), BIT_STEP), 2 * step, self.max_draws - c.n))
                taken[c.mask] += more
                spent += more
            ends = {c.mask: drawn.valid(c.start[-1], taken[c.mask]) for c in sorted(todo, key=lambda c: -taken[c.mask])}
            for c in todo:
                c.used[-1] = ends[c.mask]
                c.counts = list(base[c.mask])
                c.add(drawn.cells(self.space.bits(c.mask), c.start[-1], c.used[-1]))
            self.judge(state, todo, source.shrink)
            for m, parent in self.grow(state):
                at = [0] * (len(state.segments) - 1) + [drawn.maps.n if self.child == "fresh" else 0]
                c = state.candidates[m] = Candidate(m, parent=parent, start=at, used=list(at))
                base[m], taken[m] = list(c.counts), 0
            rounds += 1
            self.history.append({"round": rounds, "open": len(todo), "candidates": len(state.candidates), "draws": drawn.maps.n, "spent": spent, "jobs": drawn.jobs})
            step = int(step * self.growth)
        for c in state.candidates.values():
            if c.status == OPEN and c.mask:
                c.status = EXHAUSTED
        state.rounds += rounds
        state.physical_draws += drawn.maps.n
        state.pair_evaluations += spent
        state.options["fetch_jobs"] = state.options.get("fetch_jobs", 0) + drawn.jobs
        if self.confirm:
            self.confirm_on_fresh(state, source, drawn)
        return state

    def _strictness(self, state: ProfileState, level: int) -> tuple[float, float]:
        """(confidence, z) at a level; Bonferroni divides the error by the level's candidates."""
        if self.multiplicity == "none":
            return state.confidence, state.z
        m = max(1, sum(c.level == level for c in state.candidates.values()))
        return 1 - (1 - state.confidence) / m, max(state.z, NormalDist().inv_cdf(1 - (1 - state.confidence) / m) if m > 1 else 0)

    def judge(self, state: ProfileState, todo: list[Candidate], shrink=None) -> None:
        """Set statuses: what is decided closes, what isn't stays open until its draws run out. shrink(n): the share of n draws that is effective."""
        if not todo:
            return
        n, k = np.array([c.n for c in todo], float), np.array([c.k for c in todo], float)
        part = np.array([shrink(c.n) if shrink else 1.0 for c in todo])
        strict = {level: self._strictness(state, level) for level in {c.level for c in todo}}
        conf = np.array([strict[c.level][0] for c in todo])
        below = np.array([posterior.p_below(n * part, k * part, e, self.prior, self.distribution) for e in state.eps])
        settled = ((below >= conf) | (below <= 1 - conf)).all(0)
        any_below, all_above = (below >= conf).any(0), (below <= 1 - conf).all(0)
        undecided = np.zeros(len(todo), bool)
        for level in strict if self.criterion else ():
            rows = [i for i, c in enumerate(todo) if c.level == level]
            if level > 1:
                found = dependence.judge(np.array([todo[i].counts for i in rows]), strict[level][1], self.error if not state.marginal else "independent", state.min_expected, state.minimum, state.partner, self.small, part[rows])
                for i, related, lowering, open_, effect in zip(rows, found.related.tolist(), found.lowering.tolist(), found.undecided.tolist(), found.effect.tolist()):
                    todo[i].related, todo[i].lowering, todo[i].effect = related, lowering, effect
                    undecided[i] = open_
        for i, c in enumerate(todo):
            spent, enough = c.n >= self.max_draws, c.n >= self.gate_draws
            if c.level == 1 or not self.criterion:
                c.related = c.lowering = True
            if c.level == 1:
                if settled[i]:
                    c.status = VALID if any_below[i] else ABOVE
                elif spent:
                    c.status = EXHAUSTED
            elif settled[i] and any_below[i] and c.lowering:
                c.status = VALID
            elif settled[i] and all_above[i] and (c.related or enough):
                c.status = ABOVE
            elif settled[i] and (spent or enough and not undecided[i]):
                c.status = UNRELATED
            elif spent:
                c.status = EXHAUSTED

    def may_expand(self, state: ProfileState, c: Candidate) -> bool:
        if c.level >= self.max_level or not c.mask:
            return False
        if c.level == 1:
            # a set over a rare enough predicate is not minimal, unless classes are kept apart
            return c.status in (ABOVE, EXHAUSTED) or c.status == VALID and state.minimal != True and c.k > 0 or c.status == OPEN and c.n > 0 and c.k > 0  # noqa: E712
        if self.gate == "off":
            return c.n > 0 and (c.status != VALID or state.minimal is False)
        return c.related and (c.status != VALID or state.minimal is False)

    def grow(self, state: ProfileState) -> list[tuple[int, int]]:
        """(set, parent) pairs that related candidates let in. At max_candidates it stops, marks the state as truncated and leaves the sets that weren't reached for a later run."""
        done, out = set(state.expanded), {}
        is_related = lambda m: m.bit_count() == 1 or (c := state.candidates.get(m)) is not None and c.related
        valid = [c.mask for c in state.candidates.values() if c.status == VALID and c.level > 1]
        valid = {x for m in valid for x in (m, self.space.mirror(m) or m)}
        state.truncated = False
        for c in sorted((c for c in state.candidates.values() if self.may_expand(state, c)), key=lambda c: c.level):
            if c.mask in done and self.gate != "all_parents":
                continue
            fresh = []
            for m in lattice.expand([c.mask], state.candidates, self.space, self.gate if c.level > 1 else "any_parent", is_related):
                if m in out or state.minimal is True and any(v & m == v for v in valid):
                    continue
                if c.level == 1 and not all((p := state.candidates.get(self.space.canonical(1 << b))) is None or self.may_expand(state, p) for b in self.space.bits(m)):
                    continue
                fresh.append(m)
            if len(state.candidates) + len(out) + len(fresh) > self.max_candidates:
                state.truncated = True
                break
            out |= dict.fromkeys(fresh, c.mask)
            done.add(c.mask)
        state.expanded = sorted(done)
        return list(out.items())

    def confirm_on_fresh(self, state: ProfileState, source: RowSource, drawn: Drawn) -> None:
        """Valid sets of two predicates or more must show their lowering again, at z = 2, on draws that no decision has seen."""
        sets = [c for c in state.candidates.values() if c.status == VALID and c.level > 1]
        if not sets:
            return
        at = drawn.maps.n
        end = drawn.valid(at, min(self.max_draws, max(self.first_draws, max(c.n for c in sets))))
        state.physical_draws += drawn.maps.n - at
        for c in sets:
            found = dependence.judge(np.array([drawn.cells(self.space.bits(c.mask), at, end)]), 2.0, self.error, state.min_expected, state.minimum, state.partner, self.small)
            if not found.lowering[0]:
                c.status = UNRELATED


def emitted(state: ProfileState, eps: float | None = None, minimal: str | bool | None = None, reduce: bool = True, singleton: str | None = None, eps_key: float | None = None, prior=posterior.JEFFREYS) -> list[Candidate]:
    """The constraints that hold at eps: p <= eps with confidence, and the dependence criterion for sets of two or more.

    minimal True drops supersets of emitted sets; "by_class" lets keys not hide other kinds. reduce drops what follows from
    an emitted set by implication between predicates. singleton "strict": single predicates must keep below eps_key (eps / 100 if it isn't given).
    """
    singleton, eps_key = singleton or state.singleton, eps_key or state.eps_key
    eps = max(state.eps) if eps is None else eps
    minimal = state.minimal if minimal is None else minimal
    found = [c for c in state.candidates.values() if c.mask and c.n and (c.status == VALID or c.level == 1)]
    if not found:
        return []
    limit = [eps if c.level > 1 or singleton == "accept" else (eps_key or eps / 100) for c in found]
    ok = posterior.p_below([c.n for c in found], [c.k for c in found], np.array(limit), prior) >= state.confidence
    found = sorted((c for c, good in zip(found, ok) if good), key=lambda c: (c.level, c.mask))
    space, out = state.space, []
    for c in found:
        hidden = False
        for s in out:
            for m in {s.mask, space.mirror(s.mask) or s.mask}:
                if m & c.mask == m and m != c.mask and minimal and not (minimal == "by_class" and s.level == 1):
                    hidden = True
                if reduce and m != c.mask and space.implied_by(m, c.mask) and not (minimal == "by_class" and s.level == 1 != c.level):
                    hidden = True
        if not hidden:
            out.append(c)
    if reduce:  # of sets of one size, the weaker predicates make the stronger constraint
        strong = []
        for c in out:
            images = lambda m: {m, space.mirror(m) or m}
            if not any(o.mask != c.mask and o.level <= c.level and any(space.implied_by(m, c.mask) for m in images(o.mask)) and not any(space.implied_by(m, o.mask) for m in images(c.mask)) and not (minimal == "by_class" and o.level == 1 != c.level) for o in out):
                strong.append(c)
        out = strong
    return out


def valid_dcs(spark: SparkSession, state: ProfileState, eps: float | None = None, **options) -> DataFrame:
    """(dc, level, n, k, mean_lnp, effect) of the emitted constraints."""
    rows = [(state.space.text(c.mask), c.level, c.n, c.k, float(c.effect)) for c in emitted(state, eps, **options)]
    df = spark.createDataFrame(rows, "dc STRING, level INT, n BIGINT, k BIGINT, effect DOUBLE")
    return df.withColumn("mean_lnp", posterior.mean_lnp(F.col("n"), F.col("k")))
