"""Upkeep under change: a uniform sample stays uniform by drawing from the part of the pair space that a change adds, or by taking out the draws that it removes.

Removed rows stay where they are, as tombstones that the state names. Draws go over all ordinals, and those that touch a tombstone don't count: what is left
is uniform over the pairs of live rows, at any sequence of insertions and deletions.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairlens.operators import evidence
from pairlens.operators.draws import region_sizes
from pairlens.plans.profiler import Drawn, SamplingProfiler, emitted, segment_draws
from pairlens.plans.state import ABOVE, OPEN, Candidate, ProfileState, Segment
from pairlens.sources.rows import ORD, RowSource, fetch_pairs
from pairlens.sources.shared import shared_path

INSERT_MODES, DELETE_MODES = ("area", "thin_draws", "thin_marginal", "binomial"), ("replay", "subtract")


@dataclass(frozen=True)
class Extension:
    """How a sample of n draws grows: kept old draws and new draws in the added part, by exact areas."""

    n_keep: float
    n_more: float


def plan_extension(n: int, n_old: int, n_new: int, mode: str = "area") -> Extension:
    """area keeps all draws and adds n (V' - V) / V; thinning keeps n V / V' and fills up to n again, so that n doesn't grow with the table. Rows are live rows."""
    v, w = n_old * (n_old - 1), n_new * (n_new - 1)
    if v <= 0:
        return Extension(0, n)
    if mode in ("area", "binomial"):
        return Extension(n, n * (w - v) / v)
    return Extension(n * v / w, n - n * v / w)


def rounding(seed: int, epoch: int) -> float:
    """A number in [0, 1) for a batch: counts are rounded up where their fraction is above it, so that small batches get their share of draws in the mean. One number for all candidates keeps them in order."""
    return int(hashlib.md5(f"{seed}|{epoch}|round".encode()).hexdigest()[:13], 16) / (1 << 52)


def _atoms(counts: list[int]) -> np.ndarray:
    """Draws by exactly which predicates hold, from draws by which hold at least."""
    x, bit = np.array(counts, np.int64), 1
    while bit < x.size:
        for s in range(x.size):
            if not s & bit:
                x[s] -= x[s | bit]
        bit *= 2
    return x


def _at_least(atoms: np.ndarray) -> list[int]:
    x, bit = atoms.copy(), 1
    while bit < x.size:
        for s in range(x.size):
            if not s & bit:
                x[s] += x[s | bit]
        bit *= 2
    return x.tolist()


def _profiler(state: ProfileState, profiler: SamplingProfiler | None) -> SamplingProfiler:
    return profiler or SamplingProfiler(state.space, state.eps, state.confidence, state.z, state.seed, min_expected=state.min_expected, minimum=state.minimum, partner=state.partner, minimal=state.minimal, singleton=state.singleton, eps_key=state.eps_key)


def _open_segment(state: ProfileState, region: str, n_old: int, n_new: int) -> Segment:
    segment = Segment(state.segments[-1].epoch + 1, region, n_old, n_new)
    state.segments.append(segment)
    for c in state.candidates.values():
        c.start.append(0)
        c.used.append(0)
    return segment


def insert_batch(state: ProfileState, source: RowSource, n_old: int, profiler: SamplingProfiler | None = None, mode: str = "area", rng: np.random.Generator | None = None, resume: bool = True) -> ProfileState:
    """The state for a table to which rows n_old..source.n_rows - 1 were appended. Reads the drawn rows only.

    area: grows n by area; thin_draws: drops the latest old draws (they are made again to be counted out); thin_marginal: drops by a hypergeometric draw over each candidate's cells; binomial: as area, with
    the number of new draws drawn at random. Areas are of live rows. resume: draw on for candidates that the change re-opened.
    """
    if mode not in INSERT_MODES:
        raise ValueError(f"modes are {INSERT_MODES}")
    p = _profiler(state, profiler)
    state, n_new = state.copy(), source.n_rows
    rng = rng or np.random.default_rng([state.seed, n_new])
    if n_new <= n_old:
        return state
    before, after = state.n_alive, state.n_alive + n_new - n_old
    live = [c for c in state.candidates.values() if c.mask and c.n]
    keep, wanted = {}, {}
    up = rounding(state.seed, state.segments[-1].epoch + 1)
    for c in live:
        e = plan_extension(c.n, before, after, mode)
        if mode == "binomial":
            wanted[c.mask] = int(rng.binomial(max(int(c.n + e.n_more + up), 1), e.n_more / (c.n + e.n_more))) if e.n_more else 0
        elif mode == "area":
            wanted[c.mask] = int(e.n_more + up)
        else:
            keep[c.mask] = int(e.n_keep + up)
            wanted[c.mask] = c.n - keep[c.mask]
    if mode == "thin_marginal":
        for c in live:
            c.counts = _at_least(np.atleast_1d(rng.multivariate_hypergeometric(_atoms(c.counts), keep[c.mask])))
        state.marginal = True
    elif mode == "thin_draws":
        _thin_draws(state, source, keep, p.method)
    segment = _open_segment(state, "added", n_old, n_new)
    state.n_rows = n_new
    if state.alive is not None:
        state.alive = after
    added, m = sum(region_sizes(n_old, n_new).values()), n_new - n_old
    drawn = Drawn(source, state, segment, p.method, (2 * m * before + m * (m - 1)) / added if added else 1.0)
    for c in sorted(live, key=lambda c: -wanted[c.mask]):
        c.used[-1] = drawn.valid(0, wanted[c.mask])
        c.add(drawn.cells(state.space.bits(c.mask), 0, c.used[-1]))
    state.physical_draws += drawn.maps.n
    state.pair_evaluations += sum(wanted.values())
    return refresh(state, source, p, resume)


def _replay(state: ProfileState, source: RowSource, method: str, only: DataFrame | None = None) -> list[evidence.Bitmaps]:
    """The ledger's draws again, by segment; with ``only`` (__ord), those that touch one of its rows. One scan for all segments."""
    spark, space = source.df.sparkSession, state.space
    tops = [max((c.used[s] for c in state.candidates.values()), default=0) for s in range(len(state.segments))]
    offsets = np.concatenate([[0], np.cumsum([-(-x // 64) * 64 for x in tops])]).astype(int).tolist()
    parts = [segment_draws(spark, seg, 0, top, state.seed, method).withColumn("draw_no", F.col("draw_no") + at) for seg, top, at in zip(state.segments, tops, offsets) if top]
    maps = [evidence.Bitmaps(len(space)) for _ in tops]
    if not parts:
        return maps
    d = parts[0]
    for x in parts[1:]:
        d = d.unionByName(x)
    if only is not None:
        ends = d.select("draw_no", F.explode(F.array("rx", "ry")).alias(ORD))
        d = d.join(F.broadcast(only.join(F.broadcast(ends), ORD).select("draw_no").distinct()), "draw_no", "left_semi")
    words, valid = evidence.collect_words(evidence.evidence_bits(fetch_pairs(source, d, space.columns, offsets[-1], state.tombstones(spark)), space), space, 0, offsets[-1])
    state.physical_draws += int(valid.sum())
    for m, a, b in zip(maps, offsets, offsets[1:]):
        m.append(words[a:b], valid[a:b])
    return maps


def _thin_draws(state: ProfileState, source: RowSource, keep: dict[int, int], method: str) -> None:
    """Count out each candidate's last draws in the order of the ledger, until so many are kept. All candidates keep a head of one sequence, so they stay nested."""
    if state.marginal:
        raise ValueError("a marginal state has no draws to replay")
    maps = _replay(state, source, method)
    for m, n in keep.items():
        c, bits = state.candidates[m], state.space.bits(m)
        for s in range(len(maps) - 1, -1, -1):
            have = maps[s].count([], c.start[s], c.used[s])
            cut = min(c.n - n, have)
            if cut > 0:
                stop = maps[s].end_of(c.start[s], have - cut)
                c.add([a - b for a, b in zip(maps[s].cells(bits, c.start[s], c.used[s]), maps[s].cells(bits, c.start[s], stop))], -1)
                c.used[s] = stop


def delete_batch(state: ProfileState, source: RowSource, removed: DataFrame, profiler: SamplingProfiler | None = None, mode: str = "replay", folder: str | None = None, resume: bool = True) -> ProfileState:
    """The state for the table without the rows of ``removed`` (column __ord); rows that aren't in it, or were removed before, don't matter. Removed rows are kept as tombstones below ``folder`` (by default in the shared folder).

    replay: the draws that touch a removed row are found by making the ledger again and are counted out, exactly; subtract: an independent sample of the doomed region is taken off (needs the removed rows to be the last ones).
    """
    if mode not in DELETE_MODES:
        raise ValueError(f"modes are {DELETE_MODES}")
    p = _profiler(state, profiler)
    state = state.copy()
    spark, space = source.df.sparkSession, state.space
    gone = removed.select(F.col(ORD).cast("bigint").alias(ORD)).filter(F.col(ORD).between(0, state.n_rows - 1)).distinct()
    past = state.tombstones(spark)
    path = f"{folder.rstrip('/')}/tombstones-{state.segments[-1].epoch}-{len(state.removed)}" if folder else shared_path(spark, "tombstones")
    (gone if past is None else gone.join(past, ORD, "left_anti")).write.mode("overwrite").parquet(path)
    gone = spark.read.parquet(path)
    row = gone.agg(F.count("*").alias("n"), F.min(ORD).alias("low")).first()
    if not row.n:
        return state
    before, after = state.n_alive, state.n_alive - row.n
    if mode == "subtract":
        if before != state.n_rows or row.low != after:
            raise ValueError("subtract needs the removed rows to be the last ones of a table without tombstones")
        v, w = after * (after - 1), before * (before - 1)
        drawn = Drawn(source, state, Segment(state.segments[-1].epoch + 1, "added", after, before), p.method)
        up = rounding(state.seed, state.segments[-1].epoch + 1)
        live = [c for c in state.candidates.values() if c.mask and c.n]
        for c in sorted(live, key=lambda c: -c.n):
            n = min(c.n, int(c.n * (1 - v / w) + up))
            cells = drawn.cells(space.bits(c.mask), 0, drawn.valid(0, n))
            c.n_eff = c.n * v / w / (1 + 2 * (w - v) / max(v, 1))
            left = [max(0, min(a - b, c.n - n)) for a, b in zip(c.counts, cells)]
            for s in range(1, len(left)):  # counts stay nested
                left[s] = min([left[s], *(left[s & ~(1 << j)] for j in range(c.level) if s >> j & 1)])
            c.counts = left
        state.physical_draws += drawn.maps.n
        state.n_rows, state.alive, state.marginal = after, None, True
        state.segments = [Segment(state.segments[-1].epoch + 2, "all", 0, after)]
        for c in state.candidates.values():
            c.start, c.used = [0], [0]
        source = RowSource(source.df.sparkSession.createDataFrame([], source.df.schema), 0, "dense_key", source.key) if not after else source
        return refresh(state, source, p, resume and after > 1)
    if state.marginal:
        raise ValueError("a marginal state has no draws to replay")
    maps = _replay(state, source, p.method, gone)
    memo: list[dict] = [{} for _ in maps]
    for c in state.candidates.values():
        if c.mask:
            for s, m in enumerate(maps):
                c.add(m.cells(space.bits(c.mask), c.start[s], c.used[s], memo[s]), -1)
    state.alive = after
    state.removed.append(path)
    return refresh(state, source, p, resume)


def refresh(state: ProfileState, source: RowSource, profiler: SamplingProfiler | None = None, resume: bool = True) -> ProfileState:
    """Judge anew by the changed tallies, let the lattice grow where relations appeared, and draw on, over the table as it is, for what is left open.

    Sets that are let in for the first time begin with no draws, as in a first profile.
    """
    p = _profiler(state, profiler)
    known = [c for c in state.candidates.values() if c.mask]
    for c in known:
        c.status = OPEN
    p.judge(state, known, source.shrink)
    state.candidates[0].status = ABOVE
    fresh = p.grow(state)
    for m, parent in fresh:
        state.candidates[m] = Candidate(m, parent=parent, start=[0] * len(state.segments), used=[0] * len(state.segments))
    if resume and any(c.status == OPEN and c.mask for c in state.candidates.values()):
        _open_segment(state, "all", 0, state.n_rows)
        p.run(state, source)
    return state


def top_up(state: ProfileState, source: RowSource, profiler: SamplingProfiler, n: int) -> ProfileState:
    """n more draws over the live pairs of the present table for all candidates; for samples that deletions have thinned."""
    state = state.copy()
    share = state.domain / max(state.n_rows * (state.n_rows - 1), 1)
    drawn = Drawn(source, state, _open_segment(state, "all", 0, state.n_rows), profiler.method, share)
    end = drawn.valid(0, n)
    for c in state.candidates.values():
        if c.mask:
            c.used[-1] = end
            c.add(drawn.cells(state.space.bits(c.mask), 0, end))
    state.physical_draws += drawn.maps.n
    return refresh(state, source, profiler)


def diff(old: ProfileState, new: ProfileState, eps: float | None = None) -> dict[str, list[str]]:
    """Constraints added, dropped and kept between two versions."""
    a, b = ({s.space.text(c.mask) for c in emitted(s, eps)} for s in (old, new))
    return {"added": sorted(b - a), "dropped": sorted(a - b), "kept": sorted(a & b)}


def window_slide(state: ProfileState, source: RowSource, n_old: int, expired: DataFrame, profiler: SamplingProfiler | None = None, folder: str | None = None, resume: bool = True) -> ProfileState:
    """A sliding window over the data: take in the new rows, take out the expired ones."""
    return delete_batch(insert_batch(state, source, n_old, profiler, resume=False), source, expired, profiler, folder=folder, resume=resume)


def rebuild_on_change(profiler: SamplingProfiler, source: RowSource) -> ProfileState:
    """The baseline of starting over at each change."""
    return profiler.fit(source)


def region_counts(d: DataFrame) -> DataFrame:
    """Draws by region, for a test of uniformity."""
    return d.groupBy("region").agg(F.count("*").alias("draws"))
