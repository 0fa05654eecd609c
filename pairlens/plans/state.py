"""What is kept of a profile: tallies, a ledger of draws (a recipe, no pairs), and a few numbers. Its size follows the candidates, not the table."""

from __future__ import annotations

import copy
import json
from dataclasses import asdict, dataclass, field

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairlens.functions.predicates import Predicate, PredicateSpace

OPEN, VALID, ABOVE, UNRELATED, EXHAUSTED = "OPEN", "VALID", "ABOVE", "UNRELATED", "EXHAUSTED"


@dataclass
class Candidate:
    """A set of predicates with its tally; ``start`` and ``used``: per segment of the ledger, the first draw and the end of those counted.

    ``counts`` has a count for each subset of the predicates, all over the same draws: counts[0] is n, the last one k, and those between are the margins
    that the dependence criterion needs. Bit j of an index stands for the set's j-th predicate.
    """

    mask: int
    counts: list[int] = field(default_factory=list)
    status: str = OPEN
    parent: int = 0
    start: list[int] = field(default_factory=lambda: [0])
    used: list[int] = field(default_factory=lambda: [0])
    related: bool = False
    lowering: bool = False
    effect: float = 0.0
    n_eff: float | None = None

    def __post_init__(self):
        self.counts = self.counts or [0] * (1 << self.level)

    @property
    def level(self) -> int:
        return self.mask.bit_count()

    @property
    def n(self) -> int:
        return self.counts[0]

    @property
    def k(self) -> int:
        return self.counts[-1]

    def add(self, cells: list[int], sign: int = 1) -> None:
        self.counts = [a + sign * b for a, b in zip(self.counts, cells)]


@dataclass(frozen=True)
class Segment:
    """Draws with one rule: region "all" of n_new rows, or "added": pairs that rows n_old..n_new - 1 add; ``epoch`` salts the seed."""

    epoch: int
    region: str
    n_old: int
    n_new: int


@dataclass
class ProfileState:
    space: PredicateSpace
    eps: list[float]
    confidence: float
    z: float
    seed: int
    n_rows: int
    candidates: dict[int, Candidate] = field(default_factory=dict)
    segments: list[Segment] = field(default_factory=list)
    alive: int | None = None
    removed: list[str] = field(default_factory=list)
    expanded: list[int] = field(default_factory=list)
    truncated: bool = False
    marginal: bool = False
    version: int = 0
    batch_id: str = ""
    rounds: int = 0
    physical_draws: int = 0
    pair_evaluations: int = 0
    min_expected: float = 10.0
    minimum: float = 0.0
    partner: str = "exists"
    minimal: str | bool = True
    singleton: str = "accept"
    eps_key: float | None = None
    options: dict = field(default_factory=dict)

    @property
    def n_alive(self) -> int:
        return self.n_rows if self.alive is None else self.alive

    @property
    def domain(self) -> int:
        return self.n_alive * (self.n_alive - 1)

    def tombstones(self, spark: SparkSession) -> DataFrame | None:
        """(__ord) of all rows that deletions have taken out; each of them in one file set of the state's, as they can be many."""
        return spark.read.parquet(*self.removed).select("__ord") if self.removed else None

    def copy(self) -> ProfileState:
        return copy.deepcopy(self)

    def candidate_table(self, spark: SparkSession) -> DataFrame:
        rows = [
            (str(c.mask), self.space.split(c.mask), [str(self.space.predicates[b]) for b in self.space.bits(c.mask)], c.level, c.n, c.k, c.counts, c.n_eff, c.start, c.used, c.status, str(c.parent), c.related, c.lowering, c.effect)
            for c in self.candidates.values()
        ]
        return spark.createDataFrame(
            rows,
            "dc_id STRING, mask ARRAY<BIGINT>, preds ARRAY<STRING>, level INT, n BIGINT, k BIGINT, counts ARRAY<BIGINT>, n_eff DOUBLE, start ARRAY<BIGINT>, used ARRAY<BIGINT>, status STRING, parent STRING, related BOOLEAN, lowering BOOLEAN, effect DOUBLE",
        )

    def save(self, spark: SparkSession, path: str, batch_id: str | None = None) -> int:
        """Write a new version and return its number; a batch that was committed before is not written again. The row in meta, written last, is what makes a version count."""
        batch_id = self.batch_id if batch_id is None else batch_id
        done = versions(spark, path)
        if batch_id and (old := [v for v, b in done if b == batch_id]):
            return old[0]
        self.version, self.batch_id = max([v for v, _ in done], default=-1) + 1, batch_id
        self.candidate_table(spark).coalesce(1).write.mode("overwrite").parquet(f"{path}/candidates/v={self.version}")
        meta = {k: v for k, v in asdict(self).items() if k not in ("space", "candidates", "segments")}
        meta["expanded"] = [str(m) for m in self.expanded]
        meta["space"] = {"null_mode": self.space.null_mode, "predicates": [asdict(p) for p in self.space.predicates]}
        meta["segments"] = [asdict(s) for s in self.segments]
        spark.createDataFrame([(self.batch_id, str(self.domain), json.dumps(meta, default=str))], "batch_id STRING, pair_domain STRING, json STRING").coalesce(1).write.mode("overwrite").parquet(f"{path}/meta/v={self.version}")
        return self.version

    @staticmethod
    def load(spark: SparkSession, path: str, version: int | None = None) -> ProfileState:
        meta = spark.read.parquet(f"{path}/meta")
        row = (meta if version is None else meta.filter(F.col("v") == version)).orderBy(F.desc("v")).first()
        if row is None:
            raise ValueError(f"no version at {path}")
        d = json.loads(row.json)
        space = PredicateSpace(tuple(Predicate(**p) for p in d.pop("space")["predicates"]), json.loads(row.json)["space"]["null_mode"])
        segments = [Segment(**s) for s in d.pop("segments")]
        state = ProfileState(space=space, segments=segments, **d | {"expanded": [int(m) for m in d["expanded"]]})
        for r in spark.read.parquet(f"{path}/candidates/v={row.v}").collect():
            state.candidates[int(r.dc_id)] = Candidate(int(r.dc_id), list(r.counts), r.status, int(r.parent), list(r.start), list(r.used), r.related, r.lowering, r.effect, r.n_eff)
        return state


def versions(spark: SparkSession, path: str) -> list[tuple[int, str]]:
    """(version, batch_id) of the committed versions."""
    try:
        return [(r.v, r.batch_id) for r in spark.read.parquet(f"{path}/meta").select("v", "batch_id").collect()]
    except AnalysisException:
        return []
