"""Predicates over ordered pairs of rows, predicate spaces, and denial constraints as sets of predicates.

A predicate has a bit number in its space; a constraint is a mask, a Python integer on the driver and an array of 60-bit words in Spark.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

OPS = ("=", "!=", "<", "<=", ">", ">=")
WORD = 60
MIRROR = {"=": "=", "!=": "!=", "<": ">", ">": "<", "<=": ">=", ">=": "<="}
COMPLEMENT = {"=": "!=", "!=": "=", "<": ">=", ">=": "<", ">": "<=", "<=": ">"}
IMPLIES = {"=": {"=", "<=", ">="}, "!=": {"!="}, "<": {"<", "<=", "!="}, ">": {">", ">=", "!="}, "<=": {"<="}, ">=": {">="}}
NULL_MODES = ("false", "equal", "distinct")
_ORDERED = (T.NumericType, T.DateType, T.TimestampType, T.TimestampNTZType, T.DayTimeIntervalType)


@dataclass(frozen=True)
class Predicate:
    """``x.a op y.b``; kind "pair" (two rows), "single" (x.a op x.b) or "constant" (x.a = c and y.a = c)."""

    a: str
    op: str
    b: str
    kind: str = "pair"
    value: object = None

    def __str__(self) -> str:
        if self.kind == "constant":
            return f"x.{self.a} = y.{self.a} = {self.value!r}"
        return f"x.{self.a} {self.op} {'x' if self.kind == 'single' else 'y'}.{self.b}"

    @property
    def attributes(self) -> frozenset[str]:
        return frozenset((self.a, self.b))

    def mirror(self) -> Predicate:
        """The predicate that holds of (y, x) where this one holds of (x, y); single-row ones have none."""
        return self if self.kind == "constant" else Predicate(self.b, MIRROR[self.op], self.a, self.kind)

    def implies(self, other: Predicate) -> bool:
        if self == other:
            return True
        return self.kind == other.kind != "constant" and (self.a, self.b) == (other.a, other.b) and other.op in IMPLIES[self.op]

    def column(self, x: str = "x", y: str = "y", null_mode: str = "false") -> Column:
        """A Boolean column, never null."""
        if self.kind == "constant":
            return F.coalesce((F.col(f"{x}.{self.a}") == F.lit(self.value)) & (F.col(f"{y}.{self.a}") == F.lit(self.value)), F.lit(False))
        a, b = F.col(f"{x}.{self.a}"), F.col(f"{x if self.kind == 'single' else y}.{self.b}")
        plain = {"=": a == b, "!=": a != b, "<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b}[self.op]
        if null_mode == "equal" and self.op in ("=", "!="):  # null is a value that equals itself
            return a.eqNullSafe(b) if self.op == "=" else ~a.eqNullSafe(b)
        # distinct: a null differs from everything, itself too
        return F.coalesce(plain, F.lit(null_mode == "distinct" and self.op == "!="))

    def sql(self, x: str = "x", y: str = "y") -> str:
        """The same in SQL, null_mode "false"; to be used where a null counts as false."""
        if self.kind == "constant":
            v = "'" + str(self.value).replace("'", "''") + "'" if isinstance(self.value, str) else self.value
            return f"({x}.{self.a} = {v} AND {y}.{self.a} = {v})"
        return f"{x}.{self.a} {self.op.replace('!=', '<>')} {x if self.kind == 'single' else y}.{self.b}"

    @staticmethod
    def parse(text: str) -> Predicate:
        m = re.fullmatch(r"\s*x\.(\w+)\s*(=|!=|<>|<=|>=|<|>)\s*([xy])\.(\w+)\s*", text)
        if not m:
            raise ValueError(f"not a predicate: {text!r}")
        return Predicate(m[1], m[2].replace("<>", "!="), m[4], "pair" if m[3] == "y" else "single")


@dataclass(frozen=True)
class PredicateSpace:
    """Predicates by bit number, with the algebra of masks over them."""

    predicates: tuple[Predicate, ...]
    null_mode: str = "false"

    def __post_init__(self):
        index = {p: i for i, p in enumerate(self.predicates)}
        object.__setattr__(self, "index", index)
        object.__setattr__(self, "mirrors", [index.get(p.mirror()) for p in self.predicates])
        # at most one predicate an attribute pair (constants apart): more are empty or redundant
        slots: dict[tuple, int] = {}
        keys = [("constant" if p.kind == "constant" else p.kind, *((p.a, p.b) if p.kind == "constant" else sorted((p.a, p.b)))) for p in self.predicates]
        for i, k in enumerate(keys):
            slots[k] = slots.get(k, 0) | 1 << i
        object.__setattr__(self, "rivals", [slots[k] for k in keys])

    def __len__(self) -> int:
        return len(self.predicates)

    @property
    def words(self) -> int:
        return max(1, -(-len(self.predicates) // WORD))

    @property
    def columns(self) -> list[str]:
        return sorted({c for p in self.predicates for c in p.attributes})

    def bits(self, mask: int) -> list[int]:
        out = []
        while mask:
            low = mask & -mask
            out.append(low.bit_length() - 1)
            mask ^= low
        return out

    def mask(self, predicates) -> int:
        return reduce(lambda m, p: m | 1 << self.index[Predicate.parse(p) if isinstance(p, str) else p], predicates, 0)

    def split(self, mask: int) -> list[int]:
        return [mask >> WORD * k & (1 << WORD) - 1 for k in range(self.words)]

    def join(self, words) -> int:
        return sum(int(w) << WORD * k for k, w in enumerate(words))

    def mirror(self, mask: int) -> int | None:
        out = 0
        for b in self.bits(mask):
            if self.mirrors[b] is None:
                return None
            out |= 1 << self.mirrors[b]
        return out

    def canonical(self, mask: int) -> int:
        """Of a mask and its mirror image, which holds of as many pairs, the lesser one."""
        other = None if any(self.predicates[b].kind == "single" for b in self.bits(mask)) else self.mirror(mask)
        return mask if other is None else min(mask, other)

    def free(self, mask: int) -> int:
        """Bits that may be added to a mask."""
        taken = reduce(lambda m, b: m | self.rivals[b], self.bits(mask), 0)
        return (1 << len(self.predicates)) - 1 & ~taken

    def text(self, mask: int) -> str:
        return " and ".join(str(self.predicates[b]) for b in self.bits(mask))

    def implied_by(self, weaker: int, stronger: int) -> bool:
        """Whether each predicate of ``weaker`` follows from one of ``stronger``."""
        mine = [self.predicates[b] for b in self.bits(stronger)]
        return all(any(q.implies(self.predicates[b]) for q in mine) for b in self.bits(weaker))

    def restrict(self, columns) -> PredicateSpace:
        keep = set(columns)
        return PredicateSpace(tuple(p for p in self.predicates if p.attributes <= keep), self.null_mode)


@dataclass(frozen=True)
class Dc:
    """A denial constraint: its predicates must never hold together of two distinct rows."""

    predicates: tuple[Predicate, ...]

    @staticmethod
    def parse(text: str) -> Dc:
        return Dc(tuple(Predicate.parse(p) for p in re.split(r"\s+and\s+", text.strip(), flags=re.I)))

    def column(self, x: str = "x", y: str = "y", null_mode: str = "false") -> Column:
        return reduce(lambda a, b: a & b, (p.column(x, y, null_mode) for p in self.predicates), F.lit(True))

    def sql(self, x: str = "x", y: str = "y") -> str:
        return " AND ".join(p.sql(x, y) for p in self.predicates) or "TRUE"

    def negated(self) -> tuple[Dc, ...]:
        """What must hold instead, as alternatives of one predicate each."""
        return tuple(Dc((Predicate(p.a, COMPLEMENT[p.op], p.b, p.kind),)) for p in self.predicates if p.kind != "constant")

    def canonical(self) -> Dc:
        a, b = (tuple(sorted(ps, key=str)) for ps in (self.predicates, [p.mirror() for p in self.predicates]))
        return Dc(a if any(p.kind == "single" for p in a) else min(a, b, key=lambda ps: [str(p) for p in ps]))

    def __str__(self) -> str:
        return " and ".join(map(str, self.predicates))


def kind_of(data_type: T.DataType) -> str | None:
    """ordered, nominal, or None for types that aren't compared (maps)."""
    if isinstance(data_type, _ORDERED):
        return "ordered"
    return None if isinstance(data_type, T.MapType) else "nominal"


def predicate_space(
    df: DataFrame, attr_kinds: dict[str, str] | None = None, columns: list[str] | None = None, cross: bool = False, single: bool = False, constants: int = 0, null_mode: str = "false", max_share: float = 1.0
) -> PredicateSpace:
    """The space of a table's schema: = and != for every attribute, order operators for ordered ones.

    cross: also x.a op y.b for ordered columns of one type whose ranges overlap; single: the same within a row;
    constants: that many most frequent values of every nominal column; attr_kinds overrides "ordered" or "nominal" by column, or leaves it out (None).
    """
    if null_mode not in NULL_MODES:
        raise ValueError(f"null_mode is one of {NULL_MODES}")
    kinds = {f.name: (attr_kinds or {}).get(f.name, kind_of(f.dataType)) if f.name not in (attr_kinds or {}) else attr_kinds[f.name] for f in df.schema if columns is None or f.name in columns}
    ops = {"ordered": OPS, "nominal": OPS[:2]}
    out = [Predicate(c, op, c) for c, k in kinds.items() if k for op in ops[k]]
    if cross or single:
        types = {f.name: f.dataType for f in df.schema}
        ordered = [c for c, k in kinds.items() if k == "ordered"]
        row = df.agg(*[g(c).alias(f"{n}_{c}") for c in ordered for n, g in (("lo", F.min), ("hi", F.max))]).first() if ordered else None
        for i, a in enumerate(ordered):
            for b in ordered[i + 1 :]:
                same = types[a] == types[b] or isinstance(types[a], T.NumericType) and isinstance(types[b], T.NumericType)
                if same and row[f"lo_{a}"] is not None and row[f"lo_{b}"] is not None and row[f"lo_{a}"] <= row[f"hi_{b}"] and row[f"lo_{b}"] <= row[f"hi_{a}"]:
                    if cross:
                        out += [Predicate(p, op, q) for p, q in ((a, b), (b, a)) for op in OPS]
                    if single:
                        out += [Predicate(a, op, b, "single") for op in OPS]
    if constants:
        for c, k in kinds.items():
            if k == "nominal":
                top = df.groupBy(c).count().filter(F.col(c).isNotNull()).orderBy(F.desc("count"), c).limit(constants).collect()
                out += [Predicate(c, "=", c, "constant", r[0]) for r in top]
    return PredicateSpace(tuple(out), null_mode)


def space_table(df: DataFrame, space: PredicateSpace) -> DataFrame:
    """(bit, attribute, op, other, kind) rows of a space."""
    return df.sparkSession.createDataFrame([(i, p.a, p.op, p.b, p.kind) for i, p in enumerate(space.predicates)], "bit INT, attribute STRING, op STRING, other STRING, kind STRING")


def register_predicates(spark: SparkSession, space: PredicateSpace, name: str = "dc_predicates") -> None:
    """A table function of SQL: the (bit, predicate) rows of a mask, which is given as text, as it may pass BIGINT."""
    texts = [str(p) for p in space.predicates]

    class Predicates:
        def eval(self, mask: str):
            m = int(mask)
            for bit, text in enumerate(texts):
                if m >> bit & 1:
                    yield bit, text

    spark.udtf.register(name, F.udtf(Predicates, returnType="bit INT, predicate STRING"))
