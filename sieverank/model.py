"""Queries: ranked relations, join condition, score, constraint, k."""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from dataclasses import dataclass, field, replace
from typing import TYPE_CHECKING

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .constraints import Constraint, Term
from .parser import parse
from .score import Score

if TYPE_CHECKING:
    from .access import RankedLayout


@dataclass(frozen=True)
class RankedRelation:
    """A table with a unique ``tid``, a join key, a value to rank by, and attributes.

    Several key columns are compared together; several value columns are added up.
    Rows without key, id or value take no part.  ``known``: for attributes whose
    least value and number of nulls are known beforehand, these two; others are
    measured when a constraint needs them.  ``spread``: bins of values, as
    (least that a bin may hold, values, the largest of them), where counted
    beforehand.  ``layout``: the stored form that sorted access reads.
    """

    df: DataFrame
    tid: str = "tid"
    key: tuple[str, ...] | str = "j"
    value: tuple[str, ...] | str = "v"
    known: Mapping[str, tuple[float | None, int]] = field(default_factory=dict, compare=False)
    spread: Sequence[tuple[int, int, int]] | None = field(default=None, compare=False)
    layout: RankedLayout | None = field(default=None, compare=False)

    @property
    def keys(self) -> tuple[str, ...]:
        return (self.key,) if isinstance(self.key, str) else tuple(self.key)

    @property
    def values(self) -> tuple[str, ...]:
        return (self.value,) if isinstance(self.value, str) else tuple(self.value)

    @property
    def total(self) -> Column:
        return sum((F.col(c) for c in self.values[1:]), F.col(self.values[0]))

    def validate(self) -> None:
        """Ids unique and present, values present; a shuffle of all ids, so not part of any plan."""
        n, ids, bad = self.df.agg(F.count("*"), F.countDistinct(self.tid), F.count_if(self.total.isNull() | F.col(self.tid).isNull())).first()
        if bad:
            raise ValueError(f"{bad} rows without id or value")
        if n != ids:
            raise ValueError(f"{n - ids} repeated ids")


@dataclass(frozen=True)
class RankJoinQuery:
    """The k best joined rows that satisfy the constraint.

    ``on``: "key" joins all relations on their keys, None joins everything with
    everything, and a list of (left column, right column) joins relation i + 1
    to relation i (a chain).  ``ties``: "stable" breaks ties by ids in relation
    order; "any" may return other rows of equal score; "include" returns every
    row that ties with the k-th.  ``signed``: attributes that may be negative;
    ``nullable``: those that may be null.  ``top_k_join`` finds both by itself.
    ``combination``: copies of one relation must be distinct tuples, each set
    reported once, ids ascending.
    """

    relations: Sequence[RankedRelation]
    constraint: Constraint | str
    k: int
    score: Score = field(default_factory=Score)
    on: object = "key"
    ties: str = "stable"
    signed: frozenset[str] = frozenset()
    nullable: frozenset[str] = frozenset()
    combination: bool = False

    def __post_init__(self):
        if isinstance(self.constraint, str):
            object.__setattr__(self, "constraint", parse(self.constraint))
        if self.ties not in ("stable", "any", "include"):
            raise ValueError(f"no such way with ties: {self.ties}")
        if self.k < 0:
            raise ValueError("k must not be negative")

    @property
    def n(self) -> int:
        return len(self.relations)

    @property
    def terms(self) -> tuple[Term, ...]:
        return self.constraint.rewritten([set(r.df.columns) for r in self.relations], self.signed, self.nullable)

    @property
    def limit(self) -> int:
        """Dominators that a tuple needs before it may go."""
        return self.k + (self.n - 1 if self.combination else 0)

    def with_(self, **changes) -> RankJoinQuery:
        return replace(self, **changes)

    def narrow(self, i: int, df: DataFrame | None = None, keyless: bool = False) -> DataFrame:
        """Relation i as (k, t, v, c0, c1, ...): key, id, value, contributions.

        Payload stays behind and is fetched by id for the winners only.  ``df``:
        the relation's rows when some were filtered out already; ``keyless``:
        rows without a key stay, with a null one.
        """
        r = self.relations[i]
        columns = set(r.df.columns)
        shared = self.on == "key"
        whole = _all([F.col(c).isNotNull() for c in r.keys])
        key = F.lit(0) if not shared else F.col(r.keys[0]) if len(r.keys) == 1 else F.when(whole, F.struct(*r.keys)) if keyless else F.struct(*r.keys)
        parts = [t.contribution(columns).alias(f"c{p}") for p, t in enumerate(self.terms)]
        links = []
        if isinstance(self.on, list):
            if i > 0:
                links.append(F.col(self.on[i - 1][1]).alias("l_in"))
            if i < self.n - 1:
                links.append(F.col(self.on[i][0]).alias("l_out"))
        needed = [r.tid, *r.values, *(r.keys if shared and not keyless else ())]
        present = (r.df if df is None else df).where(_all([F.col(c).isNotNull() for c in dict.fromkeys(needed)]))
        out = present.select(key.alias("k"), F.col(r.tid).alias("t"), r.total.alias("v"), *parts, *links)
        return out.where(_all([F.col(c).isNotNull() for c in ("l_in", "l_out") if c in out.columns])) if links else out


@dataclass
class RankJoinResult:
    """``df``: rank, score, tid_1 ... tid_n, best first; ``stats``: counters."""

    df: DataFrame
    stats: dict = field(default_factory=dict)


def _all(conditions: list[Column]) -> Column:
    out = F.lit(True)
    for c in conditions:
        out = out & c
    return out


def join_all(q: RankJoinQuery, sides: list[DataFrame], early: bool = False) -> DataFrame:
    """Join narrow relations; columns t1, v1, c1_0, ... and k.

    ``early``: between joins, drop partial rows whose sums are past repair.
    """
    named = []
    for i, df in enumerate(sides, 1):
        own = [F.col(c).alias(c if c == "k" else f"{c}_{i}" if c[0] == "l" else f"{c[0]}{i}" + (f"_{c[1:]}" if c[0] == "c" else "")) for c in df.columns if c != "skip"]
        named.append(df.select(*own))
    out = named[0]
    for i, right in enumerate(named[1:], 2):
        if isinstance(q.on, list):
            out = out.join(right.drop("k"), F.col(f"l_out_{i - 1}") == F.col(f"l_in_{i}"))
        elif q.on is None:
            out = out.crossJoin(right.drop("k"))
        else:
            out = out.join(right, "k")
        if q.combination:
            out = out.where(F.col(f"t{i - 1}") < F.col(f"t{i}"))
        if early and i < q.n:
            checks = [t.partial([F.col(f"c{x}_{p}") for x in range(1, i + 1)]) for p, t in enumerate(q.terms)]
            out = out.where(_all([c for c in checks if c is not None]))
    return out


def feasible(q: RankJoinQuery, joined: DataFrame, keep: Sequence[str] = ()) -> DataFrame:
    """Joined rows that satisfy every term, as (score, tid_1, ..., tid_n, and what else to ``keep``)."""
    n = range(1, q.n + 1)
    checks = [t.satisfied([F.col(f"c{i}_{p}") for i in n]) for p, t in enumerate(q.terms)]
    score = q.score.column([F.col(f"v{i}") for i in n]).alias("score")
    return joined.where(_all(checks)).select(score, *(F.col(f"t{i}").alias(f"tid_{i}") for i in n), *keep)


def best(q: RankJoinQuery, rows: DataFrame) -> DataFrame:
    """The k best of (score, tid_1, ...), ranked."""
    from pyspark.sql import Window

    ids = [f"tid_{i}" for i in range(1, q.n + 1)]
    order = [F.col("score").desc(), *ids]
    if q.ties == "include":
        return tied(q, rows, rows.orderBy(F.col("score").desc()).limit(q.k).select("score"))
    top = rows.orderBy(*order).limit(q.k)
    # k rows at most: numbering them in one task is bounded by the query itself
    return top.withColumn("rank", F.row_number().over(Window.orderBy(*order)).cast("long")).select("rank", "score", *ids)


def tied(q: RankJoinQuery, rows: DataFrame, top: DataFrame) -> DataFrame:
    """All ``rows`` whose score is among the k best scores ``top``, ranked, however many tie.

    A row's rank follows from its score alone, so only the k scores are numbered.
    """
    from pyspark.sql import Window

    ranks = top.select("score", F.rank().over(Window.orderBy(F.col("score").desc())).cast("long").alias("rank")).distinct()
    return rows.join(F.broadcast(ranks), "score").select("rank", "score", *(f"tid_{i}" for i in range(1, q.n + 1)))
