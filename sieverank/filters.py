"""Filters that drop tuples before the join."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .constraints import COMPARE
from .model import RankJoinQuery, _all


def promising(q: RankJoinQuery, i: int, df: DataFrame | None = None) -> DataFrame:
    """Relation i, or ``df`` in its stead, without tuples that cannot be in any satisfying row by themselves."""
    df = q.relations[i].df if df is None else df
    early = [f for f in (t.scan_filter(set(df.columns)) for t in q.terms) if f is not None]
    side = q.narrow(i, df.where(_all(early)) if early else df)
    tests = [t.promising(F.col(f"c{p}")) for p, t in enumerate(q.terms)]
    return side.where(_all([t for t in tests if t is not None]))


def _summed(q: RankJoinQuery) -> set[str]:
    return {t.attribute for t in q.constraint.terms if t.aggregate in ("SUM", "AVG") and t.attribute}


def unknown(q: RankJoinQuery, i: int) -> list[str]:
    """Attributes of SUM and AVG terms that relation i has but does not come with figures for."""
    r = q.relations[i]
    return sorted(a for a in _summed(q) & set(r.df.columns) if a not in r.known)


def inspected(q: RankJoinQuery) -> RankJoinQuery:
    """The query with attributes that go below zero, or are null, marked as such.

    One aggregate per relation, over the attributes of SUM and AVG terms that
    the relation does not come with figures for; none where it does.  A
    product score is refused where values go below zero, since it is not
    monotone there.
    """
    signed, nullable, done = set(q.signed), set(q.nullable), {}
    for i, r in enumerate(q.relations):
        missing = unknown(q, i)
        found = {a: r.known[a] for a in sorted(_summed(q) & set(r.df.columns)) if a in r.known}
        product = q.score.kind == "product"
        if missing or product:
            key = (id(r.df), tuple(missing))
            if key not in done:
                figures = [x for a in missing for x in (F.min(a).alias(f"min_{a}"), F.count_if(F.col(a).isNull()).alias(f"nulls_{a}"))]
                done[key] = r.df.agg(F.min(r.total).alias("least value"), *figures).first()
            row = done[key]
            found |= {a: (row[f"min_{a}"], row[f"nulls_{a}"]) for a in missing}
            if product and row["least value"] is not None and row["least value"] < 0:
                raise ValueError("a product of values below zero is not monotone")
        signed |= {a for a, (least, _) in found.items() if least is not None and least < 0}
        nullable |= {a for a, (_, nulls) in found.items() if nulls}
    return q.with_(signed=frozenset(signed), nullable=frozenset(nullable))


def key_reduce(sides: list[DataFrame]) -> list[DataFrame]:
    """Each side without keys that some other side lacks."""
    keys = [s.select("k").distinct() for s in sides]
    out = []
    for i, side in enumerate(sides):
        for j, other in enumerate(keys):
            if j != i:
                side = side.join(other, "k", "left_semi")
        out.append(side)
    return out


def remainder(q: RankJoinQuery, sides: list[DataFrame]) -> list[DataFrame]:
    """Each side without tuples that no partners of their key can complete.

    Per key the partners' least and largest contributions bound every
    completion; holds for negative contributions too.
    """
    limits = []
    for i, side in enumerate(sides):
        cols = []
        for p in range(len(q.terms)):
            cols += [F.min(f"c{p}").alias(f"lo{i}_{p}"), F.max(f"c{p}").alias(f"hi{i}_{p}")]
        limits.append(side.groupBy("k").agg(F.count("*").alias(f"n{i}"), *cols))
    out = []
    for i, side in enumerate(sides):
        wide = side
        for j, other in enumerate(limits):
            if j != i:
                wide = wide.join(other, "k")
        tests = [_completable(t, p, i, len(sides)) for p, t in enumerate(q.terms)]
        out.append(wide.where(_all(tests)).select(side.columns))
    return out


def _completable(term, p: int, i: int, n: int) -> Column:
    own, others = F.col(f"c{p}"), [j for j in range(n) if j != i]
    low = [F.col(f"lo{j}_{p}") for j in others]
    high = [F.col(f"hi{j}_{p}") for j in others]
    if term.aggregate == "SUM":
        least, most = sum(low, own), sum(high, own)
        return {"<=": least <= term.bound, "<": least < term.bound, ">=": most >= term.bound, ">": most > term.bound, "=": (least <= term.bound) & (most >= term.bound)}[term.compare]
    # the row's extreme lies among own and partners; a bound must be within reach
    if term.aggregate == "MIN":
        reach = F.least(own, *low) if low else own
        if term.compare in ("<=", "<", "="):
            return F.coalesce(COMPARE["<=" if term.compare == "=" else term.compare](reach, F.lit(term.bound)), F.lit(False))
        return own.isNull() | COMPARE[term.compare](own, F.lit(term.bound))
    reach = F.greatest(own, *high) if high else own
    if term.compare in (">=", ">", "="):
        return F.coalesce(COMPARE[">=" if term.compare == "=" else term.compare](reach, F.lit(term.bound)), F.lit(False))
    return own.isNull() | COMPARE[term.compare](own, F.lit(term.bound))


def score_floor(q: RankJoinQuery, sides: list[DataFrame], least: float, unseen: list[float] | None = None) -> list[DataFrame]:
    """Each side without tuples whose best possible score is below ``least``.

    ``unseen``: for sides that are read in part, the value that their other
    tuples do not exceed; a key without partners so far may get one of those.
    """
    tops = [s.groupBy("k").agg(F.max("v").alias(f"top{i}")) for i, s in enumerate(sides)]
    out = []
    for i, side in enumerate(sides):
        wide, best = side, {}
        for j, other in enumerate(tops):
            if j != i:
                more = unseen is not None and unseen[j] != float("-inf")
                wide = wide.join(other, "k", "left" if more else "inner")
                best[j] = F.greatest(F.col(f"top{j}").cast("double"), F.lit(float(unseen[j]))) if more else F.col(f"top{j}")
        reach = q.score.column([F.col("v") if j == i else best[j] for j in range(len(sides))])
        keep = reach > least if q.ties == "any" else reach >= least
        out.append(wide.where(keep).select(side.columns))
    return out
