"""Plans that read every input once."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace
from functools import reduce

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from ..constraints import Property
from ..dominance import k_skyband
from ..filters import key_reduce, promising, remainder, score_floor, unknown
from ..model import RankJoinQuery, RankJoinResult, best, feasible, join_all
from ..storage import drop_path, written
from . import blocks
from .blocks import best_of_blocks, fits

#: Of each relation, the share that ``largest_first`` joins first.
FIRST_SHARE = 1 / 64


def brute(q: RankJoinQuery) -> RankJoinResult:
    """All tuples take part, and terms are tested on complete rows only.

    Where blocks can say the query, rows are formed there by descending score;
    else by a join of Spark's.
    """
    sides = [q.narrow(i) for i in range(q.n)]
    if not fits(q, sides):
        return RankJoinResult(best(q, feasible(q, join_all(q, sides))))
    return RankJoinResult(largest_first(q, lambda some: [some.narrow(i) for i in range(q.n)], skip=False))


def largest_first(q: RankJoinQuery, sides: Callable[[RankJoinQuery], list[DataFrame]], skip: bool) -> DataFrame:
    """The k best rows, formed in blocks of what ``sides`` makes of the query, by way of the largest values of each relation.

    The k best rows of these are real rows, so the k-th score is a score that k
    rows reach.  A tuple that stays below it even with the largest value of
    every other relation is in none of the k best; where all tuples left out
    are such, these k rows are the answer, else all that may reach it are
    joined (all there are, if fewer than k rows were found).  Relations of at
    most a block take part whole.
    """

    def of(some: RankJoinQuery, held: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
        return best(some, best_of_blocks(some, sides(some), skip, held=held))

    figures = _largest(q) if _counts(q) else []
    most, cut = [m for _, m, _ in figures], [c if n > blocks.BLOCK else None for n, _, c in figures]
    if all(c is None for c in cut) or None in most:
        return of(q)
    spark, paths, seen = q.relations[0].df.sparkSession, [], Observation()

    def held(df: DataFrame) -> DataFrame:
        df, path = written(df, "largest")
        paths.append(path)
        return df

    first = of(_only(q, [None if c is None else r.total >= c for r, c in zip(q.relations, cut)]), held)
    found, path = written(first.observe(seen, F.count(F.lit(1)).alias("n"), F.min("score").alias("least")), "best")
    drop_path(spark, paths[0])
    least = seen.get["least"] if seen.get["n"] == q.k else None
    reach = lambda i, own, other: [own if j == i else other(m) for j, m in enumerate(most)]
    if least is not None and all(c is None or q.score.value(reach(i, c - 1, int)) < least for i, c in enumerate(cut)):
        return found
    drop_path(spark, path)
    if least is None:
        return of(q)
    return of(_only(q, [q.score.column(reach(i, r.total, F.lit)) >= F.lit(least) for i, r in enumerate(q.relations)]))


def _counts(q: RankJoinQuery) -> bool:
    return 0 < q.k <= blocks.BLOCK


def by_largest(q: RankJoinQuery, plan: str, prune: str = "dominance", floor: float | None = None, **_) -> bool:
    """Whether the plan goes by ``largest_first``, which counts the values of all relations."""
    asked = plan == "brute" or plan == "pushdown" and prune == "promising" and not floor
    return asked and _counts(q) and fits(q, [q.narrow(i) for i in range(q.n)])


def counted(q: RankJoinQuery) -> RankJoinQuery:
    """The query whose relations come with their ``spread`` and the figures of summed attributes.

    All of it in one job that reads each relation once.  Values are counted by
    their first ten binary digits.
    """
    own, asked = [], [unknown(q, i) for i in range(q.n)]
    for i, r in enumerate(q.relations):
        rest = F.greatest(F.floor(F.log2(F.abs(F.col("v").cast("double")))) - 9, F.lit(0)).cast("int")
        rounded = F.call_function("shiftleft", F.call_function("shiftright", F.col("v"), rest), rest)
        rows = r.df.select(r.total.cast("long").alias("v"), *(F.col(a).alias(f"a{i}_{p}") for p, a in enumerate(asked[i]))).withColumn("b", rounded)
        figures = [x for p in range(len(asked[i])) for x in (F.min(f"a{i}_{p}").alias(f"min{i}_{p}"), F.count_if(F.col(f"a{i}_{p}").isNull()).alias(f"nulls{i}_{p}"))]
        own.append(rows.groupBy("b").agg(F.count(F.lit(1)).alias("n"), F.max("v").alias("most"), *figures).withColumn("i", F.lit(i)))
    bins, out = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), own).collect(), []
    for i, r in enumerate(q.relations):
        mine, known = [b for b in bins if b.i == i], dict(r.known)
        for p, a in enumerate(asked[i]):
            least = [x for b in mine if (x := b[f"min{i}_{p}"]) is not None]
            # NaN is the largest, as Spark has it
            known[a] = (min(least, key=lambda x: (x != x, x), default=None), sum(b[f"nulls{i}_{p}"] for b in mine))
        # tuples without value are in the figures, but in no bin
        out.append(replace(r, known=known, spread=[(b.b, b.n, b.most) for b in mine if b.b is not None]))
    return q.with_(relations=out)


def _largest(q: RankJoinQuery) -> list[tuple[int, int | None, int | None]]:
    """Of each relation: how many tuples have a value, the largest value, and where about the first share of them begins."""
    if any(r.spread is None for r in q.relations):
        q = counted(q)
    out = []
    for r in q.relations:
        mine = sorted(r.spread, reverse=True)
        total, upto, cut = sum(n for _, n, _ in mine), 0, None
        for at, n, _ in mine:
            upto, cut = upto + n, at
            if upto >= total * FIRST_SHARE:
                break
        out.append((total, max((m for *_, m in mine), default=None), cut))
    return out


def _only(q: RankJoinQuery, conditions: list[Column | None]) -> RankJoinQuery:
    """The query on those tuples of each relation that meet its condition."""
    return q.with_(relations=[r if c is None else replace(r, df=r.df.where(c), spread=None) for r, c in zip(q.relations, conditions)])


def pruned_sides(q: RankJoinQuery, prune: str = "dominance", reduce_keys: bool = False, use_remainder: bool = False, least: float | None = None) -> list[DataFrame]:
    """Each relation after the filters and, for "dominance", its k-skyband.

    ``least``: a score that k rows are known to reach.
    """
    sides = [promising(q, i) for i in range(q.n)]
    shared = q.on == "key"
    if shared and reduce_keys:
        sides = key_reduce(sides)
    if shared and use_remainder:
        sides = remainder(q, sides)
    if shared and least is not None:
        sides = score_floor(q, sides, least)
    if prune == "dominance" and not isinstance(q.on, list):
        sides = [k_skyband(q, s) for s in sides]
    elif prune not in ("dominance", "promising"):
        raise ValueError(f"no such pruning: {prune}")
    return sides


def pushdown(q: RankJoinQuery, prune: str = "dominance", reduce_keys: bool = False, use_remainder: bool = False, floor: float | None = None) -> RankJoinResult:
    """Filters, then (for "dominance") per-key skybands, then one join and a top-k.

    Chains over several keys are filtered only: dominance asks for equal keys
    on all joins.  For three relations and more, partial rows whose terms can
    no longer be met are dropped between the joins.  ``floor``: the share of
    each relation, its largest values, that is joined first to find a score
    that k rows reach; tuples that cannot reach it go before all else.
    Without skybands, and of three relations and more, rows are formed in
    blocks, without skybands of the largest values first; of three and more,
    skybands are left out where a sample says that they would keep most tuples.
    """
    if prune == "promising" and not floor and fits(q, [q.narrow(i) for i in range(q.n)]):
        return RankJoinResult(largest_first(q, lambda some: pruned_sides(some, prune, reduce_keys, use_remainder), skip=True))
    least = _first_floor(q, prune, floor) if floor and q.on == "key" and q.k else None
    if prune == "dominance" and q.n > 2 and not isinstance(q.on, list):
        prune = choose_pruning(q)
    sides = pruned_sides(q, prune, reduce_keys, use_remainder, least)
    if (prune == "promising" or q.n > 2) and fits(q, sides):
        return RankJoinResult(best(q, best_of_blocks(q, sides, skip=True)))
    return RankJoinResult(best(q, feasible(q, join_all(q, sides, early=True))))


def _first_floor(q: RankJoinQuery, prune: str, share: float) -> float | None:
    """The k-th score among rows of the largest values, or none where these give fewer rows."""
    sides = []
    for i in range(q.n):
        side = promising(q, i)
        cut = side.agg(F.percentile_approx(F.col("v").cast("double"), 1 - share, 1000)).first()[0]
        side = side.where(F.col("v") >= cut) if cut is not None else side
        sides.append(k_skyband(q, side) if prune == "dominance" else side)
    rows = best(q.with_(ties="stable"), feasible(q, join_all(q, sides, early=True))).agg(F.count("*"), F.min("score")).first()
    return rows[1] if rows[0] >= q.k else None


def choose_pruning(q: RankJoinQuery, fraction: float = 0.05, gain: float = 0.8) -> str:
    """"dominance" unless a sample says that skybands would keep most tuples.

    Always worth it when some term lets single tuples go already.
    """
    if isinstance(q.on, list):
        return "promising"
    kinds = {t.property() for t in q.terms}
    if kinds & {Property.ANTI_MONOTONE, Property.DIRECT} or len(q.terms) < 2:
        return "dominance"
    side = promising(q, 0).sample(fraction, seed=7)
    total = side.count()
    return "dominance" if total and k_skyband(q, side).count() <= gain * total else "promising"
