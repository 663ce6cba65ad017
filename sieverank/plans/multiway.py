"""Joins of many relations on one key, with pruning of partial rows.

A partial row behaves like one tuple whose value is the sum of its parts'
values and whose contributions are theirs put together, so after each join the
same two steps apply as to single tuples: terms that can no longer be met drop
a partial row, and so do k others of its key that are ahead of it and at least
as good in every coordinate.  Without this the rows of a key multiply with
every relation; with it a key holds a skyband at every step.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..dominance import k_skyband
from ..model import RankJoinQuery, RankJoinResult, _all, best
from .one_pass import pruned_sides


def multiway(q: RankJoinQuery) -> RankJoinResult:
    """For sums with positive weights, all relations on one key, tuples used freely."""
    if q.on != "key" or not q.score.strict or q.combination or q.ties == "include":
        raise ValueError("partial rows are pruned for sums over one key only, with tuples used freely")
    sides = pruned_sides(q)
    row = _tagged(q, sides[0], 1)
    for i in range(2, q.n + 1):
        row = row.join(_tagged(q, sides[i - 1], i), "k")
        for p, t in enumerate(q.terms):
            row = row.withColumn(f"c{p}", t.merged([F.col(f"c{p}"), F.col(f"c{i}_{p}")]))
        row = row.withColumn("v", F.col("v") + F.col(f"w{i}"))
        if i < q.n:
            checks = [t.promising(F.col(f"c{p}")) for p, t in enumerate(q.terms)]
            row = row.where(_all([c for c in checks if c is not None])).drop(f"w{i}", *(f"c{i}_{p}" for p in range(len(q.terms))))
            row = k_skyband(q, row, ids=[f"t{j}" for j in range(1, i + 1)])
    met = [t.satisfied([F.col(f"c{p}")]) for p, t in enumerate(q.terms)]
    rows = row.where(_all(met)).select(F.col("v").alias("score"), *(F.col(f"t{j}").alias(f"tid_{j}") for j in range(1, q.n + 1)))
    return RankJoinResult(best(q, rows))


def _tagged(q: RankJoinQuery, side: DataFrame, i: int) -> DataFrame:
    value = F.col("v") * q.score.weights[i - 1] if q.score.weights else F.col("v")
    own = [F.col(f"c{p}").alias(f"c{p}" if i == 1 else f"c{i}_{p}") for p in range(len(q.terms))]
    return side.select("k", F.col("t").alias(f"t{i}"), value.alias("v" if i == 1 else f"w{i}"), *own)
