"""Constrained rank joins that keep tuples without partner.

A left outer join is the inner one, with all pruning, together with the left
tuples whose key the right side lacks altogether; the latter are found on the
unpruned sides, since a partner that pruning dropped is a partner still.  An
absent partner has value 0 and contributes nothing.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .filters import inspected
from .model import RankJoinQuery, RankJoinResult, best, feasible, join_all
from .plans.one_pass import pruned_sides


def outer_top_k(q: RankJoinQuery, how: str = "left", prune: str = "dominance") -> RankJoinResult:
    """Two relations; ``how`` is left, right or full.  Ids of absent partners are null."""
    if q.n != 2 or q.on != "key" or how not in ("left", "right", "full"):
        raise ValueError("an outer join takes two relations, their keys, and left, right or full")
    q = inspected(q)
    rows = feasible(q, join_all(q, pruned_sides(q, prune)))
    if how in ("left", "full"):
        rows = rows.unionByName(_alone(q, 0))
    if how in ("right", "full"):
        rows = rows.unionByName(_alone(q, 1))
    return RankJoinResult(best(q, rows))


def _alone(q: RankJoinQuery, i: int) -> DataFrame:
    """Satisfying rows of relation i's tuples that have no partner, those without a key included."""
    lone = q.narrow(i, keyless=True).join(q.narrow(1 - i).select("k").distinct(), "k", "left_anti")
    absent = {"t": F.lit(None).cast("long"), "v": F.lit(0)}
    absent |= {f"c{p}": F.lit(0) if t.aggregate == "SUM" else F.lit(None).cast("double") for p, t in enumerate(q.terms)}
    return feasible(q, lone.select(*(F.col(c).alias(_name(c, i)) for c in absent), *(x.alias(_name(c, 1 - i)) for c, x in absent.items())))


def _name(column: str, i: int) -> str:
    return f"c{i + 1}_{column[1:]}" if column[0] == "c" else f"{column}{i + 1}"
