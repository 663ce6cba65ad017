"""Upper bounds on the score of rows not yet found."""

from __future__ import annotations

from functools import reduce
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .constraints import Term
from .score import Score

NEVER = float("-inf")


def corner(score: Score, first: list[float], last: list[float]) -> float:
    """At least one participant is unseen: the best mix of one list's last with the others' first.

    Tight for two relations, valid but loose for more.  A list that has ended
    has ``last`` of -infinity, one that is empty ends the search.
    """
    mixes = [score.value([last[j] if j == i else first[j] for j in range(len(first))]) for i in range(len(first)) if last[i] != NEVER]
    return max(mixes, default=NEVER)


def cover(score: Score, partial: dict[frozenset[int], dict[int, float] | None], ceilings: list[float]) -> float:
    """Over the proper subsets of relations that are seen, the best completion by unseen tuples.

    ``partial``: for each subset, the values of its best partial row (None: it
    has none).  With a score that is a sum of parts the best partial row is the
    one of largest partial score.
    """
    found = [NEVER]
    for seen, values in partial.items():
        rest = [i for i in range(len(ceilings)) if i not in seen]
        if values is not None and rest and all(ceilings[i] != NEVER for i in rest):
            found.append(score.value([values[i] if i in seen else ceilings[i] for i in range(len(ceilings))]))
    return max(found)


def best_partials(score: Score, buffers: list[DataFrame], terms: tuple[Term, ...] = ()) -> dict[frozenset[int], dict[int, float] | None]:
    """Values of the best partial row for each proper subset, by one job.

    All rows of a partial set share a key, so its best values are the per-key
    maxima.  Of ``terms`` only the direct and anti-monotone ones hold for
    partial sets, and single tuples met them already; where sums tell more of
    two tuples and more together, those sets are joined and checked.
    """
    found = _largest(score, buffers)
    checked = [p for p, t in enumerate(terms) if t.partial([F.lit(0)]) is not None]
    if checked:
        for s in found:
            if len(s) > 1 and found[s] is not None:
                found[s] = _checked(score, buffers, sorted(s), terms, checked)
    return found


def _own(score: Score, members: list[int]) -> Score:
    """The score of some participants; a user score is stood for by the sum."""
    if score.kind == "user":
        return Score()
    return Score(score.kind, tuple(score.weights[i] for i in members) if score.weights else (), score.on_columns, score.on_values)


def _checked(score: Score, buffers: list[DataFrame], members: list[int], terms: tuple[Term, ...], checked: list[int]) -> dict[int, float] | None:
    sides = [buffers[i].select("k", F.col("v").alias(f"m{i}"), *(F.col(f"c{p}").alias(f"c{i}_{p}") for p in checked)) for i in members]
    row = reduce(lambda a, b: a.join(b, "k"), sides)
    for p in checked:
        row = row.where(terms[p].partial([F.col(f"c{i}_{p}") for i in members]))
    cols = [F.col(f"m{i}") for i in members]
    top = row.agg(F.max(F.struct(_own(score, members).column(cols).alias("s"), *cols)).alias("x")).first()["x"]
    return None if top is None else {i: top[f"m{i}"] for i in members}


def _largest(score: Score, buffers: list[DataFrame]) -> dict[frozenset[int], dict[int, float] | None]:
    n = len(buffers)
    tops = [b.groupBy("k").agg(F.max("v").alias(f"m{i}")) for i, b in enumerate(buffers)]
    wide = reduce(lambda a, b: a.join(b, "k", "full"), tops)
    subsets = [frozenset(s) for size in range(1, n) for s in combinations(range(n), size)]
    aggs = []
    for x, s in enumerate(subsets):
        cols = [F.col(f"m{i}") for i in sorted(s)]
        there = reduce(lambda a, b: a & b, [c.isNotNull() for c in cols])
        aggs.append(F.max(F.when(there, F.struct(_own(score, sorted(s)).column(cols).alias("s"), *(c.alias(f"m{i}") for i, c in zip(sorted(s), cols))))).alias(f"x{x}"))
    row = wide.agg(*aggs).first()
    out: dict[frozenset[int], dict[int, float] | None] = {frozenset(): {}}
    for x, s in enumerate(subsets):
        out[s] = None if row[f"x{x}"] is None else {i: row[f"x{x}"][f"m{i}"] for i in s}
    return out
