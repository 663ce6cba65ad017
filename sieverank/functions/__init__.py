"""User functions around results: scores, explanations, row-wise aggregates."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..model import RankJoinQuery, RankJoinResult


@F.pandas_udf(T.DoubleType())
def harmonic_score(left: pd.Series, right: pd.Series) -> pd.Series:
    """A monotone score that built-in expressions would spell at length."""
    total = left + right
    return (2.0 * left * right / total).where(total != 0, 0.0)


def row_sum(parts: list[Column]) -> Column:
    """Sum over participants by the generic array form; nulls add nothing."""
    return F.aggregate(F.filter(F.array(*parts), lambda x: x.isNotNull()), F.lit(0).cast("long"), lambda a, x: a + x)


@F.udtf(returnType=T.StructType([T.StructField("participant", T.IntegerType()), T.StructField("contribution", T.DoubleType())]))
class Participants:
    """One row per participant of a joined row that contributes something."""

    def eval(self, contributions: list) -> Iterator[tuple]:
        for k, c in enumerate(contributions or (), 1):
            if c is not None:
                yield k, float(c)


def explain(q: RankJoinQuery, result: RankJoinResult) -> DataFrame:
    """(rank, participant, term, contribution, satisfied) for each result row.

    Contributions are fetched by id, for the winners only.
    """
    out = None
    winners = F.broadcast(result.df)  # k rows
    for i in range(q.n):
        side = q.narrow(i).select(F.col("t").alias(f"tid_{i + 1}"), *(F.col(f"c{p}").cast("double").alias(f"c{i + 1}_{p}") for p in range(len(q.terms))))
        out = side.join(winners, f"tid_{i + 1}") if out is None else out.join(side, f"tid_{i + 1}")
    terms = []
    for p, t in enumerate(q.terms):
        parts = [F.col(f"c{i}_{p}") for i in range(1, q.n + 1)]
        met = t.satisfied(parts)
        terms += [F.struct(F.lit(i).alias("participant"), F.lit(str(t)).alias("term"), c.alias("contribution"), met.alias("satisfied")) for i, c in enumerate(parts, 1)]
    return out.select("rank", F.explode(F.array(*terms)).alias("e")).select("rank", "e.*")


def payload(q: RankJoinQuery, result: RankJoinResult, columns: list[list[str]]) -> DataFrame:
    """The winners with chosen columns of each relation, as one struct per relation."""
    out = result.df
    for i, (r, own) in enumerate(zip(q.relations, columns), 1):
        out = r.df.select(F.col(r.tid).alias(f"tid_{i}"), F.struct(*own).alias(f"row_{i}")).join(F.broadcast(out), f"tid_{i}")
    return out
