"""Rank join that stops once it is unlikely to have missed a better row.

After each round, and for each relation, ``n`` is the number of partner sets
whose values, with the largest value still unseen there, exceed the k-th score;
each exists as a satisfying row with probability ``p``, so some do with
probability ``1 - (1 - p) ** n``.  The loop stops when that is at most ``eps``
for every relation, and never before k rows are found.

Where all relations have ranked layouts, histograms and counts by key come
from there, ``p`` is the product of the terms' shares (by histogram, tails
rounded up) and the join's, and nothing but the blocks reached is read.
Elsewhere ``p`` is measured on a sample and taken at the upper end of its
confidence interval, so that a sample without hits does not pass for a chance
of nil.
"""

from __future__ import annotations

from ..bounds import NEVER
from ..model import RankJoinQuery, RankJoinResult
from ..selectivity import careful_selectivity, exceed_prob, join_selectivity, partner_sets, stored_selectivity, value_histogram
from .rounds import Search


class _Risky:
    """A search, and the risk that is run by stopping it now."""

    def __init__(self, q: RankJoinQuery, prune: str, first: int | None, growth: float, selectivity: float | None, use_layout: bool):
        self.q, self.search = q, Search(q, prune, first, growth, use_layout=use_layout)
        stored = all(self.search.layouts)
        if selectivity is None:
            selectivity = stored_selectivity(q) if stored else join_selectivity([q.narrow(i) for i in range(q.n)]) * careful_selectivity(q)
        self.selectivity, self.chance = selectivity, max(selectivity, 1e-12)
        self.bins = [x.bins[x.value] for x in self.search.layouts] if stored else [value_histogram(q.narrow(i)) for i in range(q.n)]

    def risks(self) -> list[float]:
        """For each relation, that an unseen tuple of it is in a better row; certain before there are k rows."""
        s, q = self.search, self.q
        if len(s.results) < q.k:
            return [1.0] * q.n
        sets = [0 if c == NEVER else partner_sets(i, s.ceilings, self.bins, s._kth(), ties=q.ties != "any", score=q.score) for i, c in enumerate(s.ceilings)]
        return [exceed_prob(self.chance, n) for n in sets]


def probabilistic(
    q: RankJoinQuery, eps: float = 0.05, prune: str = "dominance", first: int | None = None, growth: float = 4.0, check_every: int = 1, selectivity: float | None = None, use_layout: bool = True
) -> RankJoinResult:
    """``selectivity``: of join and constraint together; estimated when left out."""
    risky = _Risky(q, prune, first, growth, selectivity, use_layout)
    search, risks = risky.search, []
    while not search.done():
        search.step()
        if search.round % check_every == 0:
            risks = risky.risks()
            if all(r <= eps for r in risks):
                break
    out = search.result()
    out.stats |= {"risks": risks, "selectivity": risky.selectivity, "eps": eps}
    return out


def risk_sweep(q: RankJoinQuery, risks: list[float], prune: str = "dominance", first: int | None = None, growth: float = 4.0, use_layout: bool = True) -> dict[float, RankJoinResult]:
    """The answers of ``probabilistic`` for several risks, and for 0.0 the exact one, from one search."""
    risky = _Risky(q, prune, first, growth, None, use_layout)
    search, out = risky.search, {}
    while not search.done():
        search.step()
        now = max(risky.risks(), default=0.0)
        for eps in risks:
            if now <= eps and eps not in out:
                out[eps] = search.result()
    return {eps: out.get(eps) or search.result() for eps in [*risks, 0.0]}
