"""Plans for constrained rank joins, all with the same answer.

``top_k_join(q, plan)`` runs one of them:

``brute``        full join, filter, sort, limit (the yardstick);
``post_filter``  rank join by rounds, constraint checked on its output;
``pushdown``     filters and, unless told otherwise, the k-skyband before one join;
``rounds``       sorted access by rounds with the filters alone, and early stop;
``rounds_sp``    the same with dominance pruning;
``rounds_asp``   the same, keeping fewer dominators as results become certain;
``multiway``     joins one relation at a time, with a skyband of the partial rows;
``probabilistic``  stops once the risk of missing a better row is small;
``auto``         rounds where all relations have ranked layouts, else pushdown,
                 with or without the skyband by a sampled estimate.

Before any of them, attributes of sums are checked for values below zero and
nulls, unless the relations come with those figures (``inspect=False`` trusts
what the query says of itself).  Plans that count values look at both at once.
"""

from __future__ import annotations

from ..filters import inspected
from ..model import RankJoinQuery, RankJoinResult
from .multiway import multiway
from .one_pass import brute, by_largest, choose_pruning, counted, pushdown
from .probabilistic import probabilistic
from .rounds import rounds

_ROUNDS = {"post_filter": "none", "rounds": "promising", "rounds_sp": "dominance", "rounds_asp": "adaptive"}
_PLANS = {"brute": brute, "pushdown": pushdown, "multiway": multiway, "probabilistic": probabilistic}


def top_k_join(q: RankJoinQuery, plan: str = "auto", inspect: bool = True, **opts) -> RankJoinResult:
    if inspect:
        q = inspected(counted(q) if by_largest(q, plan, **opts) else q)
    if plan in _ROUNDS:
        return rounds(q, prune=_ROUNDS[plan], **opts)
    if plan in _PLANS:
        return _PLANS[plan](q, **opts)
    if plan == "auto":
        if all(r.layout for r in q.relations):
            return rounds(q, prune="dominance", **opts)
        return pushdown(q, prune=choose_pruning(q), **opts)
    raise ValueError(f"no such plan: {plan}")
