"""Rank join by rounds over value cuts.

A round reads the rows between two cuts of each relation, adds them to that
relation's buffer (its skyband, when pruning), joins what is new with what is
there, and merges the results with the k best so far.  The driver holds the k
best rows, one ceiling per relation and the bound.  The loop ends when the
k-th score is above the bound, or everything is read.

Relations with a ranked layout are read block by block, and what was not
reached is never opened; others are cut by value in place, which scans them
once a round.

With adaptive pruning the buffers are compacted after a round to k minus the
number of certain results; new rows always face the full k before their first
join, since their dominators' own results may be among the certain ones.  With
a score floor, buffered tuples that cannot reach the k-th score any more, with
the best partner of their key seen or unseen, go as well.
"""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from functools import reduce

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..access import Cuts, above, cuts
from ..bounds import NEVER, best_partials, corner, cover
from ..dominance import k_skyband
from ..filters import promising, score_floor
from ..model import RankJoinQuery, RankJoinResult, best, feasible, join_all, tied
from ..storage import drop_path, written


class Search:
    """The loop's state, one round at a time."""

    def __init__(self, q: RankJoinQuery, prune: str, first: int | None, growth: float, found: list[Cuts] | None = None, floor: bool = False, use_layout: bool = True):
        if isinstance(q.on, list) and prune in ("dominance", "adaptive"):
            prune = "promising"
        self.q, self.prune, self.floor = q, prune, floor and q.on == "key"
        self.spark = q.relations[0].df.sparkSession
        self.layouts = [r.layout if use_layout else None for r in q.relations]
        self.sides = [self._side(i) for i in range(q.n)]
        self.cuts = found or [x.cuts if x else cuts(s, first or max(512, 16 * q.k), growth) for x, s in zip(self.layouts, self.sides)]
        self.ceilings = [float("inf")] * q.n
        self.tops: list[float | None] = [None] * q.n
        self.buffers: list[DataFrame] | None = None
        self.paths: list[str] = []
        self.sizes = [0] * q.n
        self.results: list[tuple] = []
        self.bound, self.round, self.certain = float("inf"), 0, 0
        self.pruned = {"filter": 0, "dominance": 0, "compacted": 0, "floor": 0}
        self.passed = [0] * q.n
        self.history: list[dict] = []

    def _side(self, i: int, df: DataFrame | None = None) -> DataFrame:
        return self.q.narrow(i, df) if self.prune == "none" else promising(self.q, i, df)

    @property
    def exhausted(self) -> bool:
        return all(c == NEVER for c in self.ceilings)

    def _kth(self) -> float:
        return self.results[self.q.k - 1][0] if 0 < self.q.k <= len(self.results) else NEVER

    def done(self) -> bool:
        if self.q.k == 0 or self.exhausted:
            return True
        return self._kth() >= self.bound if self.q.ties == "any" else self._kth() > self.bound

    def _fresh(self, i: int) -> DataFrame:
        """What this round reads of relation i."""
        before = self.ceilings[i]
        if before == NEVER:
            return self.sides[i].where("false")
        values = self.cuts[i].values
        self.ceilings[i] = values[min(self.round, len(values) - 1)]
        if self.layouts[i]:
            return self._side(i, self.layouts[i].block(self.spark, self.round))
        return above(self.sides[i], self.ceilings[i], None if before == float("inf") else before)

    def _buffered(self, i: int, new: DataFrame) -> tuple[DataFrame, str, int, int, float | None]:
        """The buffer with the new rows in it, written; its path, rows, new rows, largest value."""
        came, left = Observation(), Observation()
        tagged = new.observe(came, F.count(F.lit(1)).alias("n")).withColumn("fresh", F.lit(True))
        if self.buffers is not None:
            tagged = tagged.unionByName(self.buffers[i].withColumn("fresh", F.lit(False)))
        if self.prune in ("dominance", "adaptive"):
            tagged = k_skyband(self.q, tagged)
        df, path = written(tagged.observe(left, F.count(F.lit(1)).alias("n"), F.max("v").alias("top")), f"buffer-{i}")
        return df, path, left.get.get("n", 0), came.get.get("n", 0), left.get.get("top")

    def step(self) -> None:
        q = self.q
        fresh = [self._fresh(i) for i in range(q.n)]
        with ThreadPoolExecutor(q.n) as pool:
            made = list(pool.map(inheritable_thread_target(self.spark)(self._buffered), range(q.n), fresh))
        tagged = [m[0] for m in made]
        for i, (_, _, rows, came, top) in enumerate(made):
            self.pruned["dominance"] += self.sizes[i] + came - rows
            self.sizes[i], self.passed[i] = rows, self.passed[i] + came
            self.tops[i] = top if self.tops[i] is None else self.tops[i]
        parts = []
        for i in range(q.n):
            if self.buffers is None:  # all is fresh: the first of these joins has nothing to leave out
                parts.append(feasible(q, join_all(q, [b.drop("fresh") for b in tagged])))
                break
            sides = [b.drop("fresh") if j < i else b.where("fresh" if j == i else "not fresh").drop("fresh") for j, b in enumerate(tagged)]
            parts.append(feasible(q, join_all(q, sides)))
        top = best(q.with_(ties="stable"), reduce(DataFrame.union, parts)).drop("rank").collect()
        seen = sorted({*self.results, *map(tuple, top)}, key=lambda r: (-r[0], *r[1:]))
        self.results = seen[: q.k]
        self.buffers = [b.drop("fresh") for b in tagged]
        self.round += 1
        self._drop([m[1] for m in made])
        self._measure()

    def _drop(self, kept: list[str]) -> None:
        """Delete the tables that no later plan reads."""
        for path in self.paths:
            drop_path(self.spark, path)
        self.paths = kept

    def _measure(self) -> None:
        q = self.q
        if any(t is None and c == NEVER for t, c in zip(self.tops, self.ceilings)):
            self.bound = NEVER  # a relation has no rows that could take part
        elif q.on == "key" and q.score.kind == "sum":
            terms = q.terms if self.prune != "none" else ()
            self.bound = cover(q.score, best_partials(q.score, self.buffers, terms), self.ceilings)
        else:
            first = [c if t is None else t for t, c in zip(self.tops, self.ceilings)]
            self.bound = corner(q.score, first, self.ceilings)
        self.certain = sum(r[0] >= self.bound if q.ties == "any" else r[0] > self.bound for r in self.results)
        if self.prune == "adaptive" and self.certain and q.ties != "include":
            left = max(1, q.limit - min(self.certain, q.k - 1))
            if left < q.limit:
                self._compact("compacted", [k_skyband(q, b, left) for b in self.buffers])
        if self.floor and self._kth() != NEVER and not self.done():
            self._compact("floor", score_floor(q, self.buffers, self._kth(), self.ceilings))
        self.history.append({"round": self.round, "bound": self.bound, "kth": self._kth(), "certain": self.certain, "retained": list(self.sizes), "cuts": list(self.ceilings)})

    def _compact(self, kind: str, smaller: list[DataFrame]) -> None:
        counts = [Observation() for _ in smaller]
        with ThreadPoolExecutor(len(smaller)) as pool:
            write = lambda df, seen: written(df.observe(seen, F.count(F.lit(1)).alias("n")), kind)
            made = list(pool.map(inheritable_thread_target(self.spark)(write), smaller, counts))
        self.pruned[kind] += sum(self.sizes)
        self.buffers, self.sizes = [df for df, _ in made], [c.get.get("n", 0) for c in counts]
        self.pruned[kind] -= sum(self.sizes)
        self._drop([path for _, path in made])

    def _depths(self) -> list[int]:
        """Rows accessed of each relation: by the index where there is one, else counted."""
        out = []
        for i, (layout, ceiling) in enumerate(zip(self.layouts, self.ceilings)):
            if not self.round:
                out.append(0)
            elif layout:
                out.append(sum(n for _, n in layout.blocks[: self.round]))
            else:
                rows = self.q.narrow(i)
                out.append((rows if ceiling == NEVER else rows.where(F.col("v") >= ceiling)).count())
        return out

    def result(self) -> RankJoinResult:
        q = self.q
        kind = feasible(q, join_all(q, self.sides)).schema
        schema = f"rank long, score {kind['score'].dataType.simpleString()}, " + ", ".join(f"tid_{i} {kind[f'tid_{i}'].dataType.simpleString()}" for i in range(1, q.n + 1))
        rows = self.spark.createDataFrame([(x, *r) for x, r in enumerate(self.results, 1)], schema)
        if q.ties == "include" and self.round:
            # rows that tie with the k-th are found again in the buffers, however many they are
            rows = tied(q, feasible(q, join_all(q, self.buffers)), rows.select("score"))
        depths = self._depths()
        self.pruned["filter"] = sum(depths) - sum(self.passed)
        stats = {"rounds": self.round, "depths": depths, "sum_depths": sum(depths), "retained": list(self.sizes), "bound": self.bound, "history": self.history}
        stats |= {"pruned": [d - r for d, r in zip(depths, self.sizes)], "pruned_by": dict(self.pruned)}
        return RankJoinResult(rows, stats)


def rounds(q: RankJoinQuery, prune: str = "dominance", first: int | None = None, growth: float = 4.0, floor: bool = False, use_layout: bool = True) -> RankJoinResult:
    """``prune``: none (constraint on output only), promising, dominance, adaptive.

    ``first`` and ``growth`` are for relations without a ranked layout.
    """
    search = Search(q, prune, first, growth, floor=floor, use_layout=use_layout)
    while not search.done():
        search.step()
    return search.result()
